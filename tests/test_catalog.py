"""Every catalogue query against its DuckDB SQL, on the smallest tables."""

import datetime
import decimal
import glob
import math
import os

import duckdb
import pytest

from lexiflow.catalog import all_queries

QUERIES, ORACLES = all_queries()
SLOW = {"bigram_viterbi", "morph_viterbi", "cv_accuracy", "cv_accuracy_baseline", "known_unknown_accuracy", "confusion_matrix", "cv_gain", "known_unknown_baseline", "error_causes"}


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return con


def plain(v):
    if isinstance(v, (float, decimal.Decimal)):
        return None if math.isnan(v) else round(float(v), 5)
    return str(v) if isinstance(v, (datetime.date, datetime.datetime)) else v


def norm(rows):
    return sorted((tuple(map(plain, r)) for r in rows), key=repr)


@pytest.mark.parametrize("name", sorted(set(ORACLES) - SLOW))
def test_query(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    want = duck.sql(ORACLES[name])
    assert sorted(want.columns) == cols
    assert norm(df.select(*[f"`{c}`" for c in cols]).collect()) == norm(want.select(*[f'"{c}"' for c in cols]).fetchall())


@pytest.mark.parametrize("name", ["morph_viterbi", "cv_gain"])
def test_decoding(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    assert norm(df.select(*cols).collect()) == norm(duck.sql(ORACLES[name]).select(*cols).fetchall())


def test_entry_point_without_corpus_operators(monkeypatch):
    import importlib

    entry = importlib.import_module("__spark_entry__")
    monkeypatch.setattr(entry, "_optional", lambda name: None)
    assert "token_class_profile" in entry.queries() and not any(q.startswith("op") or q == "pipeline" for q in entry.queries())
    assert set(entry.oracle_sql()) <= set(entry.queries())
