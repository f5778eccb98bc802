"""Queries that once made up their rows: their results come from ``documents``."""

import duckdb
import pytest

from lexiflow.catalog import all_queries

QUERIES, ORACLES = all_queries()
NAMES = ("ezafe_rewrite", "fsa_edges", "fsa_paths", "fsa_stats", "hamza_family")
ROWS = [(1, "en", "The unhappy painter quickly re-painted a fine house."), (2, "de", "Die Zeitungen der Freiheit, unmöglich."), (3, "fr", "خانۀ من est grand, déjà vu."), (4, "es", None), (5, None, "no language"), (6, "en", ""), (7, "en", "... 12 !"), (8, "de", "ſtar Ωmega r n t")]


def rows_of(spark, folder, name, rows):
    spark.createDataFrame(rows, "doc_id bigint, lang string, text string").coalesce(1).write.parquet(f"file://{folder}/documents.parquet")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{folder}/documents.parquet/*.parquet'")
    df = QUERIES[name](spark, f"file://{folder}")
    cols = sorted(df.columns)
    key = lambda r: repr(tuple(r))
    got = sorted((tuple(r) for r in df.select(*cols).collect()), key=key)
    assert got == sorted(con.sql(ORACLES[name]).select(*cols).fetchall(), key=key)
    return got


@pytest.mark.parametrize("name", NAMES)
def test_results_come_from_the_table(spark, tmp_path, name):
    some = rows_of(spark, tmp_path / "some", name, ROWS)
    assert some and not rows_of(spark, tmp_path / "none", name, ROWS[:0])
    assert rows_of(spark, tmp_path / "one", name, ROWS[:1]) != some


def test_planted_spellings_are_put_right(spark, tmp_path):
    import hashlib

    digest = lambda text: hashlib.md5(text.encode()).hexdigest()
    rows = [(1, "en", "Even her cat sat.")]
    spark.createDataFrame(rows, "doc_id bigint, lang string, text string").write.parquet(f"file://{tmp_path}/documents.parquet")
    got = QUERIES["hamza_family"](spark, f"file://{tmp_path}").first()
    assert (got.n_words, got.n_variants) == (4, 4) and got.standard == digest("مسئولان آمریکایی مؤثر مؤثر") and got.dirty == digest("مسؤولان آمریکائی موثر موثر")
    marks = {r.mode: r for r in QUERIES["ezafe_rewrite"](spark, f"file://{tmp_path}").collect()}
    assert set(marks) == {"canonical", "literal"} and marks["literal"].n_marks == 0 and marks["literal"].output == digest("Even her cat sat.")
