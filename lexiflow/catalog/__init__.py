"""Query catalogue: each entry takes (spark, sf_dir); ORACLES hold the DuckDB SQL of most."""

from __future__ import annotations


def all_queries() -> tuple[dict, dict]:
    from lexiflow.catalog import chain, corpus, lexical, morphology, tagging, texts

    queries, oracles = {}, {}
    for part in (texts, lexical, morphology, chain, tagging, corpus):
        queries |= part.QUERIES
        oracles |= part.ORACLES
    return queries, oracles
