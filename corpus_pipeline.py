"""Corpus pipeline: language ID, near-duplicates, decontamination, packing.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor
kept; ``run`` writes each stage's rows as Parquet and gives them to the next.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from lexiflow.llm import decontaminate, lang_id, near_dup, packing
from lexiflow.llm.common import Scratch
from lexiflow.llm.pieces import vocabulary


def identified(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is known; the model learns from the rows at hand that carry a language.

    Texts without letters go, and texts for which no language has half of the
    probability. A document id need not be there; rows without one are kept by text.
    """
    return lang_id.keep_identified(docs, lang_id.train(docs.select("lang", "text")))


def deduplicated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each class of near-duplicates (five-word shingles, similarity 0.8), one with the least id.

    Texts that share an id and are no near-duplicates all stay.
    """
    return near_dup.keep_one(docs)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no window of ten words of a benchmark item."""
    return decontaminate.clean_only(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their sequences of at most 2048 tokens."""
    return packing.pack(docs, vocabulary("byte_bpe_50k.json"))


STAGES = [("language_id", identified), ("near_dup", deduplicated), ("decontamination", decontaminated), ("packing", packed)]
#: Language scores and token packing are no SQL; the tests hold the pipeline against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = scratch.keep(stage(spark, docs, sf_dir), name)
    return docs
