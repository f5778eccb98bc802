"""Readers and writers: corpora, lexicons, tagged text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
LEXICON = "lang string, kind string, written string, phon string, cat string, freq bigint, stress string, scope string, version int"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def read_text(spark: SparkSession, path: str, whole: bool = False) -> DataFrame:
    """(path, text): a document a file, or a document a line."""
    return spark.read.text(path, wholetext=whole).select(F.col("_metadata.file_path").alias("path"), F.col("value").alias("text"))


def read_corpus(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    """JSON, CSV, ORC or Parquet with a stated schema: nothing is inferred."""
    return spark.read.format(fmt).schema(schema).load(path)


def conversation_text(turns: DataFrame) -> DataFrame:
    """(conv_id, text): the turns of a conversation in order."""
    held = F.array_sort(F.collect_list(F.struct("turn", "role", "text")))
    return turns.groupBy("conv_id").agg(held.alias("t")).select("conv_id", F.array_join(F.transform("t", lambda x: F.concat_ws(": ", x["role"], x["text"])), "\n").alias("text"))


def write(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None, sort_by: list[str] | None = None) -> None:
    out = df.sortWithinPartitions(*sort_by) if sort_by else df
    writer = out.write.format(fmt).mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, by: str = "word") -> None:
    """A table bucketed by word, so that later joins and counts on it need no shuffle of this side."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(name)


class LexiconStore:
    """Versioned lexicon: each version adds rows in its own partition."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def append(self, rows: DataFrame, version: int) -> None:
        rows.withColumn("version", F.lit(version)).write.mode("append").partitionBy("version", "lang").parquet(self.path)

    def read(self, version: int | None = None) -> DataFrame:
        held = self.spark.read.schema(LEXICON).parquet(self.path)
        return held if version is None else held.filter(F.col("version") <= version)


def read_tagged(spark: SparkSession, path: str) -> DataFrame:
    """(line, pos, word, tag) of ``word/tag word/tag`` lines in any store that the engine reads; ``line`` is unique, not gapless."""
    lines = spark.read.text(path).select(F.monotonically_increasing_id().alias("line"), F.split(F.trim("value"), r"\s+").alias("items"))
    flat = lines.select("line", F.posexplode("items").alias("pos", "item")).filter("item != ''")
    return flat.select("line", "pos", F.regexp_extract("item", "^(.*)/([^/]*)$", 1).alias("word"), F.regexp_extract("item", "^(.*)/([^/]*)$", 2).alias("tag"))


class TaggedLines(DataSource):
    """``word/tag word/tag`` lines of local text files as (line, pos, word, tag); registered as ``tagged_lines``. For files of this
    machine, with their line numbers; ``read_tagged`` reads from any store."""

    @classmethod
    def name(cls) -> str:
        return "tagged_lines"

    def schema(self) -> str:
        return "line bigint, pos int, word string, tag string"

    def reader(self, schema):
        return TaggedReader(self.options["path"])


class TaggedReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        import glob

        return [InputPartition(p) for p in sorted(glob.glob(self.path))]

    def read(self, partition):
        with open(partition.value, encoding="utf-8") as f:
            for n, line in enumerate(f):
                for k, item in enumerate(line.split()):
                    word, _, tag = item.rpartition("/")
                    yield n, k, word, tag
