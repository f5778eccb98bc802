"""Streaming forms: the same functions on streaming frames, each with a batch twin in the catalogue."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from lexiflow.functions import text as X


def read_stream(spark: SparkSession, path: str, schema, files: int = 8) -> DataFrame:
    """Parquet files of a folder as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def standardise(docs: DataFrame) -> DataFrame:
    """Row-local standard form of arriving text."""
    return docs.select("doc_id", "lang", X.space_punct(F.col("text")).alias("text"))


def lookup(docs: DataFrame, lexicon: DataFrame) -> DataFrame:
    """Stream-static join: words of arriving text against a broadcast lexicon of checked size."""
    words = docs.select("doc_id", "lang", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(X.LETTERS), F.lit(0))).alias("word"))
    return words.join(F.broadcast(lexicon.select("lang", "word", "cat")), ["lang", "word"], "left")


def timed(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """Events with a timestamp column that a watermark accepts."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def tumbling(events: DataFrame, size: str = "1 hour") -> DataFrame:
    return events.groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")).select(F.col("w.start").alias("hour"), "event_type", "n", "total")


def sliding(events: DataFrame, size: str = "6 hours", step: str = "1 hour") -> DataFrame:
    return events.groupBy(F.window("ts", size, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def dedup(docs: DataFrame) -> DataFrame:
    """First arrival of each text."""
    return docs.withColumn("digest", F.md5(F.col("text").cast("binary"))).dropDuplicates(["digest"])


def clicks_to_purchases(clicks: DataFrame, purchases: DataFrame) -> DataFrame:
    """Stream-stream interval join; both sides carry a watermark."""
    c = clicks.select(F.col("event_id").alias("click"), F.col("user_id").alias("u"), F.col("ts").alias("at"))
    p = purchases.select(F.col("event_id").alias("purchase"), "user_id", "ts")
    return c.join(p, F.expr("u = user_id AND ts > at AND ts <= at + INTERVAL 1 HOUR")).select("click", "purchase")


class WordLearner(StatefulProcessor):
    """Running tag counts of a word; the word is given once, when its tag is steady."""

    min_count, min_share = 2, 0.8

    def init(self, handle) -> None:
        self.counts = handle.getMapState("counts", "tag string", "n bigint")
        self.done = handle.getValueState("done", "given boolean")

    def handleInputRows(self, key, rows, timerValues) -> Iterator:
        import pandas as pd

        for part in rows:
            for tag, n in part.groupby("tag").size().items():
                old = self.counts.getValue((tag,)) if self.counts.containsKey((tag,)) else (0,)
                self.counts.updateValue((tag,), (int(old[0]) + int(n),))
        held = sorted((n[0], t[0]) for t, n in self.counts.iterator())
        total = sum(n for n, _ in held)
        if held and not self.done.exists() and total >= self.min_count and held[-1][0] >= self.min_share * total:
            self.done.update((True,))
            yield pd.DataFrame({"lang": [key[0]], "word": [key[1]], "cat": [held[-1][1]]})

    def close(self) -> None:
        pass


def learn(tagged: DataFrame) -> DataFrame:
    """(lang, word, cat): new words as soon as they are steady."""
    return tagged.groupBy("lang", "word").transformWithStateInPandas(WordLearner(), "lang string, word string, cat string", "Append", "None")


def dropped_rows(query) -> int:
    """Rows that came behind the watermark and were dropped, over the batches that the query remembers."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p["stateOperators"])


def run_once(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Runs what is there to a memory table and gives its rows; a rerun with the same checkpoint goes on from there."""
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)
