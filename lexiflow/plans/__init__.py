"""Plan rewrites: analyse types instead of tokens, split heavy hitters, decide by measured size."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BROADCAST_BYTES = 64 << 20


@dataclass(frozen=True)
class Choice:
    """How a dictionary meets the tokens, and why."""

    how: str
    dict_bytes: int
    reason: str


def choose(dictionary: DataFrame, key: str = "word", limit: int = BROADCAST_BYTES) -> Choice:
    """Broadcast a dictionary whose measured size is within ``limit``; else shuffle its tail."""
    size = dictionary.agg(F.coalesce(F.sum(F.octet_length(key) + 64), F.lit(0)).alias("b")).first()["b"]
    if size <= limit:
        return Choice("broadcast", size, f"{size} bytes are within {limit}")
    return Choice("head_tail", size, f"{size} bytes exceed {limit}: frequent words by broadcast, the rest by shuffle")


def attach(tokens: DataFrame, dictionary: DataFrame, keys: list[str], choice: Choice, head: int = 10_000, freq: str = "n") -> DataFrame:
    """Left join of tokens with a dictionary. In mode ``head_tail`` the ``head`` most frequent entries go by
    broadcast, so that no reducer holds all occurrences of a frequent word; what they do not match is shuffled."""
    if choice.how == "broadcast":
        return tokens.join(F.broadcast(dictionary), keys, "left")
    top = dictionary.orderBy(F.desc(freq), *keys).limit(head)
    first = tokens.join(F.broadcast(top.withColumn("__hit", F.lit(1))), keys, "left")
    done = first.filter("__hit IS NOT NULL").drop("__hit")
    rest = first.filter("__hit IS NULL").select(*tokens.columns).join(dictionary, keys, "left")
    return done.unionByName(rest)


def matched(rows: DataFrame, dictionary: DataFrame, keys: list[str], limit: int | None = None) -> DataFrame:
    """Inner join of rows with a dictionary: by broadcast of the dictionary if its measured size is within ``limit``, else both are shuffled.

    The planner takes rows that are cut into pieces for no larger than what they are cut from, so left alone it may
    send the pieces of a whole vocabulary through the driver."""
    small = choose(dictionary, keys[-1], BROADCAST_BYTES if limit is None else limit).how == "broadcast"
    return rows.join(F.broadcast(dictionary) if small else dictionary.hint("merge"), keys)


def spread(df: DataFrame) -> DataFrame:
    """``df`` dealt out to all cores if it is read from fewer files than half of them; larger tables stay as they are read."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if 0 < len(df._jdf.inputFiles()) < cores / 2 else df


def by_type(tokens: DataFrame, keys: list[str], analyse: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Runs ``analyse`` on the distinct keys only and joins its columns back."""
    types = tokens.groupBy(*keys).agg(F.count("*").alias("n"))
    found = analyse(types)
    return attach(tokens, found, keys, choose(found, keys[-1]))


def once_per_text(docs: DataFrame, work: Callable[[DataFrame], DataFrame], text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """Exact copies are worked on once; results fan out to every copy."""
    keyed = docs.withColumn("__d", F.md5(F.col(text_col).cast("binary")))
    firsts = keyed.groupBy("__d").agg(F.min(id_col).alias(id_col))
    done = work(keyed.join(firsts, ["__d", id_col], "left_semi"))
    return keyed.select(id_col, "__d").join(done.withColumnRenamed(id_col, "__first").join(firsts.withColumnRenamed(id_col, "__first"), "__first").drop("__first"), "__d").drop("__d")
