"""Packing documents into fixed-length sequences by cutting-stock column generation.

A document's tokens are cut into full blocks and one rest. Lengths fall into
classes of ``grain`` tokens (rounded up), so the whole corpus is a histogram of
at most ``limit / grain`` counts however many documents there are. Over that
histogram a linear program chooses how often each pattern (a multiset of classes
that fits one sequence) is used; a knapsack dynamic program prices new patterns
until none helps. Counts are rounded down, the few items left over are packed by
decreasing size, and documents, ranked inside their class, take the patterns'
places in order. Only the histogram reaches the driver.

Null or empty texts are documents of the end token alone. Repeated rows are
packed as often as they occur. An empty table gives no pieces. Ties are ranked
by id, start and checksum, so a rerun gives the same plan. Texts are packed whole, however
long: each full block is a piece. Only the two columns named are read, so others may
have any name.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window as W

from lexiflow.llm.common import Scratch, pump, slabs
from lexiflow.llm.pieces import END_ID, encoder, vocabulary
from lexiflow.plans import spread

END = np.asarray([END_ID], "<u4").tobytes()


@dataclass
class Plan:
    """Patterns (class -> copies), how often each is used, and the linear program's bound."""

    patterns: list[dict[int, int]]
    uses: list[int]
    bound: float

    @property
    def sequences(self) -> int:
        return sum(self.uses)


def price(worth: np.ndarray, sizes: np.ndarray, room: int) -> tuple[float, np.ndarray]:
    """Unbounded knapsack: the most valuable multiset of sizes within ``room``."""
    best, took = np.zeros(room + 1), np.full(room + 1, -1)
    for r in range(1, room + 1):
        fits = int(np.searchsorted(sizes, r, "right"))
        best[r] = best[r - 1]
        if fits:
            value = worth[:fits] + best[r - sizes[:fits]]
            k = int(value.argmax())
            if value[k] > best[r] + 1e-12:
                best[r], took[r] = value[k], k
    copies, r = np.zeros(len(sizes)), room
    while r > 0:
        if took[r] < 0:
            r -= 1
        else:
            copies[took[r]] += 1
            r -= sizes[took[r]]
    return float(best[room]), copies


def invert(matrix: np.ndarray) -> np.ndarray:
    """Gauss-Jordan with row pivots. Plain numpy: a threaded LAPACK can stall in a process that has forked."""
    m = len(matrix)
    both = np.hstack([matrix.astype(float), np.eye(m)])
    for i in range(m):
        p = i + int(np.abs(both[i:, i]).argmax())
        if p != i:
            both[[i, p]] = both[[p, i]]
        both[i] /= both[i, i]
        factor = both[:, i].copy()
        factor[i] = 0
        both -= np.multiply.outer(factor, both[i])
    return both[:, m:]


def solve(counts: dict[int, int], room: int, gap: float = 2e-3, rounds: int = 4000) -> Plan:
    """Least number of sequences for ``counts`` items of each size, by column generation.

    Revised simplex on the covering program; a slight fixed perturbation of the demand
    breaks ties. Stops when the value is within ``gap`` of the bound, the larger of
    the items' total size over the room and the value over the best pattern's worth.
    """
    counts = {s: n for s, n in counts.items() if n > 0}
    if not counts:
        return Plan([], [], 0.0)
    sizes = np.asarray(sorted(counts), int)
    need = np.asarray([counts[s] for s in sizes], float)
    m = len(sizes)
    columns = [np.eye(m)[i] * (room // sizes[i]) for i in range(m)]
    inverse = np.diag(1.0 / np.asarray([room // s for s in sizes], float))
    wanted = need + np.random.default_rng(7).random(m) * 1e-3 * np.maximum(1.0, need * 1e-3)
    at = inverse @ wanted
    bound = float(sizes @ wanted) / room
    for step in range(rounds):
        worth = np.maximum(inverse.sum(axis=0), 0)
        top, entering = price(worth, sizes, room)
        value = at.sum()
        bound = max(bound, value / max(top, 1.0))
        if top <= 1 + 1e-9 or value <= bound * (1 + gap):
            break
        turn = inverse @ entering
        rising = turn > 1e-9
        if not rising.any():
            break
        ratio = np.full(m, np.inf)
        ratio[rising] = np.maximum(at[rising], 0) / turn[rising]
        out = int(ratio.argmin())
        columns[out] = entering
        inverse[out] /= turn[out]
        others = np.arange(m) != out
        inverse[others] -= np.outer(turn[others], inverse[out])
        if step % 100 == 99:
            inverse = invert(np.column_stack(columns))
        at = inverse @ wanted
    uses = np.floor(np.maximum(invert(np.column_stack(columns)) @ need, 0) + 1e-9).astype(int)
    left = need.astype(int) - sum((u * c.astype(int) for u, c in zip(uses, columns)), np.zeros(m, int))
    plan: dict[tuple, int] = {}
    for u, c in zip(uses, columns):
        if u:
            key = tuple((int(sizes[i]), int(c[i])) for i in np.flatnonzero(c))
            plan[key] = plan.get(key, 0) + int(u)
    left = np.maximum(left, 0)  # rounding down never overshoots but by the simplex's surplus
    while left.any():
        free, key = room, []
        for i in range(m - 1, -1, -1):
            n = min(int(left[i]), free // int(sizes[i]))
            if n:
                key.append((int(sizes[i]), n))
                left[i] -= n
                free -= n * int(sizes[i])
        plan[tuple(key)] = plan.get(tuple(key), 0) + 1
    return Plan([dict(k) for k in plan], list(plan.values()), bound)


def cut(docs: DataFrame, path: str, limit: int, grain: int, spread: int, id_col: str, text_col: str) -> DataFrame:
    """One row a piece: full blocks of ``limit`` tokens and the rest, with class and ranking group."""

    def work():
        packed = encoder(path, "byte").packed

        def step(batch: pa.RecordBatch):
            ids, groups, texts = batch.column(0), batch.column(1), batch.column(2).to_pylist()
            row, start, length, crc, total = [], [], [], [], []
            for a, b in slabs(texts):
                for i, raw in enumerate(packed(texts[a:b]), a):
                    raw += END
                    n = len(raw) // 4
                    for s in range(0, n, limit):
                        row.append(i)
                        start.append(s)
                        length.append(min(limit, n - s))
                        crc.append(zlib.crc32(raw[4 * s : 4 * (s + limit)]))
                        total.append(n)
            take, longs = pa.array(row, pa.int64()), lambda x: pa.array(x, pa.int64())
            classes = pa.array([-(-n // grain) for n in length], pa.int32())
            yield pa.RecordBatch.from_arrays([ids.take(take), longs(start), longs(length), longs(crc), longs(total), groups.take(take), classes], names=["id", "start", "length", "ids_crc32", "doc_tokens", "part", "cls"])

        return step

    kind = docs.schema[id_col].dataType.simpleString()
    part = F.pmod(F.xxhash64(id_col), F.lit(spread)).cast("int").alias("part")
    return pump(docs.select(id_col, part, text_col), f"id {kind}, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, part int, cls int", work)


def places(plan: Plan) -> list[tuple[int, int, int, int, int]]:
    """(class, first rank, end rank, first sequence, copies) for each class of each pattern."""
    out, base, used = [], 0, {}
    for pattern, uses in zip(plan.patterns, plan.uses):
        for size, copies in pattern.items():
            first = used.get(size, 0)
            used[size] = first + copies * uses
            out.append((size, first, used[size], base, copies))
        base += uses
    return out


def pack(docs: DataFrame, path: str, limit: int = 2048, grain: int = 8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Pieces with their sequence and offset: (id, start, length, ids_crc32, doc_tokens, sequence_id, offset)."""
    spark = docs.sparkSession
    spread = int(spark.conf.get("spark.sql.shuffle.partitions"))
    scratch = Scratch(spark, "packing")
    pieces = scratch.keep(cut(docs, path, limit, grain, spread, id_col, text_col), "pieces")
    counts = scratch.keep(pieces.groupBy("part", "cls").count(), "counts")
    histogram = {r.cls: r.n for r in counts.groupBy("cls").agg(F.sum("count").alias("n")).collect()}  # limit / grain rows at most
    slots = places(solve(histogram, limit // grain))
    schema = T.StructType([T.StructField(n, T.IntegerType() if n == "cls" else T.LongType()) for n in ("cls", "lo", "hi", "base", "copies")])
    slots_df = spark.createDataFrame(slots, schema)
    before = F.sum("count").over(W.partitionBy("cls").orderBy("part").rowsBetween(W.unboundedPreceding, -1))
    based = counts.select("part", "cls", F.coalesce(before, F.lit(0)).alias("ahead"))
    local = F.row_number().over(W.partitionBy("part", "cls").orderBy("id", "start", "ids_crc32"))
    ranked = pieces.join(based, ["part", "cls"]).withColumn("r", F.col("ahead") + local - 1).drop("part", "ahead")
    # the places table is bounded by the classes, not by the corpus
    seated = ranked.join(F.broadcast(slots_df), ["cls"]).filter((F.col("r") >= F.col("lo")) & (F.col("r") < F.col("hi")))
    seated = seated.withColumn("sequence_id", (F.col("base") + F.expr("(r - lo) div copies")).cast("long"))
    order = W.partitionBy("sequence_id").orderBy(F.desc("cls"), "r").rowsBetween(W.unboundedPreceding, -1)
    return seated.select(F.col("id").alias(id_col), "start", "length", "ids_crc32", "doc_tokens", "sequence_id", F.coalesce(F.sum("length").over(order), F.lit(0)).cast("long").alias("offset"))


def padding(pieces: DataFrame, limit: int = 2048) -> DataFrame:
    """One row: sequences, tokens, padding tokens and its share. A sequence whose length is a power of two needs no padding."""
    fill = pieces.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    pad = F.when(F.col("n").bitwiseAND(F.col("n") - 1) == 0, 0).otherwise(limit - F.col("n"))
    total = fill.agg(F.count("*").alias("sequences"), F.sum("n").alias("tokens"), F.sum(pad).alias("padding"))
    return total.withColumn("share", F.col("padding") / (F.col("tokens") + F.col("padding")))


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(spread(spark.read.parquet(f"{sf_dir}/documents.parquet")), vocabulary("byte_bpe_50k.json"))
