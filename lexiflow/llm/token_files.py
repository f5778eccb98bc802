"""Token-id files with directly addressable codes.

Each id is split into 8-bit chunks, lowest first. Level k holds the k-th chunk of
every id that has one, a bitmap telling which of them go on, and a directory of
the ones before each 512-bit block. A token at any place is found by one look-up
a level: its chunk, its bit, and the rank of that bit as the place one level up.
No block is decoded on the way.

Documents are written in ascending id order. Range shards of about ``SHARD`` bytes of
text are sorted apart, one a task, and cut into segments of whole documents; a table
row holds one segment's bytes with its place in the shard, so any store that Spark
reaches can hold the files. The start of a document is the shard's base, the segment's
start and the document's start added up.

Null or empty texts hold the end id alone. Documents with a null id come first;
equal ids are ordered by their tokens. Texts are written whole, however long. An empty
table gives no segments. Only the two columns named are read, so others may have any name.
Vocabularies of any size can be written; ids travel as two bytes where all fit, else as four.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from lexiflow.llm.common import Scratch, pump, slabs
from lexiflow.llm.pieces import END_ID, encoder, vocabulary, vocabulary_size
from lexiflow.plans import spread

MAGIC, BLOCK, SEGMENT = b"LXD1", 512, 1 << 18
SHARD, CUTS = 64 << 20, 10_000
HEAD = struct.Struct("<4sBIQ")


def encode_segment(ids: np.ndarray, doc_ids: list[int | None], lengths: list[int]) -> bytes:
    """Bytes of one segment: header, document table, then each level's chunks, bitmap and rank directory."""
    levels, rest = [], np.asarray(ids, np.uint32)
    while True:
        more = rest > 255
        bits = np.packbits(more, bitorder="little")
        ones = np.add.reduceat(more, np.arange(0, len(more), BLOCK), dtype=np.uint32) if len(more) else np.zeros(0, np.uint32)
        ranks = np.concatenate([[0], np.cumsum(ones)[:-1]]).astype("<u4") if len(ones) else ones
        levels.append((rest & 255).astype(np.uint8).tobytes() + bits.tobytes() + ranks.astype("<u4").tobytes())
        counts = len(rest)
        levels[-1] = struct.pack("<Q", counts) + levels[-1]
        if not more.any():
            break
        rest = rest[more] >> 8
    known = np.asarray([d is not None for d in doc_ids], np.uint8)
    table = np.asarray([d or 0 for d in doc_ids], "<i8").tobytes() + known.tobytes() + np.asarray(lengths, "<u8").tobytes()
    return HEAD.pack(MAGIC, len(levels), len(doc_ids), len(ids)) + table + b"".join(levels)


class Segment:
    """Reader of one segment; ``token(i)`` and ``tokens(a, b)`` address any place directly."""

    def __init__(self, data: bytes):
        magic, levels, n, self.n_tokens = HEAD.unpack_from(data)
        if magic != MAGIC:
            raise ValueError("not a token segment")
        at = HEAD.size
        ids = np.frombuffer(data, "<i8", n, at)
        known = np.frombuffer(data, np.uint8, n, at + 8 * n)
        self.lengths = np.frombuffer(data, "<u8", n, at + 9 * n).astype(np.int64)
        self.doc_ids = [int(d) if k else None for d, k in zip(ids, known)]
        at += 17 * n
        self.levels = []
        for _ in range(levels):
            (m,) = struct.unpack_from("<Q", data, at)
            chunks = np.frombuffer(data, np.uint8, m, at + 8)
            at += 8 + m
            bits = np.frombuffer(data, np.uint8, (m + 7) // 8, at)
            at += len(bits)
            ranks = np.frombuffer(data, "<u4", -(-m // BLOCK), at)
            at += 4 * len(ranks)
            self.levels.append((chunks, bits, ranks))

    def rank(self, level: int, i: int) -> int:
        """Ones before place ``i``: the directory's entry and the bits of one block."""
        _, bits, ranks = self.levels[level]
        block = i // BLOCK
        if block >= len(ranks):
            block = len(ranks) - 1
        part = np.unpackbits(bits[block * BLOCK // 8 : (i + 7) // 8], bitorder="little")
        return int(ranks[block]) + int(part[: i - block * BLOCK].sum())

    def token(self, i: int) -> int:
        value = 0
        for k, (chunks, bits, _) in enumerate(self.levels):
            value |= int(chunks[i]) << (8 * k)
            if not bits[i >> 3] >> (i & 7) & 1:
                break
            i = self.rank(k, i)
        return value

    def tokens(self, a: int, b: int, level: int = 0) -> np.ndarray:
        """The ids at places a to b, by one rank a level."""
        chunks, bits, _ = self.levels[level]
        out = chunks[a:b].astype(np.uint32)
        more = np.unpackbits(bits[a >> 3 : (b + 7) >> 3], bitorder="little")[a & 7 : (a & 7) + b - a].view(bool)
        if n := int(np.count_nonzero(more)):
            first = self.rank(level, a)
            high = np.zeros(b - a, np.uint32)
            np.place(high, more, self.tokens(first, first + n, level + 1))
            out |= high << np.uint32(8)
        return out


def deal(spark: SparkSession, n: int) -> list[int]:
    """``n`` numbers of which each falls to another of ``n`` hash partitions."""
    found: dict[int, int] = {}
    tried = 0
    while len(found) < n:
        rows = spark.range(tried, tried + 8 * n).select("id", F.pmod(F.hash(F.col("id").cast("int")), F.lit(n)).alias("p"))
        for r in rows.groupBy("p").agg(F.min("id").alias("id")).collect():
            found.setdefault(r.p, r.id)
        tried += 8 * n
    return [found[p] for p in range(n)]


def write_token_files(docs: DataFrame, out: Scratch, path: str, id_col: str = "doc_id", text_col: str = "text", segment: int = SEGMENT, shard: int = SHARD) -> DataFrame:
    """Segments table: (shard, segment, local_start, n_docs, n_tokens, data), written and read back.

    There is about one shard for ``shard`` bytes of text, ``CUTS`` at most; beyond that shards grow.
    """
    spark = docs.sparkSession
    width = 2 if vocabulary_size(path) <= 1 << 16 else 4
    code, end = f"<u{width}", END_ID.to_bytes(width, "little")
    size = docs.agg(F.coalesce(F.sum(F.octet_length(text_col)), F.lit(0)).alias("n")).first()["n"]
    shards = min(CUTS, max(-(-size // shard), int(spark.conf.get("spark.sql.shuffle.partitions"))))
    cuts = [i / shards for i in range(1, shards)]
    found = (docs.select(F.percentile_approx(id_col, cuts, 20 * shards).alias("cuts")).first()["cuts"] if cuts else []) or []  # one number a shard
    bounds = sorted(set(found))
    dealt = deal(spark, len(bounds) + 1)

    def encode():
        packed = encoder(path, "word", width).packed
        edges = np.asarray(bounds, np.int64)

        def step(batch: pa.RecordBatch):
            ids, texts = batch.column(0), batch.column(1).to_pylist()
            at = [0 if d is None else int(np.searchsorted(edges, d, "left")) for d in ids.to_pylist()]
            for a, b in slabs(texts):
                raw = [r + end for r in packed(texts[a:b])]
                yield pa.RecordBatch.from_arrays([pa.array([dealt[s] for s in at[a:b]], pa.int32()), pa.array(at[a:b], pa.int32()), ids.slice(a, b - a), pa.array(raw, pa.binary())], names=["deal", "shard", "id", "ids"])

        return step

    coded = pump(docs.select(F.col(id_col).cast("long"), text_col), "deal int, shard int, id bigint, ids binary", encode)
    ordered = coded.repartition(len(dealt), "deal").sortWithinPartitions("shard", "id", "ids").drop("deal")
    schema = "shard int, segment int, local_start bigint, n_docs int, n_tokens bigint, data binary"

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, number, start, size, held, names, sizes = None, 0, 0, 0, [], [], []

        def flush():
            ids = np.concatenate([np.frombuffer(h, code) for h in held])
            data = encode_segment(ids, names, sizes)
            return pa.RecordBatch.from_pylist([{"shard": shard, "segment": number, "local_start": start, "n_docs": len(names), "n_tokens": len(ids), "data": data}], schema=SEGMENTS)

        for batch in batches:
            for s, d, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                if names and (s != shard or size >= segment):
                    yield flush()
                    start, number, size = start + size, number + 1, 0
                    held, names, sizes = [], [], []
                if s != shard:
                    shard, number, start = s, 0, 0
                held.append(raw.as_py())
                names.append(d)
                sizes.append(len(held[-1]) // width)
                size += sizes[-1]
        if names:
            yield flush()

    return out.keep(ordered.mapInArrow(build, schema), "segments")


SEGMENTS = pa.schema([("shard", pa.int32()), ("segment", pa.int32()), ("local_start", pa.int64()), ("n_docs", pa.int32()), ("n_tokens", pa.int64()), ("data", pa.binary())])


def read_token_files(segments: DataFrame) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of each document, from the written bytes."""
    spark = segments.sparkSession
    sums = segments.groupBy("shard").agg(F.sum("n_tokens").alias("n")).orderBy("shard").collect()  # one row a shard
    base, bases = 0, []
    for r in sums:
        bases.append((r.shard, base))
        base += r.n
    table = spark.createDataFrame(bases, T.StructType([T.StructField("shard", T.IntegerType()), T.StructField("base", T.LongType())]))
    placed = segments.join(F.broadcast(table), "shard").select((F.col("base") + F.col("local_start")).alias("base"), "data")

    def decode():
        def step(batch: pa.RecordBatch):
            for base, data in zip(batch.column(0).to_pylist(), batch.column(1)):
                part = Segment(data.as_py())
                ids = part.tokens(0, part.n_tokens).astype("<u4")
                ends = np.cumsum(part.lengths)
                starts = ends - part.lengths
                crc = [zlib.crc32(ids[a:b]) for a, b in zip(starts, ends)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(part.doc_ids, pa.int64()), pa.array(starts + base), pa.array(part.lengths), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"]
                )

        return step

    return pump(placed, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint", decode)


def op5_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spread(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return read_token_files(write_token_files(docs, Scratch(spark, "token-files"), vocabulary("word_bpe_49k.json")))
