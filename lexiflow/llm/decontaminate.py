"""Benchmark decontamination by multi-pattern search with shift tables.

Test items become windows of ``width`` words (an item with fewer words is one
window). A word block of a few words that occurs in no window lets the scan skip
ahead by the shift table, a word of no item by a whole window; a block that ends a
window opens that block's bucket, in whose sorted windows the text's own is looked up and
compared word for word. Windows of one length share a table.

Words: A-Z lower-cased, runs of characters other than ASCII signs and white
space. A null text has no words; an item without words has no window, nor has one with a
null id. Items may repeat or share windows. Items go to the workers in passes of about ``pass_bytes``
of text, of which a worker's tables take some fifty times as much memory. One pass's
items are collected, broadcast, searched for and let go before the next one's; between
passes what was found is written.

Texts are searched whole, however long. Rows come out one for one, repeated rows too; an
empty table gives no rows. Of the documents only the two columns named are read by
``hits`` and ``decontaminate``, so others may have any name; ``clean_only`` gives
all columns back as they came.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexiflow.llm.common import Scratch, pump, slabs

#: ASCII to words: A-Z lower-cased, signs and controls to a space.
WORDS = bytes(b + 32 if 65 <= b <= 90 else b if b >= 128 or 48 <= b <= 57 or 97 <= b <= 122 else 32 for b in range(256))


def words(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(WORDS).split() if text else []


class WindowTable:
    """Shift table and suffix buckets for windows of one length; words are numbers.

    ``jump`` holds each block of ``block`` words that occurs in a window: how far the scan may go on, or, for a
    block that ends a window, the number of its bucket as -1 - number.
    """

    def __init__(self, windows: np.ndarray, owners: np.ndarray, vocabulary: dict[bytes, int]):
        self.length = length = windows.shape[1]
        self.block = block = min(3, length)
        self.skip = length - block + 1
        self.ids, self.base = vocabulary, len(vocabulary) + 1
        rows, self.at = np.unique(windows, axis=0, return_inverse=True)
        # the owners of each distinct window, in order
        both = np.unique(np.column_stack([self.at.ravel(), owners]), axis=0)
        self.first_owner = np.searchsorted(both[:, 0], np.arange(len(rows) + 1))
        self.owners = both[:, 1]
        # distinct windows by bucket; inside a bucket they stay in order
        ends = self._keys(rows, length)
        order = np.argsort(ends, kind="stable")
        self.rows, self.place = rows[order], order
        keys, self.first = np.unique(ends[order], return_index=True)
        self.first = np.append(self.first, len(rows))
        self.jump = dict(zip(keys.tolist(), range(-1, -1 - len(keys), -1)))
        for step in range(1, length - block + 1):
            for key in set(self._keys(rows, length - step).tolist()):
                self.jump.setdefault(key, step)
        del self.at

    def _keys(self, rows: np.ndarray, end: int) -> np.ndarray:
        out = np.zeros(len(rows), np.int64)
        for k in range(end - self.block, end):
            out = out * self.base + rows[:, k]
        return out

    def find(self, text: list[bytes]):
        """(first word, items) of each occurrence."""
        length, block, skip, base, jump, get = self.length, self.block, self.skip, self.base, self.jump.get, self.ids.get
        end, n = length, len(text)
        while end <= n:
            key, weight = 0, 1
            for back in range(block):
                word = get(text[end - 1 - back])
                if word is None:
                    end += length - back
                    break
                key += word * weight
                weight *= base
            else:
                step = jump(key, skip)
                if step > 0:
                    end += step
                    continue
                if (row := self._compare(-1 - step, [get(w, -1) for w in text[end - length : end]])) is not None:
                    a, b = self.first_owner[row], self.first_owner[row + 1]
                    yield end - length, self.owners[a:b].tolist()
                end += 1

    def _compare(self, bucket: int, window: list[int]) -> int | None:
        """The distinct window of a bucket that equals ``window``: by halving, as the bucket is in order."""
        lo, hi = int(self.first[bucket]), int(self.first[bucket + 1])
        while lo < hi:
            mid = (lo + hi) // 2
            held = self.rows[mid].tolist()
            if held == window:
                return int(self.place[mid])
            lo, hi = (mid + 1, hi) if held < window else (lo, mid)
        return None


class ItemSet:
    """All windows of a pass's test items, one table for each window length."""

    def __init__(self, items: list[tuple[int, str | None]], width: int):
        self.width = width
        vocabulary: dict[bytes, int] = {}
        by_length: dict[int, list[tuple[np.ndarray, int]]] = {}
        for item, text in items:
            ids = np.asarray([vocabulary.setdefault(w, len(vocabulary)) for w in words(text)], np.int32)
            if size := min(width, len(ids)):
                by_length.setdefault(size, []).append((np.lib.stride_tricks.sliding_window_view(ids, size), item))
        if len(vocabulary) >= 1 << 20:
            raise ValueError("a pass's items have too many distinct words; lower pass_bytes")
        self.tables = []
        for _, held in sorted(by_length.items()):
            owners = np.repeat(np.asarray([item for _, item in held], np.int64), [len(w) for w, _ in held])
            self.tables.append(WindowTable(np.vstack([w for w, _ in held]), owners, vocabulary))

    def scan(self, text: list[bytes]) -> tuple[list[tuple[int, int]], set[int]]:
        """Merged word spans [a, b) inside occurrences, and the items that occur."""
        found, items = [], set()
        for table in self.tables:
            for start, owners in table.find(text):
                found.append((start, start + table.length))
                items.update(owners)
        return merge(found), items


def merge(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            if b > out[-1][1]:
                out[-1] = (out[-1][0], b)
        else:
            out.append((a, b))
    return out


PASS = 2 << 20


def item_parts(items: DataFrame, text_col: str, pass_bytes: int) -> int:
    """Number of passes such that a pass holds about ``pass_bytes`` of item text."""
    total = items.agg(F.coalesce(F.sum(F.octet_length(text_col)), F.lit(0)).alias("n")).first()["n"]
    return max(1, -(-total // pass_bytes))


def item_part(items: DataFrame, item_col: str, text_col: str, parts: int, k: int) -> list[tuple[int, str]]:
    """One pass's items; its size was checked by ``item_parts``."""
    part = items.select(F.col(item_col).alias("item"), F.col(text_col).alias("text")).filter(F.col("item").isNotNull())
    part = part if parts == 1 else part.filter(F.pmod(F.xxhash64("item"), F.lit(parts)) == k)
    return [(r.item, r.text) for r in part.collect()]


def digest(items) -> str:
    return hashlib.sha256(",".join(sorted(map(str, items))).encode()).hexdigest()


SPANS = pa.list_(pa.struct([("a", pa.int64()), ("b", pa.int64())]))


def _search(source: DataFrame, shared, width: int, kind: str) -> DataFrame:
    """(row, id, n_words, spans, items) of (row, id, text) for one pass's items."""

    def work():
        tables = ItemSet(shared.value, width)

        def step(batch: pa.RecordBatch):
            texts = batch.column(2).to_pylist()
            for a, b in slabs(texts):
                counts, spans, found = [], [], []
                for text in texts[a:b]:
                    ws = words(text)
                    s, i = tables.scan(ws)
                    counts.append(len(ws))
                    spans.append([{"a": x, "b": y} for x, y in s])
                    found.append(sorted(i))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), batch.column(1).slice(a, b - a), pa.array(counts, pa.int64()), pa.array(spans, SPANS), pa.array(found, pa.list_(pa.int64()))],
                    names=["row", "id", "n_words", "spans", "items"],
                )

        return step

    return pump(source, f"row bigint, id {kind}, n_words bigint, spans array<struct<a:bigint,b:bigint>>, items array<bigint>", work)


def hits(docs: DataFrame, items: DataFrame, width: int = 10, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", pass_bytes: int = PASS) -> DataFrame:
    """(id, n_words, spans, items): merged hit spans in words and the items found, one row a document."""
    spark = docs.sparkSession
    kind = docs.schema[id_col].dataType.simpleString()
    parts = item_parts(items, "text", pass_bytes)
    source = docs.select(F.lit(0).cast("long").alias("row"), F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    if parts == 1:
        out = _search(source, spark.sparkContext.broadcast(item_part(items, item_col, "text", 1, 0)), width, kind)
        return out.drop("row").withColumnRenamed("id", id_col)
    # rows get numbers that are written, so that all passes see the same ones
    scratch = Scratch(spark, "decontaminate")
    source = scratch.keep(source.withColumn("row", F.monotonically_increasing_id()), "rows")
    out = None
    for k in range(parts):
        shared = spark.sparkContext.broadcast(item_part(items, item_col, "text", parts, k))
        found = _search(source, shared, width, kind)
        part = scratch.keep(found if k == 0 else found.filter(F.size("items") > 0), f"pass-{k}")
        shared.destroy()
        out = part if out is None else out.unionByName(part)
    merged = out.groupBy("row").agg(
        F.first("id").alias("id"), F.first("n_words").alias("n_words"), F.flatten(F.collect_list("spans")).alias("spans"), F.array_sort(F.flatten(F.collect_list("items"))).alias("items")
    )
    return merged.drop("row").withColumnRenamed("id", id_col)


def decontaminate(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """Per document: n_words, n_hit, n_items, items_sha256, contaminated."""
    found = hits(docs, items, **options)
    # spans of several passes may overlap: walk them in order and count what is new
    walk = F.aggregate(
        F.array_sort("spans"), F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("end")),
        lambda s, x: F.struct(
            (s["n"] + F.greatest(x["b"] - F.greatest(x["a"], s["end"]), F.lit(0).cast("long"))).alias("n"), F.greatest(s["end"], x["b"]).alias("end")
        ),
    )
    names = F.array_join(F.array_sort(F.transform("items", lambda x: x.cast("string"))), ",")
    hit = found.withColumn("n_hit", walk["n"])
    return hit.select(
        *[c for c in hit.columns if c not in ("spans", "items", "n_hit", "n_words")], "n_words", "n_hit", F.size("items").cast("long").alias("n_items"),
        F.sha2(names.cast("binary"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


def clean_only(docs: DataFrame, items: DataFrame, width: int = 10, text_col: str = "text", item_col: str = "item_id", pass_bytes: int = PASS) -> DataFrame:
    """The rows of ``docs``, whole and unchanged, whose text holds no window of any item."""
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession, "clean-only")
    at = docs.columns.index(text_col)
    parts = item_parts(items, "text", pass_bytes)
    for k in range(parts):
        shared = spark.sparkContext.broadcast(item_part(items, item_col, "text", parts, k))

        def work(shared=shared):
            tables = ItemSet(shared.value, width)

            def step(batch: pa.RecordBatch):
                clean = [not any(True for t in tables.tables for _ in t.find(words(text))) for text in batch.column(at).to_pylist()]
                yield batch.filter(pa.array(np.asarray(clean, bool)))

            return step

        docs = pump(docs, docs.schema, work)
        if k < parts - 1:
            docs = scratch.keep(docs, f"pass-{k}")
            shared.destroy()
            if k:
                scratch.drop(f"pass-{k - 1}")
    return docs


def op6_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


OP6_SQL = r"""
WITH dw AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
iw AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
win AS (
  SELECT DISTINCT item_id, least(10, len(w)) AS m, array_to_string(w[i : i + least(10, len(w)) - 1], ' ') AS s
  FROM (SELECT item_id, w, unnest(generate_series(1, len(w) - least(10, len(w)) + 1)) AS i FROM iw WHERE len(w) > 0)),
lens AS (SELECT DISTINCT m FROM win),
pos AS (
  SELECT doc_id, m, i, array_to_string(w[i : i + m - 1], ' ') AS s
  FROM (SELECT doc_id, w, m, unnest(generate_series(1, len(w) - m + 1)) AS i FROM dw, lens WHERE len(w) >= m)),
hit AS (SELECT p.doc_id, p.m, p.i, win.item_id FROM pos p JOIN win USING (m, s)),
covered AS (
  SELECT doc_id, count(DISTINCT j) AS n FROM (SELECT doc_id, unnest(generate_series(i, i + m - 1)) AS j FROM (SELECT DISTINCT doc_id, m, i FROM hit)) GROUP BY doc_id),
items AS (
  SELECT doc_id, count(*) AS n, string_agg(x, ',' ORDER BY x) AS names FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS x FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(c.n, 0) AS BIGINT) AS n_hit, CAST(coalesce(i.n, 0) AS BIGINT) AS n_items,
       sha256(coalesce(i.names, '')) AS items_sha256, coalesce(c.n, 0) > 0 AS contaminated
FROM dw d LEFT JOIN covered c USING (doc_id) LEFT JOIN items i USING (doc_id)
"""
