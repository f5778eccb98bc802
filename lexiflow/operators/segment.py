"""Splitting glued strings into known words: every reading, bounded.

``readings`` first finds which suffixes can be completed at all and enumerates only
along those, so a string without a reading costs no more than its prefix table.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexiflow.plans import matched


def cut_points(word: str, letters: str | None) -> list[int]:
    """Places where a cut is allowed: after one of ``letters``, or anywhere."""
    return [i for i in range(1, len(word)) if letters is None or word[i - 1] in letters]


def readings(word: str, known: Callable[[str], bool], letters: str | None = None, least: int = 1, most: int | None = None) -> tuple[list[tuple[str, ...]], bool]:
    """(all readings, whether the list was cut at ``most``). The unsplit word is no reading."""
    ends = [0, *cut_points(word, letters), len(word)]
    after: dict[int, list[int]] = {}
    alive = {len(word)}
    for i in range(len(ends) - 2, -1, -1):
        a = ends[i]
        after[a] = [b for b in ends[i + 1 :] if b in alive and b - a >= least and known(word[a:b])]
        if after[a]:
            alive.add(a)
    out: list[tuple[str, ...]] = []
    if 0 not in alive:
        return out, False
    stack: list[tuple[int, tuple[str, ...]]] = [(0, ())]
    while stack:
        at, parts = stack.pop()
        if at == len(word):
            if len(parts) > 1:
                out.append(parts)
                if most is not None and len(out) > most:
                    return out[:most], True
            continue
        stack += [(b, (*parts, word[at:b])) for b in reversed(after.get(at, []))]
    return out, False


def enumerate_all(word: str, known: Callable[[str], bool], letters: str | None = None, least: int = 1) -> list[tuple[str, ...]]:
    """The reference's own procedure: every subset of the cut points is tried."""
    cuts, out = cut_points(word, letters), []
    for mask in range(1, 1 << len(cuts)):
        at = [0, *[c for i, c in enumerate(cuts) if mask >> i & 1], len(word)]
        parts = tuple(word[a:b] for a, b in zip(at, at[1:]))
        if all(len(p) >= least and known(p) for p in parts):
            out.append(parts)
    return out


def greedy(word: str, known: Callable[[str], bool], letters: str | None = None, least: int = 1) -> tuple[str, ...] | None:
    """Longest match from the left; None where it runs aground."""
    ends, at, parts = [*cut_points(word, letters), len(word)], 0, []
    while at < len(word):
        b = next((e for e in reversed(ends) if e - at >= least and known(word[at:e]) and (at or e < len(word))), None)
        if b is None:
            return None
        parts.append(word[at:b])
        at = b
    return tuple(parts)


def rank(found: list[tuple[str, ...]], how: str = "fewest", freq: dict[str, int] | None = None) -> list[tuple[str, ...]]:
    """Readings in order: fewest or most parts, longest first part, or largest sum of log frequencies."""
    keys = {
        "fewest": lambda r: (len(r), r), "most": lambda r: (-len(r), r), "longest_first": lambda r: ([-len(p) for p in r], r),
        "freq": lambda r: (-sum(round(1000 * math.log(freq.get(p, 1))) for p in r), r),
    }
    return sorted(found, key=keys[how])


def render(found: list[tuple[str, ...]]) -> str:
    """First reading, the others in brackets."""
    texts = [" ".join(r) for r in found]
    return texts[0] + (f" [{'، '.join(texts[1:])}]" if texts[1:] else "") if texts else ""


MOST = (1 << 63) - 1
LIMIT = 64 << 20
SPLITS = "lang string, word string, n_readings bigint, n_parts bigint, best string"


def solve(word: str, edges: dict[int, list[tuple[int, int]]], how: str = "fewest") -> tuple[int, tuple[str, ...]]:
    """(number of readings, best one) without listing any: from the end to the start of the word.

    ``edges``: place -> (end, frequency) of the known pieces that begin there. The unsplit word is no reading.
    ``how`` is ``fewest`` parts or ``freq``, the largest sum of log frequencies; ties go to the first in order.
    Numbers beyond 2^63 - 1 are given as that.
    """
    count = {len(word): 1}
    best: dict[int, tuple] = {len(word): (0, ())}
    for a in range(len(word) - 1, -1, -1):
        open_ = [(b, n) for b, n in edges.get(a, ()) if b in count and not (a == 0 and b == len(word))]
        if open_:
            count[a] = sum(count[b] for b, _ in open_)
            best[a] = min((best[b][0] + (1 if how == "fewest" else -round(1000 * math.log(n))), (word[a:b], *best[b][1])) for b, n in open_)
    return (min(count[0], MOST), best[0][1]) if 0 in count else (0, ())


def pieces(word: str, known: dict[str, int], least: int, longest: int) -> dict[int, list[tuple[int, int]]]:
    out: dict[int, list[tuple[int, int]]] = {}
    for a in range(len(word) - least + 1):
        found = [(b, n) for b in range(a + least, min(len(word), a + longest) + 1) if (n := known.get(word[a:b])) is not None]
        if found:
            out[a] = found
    return out


def longest_first(word: str, edges: dict[int, list[tuple[int, int]]]) -> tuple[str, ...]:
    """Longest match from the left; empty where it runs aground."""
    at, parts = 0, []
    while at < len(word):
        b = max((b for b, _ in edges.get(at, ()) if at or b < len(word)), default=None)
        if b is None:
            return ()
        parts.append(word[at:b])
        at = b
    return tuple(parts)


def exhaustive(word: str, edges: dict[int, list[tuple[int, int]]]) -> int:
    """Readings by trying every subset of the cuts, as the reference does: a bit for each cut, all subsets at once."""
    import numpy as np

    cuts = len(word) - 1
    masks = np.arange(1, 1 << cuts, dtype=np.int64)
    good = np.ones(len(masks), bool)
    for a in range(len(word)):
        have = {b for b, _ in edges.get(a, ())}
        for b in range(a + 1, len(word) + 1):
            if b not in have:
                # a piece from a to b: cuts at its ends and none inside
                ends = (1 << (a - 1) if a else 0) | (1 << (b - 1) if b < len(word) else 0)
                inside = sum(1 << (c - 1) for c in range(a + 1, b))
                good &= (masks & (ends | inside)) != ends
    return int(good.sum())


def _row(word: str, edges: dict[int, list[tuple[int, int]]], how: str) -> tuple[int, tuple[str, ...]]:
    if how == "greedy":
        found = longest_first(word, edges)
        return int(bool(found)), found
    if how == "exhaustive":
        return exhaustive(word, edges), ()
    return solve(word, edges, how)


def _batch(langs: list, words: list, rows: list) -> pa.RecordBatch:
    cols = (langs, words, [n for n, _ in rows], [len(p) for _, p in rows], [" ".join(p) for _, p in rows])
    kinds = (pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string())
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=["lang", "word", "n_readings", "n_parts", "best"])


def segment_words(words: DataFrame, lexicon: DataFrame, least: int = 2, how: str = "fewest", limit: int = LIMIT) -> DataFrame:
    """(lang, word, n_readings, n_parts, best) for each (lang, word), however long; words come distinct.

    A lexicon (lang, word, n) of at most ``limit`` bytes goes to the workers. A larger one is met by a
    shuffled join with the words' pieces, and each word is solved from the pieces that are known.
    """
    known = lexicon.select("lang", "word", "n")
    size = known.agg(F.coalesce(F.sum(F.octet_length("word") + 64), F.lit(0)).alias("b")).first()["b"]
    if size > limit:
        return _by_pieces(words, known, least, how)
    by_lang: dict[str, dict[str, int]] = {}
    for r in known.collect():
        by_lang.setdefault(r.lang, {})[r.word] = r.n
    shared = words.sparkSession.sparkContext.broadcast(by_lang)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        longest = {lang: max(map(len, own)) for lang, own in shared.value.items()}
        for batch in batches:
            langs, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            yield _batch(langs, texts, [_row(w, pieces(w, shared.value.get(g, {}), least, longest.get(g, 0)), how) for g, w in zip(langs, texts)])

    return words.select("lang", "word").mapInArrow(run, SPLITS)


def known_pieces(words: DataFrame, known: DataFrame, least: int) -> DataFrame:
    """(lang, whole, a, b, n): each known piece of each word with its place, by an equi join on the piece. The whole word is none."""
    longest = known.agg(F.coalesce(F.max(F.length("word")), F.lit(0)).alias("m")).first()["m"]
    at = words.select("lang", "word", F.explode(F.sequence(F.lit(0), F.length("word") - 1)).alias("a"))
    reach = F.least(F.lit(longest), F.length("word") - F.col("a"))
    cut = at.withColumn("reach", reach).filter(F.col("reach") >= least).select("lang", "word", "a", F.explode(F.sequence(F.lit(least), F.col("reach"))).alias("k"))
    keyed = cut.select("lang", F.col("word").alias("whole"), "a", (F.col("a") + F.col("k")).alias("b"), F.expr("substr(word, a + 1, k)").alias("word"))
    return matched(keyed.filter("word != whole"), known.select("lang", "word", "n"), ["lang", "word"]).select("lang", "whole", "a", "b", "n")


def _by_pieces(words: DataFrame, known: DataFrame, least: int, how: str) -> DataFrame:
    edges = known_pieces(words, known, least).groupBy("lang", F.col("whole").alias("word")).agg(F.collect_list(F.struct("a", "b", "n")).alias("edges"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            langs, texts, out = batch.column(0).to_pylist(), batch.column(1).to_pylist(), []
            for w, found in zip(texts, batch.column(2).to_pylist()):
                table: dict[int, list[tuple[int, int]]] = {}
                for e in found or ():
                    table.setdefault(e["a"], []).append((e["b"], e["n"]))
                out.append(_row(w, table, how))
            yield _batch(langs, texts, out)

    return words.select("lang", "word").join(edges, ["lang", "word"], "left").mapInArrow(run, SPLITS)


def two_part(words: DataFrame, lexicon: DataFrame, least: int = 2) -> DataFrame:
    """(lang, word, head, tail): splits into exactly two known words, by two equi joins."""
    cuts = words.select("lang", "word", F.explode(F.sequence(F.lit(least), F.length("word") - least)).alias("k")).filter("k >= 1")
    pieces = cuts.select("lang", "word", F.expr("substr(word, 1, k)").alias("head"), F.expr("substr(word, k + 1)").alias("tail"))
    known = lexicon.select("lang", "word")
    return pieces.join(known.withColumnRenamed("word", "head"), ["lang", "head"]).join(known.withColumnRenamed("word", "tail"), ["lang", "tail"]).select("lang", "word", "head", "tail")
