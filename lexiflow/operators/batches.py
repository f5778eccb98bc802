"""The tagger over batches of sentences.

Within a batch words are numbers, so tokens are never shuffled. A word's counts are put together once, from what each
batch has of it, and go back to the batches that have the word: frequent words by broadcast, others by the number of the batch.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexiflow.operators import tagger
from lexiflow.operators.tagger import FOLDS, NEVER, OPEN, OUT, START, TaggerModel, best_of_all, milli
from lexiflow.packs.latin import LETTER, TAGS

SIZE = len(TAGS)
NUMBER = {t: i for i, t in enumerate(TAGS)}
#: Stand in no word: between words or their rules, between rules.
WORDS, RULES = "\0", "\1"
#: Bytes of text of a batch, at least, where a task has so many.
BYTES = 4 << 20
#: ``sent_id``, ``size`` (words), ``fold`` of sentences, ``at`` and ``tag`` of tokens are ``squeezed`` numbers, ``lang`` (in ``langs``) and ``names`` those of its words; ``types`` are the batch's words with
#: ``own``, their tokens by fold and tag (in a row: n * FOLDS * SIZE + fold * SIZE + tag), ``trans`` its pairs of tags (``c`` = (fold * (tags + 1) + tag before) * tags + tag).
BATCH = "batch bigint, doc_id array<bigint>, sent_id binary, size binary, fold binary, at binary, tag binary, langs array<string>, lang binary, names binary, types array<struct<lang:string,word:string,own:binary>>, trans array<struct<c:int,n:bigint>>"


def starts(lengths: np.ndarray) -> np.ndarray:
    return np.concatenate([[0], np.cumsum(lengths)])


def squeezed(x: np.ndarray | bytes) -> bytes:
    """Numbers (first bytes first) or bytes, compressed."""
    raw = x if isinstance(x, bytes) else np.ascontiguousarray(np.ascontiguousarray(x).view(np.uint8).reshape(len(x), -1).T).tobytes()
    return len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)


def unsqueezed(data: bytes, kind: type | None = None) -> np.ndarray | bytes:
    raw = pa.decompress(data[8:], int.from_bytes(data[:8], "little"), codec="zstd", asbytes=True)
    return raw if kind is None else np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(np.dtype(kind).itemsize, -1).T).view(kind).reshape(-1)


def lists(offsets: np.ndarray, *fields: np.ndarray, names: tuple[str, ...] = ("c", "n"), kinds: tuple = (pa.int32(), pa.int64())) -> pa.ListArray:
    """Lists of structs that begin at ``offsets``."""
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.StructArray.from_arrays([pa.array(f, k) for f, k in zip(fields, kinds)], list(names)))


def packed(offsets: np.ndarray, key: np.ndarray, n: np.ndarray) -> pa.Array:
    """Counts of keys as bytes, word by word."""
    return pa.Array.from_buffers(pa.binary(), len(offsets) - 1, [None, pa.py_buffer((offsets * 8).astype(np.int32)), pa.py_buffer((n * (FOLDS * SIZE) + key).astype(np.int64))])


def unpacked(own: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(where each word's begin, key, n) of ``packed`` counts."""
    begin = np.frombuffer(own.buffers()[1], np.int32)[own.offset : own.offset + len(own) + 1].astype(np.int64) if len(own) else np.zeros(1, np.int64)
    held = np.frombuffer(own.buffers()[2].slice(int(begin[0]), int(begin[-1] - begin[0])), np.int64) if begin[-1] > begin[0] else np.empty(0, np.int64)
    return (begin - begin[0]) // 8, held % (FOLDS * SIZE), held // (FOLDS * SIZE)


def batch_row(number: int, docs: pa.Array, sents: np.ndarray, sizes: np.ndarray, folds: np.ndarray, at: np.ndarray, tags: np.ndarray, langs: pa.Array, words: pa.Array) -> pa.RecordBatch:
    """One row of ``BATCH``: sentences of ``docs``, words of ``langs`` and ``words``, tags by place in tag order."""
    fold = np.repeat(folds, sizes).astype(np.int64)
    key, n = np.unique(at * (FOLDS * SIZE) + fold * SIZE + tags, return_counts=True)
    own = packed(starts(np.bincount(key // (FOLDS * SIZE), minlength=len(words))), key % (FOLDS * SIZE), n)
    before = np.concatenate([[SIZE], tags[:-1].astype(np.int64)])
    before[starts(sizes)[:-1]] = SIZE
    m = np.bincount((fold * (SIZE + 1) + before) * SIZE + tags)
    pair = np.flatnonzero(m)
    types = pa.StructArray.from_arrays([langs, words, own], ["lang", "word", "own"])
    codes = langs.dictionary_encode(null_encoding="encode")
    rows = [pa.array([squeezed(x)], pa.binary()) for x in (sents.astype(np.int32), sizes.astype(np.int32), folds.astype(np.uint8), at.astype(np.int32), tags.astype(np.uint8))]
    one = lambda x: pa.ListArray.from_arrays(pa.array([0, len(x)], pa.int32()), x)
    return pa.RecordBatch.from_arrays([pa.array([number], pa.int64()), one(docs), *rows, one(codes.dictionary), *(pa.array([squeezed(x)], pa.binary()) for x in (codes.indices.to_numpy().astype(np.int32), WORDS.join(words.to_pylist()).encode())), one(types), lists(np.array([0, len(pair)]), pair, m[pair])], names=["batch", "doc_id", "sent_id", "size", "fold", "at", "tag", "langs", "lang", "names", "types", "trans"])


def batch_number(k: int) -> int:
    """The number of a task's ``k``-th batch."""
    return (TaskContext.get().partitionId() << 32) + k


# --- words: one row each --------------------------------------------------------
def word_types(batches: DataFrame) -> DataFrame:
    """(lang, word, n, cat, own, at): tokens and majority tag (ties: later tag) of each word, its tokens by fold and tag, and its (batch, k) in batches."""
    found = batches.select("batch", F.posexplode("types").alias("k", "t")).select("t.lang", "t.word", "t.own", "batch", "k")

    def grouped(t: pa.Table, first: np.ndarray) -> pa.RecordBatch:
        begin = np.flatnonzero(first)
        count = len(begin)
        where, key, n = unpacked(t.column("own").combine_chunks())
        key += np.repeat(np.cumsum(first) - 1, np.diff(where)) * (FOLDS * SIZE)
        by = np.argsort(key, kind="stable")
        key, n = key[by], n[by]
        new = np.flatnonzero(np.diff(key, prepend=-1))
        key, n = key[new], np.add.reduceat(n, new)
        by_tag = np.zeros((count, SIZE), np.int64)
        np.add.at(by_tag, (key // (FOLDS * SIZE), key % SIZE), n)
        cat = SIZE - 1 - by_tag[:, ::-1].argmax(axis=1)
        head = t.select(["lang", "word"]).take(pa.array(begin))
        return pa.RecordBatch.from_arrays(
            [head.column("lang").combine_chunks(), head.column("word").combine_chunks(), pa.array(by_tag.sum(axis=1)), pa.array(TAGS).take(pa.array(cat)), packed(starts(np.bincount(key // (FOLDS * SIZE), minlength=count)), key % (FOLDS * SIZE), n),
             lists(np.append(begin, len(first)), t.column("batch").to_numpy(), t.column("k").to_numpy(), names=("batch", "k"), kinds=(pa.int64(), pa.int32()))],
            names=["lang", "word", "n", "cat", "own", "at"],
        )

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for b in rows:
            if not b.num_rows:
                continue
            t = pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
            first = np.ones(t.num_rows, bool)
            word, lang = t.column("word").combine_chunks(), pc.fill_null(t.column("lang").combine_chunks(), "\0")
            first[1:] = pc.or_(pc.not_equal(word[1:], word[:-1]), pc.not_equal(lang[1:], lang[:-1])).to_numpy(zero_copy_only=False)
            last = int(np.flatnonzero(first)[-1])
            if last:
                yield grouped(t.slice(0, last), first[:last])
            held = t.slice(last)
        if held is not None:
            first = np.zeros(held.num_rows, bool)
            first[0] = True
            yield grouped(held, first)

    return found.repartition("lang", "word").sortWithinPartitions("word", "lang").mapInArrow(run, "lang string, word string, n bigint, cat string, own binary, at array<struct<batch:bigint,k:int>>")


def with_rules(types: DataFrame, rules: DataFrame) -> DataFrame:
    """Adds ``rules`` (sorted; null: none) from (lang, word, rule)."""
    return types.join(rules.groupBy("lang", "word").agg(F.array_sort(F.collect_list("rule")).alias("rules")), ["lang", "word"], "left")


# --- models ----------------------------------------------------------------------
HAPAX, ENDING, RULE = range(3)


def part_counts(known: DataFrame) -> DataFrame:
    """(kind, fold, key, tag, n): tags of words seen once outside the fold; word types by ending and by rule, all of them
    (fold -1) and those that the fold alone has."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in rows:
            word, own, rules = b.column(0), b.column(1), b.column(2)
            count = b.num_rows
            where, key, n = unpacked(own)
            here = np.zeros((count, FOLDS * SIZE), np.int64)
            here[np.repeat(np.arange(count), np.diff(where)), key] = n
            here = here.reshape(count, FOLDS, SIZE)
            every = here.sum(axis=1)
            out = every[:, None, :] - here
            once = ((out.sum(axis=2) == 1)[:, :, None] & (out == 1)).sum(axis=0)
            fold, tag = np.nonzero(once)
            yield rows_of(HAPAX, fold, pa.array([""] * len(fold), pa.string()), tag, once[fold, tag])
            one = np.nonzero(every)
            alone = np.nonzero((here > 0) & (out == 0))
            lengths = pc.utf8_length(word).to_numpy()
            keys = [(ENDING, np.flatnonzero(lengths >= k), pc.utf8_slice_codeunits(word.filter(pa.array(lengths >= k)), -k)) for k in range(1, tagger.ENDINGS + 1)]
            made = rules.value_lengths().fill_null(0).to_numpy()
            for kind, at, names in (*keys, (RULE, np.repeat(np.arange(count), made), rules.flatten())):
                if not len(at):
                    continue
                coded = names.dictionary_encode()
                codes = coded.indices.to_numpy().astype(np.int64)
                by = np.argsort(at, kind="stable")
                begin = np.searchsorted(at[by], np.arange(count + 1))
                for w, f, t in ((one[0], np.full(len(one[0]), -1), one[1]), alone):
                    n = begin[w + 1] - begin[w]
                    place = by[spans(begin[w], n)]
                    key, n = np.unique((codes[place] * (FOLDS + 1) + np.repeat(f, n) + 1) * SIZE + np.repeat(t, n), return_counts=True)
                    yield rows_of(kind, key // SIZE % (FOLDS + 1) - 1, coded.dictionary.take(pa.array(key // SIZE // (FOLDS + 1))), key % SIZE, n)

    def rows_of(kind: int, fold: np.ndarray, key: pa.Array, tag: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(n), kind), pa.int32()), pa.array(fold, pa.int32()), key, pa.array(tag, pa.int32()), pa.array(n, pa.int64())], names=["kind", "fold", "key", "tag", "n"])

    counts = known.select("word", "own", "rules").mapInArrow(run, "kind int, fold int, key string, tag int, n bigint")
    return counts.groupBy("kind", "fold", "key", "tag").agg(F.sum("n").alias("n"))


def models(batches: DataFrame, known: DataFrame, least: int = 2) -> dict[int, TaggerModel]:
    """The model of each fold, of all other folds. What reaches the driver is bounded by the tags, the affixes and the letters."""
    own = np.zeros((FOLDS, SIZE + 1, SIZE), np.int64)
    for r in batches.select(F.explode("trans").alias("t")).groupBy("t.c").agg(F.sum("t.n").alias("n")).collect():
        own.reshape(-1)[r.c] = r.n
    out = own.sum(axis=0) - own
    names = (*TAGS, START)
    single = [{} for _ in range(FOLDS)]
    parts = {kind: ({}, [defaultdict(dict) for _ in range(FOLDS)]) for kind in (ENDING, RULE)}
    found = part_counts(known).toArrow()
    for kind, fold, key, tag, n in zip(*(found.column(c).to_pylist() for c in ("kind", "fold", "key", "tag", "n"))):
        if kind == HAPAX:
            single[fold][TAGS[tag]] = n
        elif fold < 0:
            parts[kind][0].setdefault(key, {})[TAGS[tag]] = n
        else:
            parts[kind][1][fold][key][TAGS[tag]] = n

    def left(kind: int, fold: int, few: int) -> dict[str, dict[str, int]]:
        every, gone = parts[kind][0], parts[kind][1][fold]
        rest = {k: m if k not in gone else {t: n - gone[k].get(t, 0) for t, n in m.items() if n > gone[k].get(t, 0)} for k, m in every.items()}
        return {k: m for k, m in rest.items() if sum(m.values()) >= few}

    return {
        f: TaggerModel({(names[a], TAGS[b]): int(out[f, a, b]) for a, b in zip(*np.nonzero(out[f]))}, {t: int(n) for t, n in zip(TAGS, out[f].sum(axis=0)) if n}, single[f], left(ENDING, f, least), left(RULE, f, 1))
        for f in range(FOLDS)
    }


# --- decoding --------------------------------------------------------------------
#: Tokens that are decoded at a time, about.
AT_ONCE = 150_000


def told_rows(known: DataFrame) -> DataFrame:
    """(batch, data, rules): what words are known by, a row for each batch that has some of a record batch's words.

    ``data``: the words' numbers in the batch, how many counts each has, and their counts. Rules matter to words of one fold only."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in rows:
            if not b.num_rows:
                continue
            where, c, n = unpacked(b.column(0))
            fold = c // SIZE
            alone = np.minimum.reduceat(fold, where[:-1]) == np.maximum.reduceat(fold, where[:-1])
            rules = np.array([RULES.join(r) if r and one else "" for r, one in zip(b.column(1).to_pylist(), alone.tolist())], object)
            flat = b.column(2).flatten()
            word, batch = np.repeat(np.arange(b.num_rows), b.column(2).value_lengths().to_numpy()), flat.field("batch").to_numpy()
            by = np.argsort(batch, kind="stable")
            word, batch, k = word[by], batch[by], flat.field("k").to_numpy()[by]
            size = np.diff(where)[word]
            own = (n * (FOLDS * SIZE) + c)[spans(where[word], size)]
            begin = np.append(np.flatnonzero(np.diff(batch, prepend=-1)), len(batch))
            cut = starts(size)
            pieces = list(zip(begin[:-1].tolist(), begin[1:].tolist()))
            k, few = k.astype(np.int64), size.astype(np.int64)
            data = [squeezed(np.concatenate([[j - i], k[i:j], few[i:j], own[cut[i] : cut[j]]])) for i, j in pieces]
            yield pa.RecordBatch.from_arrays([pa.array(batch[begin[:-1]]), pa.array(data, pa.binary()), pa.array([WORDS.join(rules[word[i:j]].tolist()) for i, j in pieces], pa.string())], names=["batch", "data", "rules"])

    return known.select("own", "rules", "at").mapInArrow(run, "batch bigint, data binary, rules string")


def spans(begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The places ``begin``, ``begin`` + 1 ... of each of ``size``, in a row."""
    return np.repeat(begin - starts(size)[:-1], size) + np.arange(size.sum())


def of_rows(told: pa.StructArray) -> tuple[np.ndarray, Told]:
    """The numbers in the batch of the words of ``told_rows``, and what they are known by."""
    parts = [unsqueezed(x, np.int64) for x in told.field("data").to_pylist()]
    ks, sizes, own = (np.concatenate(x) for x in zip(*((x[1 : x[0] + 1], x[x[0] + 1 : 2 * x[0] + 1], x[2 * x[0] + 1 :]) for x in parts)))
    return ks, Told(starts(sizes), own % (FOLDS * SIZE), own // (FOLDS * SIZE), [r for x in told.field("rules").to_pylist() for r in x.split(WORDS)])


class Told:
    """Tokens by fold and tag, and rules (parted by ``RULES``), of words in a row."""

    def __init__(self, begin: np.ndarray, c: np.ndarray, n: np.ndarray, rules: list[str]):
        self.begin, self.c, self.n, self.rules = begin, c, n, rules

    def of(self, places: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(which of ``places``, code, n) of all their counts."""
        size = self.begin[places + 1] - self.begin[places]
        at = spans(self.begin[places], size)
        return np.repeat(np.arange(len(places)), size), self.c[at], self.n[at]


class Decoder:
    """Best paths of whole batches."""

    def __init__(self, models: dict[int, TaggerModel], head: pa.Table, closed: dict[tuple[str, str], str], at_once: int):
        self.models, self.closed, self.at_once = models, closed, at_once
        head = head.combine_chunks()
        self.place = {x: i for i, x in enumerate(zip(head.column("lang").to_pylist(), head.column("word").to_pylist()))}
        own = head.column("own").chunk(0) if head.num_rows else pa.array([], pa.binary())
        self.head = Told(*unpacked(own), [RULES.join(r or ()) for r in head.column("rules").to_pylist()])
        self.trans = np.array([[*(models[f].trans[t] for t in TAGS), models[f].trans[START]] for f in range(FOLDS)], np.int64)
        self.tags = np.array([[models[f].tags[t] for t in TAGS] for f in range(FOLDS)], np.int64)
        self.open = np.array([t in OPEN for t in TAGS])
        self.memo: dict[tuple, list[int]] = {}

    def batch(self, names: list[tuple[str | None, str]], fold: np.ndarray, at: np.ndarray, told: pa.StructArray | None):
        """Sets out the distinct (fold, word) of tokens with their counts outside the fold."""
        count = len(names)
        self.names = names
        key = fold * count + at
        place = np.zeros(FOLDS * count, np.int64)
        place[key] = 1
        present = np.flatnonzero(place)
        place[:] = -1
        place[present] = np.arange(len(present))
        self.row, self.fold, self.k = place[key], present // count, present % count
        self.source = np.array([self.place.get(x, -1) for x in names], np.int64)
        known = np.flatnonzero(self.source >= 0)
        which, c, n = self.head.of(self.source[known])
        words, self.rare = known[which], None
        if told is not None and len(told):
            ks, self.rare = of_rows(told)
            self.source[ks] = -2 - np.arange(len(ks))
            which, c2, n2 = self.rare.of(np.arange(len(ks)))
            words, c, n = np.concatenate([words, ks[which]]), np.concatenate([c, c2]), np.concatenate([n, n2])
        total = np.bincount(words * SIZE + c % SIZE, n, count * SIZE).astype(np.int64).reshape(count, SIZE)
        self.out = total[self.k]
        mine = place[c // SIZE * count + words]
        here = mine >= 0
        self.out[mine[here], c[here] % SIZE] -= n[here]
        self.unknown = ~(self.out > 0).any(axis=1)

    def rules(self, k: int) -> tuple[str, ...]:
        at = int(self.source[k])
        if at == -1:
            return ()
        found = self.head.rules[at] if at >= 0 else self.rare.rules[-2 - at]
        return tuple(found.split(RULES)) if found else ()

    def emissions(self, how: str) -> np.ndarray:
        """Scores of the present (fold, word), ``OUT`` for tags that they can't have."""
        rows = np.full(self.out.shape, OUT, np.int64)
        r, t = np.nonzero(self.out > 0)
        n, all_n = self.out[r, t], self.tags[self.fold[r], t]
        pairs, inverse = _pairs(n, all_n)
        rows[r, t] = np.array([milli(a / b) for a, b in zip(*pairs)], np.int64)[inverse]
        if len(self.memo) > 200_000:
            self.memo.clear()
        for j in np.flatnonzero(self.unknown).tolist():
            f, k = int(self.fold[j]), int(self.k[j])
            word = self.names[k][1]
            rules = self.rules(k) if how == "morph" else ()
            kind = (how, f, rules, word[-tagger.ENDINGS :]) if how == "morph" else (how, f)
            if (row := self.memo.get(kind)) is None:
                row = self.memo[kind] = self.models[f].unknown(word, how, rules)
            rows[j] = row
        if how == "morph":
            own = np.array([NUMBER.get(self.closed.get(x), -1) for x in self.names], np.int64)[self.k]
            fits = np.where(own[:, None] >= 0, np.arange(SIZE) == own[:, None], self.open)
            rows[~fits] = OUT
        rows[~(rows > OUT).any(axis=1)] = NEVER
        return rows

    def best(self, how: str, size: np.ndarray, fold: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(scores, letters) of the batch's sentences, of ``size`` words in a row, some at a time."""
        rows, ends = self.emissions(how), np.cumsum(size)
        cuts = np.unique(np.append(np.searchsorted(ends, np.arange(0, ends[-1], self.at_once)), len(size)))
        cuts[0] = 0
        found = [best_of_all(rows, self.row[(ends[i] - size[i]) : ends[j - 1]], size[i:j], fold[i:j], self.trans) for i, j in zip(cuts[:-1], cuts[1:])]
        return np.concatenate([s for s, _ in found]), np.concatenate([x for _, x in found])


def _pairs(a: np.ndarray, b: np.ndarray) -> tuple[tuple[list, list], np.ndarray]:
    """The distinct pairs of two rows of numbers, and which one each is."""
    order = np.lexsort((b, a))
    a, b = a[order], b[order]
    new = np.ones(len(a), bool)
    new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    inverse = np.empty(len(a), np.int64)
    inverse[order] = np.cumsum(new) - 1
    return (a[new].tolist(), b[new].tolist()), inverse


def _decoded(batches: DataFrame, known: DataFrame, fitted: dict[int, TaggerModel], closed: dict, work, schema: str, ids: bool = False) -> DataFrame:
    """``work(decoder, doc_id, sent_id, fold, size, tags)`` over all batches, each with what is known of its words; the first two are there with ``ids``. Words of no language have no path."""
    spark = batches.sparkSession
    top = known.select("n").orderBy(F.desc("n")).limit(tagger.HEAD).agg(F.min("n").alias("n")).first()["n"] or 0
    head = known.filter(F.col("n") > top).select("lang", "word", "own", "rules").toArrow()
    shared = spark.sparkContext.broadcast((fitted, head, closed, AT_ONCE))
    rest = told_rows(known.filter((F.col("n") <= top) & F.col("lang").isNotNull()))
    told = rest.groupBy("batch").agg(F.collect_list(F.struct("data", "rules")).alias("told"))
    both = batches.select("batch", "size", "fold", "at", "tag", "langs", "lang", "names", *(("doc_id", "sent_id") if ids else ())).join(told.hint("merge"), "batch", "left")

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = Decoder(*shared.value)
        for b in rows:
            for i in range(b.num_rows):
                told = b.column("told")[i]
                numbers = {c: unsqueezed(b.column(c)[i].as_py(), kind) for c, kind in (("size", np.int32), ("fold", np.uint8), ("at", np.int32), ("tag", np.uint8), ("lang", np.int32))}
                size = numbers["size"].astype(np.int64)
                langs = b.column("langs")[i].as_py()
                names = list(zip([langs[j] for j in numbers["lang"].tolist()], unsqueezed(b.column("names")[i].as_py()).decode().split(WORDS)))
                at, fold = numbers["at"].astype(np.int64), numbers["fold"].astype(np.int64)
                kept = np.array([g is not None for g, _ in names], bool)[at[starts(size)[:-1]]]
                tokens = np.repeat(kept, size)
                at, tags, size, fold = at[tokens], numbers["tag"][tokens].astype(np.int64), size[kept], fold[kept]
                if not len(size):
                    continue
                decoder.batch(names, np.repeat(fold, size), at, told.values if told.is_valid else None)
                docs, sents = (b.column("doc_id")[i].values.filter(pa.array(kept)), unsqueezed(b.column("sent_id")[i].as_py(), np.int32)[kept]) if ids else (None, None)
                yield from work(decoder, docs, sents, fold, size, tags)

    return both.mapInArrow(run, schema)


def paths(batches: DataFrame, known: DataFrame, fitted: dict[int, TaggerModel], closed: dict, how: str) -> DataFrame:
    """(doc_id, sent_id, fold, path, score): the best path of each sentence."""

    def work(decoder: Decoder, docs: pa.Array, sents: np.ndarray, fold: np.ndarray, size: np.ndarray, tags: np.ndarray) -> Iterator[pa.RecordBatch]:
        scores, letters = decoder.best(how, size, fold)
        text = pa.StringArray.from_buffers(len(size), pa.py_buffer(starts(size).astype(np.int32)), pa.py_buffer(letters))
        found = pa.RecordBatch.from_arrays([docs, pa.array(sents, pa.int32()), pa.array(fold, pa.int32()), text, pa.array(scores, pa.int64())], names=["doc_id", "sent_id", "fold", "path", "score"])
        yield from (found.slice(i, 10_000) for i in range(0, len(size), 10_000))

    return _decoded(batches, known, fitted, closed, work, "doc_id bigint, sent_id int, fold int, path string, score bigint", ids=True)


def judged(batches: DataFrame, known: DataFrame, fitted: dict[int, TaggerModel], closed: dict, hows: tuple[str, ...]) -> DataFrame:
    """(how, fold, is_unknown, tag, guess, n): tokens by planted and decoded tag, and by whether the fold's training part lacks the word."""

    def work(decoder: Decoder, docs: pa.Array, sents: np.ndarray, fold: np.ndarray, size: np.ndarray, tags: np.ndarray) -> Iterator[pa.RecordBatch]:
        for how in hows:
            _, letters = decoder.best(how, size, fold)
            guess = letters.astype(np.int64) - ord(LETTER[TAGS[0]])
            key = ((np.repeat(fold, size) * 2 + decoder.unknown[decoder.row]) * SIZE + tags) * SIZE + guess
            n = np.bincount(key)
            key = np.flatnonzero(n)
            names = pa.array(TAGS)
            yield pa.RecordBatch.from_arrays(
                [pa.array([how] * len(key)), pa.array(key // (2 * SIZE * SIZE), pa.int32()), pa.array(key // (SIZE * SIZE) % 2 == 1), names.take(pa.array(key // SIZE % SIZE)), names.take(pa.array(key % SIZE)), pa.array(n[key], pa.int64())],
                names=["how", "fold", "is_unknown", "tag", "guess", "n"],
            )

    found = _decoded(batches, known, fitted, closed, work, "how string, fold int, is_unknown boolean, tag string, guess string, n bigint")
    return found.groupBy("how", "fold", "is_unknown", "tag", "guess").agg(F.sum("n").alias("n"))
