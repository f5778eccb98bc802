"""Shared tables of the catalogue, in both dialects."""

from __future__ import annotations

import functools
import hashlib
import re
import sys
import unicodedata
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexiflow.functions.text import LETTERS, SENTENCE_END, md5_number
from lexiflow.operators import batches
from lexiflow.packs import LATIN
from lexiflow.packs.latin import SWAP
from lexiflow.plans import spread


#: Tables whose rows take long to read through.
TEXTS = ("documents", "pages", "conversations")


def table(spark: SparkSession, sf: str, name: str, *cols) -> DataFrame:
    df = spark.read.parquet(f"{sf}/{name}.parquet")
    df = df.select(*cols) if cols else df
    return spread(df) if name in TEXTS else df


def sentences(spark: SparkSession, sf: str, keep_text: bool = False) -> DataFrame:
    """(doc_id, lang, fold, sent_id, sentence): sentences of ``documents``; exact copies share a fold."""
    docs = table(spark, sf, "documents", "doc_id", "lang", "text")
    fold = (md5_number(F.col("text")) % 10).cast("int").alias("fold")
    return docs.select("doc_id", "lang", fold, F.posexplode(F.split("text", SENTENCE_END)).alias("sent_id", "sentence"))


def word_arrays(spark: SparkSession, sf: str) -> DataFrame:
    """(doc_id, lang, fold, sent_id, words): sentences that have a word."""
    words = F.regexp_extract_all(F.lower("sentence"), F.lit(LETTERS), F.lit(0))
    return sentences(spark, sf).select("doc_id", "lang", "fold", "sent_id", words.alias("words")).filter(F.size("words") > 0)


def tokens(spark: SparkSession, sf: str) -> DataFrame:
    return word_arrays(spark, sf).select("doc_id", "lang", "fold", "sent_id", F.posexplode("words").alias("pos", "word"))


def vocabulary(spark: SparkSession, sf: str) -> DataFrame:
    """(lang, word, n): all word types; map-side counts keep the shuffle to types."""
    return word_arrays(spark, sf).select("lang", F.explode("words").alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n"))


# --- planted tags --------------------------------------------------------------
def closed_tag(lang, word):
    """Tag of a function word, else null: the language first, then one list a tag."""
    out = F.lit(None).cast("string")
    for code, pack in LATIN.items():
        own = F.lit(None).cast("string")
        for tag in sorted(set(pack.closed_class.values())):
            own = F.when(word.isin([w for w, t in pack.closed_class.items() if t == tag]), tag).otherwise(own)
        out = F.when(lang == code, own).otherwise(out)
    return out


MEMO = 200_000
NOMINAL = ("DET", "PREP", "AUX")


class Planter:
    """Tags of words by themselves, worked out once for each word that a worker meets."""

    def __init__(self):
        self.memo: dict[tuple[str | None, str], tuple[str, str, bool]] = {}
        self.numbered: dict[str | None, dict[str, int]] = defaultdict(dict)
        self.ends = {code: {a.text: a.yields for a in pack.affixes if a.side == "suffix"} for code, pack in LATIN.items()}
        self.most = max(len(text) for ends in self.ends.values() for text in ends)

    def own(self, lang: str | None, word: str) -> tuple[str, str, bool]:
        """(tag after a determiner, preposition or auxiliary, tag elsewhere, whether the word is one of these itself).

        A function word has its own tag, others that of the longest matching suffix (X: decided by the word
        before), else N; every 25th word that is no function word has another one."""
        closed = LATIN[lang].closed_class.get(word) if lang in LATIN else None
        if closed is not None:
            return closed, closed, closed in NOMINAL
        ends = self.ends.get(lang, {})
        raw = next((ends[word[-n:]] for n in range(min(self.most, len(word)), 0, -1) if word[-n:] in ends), "N")
        tags = ("N", "V") if raw == "X" else (raw, raw)
        if int(hashlib.md5(word.encode()).hexdigest()[:6], 16) % 25 == 0:
            tags = tuple(SWAP.get(t, t) for t in tags)
        return *tags, False

    def numbers(self, langs: pa.Array, words: pa.Array, at: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """The places in tag order of the tags of tokens ``at`` (places in ``langs`` and ``words``), sentences of ``sizes`` words in a row."""
        if sum(map(len, self.numbered.values())) > 2 * MEMO:
            self.numbered.clear()
        found = []
        for lang, word in zip(langs.to_pylist(), words.to_pylist()):
            memo = self.numbered[lang]
            if (row := memo.get(word)) is None:
                near, else_, turns = self.own(lang, word)
                row = memo[word] = (batches.NUMBER[near] * 16 + batches.NUMBER[else_]) * 2 + turns
            found.append(row)
        found = np.array(found, np.int64)
        after = np.zeros(len(at), bool)
        after[1:] = (found & 1)[at[:-1]] == 1
        after[batches.starts(sizes)[:-1]] = False
        return np.where(after, (found >> 5)[at], (found >> 1 & 15)[at])

    def tags(self, langs: pa.Array, words: pa.Array) -> pa.Array:
        """The tags of each sentence: distinct words of the batch are looked up, tokens are numbers."""
        flat, sizes = words.flatten().dictionary_encode(), words.value_lengths().to_numpy()
        types, at = flat.dictionary.to_pylist(), flat.indices.to_numpy()
        codes: dict[str | None, int] = {}
        of_row = np.fromiter((codes.setdefault(x, len(codes)) for x in langs.to_pylist()), np.int64, len(langs))
        key = np.repeat(of_row, sizes) * len(types) + at
        place = np.zeros(len(codes) * len(types), np.int64)
        place[key] = 1
        present = np.flatnonzero(place)
        place[present] = np.arange(len(present))
        if len(self.memo) > MEMO:
            self.memo.clear()
        names, found = list(codes), []
        for k in present.tolist():
            pair = names[k // len(types)], types[k % len(types)]
            if (row := self.memo.get(pair)) is None:
                row = self.memo[pair] = self.own(*pair)
            found.append(row)
        number = {t: i for i, t in enumerate(sorted({t for row in found for t in row[:2]}))}
        near, else_, turns = (np.asarray([f(row[i]) for row in found], np.int64)[place[key]] for i, f in ((0, number.get), (1, number.get), (2, bool)))
        ends = np.cumsum(sizes)
        after = np.zeros(len(key), bool)
        after[1:] = turns[:-1] == 1
        after[(ends - sizes)[sizes > 0]] = False
        tags = pa.DictionaryArray.from_arrays(pa.array(np.where(after, near, else_), pa.int32()), pa.array(list(number), pa.string()))
        return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]), pa.int32()), tags.dictionary_decode())


def tagged_sentences(spark: SparkSession, sf: str) -> DataFrame:
    """(doc_id, lang, fold, sent_id, words, tags): planted tags."""

    @F.arrow_udf("array<string>")
    def plant(batches: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        planter = Planter()
        for langs, words in batches:
            yield planter.tags(langs, words)

    return word_arrays(spark, sf).withColumn("tags", plant(F.col("lang"), F.col("words")))


@functools.cache
def kinds() -> np.ndarray:
    """For each code point: 1 for what ``LETTERS`` takes, 2 for what ``SENTENCE_END`` takes, else 0."""
    out = np.array([unicodedata.category(chr(i))[0] == "L" for i in range(sys.maxunicode + 1)], np.uint8)
    out[[ord(c) for c in SENTENCE_END[1:-2].replace("\\n", "\n")]] = 2
    return out


def words_of(texts: list[str]) -> tuple[pa.Array, np.ndarray, np.ndarray, np.ndarray]:
    """Words of texts in a row as a dictionary array, and of each sentence that has a word: its text, its number in it, its words.

    Lower case depends on neighbours for one letter only, so only texts with that are lowered sentence by sentence."""
    low = [re.sub(SENTENCE_END.replace("[", "[^"), lambda m: m[0].lower(), t) if "Σ" in t else t.lower() for t in texts]
    ends = np.cumsum([len(t) + 1 for t in low])
    points = np.frombuffer("\0".join([*low, ""]).encode("utf-32-le"), np.uint32)
    kind = kinds()[points]
    letter = kind == 1
    edges = np.diff(letter.view(np.int8), prepend=0)
    begin, end = np.flatnonzero(edges == 1), np.flatnonzero(edges == -1)
    stop = np.flatnonzero(np.diff((kind == 2).view(np.int8), prepend=0) == 1)
    text = np.searchsorted(ends, begin, "right")
    passed = np.searchsorted(stop, begin)
    first = np.ones(len(begin), bool)
    first[1:] = (text[1:] != text[:-1]) | (passed[1:] != passed[:-1])
    at = np.flatnonzero(first)
    number = passed[at] - np.searchsorted(stop, np.concatenate([[0], ends])[text[at]])
    inner = points[letter]
    places = batches.starts(end - begin)
    if len(inner) and inner.max() >= 0x80:
        width = 1 + (inner >= 0x80).astype(np.int8) + (inner >= 0x800) + (inner >= 0x10000)
        places = batches.starts(width)[places]
    found = pa.StringArray.from_buffers(len(begin), pa.py_buffer(places.astype(np.int32)), pa.py_buffer(inner.tobytes().decode("utf-32-le").encode()))
    return found.dictionary_encode(), text[at], number, np.diff(np.append(at, len(begin)))


def tagged_batches(spark: SparkSession, sf: str) -> DataFrame:
    """The sentences of ``tagged_sentences`` in batches (``batches.BATCH``)."""
    most = batches.BYTES

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        planter, made, size = Planter(), 0, 0
        docs, langs, texts, folds = [], [], [], []

        def row() -> Iterator[pa.RecordBatch]:
            words, text, number, sizes = words_of(texts)
            if not len(words):
                return
            codes = {x: i for i, x in enumerate(dict.fromkeys(langs))}
            lang = np.array([codes[x] for x in langs], np.int64)[text]
            forms = words.dictionary
            key = np.repeat(lang, sizes) * len(forms) + words.indices.to_numpy()
            place = np.zeros(len(codes) * len(forms), np.int64)
            place[key] = 1
            types = np.flatnonzero(place)
            place[types] = np.arange(len(types))
            at, names = place[key], (pa.array(list(codes), pa.string()).take(pa.array(types // len(forms))), forms.take(pa.array(types % len(forms))))
            yield batches.batch_row(batches.batch_number(made), pa.array(docs, pa.int64()).take(pa.array(text)), number, sizes, np.array(folds)[text], at, planter.numbers(*names, at, sizes), *names)

        for b in rows:
            for doc_id, lang, raw in zip(*(b.column(i).to_pylist() for i in range(3))):
                if raw is None:
                    continue
                texts.append(raw.decode("utf-8", "replace"))
                docs.append(doc_id)
                langs.append(lang)
                folds.append(int(hashlib.md5(raw).hexdigest()[:8], 16) % 10)
                size += len(raw)
                if size >= most:
                    yield from row()
                    made, size = made + 1, 0
                    docs, langs, texts, folds = [], [], [], []
        if texts:
            yield from row()

    return table(spark, sf, "documents", "doc_id", "lang", F.col("text").cast("binary").alias("text")).mapInArrow(run, batches.BATCH)


def tagged_tokens(spark: SparkSession, sf: str) -> DataFrame:
    """(doc_id, lang, fold, sent_id, pos, word, tag), out of the arrays: no window."""
    flat = tagged_sentences(spark, sf).select("doc_id", "lang", "fold", "sent_id", F.posexplode(F.arrays_zip("words", "tags")).alias("pos", "t"))
    return flat.select("doc_id", "lang", "fold", "sent_id", "pos", F.col("t.words").alias("word"), F.col("t.tags").alias("tag"))


def lexicon(spark: SparkSession, sf: str, least: int = 5) -> DataFrame:
    """(lang, word, n, cat): types seen ``least`` times or more, with their majority tag (ties: later tag)."""
    return majority(tagged_tokens(spark, sf).groupBy("lang", "word", "tag").agg(F.count("*").alias("k")), least)


def majority(counts: DataFrame, least: int) -> DataFrame:
    """The lexicon of counts (lang, word, tag, k)."""
    best = counts.groupBy("lang", "word").agg(F.sum("k").alias("n"), F.max(F.struct("k", "tag")).alias("m"))
    return best.filter(F.col("n") >= least).select("lang", "word", "n", F.col("m.tag").alias("cat"))


# --- the same in DuckDB SQL ------------------------------------------------------
def quoted(words) -> str:
    return ", ".join("'" + w.replace("'", "''") + "'" for w in words)


def closed_sql(lang: str, word: str) -> str:
    arms = []
    for code, pack in LATIN.items():
        for tag in sorted(set(pack.closed_class.values())):
            arms.append(f"WHEN {lang} = '{code}' AND {word} IN ({quoted(w for w, t in pack.closed_class.items() if t == tag)}) THEN '{tag}'")
    return "CASE " + " ".join(arms) + " END"


def ending_sql(lang: str, word: str) -> str:
    arms = []
    for code, pack in LATIN.items():
        for a in sorted((a for a in pack.affixes if a.side == "suffix"), key=lambda a: (-len(a.text), a.text)):
            arms.append(f"WHEN {lang} = '{code}' AND ends_with({word}, '{a.text}') THEN '{a.yields}'")
    return "CASE " + " ".join(arms) + " ELSE 'N' END"


def hex_sql(col: str, digits: int = 8) -> str:
    return f"CAST(('0x' || substr(md5({col}), 1, {digits})) AS BIGINT)"


SENT = f"""sent AS (SELECT doc_id, lang, fold, unnest(s) AS sentence, unnest(generate_series(0, len(s) - 1)) AS sent_id
  FROM (SELECT doc_id, lang, CAST({hex_sql('text')} % 10 AS INTEGER) AS fold, regexp_split_to_array(text, '[.!?\\n]+') AS s FROM documents))"""
TOK = SENT + """, tok AS (SELECT doc_id, lang, fold, sent_id, unnest(w) AS word, unnest(generate_series(0, len(w) - 1)) AS pos
  FROM (SELECT doc_id, lang, fold, sent_id, regexp_extract_all(lower(sentence), '\\p{L}+') AS w FROM sent) WHERE len(w) > 0)"""
VOCAB = TOK + ", vocab AS (SELECT lang, word, count(*) AS n FROM tok GROUP BY ALL)"
TAGGED = TOK + f""", prev AS (SELECT *, lag(word) OVER (PARTITION BY doc_id, sent_id ORDER BY pos) AS prev FROM tok),
raw AS (SELECT *, {closed_sql('lang', 'word')} AS closed, {ending_sql('lang', 'word')} AS ending, {closed_sql('lang', 'prev')} AS before FROM prev),
settled AS (SELECT *, CASE WHEN coalesce(closed, ending) <> 'X' THEN coalesce(closed, ending) WHEN before IN ('DET', 'PREP', 'AUX') THEN 'N' ELSE 'V' END AS s FROM raw),
tagged AS (SELECT doc_id, lang, fold, sent_id, pos, word, prev, CASE WHEN closed IS NULL AND {hex_sql('word', 6)} % 25 = 0 THEN
  CASE s WHEN 'N' THEN 'V' WHEN 'V' THEN 'N' WHEN 'A' THEN 'Ad' WHEN 'Ad' THEN 'A' ELSE s END ELSE s END AS tag FROM settled)"""


def lexicon_part(least: int = 5) -> str:
    return f"""votes_all AS (SELECT lang, word, tag, count(*) AS k FROM tagged GROUP BY ALL),
lexicon AS (SELECT lang, word, sum(k)::BIGINT AS n, arg_max(tag, k * 100 + tag_order) AS cat
  FROM (SELECT *, row_number() OVER (PARTITION BY lang, word ORDER BY tag) AS tag_order FROM votes_all) GROUP BY lang, word HAVING sum(k) >= {least})"""


def lexicon_sql(least: int = 5) -> str:
    return f"{TAGGED}, {lexicon_part(least)}"
