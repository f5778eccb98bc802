"""Language identification, words first.

A word that was seen in training is scored by its log frequency in each language.
An unseen word falls back on character n-grams, longest first: at each place the
longest known n-gram that ends there scores, shorter ones only where none longer is
known. A text's scores are the sums over its words.

Counts cover every training row: workers count words in bounded tables and Spark
adds them up by (lang, word). A language brings in its most frequent words, ``growth``
times the root of its running words, so the model grows with the corpus as
vocabularies do and never by more than that; a word that one language brings in has
its counts in all. The cut comes from a histogram of counts, so only the model reaches
the driver. N-gram counts cover all words, kept or not, over their whole length, and
are cut by the same rule. Any number of languages is learned.

Words are runs of letters (with the marks that follow them), lower-cased. A text that
is null or has no letter is ``und`` with score 0, so is every text when there is
nothing to learn from. Ties go to the language first in order. Texts are read whole,
however long. Repeated rows teach as often as they stand there and are judged one by
one; an empty table gives no rows. Only the columns named are read, so other columns
may have any name; a key column may not be called ``lang_pred`` or ``score``.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexiflow.llm.common import Scratch, only, pump, worker_memo
from lexiflow.llm.pieces import UNSAFE
from lexiflow.plans import spread

LETTERS = regex.compile(r"\p{L}[\p{L}\p{M}]*")
ASCII = bytes(b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 else 32 for b in range(128)) + bytes(range(128, 256))
UNKNOWN = "und"
ORDERS = (4, 3, 2, 1)
GROWTH = 15.0
FLUSH = 100_000
SEED = 42  # that of the engine's own hash function


def letter_runs(text: str | None) -> list[str]:
    if not text:
        return []
    if UNSAFE.search(text):
        return LETTERS.findall(text.lower())
    # every character beyond ASCII is a letter here
    return text.lower().encode().translate(ASCII).decode().split()


def grams(word: str) -> Iterator[str]:
    held = f" {word} "
    return (held[i : i + n] for n in ORDERS for i in range(len(held) - n + 1))


def count_words(rows: DataFrame, lang_col: str, text_col: str) -> DataFrame:
    """(lang, word, n) over all rows; workers hand on partial counts of bounded size."""

    def work():
        held: dict[str, Counter] = {}

        def step(batch: pa.RecordBatch):
            langs, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for lang, text in zip(langs, texts):
                held.setdefault(lang, Counter()).update(letter_runs(text))
                if sum(map(len, held.values())) > FLUSH:
                    yield from _emit(held)
            yield from _emit(held)

        return step

    part = pump(rows.select(F.col(lang_col).alias("lang"), text_col), "lang string, word string, n bigint", work)
    return part.groupBy("lang", "word").agg(F.sum("n").alias("n"))


def _emit(held: dict[str, Counter], name: str = "word"):
    for lang, counts in held.items():
        if counts:
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(counts)), pa.array(list(counts)), pa.array(list(counts.values()), pa.int64())], names=["lang", name, "n"])
    held.clear()


def count_grams(words: DataFrame) -> DataFrame:
    """(lang, gram, n) from all counted words."""

    def work():
        def step(batch: pa.RecordBatch):
            held: dict[str, Counter] = {}
            for lang, word, n in zip(*(c.to_pylist() for c in batch.columns)):
                counts = held.setdefault(lang, Counter())
                for g in grams(word):
                    counts[g] += n
                if sum(map(len, held.values())) > FLUSH:
                    yield from _emit(held, "gram")
            yield from _emit(held, "gram")

        return step

    # a small table of many words: its files alone would make few, long tasks
    dealt = words.select("lang", "word", "n").repartition(int(words.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return pump(dealt, "lang string, gram string, n bigint", work).groupBy("lang", "gram").agg(F.sum("n").alias("n"))


def frequent(counts: DataFrame, name: str, growth: float) -> DataFrame:
    """Rows (lang, item, n), of whatever language and count, of the items that are among the most frequent of some language.

    A language has about ``growth`` times the root of the sum of its counts of them. Its
    cut is a border of a histogram whose classes widen by a fixed ratio, so the
    histogram stays small whatever the counts; a class on the cut comes in whole, but the last, of
    items met once, which comes in only if there is room for all of it.
    """
    level = F.floor(F.log2("n") * 8).cast("int")
    spectrum = counts.groupBy("lang", level.alias("level")).agg(F.count("*").alias("items"), F.sum("n").alias("n")).collect()
    cut: dict[str, int] = {}
    for lang in {r.lang for r in spectrum}:
        own = sorted((r for r in spectrum if r.lang == lang), key=lambda r: -r.level)
        room = growth * math.sqrt(sum(r.n for r in own))
        for r in own:
            if room <= 0 or (r.level == 0 and r["items"] > room):
                break
            cut[lang] = r.level
            room -= r["items"]
    spark = counts.sparkSession
    cuts = spark.createDataFrame(sorted(cut.items()), "lang string, cut int")
    items = counts.join(F.broadcast(cuts), "lang").filter(level >= F.col("cut")).select(name).distinct()
    return counts.join(items, name, "left_semi").select("lang", F.col(name).alias("item"), "n")


class Model:
    """Log-probability rows, one column a language: of words by their hash, in order, and of n-grams."""

    def __init__(self, langs: list[str], words: np.ndarray, word_rows: np.ndarray, grams: list[str], gram_rows: np.ndarray, floor: np.ndarray):
        self.langs, self.words, self.word_rows, self.grams, self.gram_rows, self.floor = langs, words, word_rows, grams, gram_rows, floor

    @staticmethod
    def fit(words: pa.Table, grams: pa.Table, totals: dict[str, int]) -> Model:
        """From (lang, item, n) tables: words as hashes, n-grams as they are."""
        langs = sorted(totals)
        names, counts = _table(words, langs)
        sizes = np.asarray([totals[x] for x in langs], float)
        logs = np.log((counts + 0.1) / (sizes + 0.1 * max(len(names), 1)))
        held, found = _table(grams, langs)
        held = held.tolist()
        order = np.asarray([len(g) for g in held], int)
        sums = np.vstack([found[order == n].sum(axis=0) for n in range(max(ORDERS) + 1)])
        smooth = 0.1 * max(len(held), 1)
        gram_logs = np.log((found + 0.1) / (sums[order] + smooth))
        return Model(langs, names.astype(np.int64), logs.astype(np.float32), held, gram_logs.astype(np.float32), np.log(0.1 / (sums[1] + smooth)).astype(np.float32))


def _table(rows: pa.Table, langs: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(items in order, their counts by language)."""
    items, at = np.unique(rows["item"].to_numpy(), return_inverse=True)
    column = {x: i for i, x in enumerate(langs)}
    out = np.zeros((len(items), len(langs)))
    out[at, [column[x] for x in rows["lang"].to_pylist()]] = rows["n"].to_numpy()
    return items, out


def word_hash(word: str) -> int:
    """The engine's ``xxhash64`` of a string, as it gives it: signed."""
    h = xxhash.xxh64_intdigest(word.encode("utf-8", "surrogatepass"), SEED)
    return h - (1 << 64) if h >> 63 else h


class Scorer:
    """Scores texts; the rows of words that were met are kept in a bounded memo."""

    def __init__(self, model: Model, cap: int = 150_000):
        self.langs, self.cap, self.floor, self.words, self.word_rows = model.langs, cap, model.floor, model.words, model.word_rows
        self.gram_rows = np.vstack([model.gram_rows, np.zeros((1, len(model.langs)), np.float32)]) if model.langs else None
        self.at: dict[str, int] = {}
        self.grams = {g: i for i, g in enumerate(model.grams)}
        self.rows = np.zeros((cap, len(model.langs)), np.float32)

    def look_up(self, words: list[str]) -> np.ndarray:
        """Rows of words: those of training by their hash, others backed off."""
        out = np.zeros((len(words), len(self.langs)), np.float32)
        hashes = np.fromiter(map(word_hash, words), np.int64, len(words))
        place = np.minimum(np.searchsorted(self.words, hashes), len(self.words) - 1)
        known = self.words[place] == hashes if len(self.words) else np.zeros(len(words), bool)
        out[known] = self.word_rows[place[known]]
        if not known.all():
            out[~known] = self.unseen([w for w, k in zip(words, known) if not k])
        return out

    def unseen(self, words: list[str]) -> np.ndarray:
        """Backed-off scores of words: at each place the row of the longest known n-gram, else the floor."""
        get, rows, starts, missing = self.grams.get, [], [], []
        none = len(self.gram_rows) - 1  # a row of zeros, so that no word is without a row
        for word in words:
            held = f" {word} "
            starts.append(len(rows))
            rows.append(none)
            lost = 0
            for end in range(2, len(held) + 1):
                for n in ORDERS:
                    if n <= end and (row := get(held[end - n : end])) is not None:
                        rows.append(row)
                        break
                else:
                    lost += 1
            missing.append(lost)
        return np.add.reduceat(self.gram_rows[rows], starts, axis=0) + np.asarray(missing, np.float32)[:, None] * self.floor

    def _learn(self, words: set[str]) -> None:
        new = sorted(words)
        if len(self.at) + len(new) > len(self.rows):
            self.at.clear()
        i = len(self.at)
        self.rows[i : i + len(new)] = self.look_up(new)
        self.at.update(zip(new, range(i, i + len(new))))

    def score(self, text: str | None) -> tuple[str, float]:
        words = letter_runs(text)
        if not words or not self.langs:
            return UNKNOWN, 0.0
        total = np.zeros(len(self.langs))
        size = max(1, self.cap // 4)
        for a in range(0, len(words), size):
            part = words[a : a + size]
            try:
                index = np.fromiter(map(self.at.__getitem__, part), np.int64, len(part))
            except KeyError:
                self._learn(set(part).difference(self.at))
                if not self.at.keys() >= (met := set(part)):  # the memo was emptied on the way
                    self._learn(met.difference(self.at))
                index = np.fromiter(map(self.at.__getitem__, part), np.int64, len(part))
            total += self.rows[index].sum(axis=0, dtype=np.float64)
        best = int(total.argmax())
        return self.langs[best], float(1 / np.exp(np.maximum(total - total[best], -700)).sum())


def train(rows: DataFrame, lang_col: str = "lang", text_col: str = "text", growth: float = GROWTH) -> Model:
    """Model from all of ``rows``; rows without a language or a text teach nothing."""
    scratch = Scratch(rows.sparkSession, "lang-id")
    words = scratch.keep(count_words(rows.filter(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()), lang_col, text_col), "words")
    totals = {r.lang: r.n for r in words.groupBy("lang").agg(F.sum("n").alias("n")).collect()}  # one row a language
    if not totals:
        empty = np.zeros((0, 0), np.float32)
        return Model([], np.zeros(0, np.int64), empty, [], empty, empty)
    counted = scratch.keep(count_grams(words), "grams")
    held = frequent(words, "word", growth).select("lang", F.xxhash64("item").alias("item"), "n")
    model = Model.fit(held.toArrow(), frequent(counted, "gram", growth).toArrow(), totals)
    scratch.drop("words")
    scratch.drop("grams")
    return model


_scorers: dict[str, Scorer] = worker_memo()


def scorer(shared) -> Scorer:
    """One scorer a worker and model."""
    if shared.value[0] not in _scorers:
        only(_scorers)
        _scorers.clear()
        _scorers[shared.value[0]] = Scorer(shared.value[1])
    return _scorers[shared.value[0]]


def share(spark: SparkSession, model: Model):
    import uuid

    return spark.sparkContext.broadcast((uuid.uuid4().hex, model))


def identify(docs: DataFrame, model: Model, keys: list[str], text_col: str = "text") -> DataFrame:
    """``keys`` columns, lang_pred, score for each row."""
    shared = share(docs.sparkSession, model)
    n = len(keys)

    def work():
        score = scorer(shared).score

        def step(batch: pa.RecordBatch):
            found = [score(t) for t in batch.column(n).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], pa.array([x for x, _ in found], pa.string()), pa.array([y for _, y in found], pa.float64())], names=[*keys, "lang_pred", "score"])

        return step

    held = docs.select(*keys, text_col)
    return pump(held, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in held.schema[:n]) + ", lang_pred string, score double", work)


def keep_identified(docs: DataFrame, model: Model, least: float = 0.5, text_col: str = "text") -> DataFrame:
    """Rows whose language is known with a score of ``least`` or more, unchanged. Only the text goes to the workers and only a flag comes back."""
    shared = share(docs.sparkSession, model)

    @F.arrow_udf("boolean")
    def fine(texts: pa.Array) -> pa.Array:
        score = scorer(shared).score
        found = (score(t.as_py()) for t in texts)
        return pa.array([x != UNKNOWN and y >= least for x, y in found], pa.bool_())

    return docs.filter(fine(F.col(text_col)))


def held_out(id_col: str = "doc_id"):
    """Test fold: checksum of the id's text divisible by 5 (a null id is in it)."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(5)) == 0, F.lit(True))


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spread(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    model = train(docs.filter(~held_out()).select("lang", "text"))
    return identify(docs.select("doc_id", held_out().alias("held_out"), "text"), model, ["doc_id", "held_out"])


