"""Bigram tagger with probabilistic morphology for unknown words.

An unknown word is analysed; each way to take it apart is a rule (prefixes, category of the
stem, suffixes), and the tags of the training words that the rule makes are counted. A
word's tags are those of all its rules, each by its frequency. A word without a rule
goes by its last letters, and one whose ending was never met by the words seen once.
The rule-based part leaves function words their one tag and other words the open ones.

Scores are thousandths of natural logarithms rounded to integers, so sums do not
depend on order. Ties between paths go to the path that is later in tag order.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from lexiflow.packs.latin import LETTER, TAGS

NEVER = -10**9
START = "^"
ENDINGS = 3
FOLDS = 10
#: Words that are sent to the workers; all others are looked up by joins.
HEAD = 20_000
#: Stands in no word.
MARK = "\0"
OPEN = frozenset(("A", "Ad", "N", "V"))


def milli(x: float) -> int:
    return round(1000 * math.log(x))


class TaggerModel:
    """Counts of one training set, as integer scores."""

    def __init__(self, transitions: dict[tuple[str, str], int], tags: dict[str, int], hapax: dict[str, int], endings: dict[str, dict[str, int]], rules: dict[str, dict[str, int]]):
        size = len(TAGS)
        out = defaultdict(int)
        for (a, _), n in transitions.items():
            out[a] += n
        self.trans = {a: [milli((transitions.get((a, b), 0) + 1) / (out[a] + size)) for b in TAGS] for a in (START, *TAGS)}
        self.tags = {t: max(tags.get(t, 0), 1) for t in TAGS}
        total = sum(self.tags.values())
        self.prior = {t: self.tags[t] / total for t in TAGS}
        self.guess = self._scores(hapax)
        self.endings = {ending: self._scores(counts) for ending, counts in endings.items()}
        self.rules = rules

    def _scores(self, counts: dict[str, int]) -> list[int]:
        """Emission of a word whose tags are spread as ``counts``: P(tag|word) / P(tag)."""
        total, size = sum(counts.values()), len(TAGS)
        return [milli((counts.get(t, 0) + 0.01) / (total + 0.01 * size) / self.prior[t]) for t in TAGS]

    def known(self, counts: dict[str, int]) -> list[int]:
        return [milli(counts[t] / self.tags[t]) if counts.get(t) else NEVER for t in TAGS]

    def unknown(self, word: str, how: str, rules: tuple[str, ...] = ()) -> list[int]:
        """``prior``: the tags of words seen once; ``morph``: those of the word's rules, else of its longest known ending."""
        if how == "morph":
            pooled: dict[str, int] = defaultdict(int)
            for rule in rules:
                for tag, n in self.rules.get(rule, {}).items():
                    pooled[tag] += n
            if pooled:
                return self._scores(pooled)
            for n in range(min(ENDINGS, len(word)), 0, -1):
                if (row := self.endings.get(word[-n:])) is not None:
                    return row
        return self.guess


def allowed(row: list[int], closed: str | None) -> list[int]:
    """Scores with the tags that the rules rule out: a function word has its own tag, any other word an open one."""
    return [e if (t == closed if closed else t in OPEN) else NEVER for t, e in zip(TAGS, row)]


State = tuple[int, str, int]


def states(row: list[int]) -> tuple[State, ...]:
    """(place in tag order, letter, score) of the tags that a word can have; all of them if it can have none."""
    every = [(j, LETTER[t], e) for j, (t, e) in enumerate(zip(TAGS, row))]
    return tuple(x for x in every if x[2] > NEVER) or tuple(every)


def viterbi(emissions: list[list[int]], trans: dict[str, list[int]], nbest: int = 1) -> list[tuple[int, str]]:
    """The ``nbest`` best (score, path) of a sentence; a path is a string of tag letters."""
    return best_paths([states(row) for row in emissions], trans[START], [trans[t] for t in TAGS], nbest)


def best_paths(rows: list[tuple[State, ...]], start: list[int], trans: list[list[int]], nbest: int = 1) -> list[tuple[int, str]]:
    """The same over the ``states`` of each word. No best path takes a tag that its word can't have, so only the others are walked."""
    if nbest > 1:
        held = [(i, [(start[i] + e, c)]) for i, c, e in rows[0]]
        for row in rows[1:]:
            held = [(j, [(s + e, p + c) for s, p in sorted(((s + trans[i][j], p) for i, found in held for s, p in found), reverse=True)[:nbest]]) for j, c, e in row]
        return sorted((x for _, found in held for x in found), reverse=True)[:nbest]
    front = [(i, start[i] + e, c) for i, c, e in rows[0]]
    for row in rows[1:]:
        if len(front) == 1:
            i, s, p = front[0]
            to = trans[i]
            front = [(j, s + to[j] + e, p + c) for j, c, e in row]
        else:
            nxt = []
            for j, c, e in row:
                s, p = max([(s + trans[i][j], p) for i, s, p in front])
                nxt.append((j, s + e, p + c))
            front = nxt
    return [max((s, p) for _, s, p in front)]


#: Stands for a tag that a word can't have; below the score of any path.
OUT = -(10**16)
#: Order of the tags' letters in paths.
ORDER = np.argsort(np.argsort([LETTER[t] for t in TAGS]))
LETTERS = np.array([ord(LETTER[t]) for t in TAGS], np.uint8)


def best_of_all(rows: np.ndarray, at: np.ndarray, sizes: np.ndarray, table: np.ndarray, trans: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(scores, letters of all words) of the best paths of many sentences, as ``best_paths`` finds them.

    ``rows``: emissions, ``OUT`` for tags that a word can't have; ``at``: the row of each word, sentence by sentence; ``table``: the place in
    ``trans`` of each sentence's transitions, the last of which are from the start. A word with one tag parts a sentence into
    pieces that are independent of each other, so only words between two such are walked, all pieces at a time."""
    size, count = len(TAGS), len(at)
    ends = np.cumsum(sizes)
    table = np.repeat(table, sizes)
    first = np.zeros(count + 1, bool)
    first[(ends - sizes)[sizes > 0]] = first[count] = True
    can = rows > OUT
    one = can.sum(axis=1)[at] == 1
    tag = np.where(one, can.argmax(axis=1)[at], -1)
    before = np.where(first[:-1], size, np.concatenate([[size], tag])[:-1])
    score = np.zeros(count, np.int64)
    sure = np.flatnonzero(one & (before >= 0))
    score[sure] = trans[table[sure], before[sure], tag[sure]]
    sure = np.flatnonzero(one)
    score[sure] += rows[at[sure], tag[sure]]
    begins = np.flatnonzero(~one & (before >= 0))
    # a piece ends where a word with one tag or another sentence begins
    stops = np.flatnonzero(np.concatenate([one, [True]]) | first)
    long = stops[np.searchsorted(stops, begins, "right")] - begins
    by = np.argsort(-long, kind="stable")
    begins, long = begins[by], long[by]
    back, cur, rank = [], None, None
    for k in range(int(long[0]) if len(long) else 0):
        words = begins[: np.searchsorted(-long, -k, "left")] + k
        own = rows[at[words]]
        if k == 0:
            cur, rank = trans[table[words], before[words]] + own, np.broadcast_to(ORDER, own.shape).copy()
        else:
            n = len(words)
            found = ((cur[:n, :, None] + trans[table[words], :size]) << 4) + rank[:n, :, None]
            best = found.argmax(axis=1)
            back.append(best)
            key = (np.take_along_axis(rank[:n], best, 1) << 4) + ORDER
            rank[:n] = (key[:, None, :] < key[:, :, None]).sum(axis=2)
            cur[:n] = (np.take_along_axis(found, best[:, None], 1)[:, 0] >> 4) + own
        cur[: len(words)][own <= OUT] = OUT
    if len(long):
        after = begins + long
        last = cur.copy()
        right = np.flatnonzero(~first[after])
        last[right] += trans[table[begins[right]], :size, :][np.arange(len(right)), :, tag[after[right]]]
        to = ((last << 4) + rank).argmax(axis=1)
        score[begins] += np.take_along_axis(last, to[:, None], 1)[:, 0]
        for k in range(int(long[0]) - 1, -1, -1):
            n = np.searchsorted(-long, -k, "left")
            tag[begins[:n] + k] = to[:n]
            if k:
                to[:n] = np.take_along_axis(back[k - 1], to[:n, None], 1)[:, 0]
    sums = np.concatenate([[0], np.cumsum(score)])
    return sums[ends] - sums[ends - sizes], LETTERS[tag]


# --- counts: one pass for all folds ---------------------------------------------
def outside(counts: DataFrame, own: DataFrame, keys: list[str]) -> DataFrame:
    """(fold, *keys, n) with n > 0: for each fold ``counts`` (keys, n) less what is the fold's ``own`` (fold, keys, n).
    For tables whose size the tag set or the alphabet bounds; words are subtracted where they are looked up."""
    every = counts.withColumnRenamed("n", "all_n").withColumn("fold", F.explode(F.sequence(F.lit(0), F.lit(FOLDS - 1))))
    joined = every.join(own.withColumnRenamed("n", "own_n"), ["fold", *keys], "left")
    return joined.select("fold", *keys, (F.col("all_n") - F.coalesce("own_n", F.lit(0))).alias("n")).filter("n > 0")


def minus_fold(counts: DataFrame, keys: list[str]) -> DataFrame:
    """Counts of all other folds for each fold, by subtraction."""
    return outside(counts.groupBy(*keys).agg(F.sum("n").alias("n")), counts, keys)


def transition_counts(tagged: DataFrame) -> DataFrame:
    """(fold, prev, tag, n) from sentences with a ``tags`` array; no window, no shuffle of tokens."""
    pairs = F.arrays_zip(F.concat(F.array(F.lit(START)), F.slice("tags", 1, F.size("tags") - 1)).alias("prev"), F.col("tags").alias("tag"))
    return tagged.select("fold", F.inline(pairs)).toDF("fold", "prev", "tag").groupBy("fold", "prev", "tag").agg(F.count("*").alias("n"))


def emission_counts(tagged: DataFrame) -> DataFrame:
    return tagged.select("fold", "lang", F.inline(F.arrays_zip("words", "tags"))).toDF("fold", "lang", "word", "tag").groupBy("fold", "lang", "word", "tag").agg(F.count("*").alias("n"))


def emission_pairs(own: DataFrame) -> DataFrame:
    """Adds to (fold, lang, word, tag, n): ``total`` of the word with the tag, ``word_total``, and ``word_own`` of the word in the fold.
    One shuffle of types; what the other folds have is the difference, worked out where it is asked for."""
    by = lambda *c: W.partitionBy("lang", "word", *c)
    return own.withColumn("word_total", F.sum("n").over(by())).withColumn("word_own", F.sum("n").over(by("fold"))).withColumn("total", F.sum("n").over(by("tag")))


def emission_totals(pairs: DataFrame) -> DataFrame:
    """(fold, lang, tag, types, n): types and tokens of each tag outside the fold."""
    keys = ["lang", "tag"]
    types = pairs.select("lang", "word", "tag", "total").distinct()
    gone = pairs.filter("n = total").groupBy("fold", *keys).agg(F.count("*").alias("n"))
    n_types = outside(types.groupBy(*keys).agg(F.count("*").alias("n")), gone, keys).withColumnRenamed("n", "types")
    return n_types.join(minus_fold(pairs.groupBy("fold", *keys).agg(F.sum("n").alias("n")), keys), ["fold", *keys])


def hapax_counts(pairs: DataFrame) -> DataFrame:
    """(fold, tag, n): tags of words seen once outside the fold.

    Words seen once at all, less the fold's own; and words of the fold that are met once elsewhere.
    """
    once = pairs.filter("word_total = 1").groupBy("fold", "tag").agg(F.count("*").alias("n"))
    first = minus_fold(once, ["tag"])
    left = pairs.filter("word_total > 1 AND word_total - word_own = 1").select("fold", "lang", "word").distinct()
    here = pairs.select("fold", "lang", "word", "tag", "n")
    rest = left.join(pairs.select("lang", "word", "tag", "total").distinct(), ["lang", "word"]).join(here, ["fold", "lang", "word", "tag"], "left")
    second = rest.filter(F.col("total") - F.coalesce("n", F.lit(0)) == 1).groupBy("fold", "tag").agg(F.count("*").alias("n"))
    return first.unionByName(second).groupBy("fold", "tag").agg(F.sum("n").alias("n"))


def type_counts(pairs: DataFrame, keyed, key: str) -> DataFrame:
    """(fold, key, tag, n): word types outside the fold by what ``keyed`` makes of (.., lang, word, tag): rows with a column ``key``.
    Frequent types count once."""
    every = keyed(pairs.select("lang", "word", "tag").distinct()).groupBy(key, "tag").agg(F.count("*").alias("n"))
    gone = keyed(pairs.filter("n = total").select("fold", "lang", "word", "tag")).groupBy("fold", key, "tag").agg(F.count("*").alias("n"))
    return outside(every, gone, [key, "tag"])


def ending_counts(pairs: DataFrame) -> DataFrame:
    """(fold, ending, tag, n): word types by ending of up to ``ENDINGS`` letters."""
    ends = F.explode(F.transform(F.sequence(F.lit(1), F.least(F.lit(ENDINGS), F.length("word"))), lambda k: F.expr("word").substr(-k, k))).alias("ending")
    return type_counts(pairs, lambda t: t.select("*", ends), "ending")


def word_rules(analyses: DataFrame) -> DataFrame:
    """(lang, word, rule) of the analyser's results: the ways to take a word apart, as texts."""
    rule = F.concat("lang", F.lit(":"), "prefixes", F.lit("<"), "stem_tag", F.lit(">"), "suffixes")
    return analyses.select("lang", "word", rule.alias("rule")).distinct()


def rule_counts(pairs: DataFrame, rules: DataFrame) -> DataFrame:
    """(fold, rule, tag, n): word types that a rule makes, by tag."""
    return type_counts(pairs, lambda t: t.join(rules, ["lang", "word"]), "rule")


@dataclass
class Trained:
    """Counts of tagged sentences: pairs of word and tag by fold, models by fold, rules of words."""

    pairs: DataFrame
    rules: DataFrame
    models: dict[int, TaggerModel]


def train(tagged: DataFrame, analyses: DataFrame, keep=lambda df, name: df, least: int = 2, own: DataFrame | None = None) -> Trained:
    """From sentences (fold, lang, words, tags) and the analyses of their word types; the model of a fold is of
    all other folds. ``keep`` may write a table that is read several times; ``own`` are the emission counts of ``tagged`` where they are known."""
    pairs = keep(emission_pairs(emission_counts(tagged) if own is None else own), "pairs")
    rules = keep(word_rules(analyses), "rules")
    transitions = minus_fold(transition_counts(tagged), ["prev", "tag"])
    return Trained(pairs, rules, collect_models(transitions, emission_totals(pairs), hapax_counts(pairs), ending_counts(pairs), rule_counts(pairs, rules), least))


def collect_models(transitions: DataFrame, totals: DataFrame, hapax: DataFrame, endings: DataFrame, rules: DataFrame, least: int = 2) -> dict[int, TaggerModel]:
    """One model a fold. What is collected is bounded by the tags, the affixes and the letters; words are joined instead."""
    trans, tags, single, ends, made = (defaultdict(dict) for _ in range(5))
    for r in transitions.collect():
        trans[r.fold][r.prev, r.tag] = r.n
    for r in totals.groupBy("fold", "tag").agg(F.sum("n").alias("n")).collect():
        tags[r.fold][r.tag] = r.n
    for r in hapax.collect():
        single[r.fold][r.tag] = r.n
    for name, table, out, few in (("ending", endings, ends, least), ("rule", rules, made, 1)):
        held = table.groupBy("fold", name).agg(F.sum("n").alias("s"), F.map_from_entries(F.collect_list(F.struct("tag", "n"))).alias("m")).filter(F.col("s") >= few)
        for r in held.collect():
            out[r.fold][r[name]] = r.m
    return {f: TaggerModel(trans[f], tags[f], single[f], ends[f], made[f]) for f in trans}


def decode(sentences: DataFrame, models: dict[int, TaggerModel], how: str, nbest: int = 1, closed: dict[tuple[str, str], str] | None = None, carry: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, sent_id, fold, rank, path, score, and the columns to ``carry``): best paths of each sentence.

    ``sentences``: doc_id, sent_id, fold, lang, words, and as ``attach`` gives them ``odd``: what is known of
    those words that are not in its frequent part, which is sent to the workers. With ``closed``, tags of
    function words by (lang, word), the rule-based part rules out tags before decoding.
    """
    shared = sentences.frame.sparkSession.sparkContext.broadcast((models, sentences.head))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        models, head = shared.value
        folds = {f: i for i, f in enumerate(models)}
        trans = np.array([[*(m.trans[t] for t in TAGS), m.trans[START]] for m in models.values()], np.int64)
        cache: dict[tuple[int, str | None, str], int] = {}
        held: list[tuple[State, ...]] = []
        kinds: dict[tuple, tuple[State, ...]] = {}
        rows, done = np.empty((0, len(TAGS)), np.int64), 0

        def put(key: tuple[int, str | None, str], found: tuple) -> int:
            """Words of one fold share their states if they share counts, or rules and ending."""
            fold, lang, word = key
            seen, rules = found
            own = None if closed is None else closed.get((lang, word))
            kind = (fold, own, seen) if seen else (fold, own, rules, word[-ENDINGS:])
            if (here := kinds.get(kind)) is None:
                row = models[fold].known(dict(seen)) if seen else models[fold].unknown(word, how, rules or ())
                here = kinds[kind] = states(row if closed is None else allowed(row, own))
            at = cache[key] = len(held)
            held.append(here)
            return at

        def filled(rows: np.ndarray, done: int) -> np.ndarray:
            """Emissions of the states that came after the first ``done``."""
            new = held[done:]
            rows = rows if len(rows) >= len(held) else np.concatenate([rows, np.empty((len(held), len(TAGS)), np.int64)])
            rows[done : len(held)] = OUT
            rows[np.repeat(np.arange(done, len(held)), [len(x) for x in new]), [j for x in new for j, _, _ in x]] = [e for x in new for _, _, e in x]
            return rows

        def parts(flat: list, lists: pa.Array) -> Iterator[tuple]:
            """The elements of ``lists``, which ``flat`` holds in a row, as tuples."""
            ends = np.cumsum(lists.value_lengths().fill_null(0).to_numpy()).tolist()
            return (tuple(flat[i:j]) for i, j in zip([0, *ends], ends))

        def types(words: pa.Array, group: np.ndarray, groups: list) -> tuple[list, np.ndarray, np.ndarray]:
            """Distinct (fold, lang, word) of words by sentence group, where each stands, and which one each word is."""
            if not len(words):
                return [], np.empty(0, np.int64), np.empty(0, np.int64)
            coded = words.dictionary_encode()
            names = coded.dictionary.to_pylist()
            key = group * len(names) + coded.indices.to_numpy()
            place = np.zeros(len(groups) * len(names), np.int64)
            place[key] = 1
            present = np.flatnonzero(place)
            place[present] = np.arange(len(present))
            which = place[key]
            where = np.empty(len(present), np.int64)
            where[which] = np.arange(len(key))
            return [(*groups[k // len(names)], names[k % len(names)]) for k in present.tolist()], where, which

        for b in batches:
            if len(cache) > 200_000:
                cache.clear()
                held.clear()
                kinds.clear()
                done = 0
            codes: dict[tuple[int, str | None], int] = {}
            group = np.fromiter((codes.setdefault(x, len(codes)) for x in zip(b.column(2).to_pylist(), b.column(3).to_pylist())), np.int64, b.num_rows)
            odd = b.column(5).flatten()
            found, where, _ = types(odd.field("word"), np.repeat(group, b.column(5).value_lengths().fill_null(0).to_numpy()), list(codes))
            new = [i for i, key in enumerate(found) if key not in cache]
            told = odd.take(pa.array(where[new], pa.int64()))
            counts = told.field("seen").flatten()
            seen = parts(list(zip(counts.field("tag").to_pylist(), counts.field("n").to_pylist())), told.field("seen"))
            for i, x in zip(new, zip(seen, parts(told.field("rules").flatten().to_pylist(), told.field("rules")))):
                put(found[i], x)
            sizes = b.column(4).value_lengths().to_numpy().astype(np.int64)
            found, _, which = types(b.column(4).flatten(), np.repeat(group, sizes), list(codes))
            at = np.array([put(key, head_row(head.get(key[1:]), key[0])) if (x := cache.get(key)) is None else x for key in found], np.int64)[which]
            if nbest == 1:
                rows, done = filled(rows, done), len(held)
                scores, letters = best_of_all(rows[:done], at, sizes, np.array([folds[f] for f, _ in codes], np.int64)[group], trans)
                offsets = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
                paths = pa.StringArray.from_buffers(b.num_rows, pa.py_buffer(offsets), pa.py_buffer(letters))
                ranks, kept = pa.array(np.ones(b.num_rows, np.int32)), lambda c: c
            else:
                tables = [(trans[i, -1].tolist(), trans[i, :-1].tolist()) for i in (folds[f] for f, _ in codes)]
                split = np.split(at, np.cumsum(sizes)[:-1])
                out = [best_paths([held[i] for i in row.tolist()], *tables[g], nbest) for row, g in zip(split, group.tolist())]
                take = pa.array([i for i, x in enumerate(out) for _ in x], pa.int64())
                flat = [(k, x) for x in out for k, x in enumerate(x, 1)]
                ranks, paths, scores = pa.array([k for k, _ in flat], pa.int32()), pa.array([x[1] for _, x in flat], pa.string()), [x[0] for _, x in flat]
                kept = lambda c: c.take(take)  # noqa: B023, E731
            yield pa.RecordBatch.from_arrays(
                [kept(b.column(i)) for i in range(3)] + [ranks, paths, pa.array(scores, pa.int64())] + [kept(b.column(name)) for name in carry],
                names=["doc_id", "sent_id", "fold", "rank", "path", "score", *carry],
            )

    held = sentences.frame.select("doc_id", "sent_id", "fold", "lang", "words", "odd", *(c for c in carry if c not in ("lang", "words")))
    more = "".join(f", {c} {sentences.frame.schema[c].dataType.simpleString()}" for c in carry)
    return held.mapInArrow(run, "doc_id bigint, sent_id int, fold int, rank int, path string, score bigint" + more)


def head_row(entry: tuple | None, fold: int) -> tuple:
    """(tag counts outside the fold, rules if there are none) of an entry of the frequent part: ((tag, total), ...), {fold: ((tag, n), ...)}, rules."""
    if entry is None:
        return None, None
    totals, own, rules = entry
    mine = dict(own.get(fold, ()))
    seen = tuple((t, n - mine.get(t, 0)) for t, n in totals if n > mine.get(t, 0))
    return seen, None if seen else rules


@dataclass
class Attached:
    """Sentences with what is known of their rare words, and what is known of frequent words."""

    frame: DataFrame
    head: dict[tuple[str, str], tuple]


def attach(sentences: DataFrame, pairs: DataFrame, rules: DataFrame, learned: DataFrame | None = None) -> Attached:
    """Adds ``odd`` (word, seen, rules): for each rare word its tag counts outside the sentence's fold, and the rules of unknown words.

    The ``HEAD`` most frequent words of ``pairs`` go to the workers as a table, so only rare tokens are shuffled
    and no reducer gets all occurrences of a frequent word. Rare words are looked up by type.
    ``learned`` (lang, word, tag, n) tells of words that training lacks.
    """
    spark = sentences.sparkSession
    kept = [c for c in sentences.columns if c != "odd"]
    top = pairs.filter("word_total > 1").select("lang", "word", "word_total").distinct().orderBy(F.desc("word_total"), "lang", "word").limit(HEAD).select("lang", "word")
    if learned is not None:
        top = top.join(learned.select("lang", "word").distinct(), ["lang", "word"], "left_anti")
    top = spark.createDataFrame(top.toArrow())
    chosen = F.broadcast(top.withColumn("hit", F.lit(True)))
    by_word = rules.groupBy("lang", "word").agg(F.array_sort(F.collect_list("rule")).alias("rules"))
    per = pairs.join(chosen, ["lang", "word"]).groupBy("lang", "word").agg(F.array_sort(F.collect_set(F.struct("tag", "total"))).alias("totals"), F.collect_list(F.struct("fold", "tag", "n")).alias("own"), F.max(F.col("word_own") == F.col("word_total")).alias("alone"))
    head = {}
    for r in per.join(by_word, ["lang", "word"], "left").select("lang", "word", "totals", "own", F.when(F.col("alone"), F.col("rules")).alias("rules")).toLocalIterator():
        own: dict[int, list] = {}
        for x in r.own:
            own.setdefault(x.fold, []).append((x.tag, x.n))
        head[r.lang, r.word] = (tuple((x.tag, x.total) for x in r.totals), {f: tuple(x) for f, x in own.items()}, tuple(r.rules or ()))
    tokens = sentences.select("doc_id", "sent_id", "fold", "lang", F.explode(F.array_distinct("words")).alias("word"))
    rare = tokens.join(chosen, ["lang", "word"], "left").filter("hit IS NULL").drop("hit")
    types = rare.select("fold", "lang", "word").distinct()
    totals = pairs.select("lang", "word", "tag", "total").distinct()
    own = pairs.select("fold", "lang", "word", "tag", F.col("n").alias("own"))
    looked = types.join(totals, ["lang", "word"], "left").join(own, ["fold", "lang", "word", "tag"], "left").withColumn("n", F.col("total") - F.coalesce("own", F.lit(0)))
    counts = F.array_sort(F.collect_list(F.when(F.col("n") > 0, F.struct("tag", "n"))))
    table = looked.groupBy("fold", "lang", "word").agg(counts.alias("seen"))
    if learned is not None:
        more = learned.groupBy("lang", "word").agg(F.array_sort(F.collect_list(F.struct("tag", "n"))).alias("more"))
        table = table.join(more, ["lang", "word"], "left").withColumn("seen", F.when(F.size("seen") > 0, F.col("seen")).otherwise(F.col("more"))).drop("more")
    table = table.join(by_word, ["lang", "word"], "left")
    table = table.withColumn("rules", F.when(F.coalesce(F.size("seen"), F.lit(0)) <= 0, F.col("rules")))
    odd = rare.join(table, ["fold", "lang", "word"]).groupBy("doc_id", "sent_id", "fold", "lang").agg(F.collect_list(F.struct("word", "seen", "rules")).alias("odd"))
    keys = ["doc_id", "sent_id", "fold", "lang"]
    # arrays of texts take several times their letters in a shuffle
    texts = [f.name for f in sentences.schema if f.name in kept and f.dataType.simpleString() == "array<string>"]
    slim = sentences.select(*[F.array_join(c, MARK).alias(c) if c in texts else F.col(c) for c in kept])
    both = slim.join(odd, keys, "left")
    return Attached(both.select(*[F.split(c, MARK).alias(c) if c in texts else F.col(c) for c in kept], "odd"), head)


def closed_words(packs) -> dict[tuple[str, str], str]:
    return {(lang, w): t for lang, p in packs.items() for w, t in p.closed_class.items()}


def learn(lexicon: DataFrame, tagged: DataFrame, min_count: int = 2, min_share: float = 0.8) -> DataFrame:
    """Words of ``tagged`` (lang, word, tag) that the lexicon lacks and whose tag is steady enough: (lang, word, cat, n)."""
    counts = tagged.groupBy("lang", "word", "tag").agg(F.count("*").alias("n"))
    best = counts.groupBy("lang", "word").agg(F.sum("n").alias("total"), F.max(F.struct("n", "tag")).alias("m"))
    steady = best.filter((F.col("total") >= min_count) & (F.col("m.n") >= F.col("total") * min_share))
    return steady.join(lexicon.select("lang", "word"), ["lang", "word"], "left_anti").select("lang", "word", F.col("m.tag").alias("cat"), F.col("m.n").alias("n"))
