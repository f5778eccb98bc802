"""The tokeniser's chain over large corpora: distinct words are recognised once, texts are put together again.

Row-local steps (code points, spacing, runs) are built-in expressions. Every distinct
word is then looked up in order: form, function word, lexicon, single letter, light
ending, spelling variant, stem, parts of a glued word. What is found goes back to the
tokens, parts written apart are joined, and the tokens become texts again.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from lexiflow.functions import text as X
from lexiflow.operators import morph, segment, spell
from lexiflow.packs.schemas import ContextRule, LanguagePack
from lexiflow.plans import attach, choose
from lexiflow.plans.staging import written

#: Ways in which a word is recognised, in the order in which they are tried.
WAYS = ("form", "closed", "lexicon", "abbreviation", "light", "variant", "stem", "segment", "unknown")


@dataclass(frozen=True)
class Lexicon:
    """(lang, word, n, cat) of all types, and how frequent a word must be to count as known, as a stem, as a part."""

    table: DataFrame
    known: int = 5
    stem: int = 50
    part: int = 50

    def least(self, n: int) -> DataFrame:
        return self.table.filter(F.col("n") >= n)


def clean(text: Column, pack: LanguagePack) -> Column:
    """The row-local steps: one code point a letter, standard spacing, runs apart."""
    return X.separate_runs(X.space_punct(X.unify_chars(text, pack)))


def tokens(texts: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, lang, pos, word) of (keys, lang, text): lower-cased tokens, runs detached."""
    return texts.select(*keys, "lang", F.posexplode(X.runs(F.lower("text"))).alias("pos", "word"))


def dictionary(types: DataFrame, lexicon: Lexicon, packs: dict[str, LanguagePack], least: int = 3, part: int = 2, depth: int = 2) -> DataFrame:
    """(lang, word, how, tag, std) of distinct (lang, word). Only words that no earlier step knows reach a later one."""
    spark = types.sparkSession
    form = X.token_class(F.col("word"))
    types = types.select("lang", "word", form.alias("form"))
    closed = spark.createDataFrame([(lang, w, t) for lang, p in packs.items() for w, t in p.closed_class.items()], "lang string, word string, closed string")
    first = types.join(F.broadcast(closed), ["lang", "word"], "left").join(lexicon.least(lexicon.known).select("lang", "word", "cat"), ["lang", "word"], "left")
    how = F.when(~F.col("form").isin("word", "abbreviation"), "form").when(F.col("closed").isNotNull(), "closed").when(F.col("cat").isNotNull(), "lexicon").when(F.col("form") == "abbreviation", "abbreviation")
    tag = F.when(~F.col("form").isin("word", "abbreviation"), F.col("form")).otherwise(F.coalesce("closed", "cat", F.when(F.col("form") == "abbreviation", "abbreviation")))
    first = written(first.select("lang", "word", how.alias("how"), tag.alias("tag")), "recognised")
    done = first.filter("how IS NOT NULL").select("lang", "word", "how", "tag", F.col("word").alias("std"))
    rest = first.filter("how IS NULL").select("lang", "word")

    def step(rest: DataFrame, found: DataFrame, name: str) -> tuple[DataFrame, DataFrame]:
        """Rows of ``found`` (lang, word, tag, std) as known by ``name``, and the words that are left."""
        both = written(rest.join(found, ["lang", "word"], "left"), name)
        return both.filter("std IS NOT NULL").select("lang", "word", F.lit(name).alias("how"), "tag", "std"), both.filter("std IS NULL").select("lang", "word")

    light = morph.affix_table(spark, packs).filter("light AND side = 'suffix'")
    endings = morph.analyse_table(rest, lexicon.least(lexicon.known), light, morph.longest(packs), 1, "unchecked", 1)
    one = endings.groupBy("lang", "word").agg(F.min(F.struct("stem", "tag")).alias("m")).select("lang", "word", F.col("m.tag").alias("tag"), F.col("word").alias("std"))
    some, rest = step(rest, one, "light")
    out = done.unionByName(some)
    variants = spell.variant_table(lexicon.least(lexicon.known)).select("lang", F.col("variant").alias("word"), F.lit("variant").alias("tag"), F.col("standard").alias("std"))
    some, rest = step(rest, variants, "variant")
    out = out.unionByName(some)
    found = morph.analyse_table(rest, lexicon.least(lexicon.stem), morph.affix_table(spark, packs), morph.longest(packs), depth, "chain", least)
    best = morph.best_stem(found, lexicon.table).select("lang", "word", "tag", F.col("word").alias("std"))
    some, rest = step(rest, best, "stem")
    out = out.unionByName(some)
    split = segment.segment_words(rest, lexicon.least(lexicon.part), part).filter("n_readings > 0").select("lang", "word", F.lit("parts").alias("tag"), F.col("best").alias("std"))
    some, rest = step(rest, split, "segment")
    return out.unionByName(some).unionByName(rest.select("lang", "word", F.lit("unknown").alias("how"), F.lit("unknown").alias("tag"), F.col("word").alias("std")))


def split(texts: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, lang, words) of (keys, lang, text): lower-cased tokens, runs detached, as an array."""
    return texts.select(*keys, "lang", X.runs(F.lower("text")).alias("words"))


def paired(held: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, lang, pos, word, next) of (keys, lang, words): words, each with the one that follows."""
    both = F.arrays_zip(F.col("words").alias("word"), F.slice("words", 2, F.greatest(F.size("words"), F.lit(0))).alias("next"))
    return held.select(*keys, "lang", F.posexplode(both).alias("pos", "t")).select(*keys, "lang", "pos", "t.word", "t.next")


def recognise(toks: DataFrame, lexicon: Lexicon, packs: dict[str, LanguagePack], types: DataFrame | None = None) -> DataFrame:
    """Adds how, tag, std to tokens (lang, word, ...): types (lang, word, n), counted here if not given, are looked up once and attached by measured size."""
    types = written(toks.groupBy("lang", "word").agg(F.count("*").alias("n")) if types is None else types, "types")
    found = written(dictionary(types.select("lang", "word"), lexicon, packs).join(types, ["lang", "word"]), "dictionary")
    return attach(toks, found, ["lang", "word"], choose(found)).drop("n")


def listed(toks: DataFrame, lexicon: Lexicon) -> DataFrame:
    """``next`` gives way to ``listed``: whether the lexicon has the word and the next one as one. A lexicon, or else the part of it
    that is asked for, meets the tokens by broadcast if its measured size allows, so that they are not shuffled for it."""
    known = lexicon.least(lexicon.known).select("lang", F.col("word").alias("whole"))
    toks = toks.withColumn("whole", F.concat("word", "next")).drop("next")
    if choose(known, "whole").how != "broadcast":
        known = written(toks.filter("whole IS NOT NULL").select("lang", "whole").distinct().join(known, ["lang", "whole"]), "wholes")
    hit = known.withColumn("listed", F.lit(True))
    both = toks.join(F.broadcast(hit) if choose(known, "whole").how == "broadcast" else hit, ["lang", "whole"], "left")
    return both.withColumn("listed", F.coalesce("listed", F.lit(False))).drop("whole")


def join_apart(toks: DataFrame, lexicon: Lexicon, keys: list[str]) -> DataFrame:
    """(keys, pos, std, joined) of recognised tokens: two neighbours of which one is no known word become one where the
    lexicon has their joined form. Of runs of such neighbours the first, third, ... join, so none joins twice.
    Tokens are shuffled once if they come with ``listed``."""
    order = W.partitionBy(*keys).orderBy("pos")
    if "listed" not in toks.columns:
        toks = listed(toks.withColumn("next", F.lead("word").over(order)), lexicon)
    # only what the windows need, a standard form only where it is another
    slim = toks.select(*keys, "pos", "word", F.when(F.col("std") != F.col("word"), F.col("std")).alias("std"), "listed", (~F.col("how").isin("closed", "lexicon")).alias("odd"), (F.col("how") != "form").alias("plain"))
    near = slim.withColumns({"next": F.lead("word").over(order), "odd_next": F.lead("odd").over(order), "plain_next": F.lead("plain").over(order)})
    hit = near.withColumn("hit", F.coalesce(F.col("listed") & F.col("plain") & F.col("plain_next") & (F.col("odd") | F.col("odd_next")), F.lit(False)))
    run = F.sum(F.when(F.col("hit"), 0).otherwise(1)).over(order)
    place = F.row_number().over(W.partitionBy(*keys, "run").orderBy("pos"))
    marked = hit.withColumn("run", run).withColumn("place", place)
    # a token that is no hit opens each run but the first of a text
    opened = F.max(F.when(F.col("hit"), 0).otherwise(1)).over(W.partitionBy(*keys, "run"))
    marked = marked.withColumn("joins", F.col("hit") & ((F.col("place") - opened) % 2 == 1))
    after = marked.withColumn("gone", F.coalesce(F.lag("joins").over(order), F.lit(False)))
    return after.filter("NOT gone").select(*keys, "pos", F.when(F.col("joins"), F.concat("word", "next")).otherwise(F.coalesce("std", "word")).alias("std"), F.col("joins").alias("joined"))


def render(toks: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, standard, n_tokens): tokens (keys, pos, std) as one text in the standard spacing."""
    held = toks.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("pos", "std"))).alias("t"))
    return held.select(*keys, X.space_punct(F.array_join(F.col("t.std"), " ")).alias("standard"), F.size("t").cast("long").alias("n_tokens"))


def correct(texts: DataFrame, lexicon: Lexicon, packs: dict[str, LanguagePack], keys: list[str]) -> DataFrame:
    """(keys, standard, n_tokens) of (keys, lang, text): the whole chain."""
    pack = next(iter(packs.values()))
    cleaned = texts.withColumn("text", clean(F.lower("text"), pack))
    # written: texts are cleaned and split once, not once a step or, inside a function over their words, once a word
    held = written(split(cleaned, keys), "words")
    toks = paired(held, keys)
    types = held.select("lang", F.explode("words").alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n"))
    return render(join_apart(recognise(listed(toks, lexicon), lexicon, packs, types), lexicon, keys), keys)


# --- contextual rules ------------------------------------------------------------------
def rule_sql(rules: tuple[ContextRule, ...], default: str, dialect: str = "spark") -> str:
    """The rules of a particle, in order, as one CASE over prev, prev_tag, next, next_tag (null at an edge)."""
    ends, starts = ("endswith", "startswith") if dialect == "spark" else ("ends_with", "starts_with")
    arms = []
    for r in rules:
        tests = []
        if r.prev_tag:
            tests.append(f"coalesce(prev_tag, '') = '{r.prev_tag}'")
        if r.next_tag:
            tests.append(f"coalesce(next_tag, '') = '{r.next_tag}'")
        if r.prev_end:
            inner = f"{ends}(coalesce(prev, ''), '{r.prev_end.lstrip('!')}')"
            tests.append(f"NOT {inner}" if r.prev_end[0] == "!" else inner)
        if r.next_word:
            inner = f"coalesce(next, '') = '{r.next_word.lstrip('!')}'"
            tests.append(f"NOT ({inner})" if r.next_word[0] == "!" else inner)
        if r.either_word:
            tests.append(f"(coalesce(prev, '') = '{r.either_word}' OR coalesce(next, '') = '{r.either_word}')")
        tests += [f"NOT {starts}(coalesce(next, ''), '{s}')" for s in r.next_not_start]
        arms.append(f"WHEN word = '{r.word}'{''.join(' AND ' + t for t in tests)} THEN '{r.tag}'")
    return f"CASE {' '.join(arms)} ELSE '{default}' END"
