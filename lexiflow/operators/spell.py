"""Spelling: variants of known words, and words at one edit."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexiflow.packs.latin import ACCENTS
from lexiflow.plans import matched

#: Letters of German and what stands for them.
EXPAND = (("ä", "ae"), ("ö", "oe"), ("ü", "ue"), ("ß", "ss"))


def plain_spelling(lang: Column, word: Column) -> Column:
    """A word as it is written without the letters of its language: German expands them, others drop the accents."""
    wide = word
    for a, b in EXPAND:
        wide = F.replace(wide, F.lit(a), F.lit(b))
    return F.when(lang == "de", wide).otherwise(F.translate(word, *ACCENTS))


def variant_table(lexicon: DataFrame) -> DataFrame:
    """(lang, variant, standard, n_standards): spellings without a language's own letters back to the most frequent word of (lang, word, n)."""
    words = lexicon.withColumn("variant", plain_spelling(F.col("lang"), F.col("word"))).filter("variant != word")
    return words.groupBy("lang", "variant").agg(F.max(F.struct("n", "word")).alias("m"), F.count("*").alias("n_standards")).select("lang", "variant", F.col("m.word").alias("standard"), "n_standards")


def one_edit(words: DataFrame, lexicon: DataFrame, least: int = 4) -> DataFrame:
    """(lang, word, suggestion, candidates): the most frequent known word at one edit, for words of ``least`` letters or more.

    Both sides meet on what is left when a letter goes. A letter gone at the same place on both
    sides is a changed letter, one gone on one side only a missing or an added one.
    """
    keys = F.posexplode(F.expr("transform(sequence(0, length(word)), i -> CASE WHEN i = 0 THEN word ELSE concat(left(word, i - 1), substr(word, i + 1)) END)"))
    known = lexicon.filter(F.length("word") >= least).select("lang", F.col("word").alias("candidate"), "n", keys.alias("there", "key"))
    odd = words.filter(F.length("word") >= least).select("lang", "word", keys.alias("here", "key"))
    near = matched(odd, known, ["lang", "key"]).filter("here = there OR here = 0 OR there = 0").select("lang", "word", "candidate", "n").distinct()
    return near.groupBy("lang", "word").agg(F.max(F.struct("n", "candidate")).alias("m"), F.count("*").alias("candidates")).select("lang", "word", F.col("m.candidate").alias("suggestion"), "candidates")


def check(words: DataFrame, lexicon: DataFrame, max_edit: int = 0) -> DataFrame:
    """(lang, word, ok, suggestion, reason) of distinct (lang, word): known; a variant of a known word; with
    ``max_edit`` 1 a known word at one edit; else no suggestion. ``lexicon`` has (lang, word, n)."""
    known = words.join(lexicon.select("lang", "word", F.lit(True).alias("ok")), ["lang", "word"], "left")
    found = known.join(variant_table(lexicon).select("lang", F.col("variant").alias("word"), "standard"), ["lang", "word"], "left")
    near = F.lit(None).cast("string")
    if max_edit:
        odd = found.filter("ok IS NULL AND standard IS NULL").select("lang", "word")
        found = found.join(one_edit(odd, lexicon).select("lang", "word", F.col("suggestion").alias("near")), ["lang", "word"], "left")
        near = F.col("near")
    ok = F.coalesce("ok", F.lit(False))
    reason = F.when(ok, "known").when(F.col("standard").isNotNull(), "variant").when(near.isNotNull(), "edit").otherwise("unknown")
    return found.select("lang", "word", ok.alias("ok"), F.when(~ok, F.coalesce("standard", near)).alias("suggestion"), reason.alias("reason"))
