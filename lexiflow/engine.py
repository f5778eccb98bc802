"""One door to the services: tokenise, standardise, analyse, tag, learn, check spelling."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexiflow.functions import text as X
from lexiflow.operators import chain, fsa, morph, segment, spell, tagger
from lexiflow.operators.tokenise import DEPTHS, Tokeniser, standard_text
from lexiflow.packs import LATIN, TL, LanguagePack
from lexiflow.plans.staging import written

TOKEN = "array<struct<surface:string,std:string,tag:string,join_left:string,alternatives:array<string>>>"


class Engine:
    """Services over DataFrames; each can be used alone, at a chosen depth."""

    def __init__(self, spark: SparkSession, packs: dict[str, LanguagePack] | None = None):
        self.spark = spark
        self.packs = packs or {**LATIN, "tl": TL}

    def prepare(self, df: DataFrame, text_col: str = "text", lang_col: str = "lang", depth: str = "full") -> DataFrame:
        """Adds ``tokens`` and ``standard``; rows of languages without a pack get the plain split only."""
        packs, services = self.packs, DEPTHS[depth]

        @F.arrow_udf(f"struct<tokens:{TOKEN},standard:string>")
        def run(texts: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
            made: dict[str, Tokeniser] = {}
            kind = pa.struct([("tokens", pa.list_(pa.struct([("surface", pa.string()), ("std", pa.string()), ("tag", pa.string()), ("join_left", pa.string()), ("alternatives", pa.list_(pa.string()))]))), ("standard", pa.string())])
            for text, lang in texts:
                out = []
                for t, code in zip(text.to_pylist(), lang.to_pylist()):
                    if t is None:
                        out.append(None)
                        continue
                    if code not in made:
                        made[code] = Tokeniser(packs.get(code) or LanguagePack(code or ""), services if code in packs else DEPTHS["split"])
                    found = made[code].tokens(t)
                    out.append({"tokens": [{"surface": x.surface, "std": x.std, "tag": x.tag, "join_left": x.join_left, "alternatives": list(x.alternatives)} for x in found], "standard": standard_text(found)})
                yield pa.array(out, kind)

        return df.withColumn("__p", run(F.col(text_col), F.col(lang_col))).withColumns({"tokens": F.col("__p.tokens"), "standard": F.col("__p.standard")}).drop("__p")

    def standardise(self, df: DataFrame, text_col: str = "text") -> DataFrame:
        """Row-local standard spacing, all in built-in expressions."""
        return df.withColumn("standard", X.space_punct(F.col(text_col)))

    def morph(self, words: DataFrame, lexicon: DataFrame, mode: str = "chain", depth: int = 3) -> DataFrame:
        return morph.analyse_table(words, lexicon, morph.affix_table(self.spark, self.packs), morph.longest(self.packs), depth, mode)

    def correct(self, texts: DataFrame, lexicon: chain.Lexicon, keys: list[str]) -> DataFrame:
        """The whole chain over a corpus (keys, lang, text) with a lexicon from tables: (keys, standard, n_tokens)."""
        return chain.correct(texts, lexicon, {k: p for k, p in self.packs.items() if p.latin}, keys)

    def recognise(self, tokens: DataFrame, lexicon: chain.Lexicon) -> DataFrame:
        """Adds how, tag and std to tokens (lang, word, ...)."""
        return chain.recognise(tokens, lexicon, {k: p for k, p in self.packs.items() if p.latin})

    def spell(self, words: DataFrame, lexicon: DataFrame, max_edit: int = 0) -> DataFrame:
        """(lang, word, ok, suggestion, reason) of distinct words."""
        return spell.check(words, lexicon, max_edit)

    def evaluate(self, gold: DataFrame, output: DataFrame, keys: list[str]) -> DataFrame:
        """One row: wanted, returned, right, precision, recall, f1 of ``output`` against ``gold`` on ``keys``."""
        both = gold.select(*keys).distinct().withColumn("g", F.lit(1)).join(output.select(*keys).distinct().withColumn("f", F.lit(1)), keys, "full")
        n = both.agg(F.count("g").alias("wanted"), F.count("f").alias("returned"), F.count_if(F.col("g").isNotNull() & F.col("f").isNotNull()).alias("right"))
        share = lambda a, b: F.try_divide(a, b)
        return n.select("*", share(F.col("right"), F.col("returned")).alias("precision"), share(F.col("right"), F.col("wanted")).alias("recall"), share(2 * F.col("right"), F.col("returned") + F.col("wanted")).alias("f1"))

    def train_tagger(self, tagged: DataFrame, lexicon: DataFrame, depth: int = 2) -> tagger.Trained:
        """From sentences with fold, lang, words, tags; rules are estimated from analyses over ``lexicon`` (lang, word, cat)."""
        types = tagged.select("lang", F.explode("words").alias("word")).distinct()
        return tagger.train(tagged, self.morph(types, lexicon, depth=depth), written)

    def tag(self, sentences: DataFrame, model: tagger.Trained, how: str = "morph", nbest: int = 1) -> DataFrame:
        """Best paths of sentences (doc_id, sent_id, fold, lang, words); the hybrid has the rule-based part too."""
        closed = tagger.closed_words(self.packs) if how == "morph" else None
        return tagger.decode(tagger.attach(sentences, model.pairs, model.rules), model.models, how, nbest, closed)

    def learn(self, lexicon: DataFrame, tagged: DataFrame, min_count: int = 2, min_share: float = 0.8) -> DataFrame:
        return tagger.learn(lexicon, tagged, min_count, min_share)


def register_sql(spark: SparkSession, packs: dict[str, LanguagePack] | None = None) -> None:
    """SQL functions: ``fold_key(text)``, ``standardise(text)``, ``f1_score(hits, returned, wanted)``, ``affix_lengths(lang, word, side)``, and the table functions
    ``analyses(lang, word)`` and ``readings(lang, word)`` for LATERAL use."""
    from pyspark.sql.functions import udtf

    packs = packs or {**LATIN, "tl": TL}
    accents = __import__("lexiflow.packs.latin", fromlist=["ACCENTS"]).ACCENTS
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION fold_key(t STRING) RETURNS STRING RETURN replace(translate(lower(t), '{accents[0]}', '{accents[1]}'), 'ß', 'ss')")
    body = "t"
    for pattern, to in X.SPACING:
        body = f"regexp_replace({body}, r'{pattern}', '{to}')"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION standardise(t STRING) RETURNS STRING RETURN {body}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION f1_score(hits BIGINT, returned BIGINT, wanted BIGINT) RETURNS DOUBLE RETURN try_divide(2 * hits, returned + wanted)")
    walks = {(lang, side): fsa.of_pack(p, side) for lang, p in packs.items() for side in ("prefix", "suffix")}

    @F.arrow_udf("array<int>")
    def affix_lengths(langs: pa.Array, words: pa.Array, sides: pa.Array) -> pa.Array:
        """Lengths of the affixes that a word begins (prefix) or ends with (suffix), by walking the automaton."""
        out = []
        for lang, word, side in zip(langs.to_pylist(), words.to_pylist(), sides.to_pylist()):
            walk = walks.get((lang, side))
            out.append(walk.walk(word if side == "prefix" else word[::-1]) if walk and word else [])
        return pa.array(out, pa.list_(pa.int32()))

    spark.udf.register("affix_lengths", affix_lengths)

    @udtf(returnType="stem string, prefixes string, suffixes string, rank int")
    class Analyses:
        def eval(self, lang: str, word: str):
            if lang in packs and word:
                for k, a in enumerate(morph.Analyser(packs[lang]).analyse(word), 1):
                    yield a.stem, "+".join(a.prefixes), "+".join(a.suffixes), k

    @udtf(returnType="reading string, rank int")
    class Readings:
        def eval(self, lang: str, word: str):
            if lang in packs and word:
                pack = packs[lang]
                found, _ = segment.readings(word, pack.lexicon.__contains__, pack.cut_letters, 1, 1000)
                for k, r in enumerate(segment.rank(found), 1):
                    yield " ".join(r), k

    spark.udtf.register("analyses", Analyses)
    spark.udtf.register("readings", Readings)
