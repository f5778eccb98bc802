"""The tagger over batches of sentences, against the tagger that joins words to sentences."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from lexiflow.catalog import base, tagging
from lexiflow.operators import batches, morph, tagger
from lexiflow.packs import LATIN
from lexiflow.plans.staging import written


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    """Documents with texts that are null, empty, without sentence ends, of no language, of letters whose lower case depends on neighbours or lies beyond the basic plane."""
    rows = [(i, ("en", "de", "fr", "es")[i % 4], f"the walking of word{chr(97 + i % 7)} re{chr(97 + i % 5)}ing. und der {'la ' * (i % 3)}liebelich!? x\nNichts{chr(97 + i % 11)} ist makeable") for i in range(80)]
    rows += [(100, "en", None), (101, "en", ""), (102, "de", "..!"), (103, "fr", "ΑΣ.ΑΣ Σ\0ΑΣ 𐐀𐐨𝒜 ½a2b_c Ⅷ İz é"), (104, "xx", "The of And. walking"), (105, "en", "the " * 3000), (106, "en", ".a..b!\n\nc?")]
    sf = str(tmp_path_factory.mktemp("odd"))
    spark.createDataFrame(rows, "doc_id bigint, lang string, text string").repartition(3).write.parquet(f"{sf}/documents.parquet")
    return sf


def test_words_tags_and_sentences_are_those_of_the_sentence_tagger(spark, odd):
    got = {}
    for r in base.tagged_batches(spark, odd).collect():
        n = {c: batches.unsqueezed(r[c], k).tolist() for c, k in (("sent_id", np.int32), ("size", np.int32), ("fold", np.uint8), ("at", np.int32), ("tag", np.uint8))}
        assert batches.unsqueezed(r.names).decode().split(batches.WORDS) == [x.word for x in r.types]
        at = 0
        for doc, sent, size, fold in zip(r.doc_id, n["sent_id"], n["size"], n["fold"]):
            words = [r.types[k] for k in n["at"][at : at + size]]
            got[doc, sent] = words[0].lang, fold, [w.word for w in words], [tagger.TAGS[t] for t in n["tag"][at : at + size]]
            at += size
    want = {(r.doc_id, r.sent_id): (r.lang, r.fold, r.words, r.tags) for r in base.tagged_sentences(spark, odd).collect()}
    assert got == want and len(want) > 200


def test_rules_are_those_of_the_analyses(spark, sf):
    lex = written(base.lexicon(spark, sf, 1), "lexicon")
    for depth in (1, 2):
        found = morph.analyse_table(lex.select("lang", "word"), lex.filter("n >= 50"), morph.affix_table(spark, LATIN), morph.longest(LATIN), depth, "chain", 3)
        assert sorted(tagger.word_rules(found).collect()) == sorted(morph.word_rules(lex, lex.filter("n >= 50"), LATIN, depth, 3).collect())


@pytest.mark.parametrize("head", [0, 5, 20_000])
def test_paths_and_models_are_those_of_joined_words(spark, odd, monkeypatch, head):
    """With words of many batches, sentences decoded a few at a time, and however many words go by broadcast."""
    monkeypatch.setattr(batches, "BYTES", 300)
    monkeypatch.setattr(batches, "AT_ONCE", 40)
    monkeypatch.setattr(tagger, "HEAD", max(head, 1))
    one, other = tagging.Batches(spark, odd), tagging.Run(spark, odd)
    assert one.batches.count() > 5
    for f, model in other.model.models.items():
        assert all(getattr(model, x) == getattr(one.models[f], x) for x in ("trans", "tags", "guess", "endings", "rules"))
    for how in ("morph", "prior"):
        want = sorted(other.decode(how).select("doc_id", "sent_id", "fold", "path", "score").collect())
        assert sorted(one.paths(how).collect()) == want and want
        counts = sorted(map(tuple, other.judged(how).groupBy("fold", "tag", "guess").agg(F.count("*")).collect()))
        assert sorted(map(tuple, one.judged(how).groupBy("fold", "tag", "guess").agg(F.sum("n")).collect())) == counts


def test_words_of_no_language_have_no_path(spark, odd, tmp_path):
    """As in the SQL, where no language joins to itself."""
    docs = spark.read.parquet(f"{odd}/documents.parquet").withColumn("lang", F.when(F.col("doc_id") % 10 != 3, F.col("lang"))).filter("doc_id < 100")
    docs.coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    for name in ("cv_accuracy", "cv_accuracy_baseline"):
        got = tagging.QUERIES[name](spark, str(tmp_path)).select("fold", "tokens", "right").collect()
        assert sorted(map(tuple, got)) == sorted(con.sql(tagging.ORACLES[name]).select("fold", "tokens", '"right"').fetchall())


@pytest.mark.parametrize("name", ["cv_gain", "cv_accuracy", "known_unknown_accuracy", "cv_accuracy_baseline", "morph_viterbi"])
def test_tokens_are_not_shuffled(spark, sf, monkeypatch, name):
    monkeypatch.setattr(tagger, "attach", None)
    plan = tagging.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Generate" not in plan and plan.count("mapInArrow") + plan.count("MapInArrow") >= 2
