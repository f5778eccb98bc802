"""Joins, memory and speed where a plan could outgrow its machine."""

import pytest

from lexiflow import plans
from lexiflow.catalog import all_queries
from lexiflow.operators import segment, spell, tagger

QUERIES = all_queries()[0]


def sent(df) -> list[str]:
    """Lines of the plan that stand below a broadcast and take rows apart."""
    out, depth = [], None
    for line in df._jdf.queryExecution().executedPlan().toString().splitlines():
        at = len(line) - len(line.lstrip(" :+-"))
        if depth is not None and at <= depth:
            depth = None
        if "BroadcastExchange" in line:
            depth = at
        elif depth is not None and "Generate" in line:
            out.append(line)
    return out


@pytest.fixture(scope="module")
def lexicon(spark, tmp_path_factory):
    """Rare and frequent words in one file, so small that the planner takes either side for small."""
    path = f"file://{tmp_path_factory.mktemp('lexicon')}/lexicon"
    rows = [("en", f"{a}{b}{c}", n) for a in ("lamp", "post", "sun") for b in ("light", "card") for c, n in (("", 90), ("er", 1), ("set", 2))] + [("en", w, 80) for w in ("lamp", "post", "sun", "light", "card", "set")]
    spark.createDataFrame(rows, "lang string, word string, n bigint").coalesce(1).write.parquet(path)
    return spark.read.parquet(path)


def test_pieces_of_words_are_not_broadcast(lexicon, monkeypatch):
    words, known = lexicon.filter("n < 50").select("lang", "word"), lexicon.filter("n >= 50")
    counted = segment.known_pieces(words, known, 2).groupBy("lang").count()
    assert not sent(counted)
    want = segment.known_pieces(words, known, 2).collect()
    monkeypatch.setattr(plans, "BROADCAST_BYTES", 0)
    shuffled = segment.known_pieces(words, known, 2)
    assert "BroadcastHashJoin" not in shuffled._jdf.queryExecution().executedPlan().toString()
    assert want and sorted(shuffled.collect()) == sorted(want)


def test_keys_of_rare_words_are_not_broadcast(lexicon, monkeypatch):
    monkeypatch.setattr(plans, "BROADCAST_BYTES", 0)
    near = spell.one_edit(lexicon.filter("n < 50"), lexicon.filter("n >= 50"))
    assert not sent(near)
    shuffled = near.collect()
    monkeypatch.setattr(plans, "BROADCAST_BYTES", 64 << 20)
    assert sorted(spell.one_edit(lexicon.filter("n < 50"), lexicon.filter("n >= 50")).collect()) == sorted(shuffled)


def test_only_tags_that_a_word_can_have_are_walked():
    trans = {t: [-5] * len(tagger.TAGS) for t in (tagger.START, *tagger.TAGS)}
    one = [tagger.NEVER] * len(tagger.TAGS)
    one[2] = -1
    assert tagger.states(one) == ((2, "c", -1),) and len(tagger.states([tagger.NEVER] * len(tagger.TAGS))) == len(tagger.TAGS)
    assert tagger.viterbi([one] * 3, trans, 2) == [(-18, "ccc")] and tagger.viterbi([one] * 3, trans) == [(-18, "ccc")]


def test_paths_do_not_depend_on_which_words_are_sent(spark, sf, monkeypatch):
    from lexiflow.catalog import tagging

    run = tagging.Run(spark, sf)
    every = {r for r in run.decode("morph").collect()}
    monkeypatch.setattr(tagger, "HEAD", 5)
    assert {r for r in run.decode("morph").collect()} == every and every


def test_all_sentences_at_once_equal_one_by_one():
    """Ties, words with one tag, words with none, long runs of unsure words and empty sentences, against the walk of one sentence."""
    import random

    import numpy as np

    rng, size = random.Random(3), len(tagger.TAGS)
    trans = [[[-rng.choice((1, 1, 2, 5)) for _ in range(size)] for _ in range(size + 1)] for _ in range(2)]
    rows = [[e if rng.random() < few else tagger.NEVER for e in (-rng.choice((1, 2, 2, 3)) for _ in range(size))] for few in (0, 0.1, 0.1, 0.2, 0.5, 1) for _ in range(6)]
    held = [tagger.states(r) for r in rows]
    table = np.full((len(rows), size), tagger.OUT, np.int64)
    for i, found in enumerate(held):
        for j, _, e in found:
            table[i, j] = e
    sentences = [[rng.randrange(len(rows)) for _ in range(rng.choice((0, 1, 2, 3, 8, 40)))] for _ in range(300)]
    which = [rng.randrange(2) for _ in sentences]
    scores, letters = tagger.best_of_all(table, np.array([x for s in sentences for x in s], np.int64), np.array([len(s) for s in sentences]), np.array(which), np.array(trans, np.int64))
    text = letters.tobytes().decode()
    for s, w, score in zip(sentences, which, scores.tolist()):
        path, text = text[: len(s)], text[len(s) :]
        assert (score, path) == (tagger.best_paths([held[x] for x in s], trans[w][-1], trans[w][:-1])[0] if s else (0, ""))
    assert not text


def test_chain_shuffles_tokens_once(spark, sf, monkeypatch):
    """Words and joined forms reach the tokens by broadcast, so only the order within a text takes a shuffle; without broadcasts the texts are equal."""
    from pyspark.sql import functions as F

    from lexiflow.catalog import chain as catalog
    from lexiflow.operators import chain
    from lexiflow.packs import LATIN

    texts = catalog.sources(spark, sf).filter("src != 'pages'").filter(F.crc32(F.col("key").cast("binary")) % 4 == 0)
    lexicon = catalog.lexicon_of(spark, sf)
    out = chain.correct(texts, lexicon, LATIN, ["key"])
    before = out._jdf.queryExecution().executedPlan().toString()
    dealt = [line for line in before.splitlines() if "Exchange hashpartitioning" in line]
    assert len(dealt) == 1 and "hashpartitioning(key" in dealt[0]
    want = sorted(out.collect())
    monkeypatch.setattr("lexiflow.operators.chain.choose", lambda df, *a: plans.choose(df, *a, limit=0))
    assert sorted(chain.correct(texts, lexicon, LATIN, ["key"]).collect()) == want and want
