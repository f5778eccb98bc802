"""Streams against their batch twins, sources and sinks, plan rewrites, engine, SQL functions, plans."""

import math
import random

import pytest
from pyspark.sql import functions as F

from lexiflow import sources, streaming
from lexiflow.catalog import base, corpus, lexical, tagging
from lexiflow.engine import Engine, register_sql
from lexiflow.functions import text
from lexiflow.operators import segment, tagger
from lexiflow.packs import TL
from lexiflow.packs.latin import LETTER, TAGS
from lexiflow.plans import Choice, attach, by_type, choose, once_per_text


def rows(df, *cols):
    return sorted(map(tuple, df.select(*cols).collect()), key=repr)


@pytest.fixture(scope="module")
def folder(spark, sf, tmp_path_factory):
    path = tmp_path_factory.mktemp("stream")
    for name in ("documents", "events"):
        df = sources.load(spark, sf, name)
        df.repartitionByRange(4, df.columns[0]).write.parquet(f"file://{path}/{name}")
    return path


def stream(spark, folder, name):
    path = f"file://{folder}/{name}"
    return streaming.read_stream(spark, path, spark.read.parquet(path).schema)


@pytest.mark.parametrize("name,cols", [("tumbling", ("hour", "event_type", "n", "total")), ("sliding", ("start", "n")), ("sessions", ("user_id", "start", "n"))])
def test_windows_equal_batch(spark, sf, folder, tmp_path, name, cols):
    op = getattr(streaming, name)
    live = streaming.run_once(op(streaming.timed(stream(spark, folder, "events"), "100 days")), f"live_{name}", f"file://{tmp_path}/c", "complete" if name != "sessions" else "complete")
    assert rows(live, *cols) == rows(op(corpus.events(spark, sf)), *cols)


def test_stateless_and_dedup_and_lookup(spark, sf, folder, tmp_path):
    docs = sources.load(spark, sf, "documents")
    live = streaming.run_once(streaming.standardise(stream(spark, folder, "documents")), "live_std", f"file://{tmp_path}/a")
    assert rows(live, "doc_id", "text") == rows(streaming.standardise(docs), "doc_id", "text")
    once = streaming.run_once(streaming.dedup(stream(spark, folder, "documents")), "live_dedup", f"file://{tmp_path}/b")
    assert once.count() == docs.select("text").distinct().count()
    lex = base.lexicon(spark, sf)
    hit = streaming.run_once(streaming.lookup(stream(spark, folder, "documents"), lex), "live_hit", f"file://{tmp_path}/c")
    assert hit.groupBy("cat").count().count() == streaming.lookup(docs, lex).groupBy("cat").count().count()


def test_interval_join_equals_batch(spark, sf, folder, tmp_path):
    e = streaming.timed(stream(spark, folder, "events"), "100 days")
    clicks, buys = e.filter("event_type = 'click'"), streaming.timed(stream(spark, folder, "events"), "100 days").filter("event_type = 'purchase'")
    live = streaming.run_once(streaming.clicks_to_purchases(clicks, buys), "live_join", f"file://{tmp_path}/c")
    assert rows(live, "click", "purchase") == rows(corpus.interval_click_purchase(spark, sf), "click", "purchase")


def test_late_rows_are_counted(spark, tmp_path):
    src = f"file://{tmp_path}/in"
    for k, hours in enumerate(([50], [51], [1, 2, 60])):  # rows are late by the watermark that the batch before began with
        made = [(10 * k + i, f"2024-01-0{1 + h // 24} {h % 24:02d}:00:00", 1, "click", 1.0) for i, h in enumerate(hours)]
        df = spark.createDataFrame(made, "event_id bigint, ts string, user_id bigint, event_type string, value double").withColumn("ts", F.to_timestamp("ts"))
        df.coalesce(1).write.mode("append").parquet(src)
        if k == 0:
            schema = spark.read.parquet(src).schema
    live = streaming.tumbling(streaming.timed(streaming.read_stream(spark, src, schema, files=1), "10 minutes"))
    q = live.writeStream.format("memory").queryName("live_late").outputMode("append").option("checkpointLocation", f"file://{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    assert streaming.dropped_rows(q) == 2


def test_restart_goes_on(spark, tmp_path):
    src = f"file://{tmp_path}/in"
    spark.createDataFrame([(1, "a b")], "doc_id bigint, text string").withColumn("lang", F.lit("en")).write.parquet(src)
    schema = spark.read.parquet(src).schema
    out = f"file://{tmp_path}/out"

    def go():
        q = streaming.standardise(streaming.read_stream(spark, src, schema)).writeStream.format("parquet").option("checkpointLocation", f"file://{tmp_path}/c").trigger(availableNow=True).start(out)
        q.awaitTermination()

    go()
    spark.createDataFrame([(2, "c d")], "doc_id bigint, text string").withColumn("lang", F.lit("en")).write.mode("append").parquet(src)
    go()
    assert rows(spark.read.parquet(out), "doc_id") == [(1,), (2,)]


def test_sources_round_trip(spark, sf, tmp_path):
    part = sources.load(spark, sf, "documents").select("doc_id", "lang", "text")
    schema = "doc_id bigint, lang string, text string"
    for fmt in ("json", "orc", "parquet"):
        sources.write(part, f"file://{tmp_path}/{fmt}", fmt)
        assert rows(sources.read_corpus(spark, f"file://{tmp_path}/{fmt}", fmt, schema), "doc_id", "text") == rows(part, "doc_id", "text")
    (tmp_path / "t.txt").write_text("one two\nthree")
    assert sources.read_text(spark, f"file://{tmp_path}/t.txt").count() == 2 and sources.read_text(spark, f"file://{tmp_path}/t.txt", True).first().text == "one two\nthree"
    (tmp_path / "tag.txt").write_text("the/DET cat/N\nruns/V")
    spark.dataSource.register(sources.TaggedLines)
    got = spark.read.format("tagged_lines").option("path", f"{tmp_path}/tag.txt").load()
    assert rows(got, "line", "pos", "word", "tag") == [(0, 0, "the", "DET"), (0, 1, "cat", "N"), (1, 0, "runs", "V")]
    plain = sources.read_tagged(spark, f"file://{tmp_path}/tag.txt")
    assert rows(plain, "pos", "word", "tag") == [(0, "runs", "V"), (0, "the", "DET"), (1, "cat", "N")] and plain.select("line").distinct().count() == 2
    store = sources.LexiconStore(spark, f"file://{tmp_path}/lex")
    for v, w in ((1, "eins"), (2, "zwei")):
        store.append(spark.createDataFrame([("de", "N", w, w, "N", 5, "", "both")], "lang string, kind string, written string, phon string, cat string, freq bigint, stress string, scope string"), v)
    assert store.read().count() == 2 and rows(store.read(1), "written") == [("eins",)]
    talk = spark.createDataFrame([(1, 1, "b", "y"), (1, 0, "a", "x")], "conv_id bigint, turn bigint, role string, text string")
    assert sources.conversation_text(talk).first().text == "a: x\nb: y"
    sources.register_views(spark, sf)
    assert spark.sql("SELECT count(*) AS n FROM documents").first().n == part.count()


def test_bucketed_lexicon_needs_no_shuffle(spark, sf):
    sources.write_bucketed(base.vocabulary(spark, sf), "lex_bucketed", 4)
    plan = spark.table("lex_bucketed").groupBy("word").agg(F.sum("n"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    spark.sql("DROP TABLE lex_bucketed")


def test_attach_ways_agree(spark, sf):
    t, d = base.tokens(spark, sf).select("lang", "word"), base.vocabulary(spark, sf).filter("n >= 3")
    assert choose(d).how == "broadcast" and choose(d, limit=10).how == "head_tail"
    both = [rows(attach(t, d, ["lang", "word"], Choice(how, 0, ""), head=20).groupBy("lang", "word", "n").count(), "lang", "word", "n", "count") for how in ("broadcast", "head_tail")]
    assert both[0] == both[1]
    sized = by_type(t, ["lang", "word"], lambda types: types.select("lang", "word", F.length("word").alias("size")))
    assert sized.count() == t.count() and sized.filter("size is null").count() == 0
    docs = sources.load(spark, sf, "documents")
    once = once_per_text(docs, lambda d: d.select("doc_id", F.length("text").alias("size")))
    assert rows(once, "doc_id", "size") == rows(docs.select("doc_id", F.length("text").alias("size")), "doc_id", "size")


def test_plans(spark, sf):
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    p = plan(corpus.docs_filters(spark, sf))
    assert "PushedFilters" in p and "In(lang, [de,fr])" in p and "source" not in p.split("ReadSchema")[1]
    assert "BroadcastHashJoin" in plan(corpus.QUERIES["lexicon_broadcast_join"](spark, sf)) and "SortMergeJoin" in plan(corpus.QUERIES["lexicon_merge_join"](spark, sf)) and "ShuffledHashJoin" in plan(corpus.QUERIES["lexicon_hash_join"](spark, sf))
    for name in ("theta_affix_join", "interval_click_purchase"):
        p = plan(corpus.QUERIES[name](spark, sf))
        assert "CartesianProduct" not in p and "NestedLoop" not in p
    assert "Window" not in plan(tagging.tag_transitions(spark, sf))
    p = plan(lexical.segment_recursive(spark, sf))
    assert "MapInArrow" in p and "vocabulary-" in p  # the kernel reads the written table of distinct types


def test_readings_equal_enumeration():
    r = random.Random(1)
    known = {"".join(r.choice("ab") for _ in range(r.randint(1, 3))) for _ in range(9)}
    for _ in range(300):
        w = "".join(r.choice("ab") for _ in range(r.randint(1, 9)))
        a, cut = segment.readings(w, known.__contains__)
        assert sorted(a) == sorted(segment.enumerate_all(w, known.__contains__)) and not cut
        g = segment.greedy(w, known.__contains__)
        assert g is None or "".join(g) == w
    assert segment.readings("aaaa", {"a", "aa"}.__contains__, most=2)[1]


def test_solving_equals_listing():
    """Number and best of all readings by dynamic programming, the greedy and the exhaustive way, against listing them."""
    r = random.Random(7)
    for _ in range(300):
        known = {"".join(r.choice("ab") for _ in range(r.randint(1, 3))): r.randint(1, 90) for _ in range(9)}
        w = "".join(r.choice("ab") for _ in range(r.randint(2, 11)))
        edges = segment.pieces(w, known, 1, 3)
        found, _ = segment.readings(w, known.__contains__)
        for how in ("fewest", "freq"):
            n, best = segment.solve(w, edges, how)
            assert n == len(found) and best == (segment.rank(found, how, known)[0] if found else ())
        assert segment.exhaustive(w, edges) == len(found) and segment.longest_first(w, edges) == (segment.greedy(w, known.__contains__) or ())
    long = "ab" * 400
    n, best = segment.solve(long, segment.pieces(long, {"ab": 9, "abab": 2, "ba": 1}, 1, 4))
    assert n == segment.MOST and len(best) == 200


def test_large_lexicon_way_agrees(spark, sf):
    vocab = base.vocabulary(spark, sf)
    words = vocab.filter("n < 20").select("lang", "word").limit(3000).unionByName(spark.createDataFrame([("en", "the" * 40), ("xx", "abc")], "lang string, word string"))
    lex = vocab.filter("n >= 20")
    for how in ("fewest", "freq", "greedy"):
        ways = [rows(segment.segment_words(words, lex, 2, how, limit), "lang", "word", "n_readings", "n_parts", "best") for limit in (segment.LIMIT, 0)]
        assert ways[0] == ways[1] and any(x[2] > 1 for x in ways[0]) != (how == "greedy")


def test_rules_of_particles_in_both_forms(spark):
    """A rule's test on neighbours and its SQL form agree."""
    import itertools

    from lexiflow.operators import chain
    from lexiflow.packs import LATIN

    sides = [None, ("re" + "x", "V"), ("table", "N"), ("house", "V"), (".", ""), ("ox", "N")]
    for lang, pack in LATIN.items():
        cases = [(w, p, n) for w in sorted({r.word for r in pack.contexts}) for p, n in itertools.product(sides, sides)]
        df = spark.createDataFrame([(i, w, *(p or (None, None)), *(n or (None, None))) for i, (w, p, n) in enumerate(cases)], "i int, word string, prev string, prev_tag string, next string, next_tag string")
        got = {r.i: r.m for r in df.select("i", F.expr(chain.rule_sql(pack.contexts, "undecided")).alias("m")).collect()}
        for i, (w, p, n) in enumerate(cases):
            want = next((r.tag for r in pack.contexts if r.word == w and r.holds(p, n)), "undecided")
            assert got[i] == want, (lang, w, p, n)


def test_chain_on_small_texts(spark):
    """Each way of recognising a word, joined parts that do not overlap, and texts that settle."""
    from lexiflow.operators import chain
    from lexiflow.packs import LATIN

    lex = [("en", "house", 900, "N"), ("en", "garden", 800, "N"), ("en", "open", 700, "V"), ("en", "notebook", 60, "N"), ("en", "café", 50, "N"), ("en", "sunflower", 9, "N"), ("en", "flowerpot", 9, "N")]
    lexicon = chain.Lexicon(spark.createDataFrame(lex, "lang string, word string, n bigint, cat string"))
    texts = [(1, "en", "The house ,gardenhouse 13opened reopening cafe q zzz."), (2, "en", "note book and sun flower pot"), (3, "en", ""), (4, "en", None), (5, "en", "reopen(now)!")]
    df = spark.createDataFrame(texts, "key int, lang string, text string")
    toks = chain.recognise(chain.tokens(df.withColumn("text", chain.clean(F.col("text"), LATIN["en"])), ["key"]), lexicon, LATIN)
    how = {r.word: (r.how, r.std) for r in toks.collect()}
    assert {w: how[w][0] for w in ("the", "house", ",", "gardenhouse", "13", "opened", "reopening", "cafe", "q", "zzz")} == {
        "the": "closed", "house": "lexicon", ",": "form", "gardenhouse": "segment", "13": "form", "opened": "light", "reopening": "stem", "cafe": "variant", "q": "abbreviation", "zzz": "unknown",
    }
    assert how["gardenhouse"][1] == "garden house" and how["cafe"][1] == "café"
    out = {r.key: r.standard for r in chain.correct(df, lexicon, LATIN, ["key"]).collect()}
    assert out == {1: "the house, garden house 13 opened reopening café q zzz.", 2: "notebook and sunflower pot", 5: "reopen (now)!"}
    again = chain.correct(spark.createDataFrame([(k, "en", t) for k, t in out.items()], "key int, lang string, text string"), lexicon, LATIN, ["key"])
    assert {r.key: r.standard for r in again.collect()} == out


def test_spelling_and_evaluation(spark):
    eng = Engine(spark)
    lexicon = spark.createDataFrame([("de", "prüfung", 30), ("de", "haus", 50), ("de", "straße", 9)], "lang string, word string, n bigint")
    words = spark.createDataFrame([("de", w) for w in ("haus", "pruefung", "strasse", "hauss", "prufung", "xyz", "hau")], "lang string, word string")
    got = {r.word: (r.ok, r.suggestion, r.reason) for r in eng.spell(words, lexicon, 1).collect()}
    assert got == {
        "haus": (True, None, "known"), "pruefung": (False, "prüfung", "variant"), "strasse": (False, "straße", "variant"), "hauss": (False, "haus", "edit"),
        "prufung": (False, "prüfung", "edit"), "xyz": (False, None, "unknown"), "hau": (False, None, "unknown"),
    }
    a, b = spark.createDataFrame([(1,), (2,), (3,)], "k int"), spark.createDataFrame([(2,), (3,), (4,), (5,)], "k int")
    e = eng.evaluate(a, b, ["k"]).first()
    assert (e.wanted, e.returned, e.right, e.precision) == (3, 4, 2, 0.5) and math.isclose(e.f1, 4 / 7)


def test_unknown_words_by_their_rules():
    """The tags of a word are those of all its rules, each by its frequency; endings only where no rule is known."""
    model = tagger.TaggerModel({("^", "N"): 1}, {"N": 50, "V": 50}, {"N": 3}, {"ly": {"Ad": 9}}, {"en:<N>ing": {"V": 30, "N": 10}, "en:re<V>ing": {"N": 60}})
    best = lambda row: TAGS[max(range(len(TAGS)), key=row.__getitem__)]
    assert best(model.unknown("doing", "morph", ("en:<N>ing",))) == "V" and best(model.unknown("redoing", "morph", ("en:<N>ing", "en:re<V>ing"))) == "N"
    assert model.unknown("oddly", "morph", ("en:<X>q",)) == model.endings["ly"] and model.unknown("zzz", "morph") == model.guess == model.unknown("doing", "prior", ("en:<N>ing",))
    row = tagger.allowed([0] * len(TAGS), "DET")
    assert [t for t, e in zip(TAGS, row) if e == 0] == ["DET"] and {t for t, e in zip(TAGS, tagger.allowed([0] * len(TAGS), None)) if e == 0} == tagger.OPEN


def test_viterbi_equals_exhaustive():
    import itertools

    r = random.Random(3)
    trans = {t: [r.randint(-3000, 0) for _ in TAGS] for t in (tagger.START, *TAGS)}
    for k in (1, 2, 3):
        em = [[r.randint(-3000, 0) for _ in TAGS] for _ in range(k)]
        best = []
        for path in itertools.product(range(len(TAGS)), repeat=k):
            s = sum(em[i][j] for i, j in enumerate(path)) + trans[tagger.START][path[0]] + sum(trans[TAGS[a]][b] for a, b in zip(path, path[1:]))
            best.append((s, "".join(LETTER[TAGS[j]] for j in path)))
        assert tagger.viterbi(em, trans, 3) == sorted(best, reverse=True)[:3] and tagger.viterbi(em, trans) == [max(best)]


def test_hybrid_beats_bigram_on_unknown_words(spark):
    gain = tagging.cv_gain(spark, "/root/testdata/sf0.001").first()
    assert gain.gain_points > 0 and math.isclose(gain.gain_points, 100 * (gain.hybrid - gain.bigram) / gain.tokens, abs_tol=1e-3)


def test_engine(spark, sf):
    eng = Engine(spark)
    df = spark.createDataFrame([(1, "tl", "علی را می دیدم."), (2, "en", "see(it)13now , ok"), (3, "xx", "a b"), (4, "en", None)], "doc_id bigint, lang string, text string")
    got = {r.doc_id: r for r in eng.prepare(df).collect()}
    assert got[1].standard.endswith("می‌دیدم.") and [t.std for t in got[2].tokens][:5] == ["see", "(", "it", ")", "13"] and got[4].tokens is None
    assert [t.tag for t in eng.prepare(df, depth="split").filter("doc_id = 1").first().tokens][:1] == [""]
    lex = base.lexicon(spark, sf)
    assert eng.morph(lex, lex).count() > 0 and "standard" in eng.standardise(df).columns
    model = eng.train_tagger(base.tagged_sentences(spark, sf), lex.filter("n >= 50"))
    assert eng.tag(base.tagged_sentences(spark, sf), model).count() == base.word_arrays(spark, sf).count()
    assert eng.learn(lex.filter("n > 50"), base.tagged_tokens(spark, sf)).count() > 0


def test_sql_functions(spark):
    register_sql(spark)
    assert spark.sql("SELECT fold_key('Straße É') AS k").first().k == "strasse e"
    got = spark.sql("SELECT w, reading FROM VALUES ('ازتو'), ('دربرابرباد') AS t(w), LATERAL readings('tl', w)")
    assert got.count() == 3
    assert spark.sql("SELECT standardise('a ( b )c ,d') AS s").first().s == spark.range(1).select(text.space_punct(F.lit("a ( b )c ,d")).alias("s")).first().s
    assert spark.sql("SELECT f1_score(2, 4, 3) AS f").first().f == 4 / 7 and spark.sql("SELECT affix_lengths('en', 'nation', 'suffix') AS n, affix_lengths('en', 'rean', 'prefix') AS p").first() == ([4], [2])
    assert {r.stem for r in spark.sql("SELECT * FROM analyses('tl', 'بیمهرگان')").collect()} == {"مهره"} and TL.lexicon


def test_stateful_learner(spark, tmp_path):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    src = f"file://{tmp_path}/in"
    rows_in = [("en", "xing", "V"), ("en", "xing", "V"), ("en", "odd", "N"), ("en", "odd", "V"), ("de", "xung", "N")]
    spark.createDataFrame(rows_in, "lang string, word string, tag string").repartition(1).write.parquet(src)
    live = streaming.run_once(streaming.learn(streaming.read_stream(spark, src, spark.read.parquet(src).schema)), "live_learn", f"file://{tmp_path}/c")
    assert rows(live, "lang", "word", "cat") == [("en", "xing", "V")]
    spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
