"""The corpus operators against brute force, on small hand-made and given tables."""

import hashlib
import itertools
import math
import random
import zlib

import numpy as np
import pytest

pytest.importorskip("lexiflow.llm.queries")

from pyspark.sql import functions as F  # noqa: E402

from lexiflow.llm import ann, compaction, decontaminate, html_text, lang_id, near_dup, packing, token_counts, token_files, url_filter  # noqa: E402
from lexiflow.llm.common import Scratch  # noqa: E402
from lexiflow.llm.pieces import PieceEncoder, vocabulary  # noqa: E402

BYTE, WORD = "byte_bpe_50k.json", "word_bpe_49k.json"
ODD = [None, "", " ", "a", "don't WE'LL\n\n x  <|endoftext|> y", "½ ²abc ﬁ日本語 text́ é\x1c\x85", "ab " * 4000, "x" * 5000, "Ünïcödé ß İı", "\n\n  \n", "... !!! ???"]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "en", "s", 7, "clash") for i, t in enumerate(ODD)] + [(3, "a", "en", "s", 1, "clash"), (None, "no id at all", None, None, None, None)]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_tokens bigint, `start` string")


@pytest.fixture(scope="module")
def empty(odd):
    return odd.limit(0)


def library(name):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(vocabulary(name))
    return lambda t: tok.encode(t or "", add_special_tokens=False).ids


def random_texts(n, seed):
    r = random.Random(seed)
    return ["".join(r.choice(" \n\tab'st1.,éß½́日<|>_\x1e…TheAnd") for _ in range(r.randint(0, 60))) for _ in range(n)]


# --- tokens --------------------------------------------------------------------
@pytest.mark.parametrize("name,kind", [(BYTE, "byte"), (WORD, "word")])
def test_pieces_equal_library(name, kind):
    texts = [t for t in ODD if t] + random_texts(400, 1)
    enc, ids = PieceEncoder(vocabulary(name), kind, cap=50), library(name)
    assert [np.frombuffer(b, "<u4").tolist() for b in enc.packed(texts)] == [ids(t) for t in texts]


def test_transducer_equals_library_and_composes():
    machine, ids = token_counts.CountTransducer(vocabulary(BYTE), cap=500), library(BYTE)
    for t in [t for t in ODD if t] + random_texts(400, 2):
        assert machine.count(t) == machine.count(t, 7) == len(ids(t))
    # a map: every state before a chunk to the state after it and the tokens between
    r = random.Random(8)
    for t in random_texts(150, 3) + ["it's we'll 're 'r 'rx 'l 'll ''s !'t  'v\n've x'", "a\n\n b\t\tc  ", "日本" * 40 + "'" + "x" * 90]:
        t = t.replace("<|", "")
        cuts = sorted(r.randint(0, len(t)) for _ in range(4))
        parts = [t[a:b] for a, b in zip([0, *cuts], [*cuts, len(t)])]
        want, state, total = len(ids(t)), token_counts.FIRST, 0
        for p in parts:
            state, n = machine.run(state, p)
            total += n
        assert total + machine.closing(state) == want
        f = [machine.chunk_map(p, "".join(parts[:k])[-r.randint(0, 30) :]) for k, p in enumerate(parts)]
        left = machine.compose(machine.compose(machine.compose(machine.compose(f[0], f[1]), f[2]), f[3]), f[4])
        f = [machine.chunk_map(p) for p in parts]
        right = machine.compose(f[0], machine.compose(f[1], machine.compose(f[2], machine.compose(f[3], f[4]))))
        for g in (left, right):
            state, n = machine.apply(g, token_counts.FIRST)
            assert n + machine.closing(state) == want


def test_long_text_without_white_space(spark):
    """A million characters without a space are cut into rows, and no chunk is run twice."""
    r = random.Random(6)
    ids = library(BYTE)
    long = "".join(r.choice("abcdefgh日本éü0'.") for _ in range(1 << 20))
    machine = token_counts.CountTransducer(vocabulary(BYTE))
    ran, run = [0], machine.run
    machine.run = lambda state, text: (ran.__setitem__(0, ran[0] + len(text)), run(state, text))[1]
    want = len(ids(long))
    assert machine.count(long) == want and ran[0] < 1.1 * len(long)
    texts = [long[:300_000], "word " * 60_000, long[:5000], None, "it's <|endoftext|> " * 20_000, " " * 200_000, long[:300_000]]
    docs = spark.createDataFrame([(i, t, "x", 1) for i, t in enumerate(texts)], "doc_id bigint, text string, row string, seq int")
    got = {x.doc_id: (x.n_bytes, x.n_tokens) for x in token_counts.count_tokens(docs, vocabulary(BYTE), long=100_000, chunk=10_000).collect()}
    assert got == {i: (len((t or "").encode()), len(ids(t))) for i, t in enumerate(texts)}


def test_neighbour_rule_equals_merging():
    machine = token_counts.CountTransducer(vocabulary(BYTE))
    r, ids = random.Random(5), sorted(machine.bytes_of)
    for x, y in ((r.choice(ids), r.choice(ids[:2000])) for _ in range(2000)):
        a, b = machine.bytes_of[x], machine.bytes_of[y]
        assert machine.stands(x, y) == (machine.merged(a + b) == [a, b])


def test_token_counts_rows(odd, empty):
    got = token_counts.count_tokens(odd, vocabulary(BYTE), limit=10).collect()
    ids = library(BYTE)
    want = sorted((r.doc_id is None, r.doc_id or 0, len((r.text or "").encode()), len(ids(r.text))) for r in odd.collect())
    assert sorted((r.doc_id is None, r.doc_id or 0, r.n_bytes, r.n_tokens) for r in got) == want
    assert all(r.over_limit == (r.n_tokens > 10) for r in got)
    assert token_counts.count_tokens(empty, vocabulary(BYTE)).count() == 0


def test_token_files_round_trip(spark, odd, empty):
    out = token_files.read_token_files(token_files.write_token_files(odd, Scratch(spark, "t"), vocabulary(WORD), segment=500)).collect()
    ids = library(WORD)
    rows = sorted(((-1 if r.doc_id is None else r.doc_id, ids(r.text) + [1]) for r in odd.collect()))
    start, want = 0, []
    for d, x in rows:
        want.append((d, start, len(x), zlib.crc32(np.asarray(x, "<u4").tobytes())))
        start += len(x)
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in out) == sorted(want)
    assert token_files.read_token_files(token_files.write_token_files(empty, Scratch(spark, "t"), vocabulary(WORD))).count() == 0
    small = token_files.write_token_files(odd, Scratch(spark, "t"), vocabulary(WORD), shard=1000)
    assert small.select("shard").distinct().count() > 3
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in token_files.read_token_files(small).collect()) == sorted(want)


def test_shards_fall_to_partitions_of_their_own(spark):
    for n in (1, 2, 7, 64):
        rows = spark.createDataFrame([(d,) for d in token_files.deal(spark, n)], "deal int").repartition(n, "deal")
        assert sorted(r.c for r in rows.groupBy(F.spark_partition_id().alias("p")).agg(F.count("*").alias("c")).collect()) == [1] * n


def test_segment_gives_any_token():
    r = np.random.default_rng(3)
    ids = np.concatenate([r.integers(0, 300, 1500), r.integers(0, 1 << 20, 500), [0, 255, 256, 65535, 65536]]).astype(np.uint32)
    seg = token_files.Segment(token_files.encode_segment(ids, [5, None], [len(ids) - 3, 3]))
    assert seg.doc_ids == [5, None] and seg.tokens(0, len(ids)).tolist() == ids.tolist()
    assert [seg.token(i) for i in range(0, len(ids), 7)] == ids[::7].tolist()
    assert all(seg.tokens(a, a + 40).tolist() == ids[a : a + 40].tolist() for a in range(0, 1900, 61))


def check_packing(pieces, docs, limit):
    ids = library(BYTE)
    whole = {d: ids(t) + [1] for d, t in docs}
    by_seq, by_doc = {}, {}
    for p in pieces:
        by_seq.setdefault(p.sequence_id, []).append(p)
        by_doc.setdefault(p.doc_id, []).append(p)
        part = whole[p.doc_id][p.start : p.start + p.length]
        assert p.doc_tokens == len(whole[p.doc_id]) and p.ids_crc32 == zlib.crc32(np.asarray(part, "<u4").tobytes())
    assert set(by_doc) == set(whole)
    for d, ps in by_doc.items():
        at = 0
        for p in sorted(ps, key=lambda p: p.start):
            assert p.start == at
            at += p.length
        assert at == len(whole[d])
    for ps in by_seq.values():
        at = 0
        for p in sorted(ps, key=lambda p: p.offset):
            assert p.offset == at
            at += p.length
        assert at <= limit
    return len(by_seq), sum(p.length for p in pieces)


def test_packing(spark, odd, empty, sf):
    once = odd.dropDuplicates(["doc_id"])
    check_packing(packing.pack(once, vocabulary(BYTE), limit=256).collect(), [(r.doc_id, r.text) for r in once.collect()], 256)
    assert packing.pack(empty, vocabulary(BYTE)).count() == 0
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    pieces = packing.pack(docs, vocabulary(BYTE))
    n, tokens = check_packing(pieces.collect(), [(r.doc_id, r.text) for r in docs.collect()], 2048)
    assert n * 2048 < tokens * 1.03
    facts = packing.padding(pieces).first()
    assert facts.sequences == n and facts.share < 0.03


def test_cutting_stock_is_near_its_bound():
    r = random.Random(4)
    counts = {}
    for _ in range(3000):
        s = r.randint(3, 64)
        counts[s] = counts.get(s, 0) + 1
    plan = packing.solve(counts, 64)
    made = {}
    for pattern, uses in zip(plan.patterns, plan.uses):
        assert sum(s * n for s, n in pattern.items()) <= 64
        for s, n in pattern.items():
            made[s] = made.get(s, 0) + n * uses
    assert all(made.get(s, 0) >= n for s, n in counts.items()) and plan.sequences <= plan.bound * 1.02 + 2
    worth = np.asarray([3.0, 4.0, 7.5])
    best, copies = packing.price(worth, np.asarray([2, 3, 5]), 11)
    brute = max(worth @ np.asarray(c) for c in itertools.product(range(6), range(4), range(3)) if np.dot(c, [2, 3, 5]) <= 11)
    assert math.isclose(best, brute) and math.isclose(worth @ copies, best)


# --- decontamination -----------------------------------------------------------
def brute_hits(docs, items, width):
    out = []
    for d, t in docs:
        ws, hit, found = decontaminate.words(t), set(), set()
        for i, it in items:
            iw = decontaminate.words(it)
            n = min(width, len(iw))
            wins = {tuple(iw[k : k + n]) for k in range(len(iw) - n + 1)} if n else set()
            for k in range(len(ws) - n + 1 if n else 0):
                if tuple(ws[k : k + n]) in wins:
                    hit.update(range(k, k + n))
                    found.add(i)
        sha = hashlib.sha256(",".join(sorted(map(str, found))).encode()).hexdigest()
        out.append((d is None, d or 0, len(ws), len(hit), len(found), sha, bool(hit)))
    return sorted(out)


@pytest.mark.parametrize("block", [32 << 20, 20])
def test_decontamination(spark, odd, empty, block):
    r = random.Random(9)
    texts = [" ".join(r.choice("ab cd EF gh".split()) for _ in range(r.randint(0, 40))) for _ in range(60)] + ODD
    docs = spark.createDataFrame(list(enumerate(texts)) + [(None, "ab cd")], "doc_id bigint, text string")
    held = [(i, " ".join(r.choice("ab cd ef gh".split()) for _ in range(n))) for i, n in enumerate((0, 1, 4, 5, 6, 9, 12, 12))] + [(20, None), (21, "don't we'll"), (7, "gh gh")]
    items = spark.createDataFrame(held[1:2] + held[3:], "item_id bigint, text string")
    got = decontaminate.decontaminate(docs, items, width=5, pass_bytes=block).collect()
    want = brute_hits([(x.doc_id, x.text) for x in docs.collect()], held[1:2] + held[3:], 5)
    assert sorted((g.doc_id is None, g.doc_id or 0, g.n_words, g.n_hit, g.n_items, g.items_sha256, g.contaminated) for g in got) == want
    clash = docs.withColumns({c: F.lit("x") for c in ("row", "id", "items", "spans", "n_words")})
    twice = decontaminate.decontaminate(clash, items, width=5, pass_bytes=block).collect()
    assert sorted((g.doc_id is None, g.doc_id or 0, g.n_words, g.n_hit, g.n_items, g.items_sha256, g.contaminated) for g in twice) == want
    clean = decontaminate.clean_only(docs, items, width=5, pass_bytes=block)
    assert clean.count() == sum(not w[-1] for w in want)
    assert decontaminate.decontaminate(empty, items).count() == 0
    assert {x.n_hit for x in decontaminate.decontaminate(docs, items.limit(0)).collect()} == {0}


def test_common_suffixes_and_shared_windows():
    """Windows that end alike share a bucket; every occurrence is found, with all owners, as by comparing everywhere."""
    r = random.Random(4)
    for width in (2, 3, 5, 10):
        items = [(i, " ".join(r.choice("a b") for _ in range(r.randint(1, 14)))) for i in range(60)] + [(7, "a b a"), (900, None), (901, " . ")]
        docs = [(i, " ".join(r.choice("a b b c") for _ in range(r.randint(0, 60)))) for i in range(40)]
        held = decontaminate.ItemSet(items, width)
        for d, t in docs:
            spans, found = held.scan(decontaminate.words(t))
            want = brute_hits([(d, t)], items, width)[0]
            assert sum(b - a for a, b in spans) == want[3] and len(found) == want[4]


# --- near-duplicates -----------------------------------------------------------
def brute_classes(docs, size, percent):
    sets = {}
    for d, t in docs:
        ws = near_dup.words(t)
        sets[d] = frozenset(tuple(ws[i : i + size]) for i in range(max(1, len(ws) - size + 1))) if ws else frozenset()
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        both = len(sets[a] & sets[b])
        if both and 100 * both >= percent * len(sets[a] | sets[b]):
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    return {d: (len(sets[d]), find(d), find(d) == d) for d in sets}


def test_near_duplicates(spark, empty):
    r = random.Random(2)
    base = [[f"w{r.randint(0, 400)}" for _ in range(n)] for n in (6, 12, 40, 40, 120, 300)]
    texts = []
    for words in base:
        for _ in range(9):
            copy = list(words)
            for _ in range(r.choice((0, 0, 1, 2, 5))):
                copy[r.randrange(len(copy))] = f"x{r.randint(0, 99)}"
            texts.append(" ".join(copy))
    # a chain whose ends are not alike, and stars whose outer nodes are
    line = [f"c{i}" for i in range(100)]
    texts += [" ".join(f"n{k}-{i}" if i < k * 3 else w for i, w in enumerate(line)) for k in range(8)]
    texts += [None, "", "  ", "one", "ONE", "one", "two\twords", "Two words"]
    docs = spark.createDataFrame([(7 * i % 1009, t, "x") for i, t in enumerate(texts)], "doc_id bigint, text string, rep string")
    for size in (2, 5):
        got = {x.doc_id: (x.n_shingles, x.component_id, x.kept) for x in near_dup.duplicate_classes(docs, size=size).collect()}
        assert got == brute_classes([(x.doc_id, x.text) for x in docs.collect()], size, 80)
    assert near_dup.duplicate_classes(empty).count() == 0
    kept = near_dup.keep_one(docs)
    assert kept.columns == docs.columns and kept.count() == sum(v[2] for v in brute_classes([(x.doc_id, x.text) for x in docs.collect()], 5, 80).values())


def test_short_pairs_share_a_bucket():
    r = np.random.default_rng(4)
    for large, small in ((5, 4), (6, 5), (10, 8)):
        lost = 0
        for _ in range(1000):
            x = r.integers(0, 1 << 64, large, dtype=np.uint64)
            a, b = (near_dup.bands(near_dup.signature(np.sort(s))) for s in (x, x[:small]))
            lost += not (a == b).any()
        assert lost <= 1, (large, small, lost)


def test_short_pairs_are_one_class(spark):
    texts = [" ".join(f"s{i}w{k}" for k in range(n)) for i in range(300) for n in (6, 5)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {x.doc_id: x.component_id for x in near_dup.duplicate_classes(docs, size=2).collect()}
    assert got == {d: d - d % 2 for d in range(len(texts))}


def test_repeated_and_null_ids(spark):
    docs = spark.createDataFrame([(1, "a b c d e f"), (1, "a b c d e f"), (2, "a b c d e f"), (None, "a b c d e f"), (3, "q")], "doc_id bigint, text string")
    got = sorted((x.doc_id or 0, x.component_id or 0, x.kept) for x in near_dup.duplicate_classes(docs).collect())
    assert got == [(0, 0, True), (1, 1, True), (1, 1, True), (2, 1, False), (3, 3, True)]


def test_components_of_paths_and_hubs(spark):
    edges = [(i, i + 1) for i in range(40)] + [(1000, 1001 + i) for i in range(50)] + [(500, 1003)]
    got = {x.node: x.root for x in near_dup.components(Scratch(spark, "cc"), spark.createDataFrame(edges, "a bigint, b bigint"), "t").collect()}
    assert got == {i: 0 for i in range(1, 41)} | {1000 + i: 500 for i in range(51)}


# --- languages, URLs, pages ----------------------------------------------------
def test_language_held_out(spark, sf):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = lang_id.train(docs.filter(~lang_id.held_out()))
    out = lang_id.identify(docs.select("doc_id", "lang", lang_id.held_out().alias("h"), "text"), model, ["doc_id", "lang", "h"]).filter("h").collect()
    assert sum(x.lang == x.lang_pred for x in out) / len(out) > 0.97 and all(0 <= x.score <= 1 for x in out)


def test_language_edges(spark, odd, empty):
    rows = spark.createDataFrame([("en", "the order of the house"), ("de", "die ordnung des hauses"), ("en", None), (None, "x y"), ("de", "")], "lang string, text string")
    model = lang_id.train(rows)
    scorer = lang_id.Scorer(model, cap=8)
    assert scorer.score("the houses")[0] == "en" and scorer.score("hausordnung")[0] == "de"
    assert [scorer.score(t) for t in (None, "", "12 34 !?", "½ ²", "Ⅷ ①", "\u0301 _")] == [("und", 0.0)] * 6
    assert lang_id.letter_runs("à la ½ ①x कि _a") == ["à", "la", "x", "कि", "a"]
    assert len(lang_id.identify(odd, model, ["doc_id"]).collect()) == odd.count()
    none = lang_id.train(empty)
    assert {x.lang_pred for x in lang_id.identify(odd, none, ["doc_id"]).collect()} == {"und"}
    kept = lang_id.keep_identified(odd, model)
    assert kept.columns == odd.columns and kept.filter("text is null").count() == 0


def test_language_counts_are_whole(spark):
    """A word below one language's cut keeps its count there if another language brings it in; long runs count whole."""
    rows = [("en", "one " * 9 + "two " * 8 + "shared shared"), ("es", "shared uno")]
    counts = lang_id.count_words(spark.createDataFrame(rows, "lang string, text string"), "lang", "text")
    got = {(x.lang, x.item): x.n for x in lang_id.frequent(counts, "word", 2).collect()}
    assert got == {("en", "one"): 9, ("en", "two"): 8, ("en", "shared"): 2, ("es", "shared"): 1, ("es", "uno"): 1}
    assert {(x.lang, x.item) for x in lang_id.frequent(counts, "word", 0.1).collect()} == {("en", "one")}
    long = "".join(chr(97 + i * i % 26) + chr(97 + i % 25) for i in range(50))
    words = spark.createDataFrame([("en", long, 3), ("en", "ab", 1), ("de", "ab", 2)], "lang string, word string, n bigint")
    want = {}
    for lang, word, n in words.collect():
        for g in lang_id.grams(word):
            want[lang, g] = want.get((lang, g), 0) + n
    assert {(x.lang, x.gram): x.n for x in lang_id.count_grams(words).collect()} == want


def plain_language(train, grow):
    """A second scorer, by dictionaries: (language, score) of a text."""
    import regex

    split = lambda t: regex.findall(r"\p{L}[\p{L}\p{M}]*", t.lower())
    words, grams = {}, {}
    for lang, text in train:
        if lang is None or text is None:
            continue
        for w in split(text):
            words[lang, w] = words.get((lang, w), 0) + 1
    for (lang, w), n in words.items():
        for k in (1, 2, 3, 4):
            for i in range(len(w) + 3 - k):
                g = f" {w} "[i : i + k]
                grams[lang, g] = grams.get((lang, g), 0) + n
    langs = sorted({x for x, _ in words})

    def chosen(counts):
        keep = set()
        for lang in langs:
            own = {x: n for (y, x), n in counts.items() if y == lang}
            room, levels = grow * math.sqrt(sum(own.values())), {}
            for x, n in own.items():
                levels.setdefault(math.floor(math.log2(n) * 8), []).append(x)
            for level in sorted(levels, reverse=True):
                if room <= 0 or (level == 0 and len(levels[level]) > room):
                    break
                keep.update(levels[level])
                room -= len(levels[level])
        return keep

    known, held = chosen(words), chosen(grams)
    size = {x: sum(n for (y, _), n in words.items() if y == x) for x in langs}
    mass = {(x, k): sum(n for (y, g), n in grams.items() if y == x and len(g) == k and g in held) for x in langs for k in (1, 2, 3, 4)}

    def score(text):
        found = split(text or "")
        if not found:
            return "und", 0.0
        total = {x: 0.0 for x in langs}
        for w in found:
            if w in known:
                for x in langs:
                    total[x] += math.log((words.get((x, w), 0) + 0.1) / (size[x] + 0.1 * len(known)))
                continue
            spot = f" {w} "
            for end in range(2, len(spot) + 1):
                g = next((spot[end - k : end] for k in (4, 3, 2, 1) if k <= end and spot[end - k : end] in held), None)
                for x in langs:
                    n = 0 if g is None else grams.get((x, g), 0)
                    total[x] += math.log((n + 0.1) / (mass[x, len(g or "-")] + 0.1 * len(held)))
        best = max(total.values())
        return max(langs, key=lambda x: (total[x], -langs.index(x))), 1 / sum(math.exp(max(v - best, -700)) for v in total.values())

    return score


def test_language_against_a_second_scorer(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang", "text")
    extra = spark.createDataFrame([(80_001, "en", None), (80_002, None, "the house"), (80_003, "de", "½ ②"), (80_004, "en", "zz" * 400), (80_005, "es", "ñu " * 5), (80_006, "xx", "qq")], docs.schema)
    docs = docs.unionByName(extra)
    rows = docs.select("*", lang_id.held_out().alias("held_out")).collect()
    for grow in (3.0, lang_id.GROWTH):
        model = lang_id.train(docs.filter(~lang_id.held_out()), growth=grow)
        got = {x.doc_id: x for x in lang_id.identify(docs, model, ["doc_id"]).collect()}
        score = plain_language([(r.lang, r.text) for r in rows if not r.held_out], grow)
        for r in rows:
            lang, sure = score(r.text)
            assert got[r.doc_id].lang_pred == lang and math.isclose(got[r.doc_id].score, sure, abs_tol=2e-3), r.doc_id


def test_word_hashes_are_the_engines(spark):
    words = ["", "a", "straße", "日本語" * 20, "x" * 100]
    assert [lang_id.word_hash(w) for w in words] == [r.h for r in spark.createDataFrame([(w,) for w in words], "w string").select(F.xxhash64("w").alias("h")).collect()]


def test_url_rules_and_model(spark):
    urls = [None, "", "no scheme", "HTTP://A.Example.NET/en/x?q#f", "http://net/", "http://x.net", "http://example.com/de/1", "http://sub.example.com/de/", "http://notexample.com/de/1", "http://a.org/fr/2#t", "http://a.org/en/?x=/fr/", "x://H?/p"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id bigint, url string")
    got = {x.page_id: x for x in url_filter.judge(pages, url_filter.fit(pages)).collect()}
    assert [(got[i].host, got[i].path) for i in (0, 2, 3, 5, 11)] == [("", ""), ("", ""), ("a.example.net", "/en/x"), ("x.net", ""), ("h", "")]
    assert [got[i].rule for i in range(12)] == [None, None, None, "example.net/en/", "net/", None, "example.com/de/", "example.com/de/", None, "org/fr/", None, None]
    assert all(got[i].verdict in ("allow", "block") for i in got) and got[3].verdict == "allow" and got[4].verdict == "block"
    model = url_filter.UrlFilter([f"news{i}.com/story/{i}" for i in range(40)], [f"spam{i}.biz/pills/{i}" for i in range(40)])
    assert model.score("news99.com/story/7") > 0 > model.score("spam99.biz/pills/9")
    assert math.isclose(sum(model.good.prob("ews1", c) for c in {c for d, _ in model.good.seen.values() for c in d}), 1, rel_tol=0.2)


def plain_url(url):
    """(host, path, rule, ruling) by plain string handling."""
    if url is None or "://" not in url:
        return "", "", None, None
    rest = url.split("://", 1)[1]
    end = next((i for i, c in enumerate(rest) if c in "/?#"), len(rest))
    host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in rest[:end])
    path = rest[end:]
    path = path[: next((i for i, c in enumerate(path) if c in "?#"), len(path))]
    best = None
    for rule, what in {"net/": "block", "example.net/en/": "allow", "example.com/de/": "block", "org/fr/": "allow"}.items():
        domain, tail = rule.split("/", 1)
        if host.split(".")[-len(domain.split(".")) :] == domain.split(".") and path.startswith("/" + tail) and (best is None or len(rule) > len(best[0])):
            best = rule, what
    return (host, path, *(best or (None, None)))


def plain_markov(texts, order=5):
    """A second character model: probability of a character after a context, by recursion over shorter ones."""
    counts, letters = {}, {c for t in texts for c in t}
    for t in texts:
        held = "\x02" * order + t + "\x03"
        for i in range(order, len(held)):
            for n in range(order + 1):
                counts.setdefault((held[i - n : i]), []).append(held[i])
    counts = {c: {x: v.count(x) for x in set(v)} for c, v in counts.items()}

    def prob(context, c):
        lower = 1 / (len(letters) + 2) if not context else prob(context[1:], c)
        found = counts.get(context)
        return lower if found is None else (found.get(c, 0) + len(found) * lower) / (sum(found.values()) + len(found))

    def score(t):
        held = "\x02" * order + t + "\x03"
        return sum(math.log(prob(held[i - order : i], held[i])) for i in range(order, len(held))) / (len(t) + 1)

    return score


def test_urls_against_plain_code(spark, sf):
    """Every row of the table and odd ones: parts and rules by plain code, the method's verdict by a second model."""
    urls = [r.url for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").select("url").collect()]
    odd = [None, "", "x", "http://" + "a" * 20_000 + ".nat/" + "b" * 20_000, "http://A.ORG/FR/", "http://a.org/fr/?x", "://", "a://b://c/d", "http://http://x", "HTTP://É.Example.COM/de/\n?#", "http://x.example.net/en/1#a?b", "ftp://net", "//net/"]
    urls += odd + urls[:5] * 40
    pages = spark.createDataFrame([(i, u, "h", 1.5, "r") for i, u in enumerate(urls)], "page_id bigint, url string, host string, score double, rule string")
    model = url_filter.fit(pages, sample=40)
    got = {x.page_id: x for x in url_filter.judge(pages, model).collect()}
    assert len(got) == len(urls)
    parts = [plain_url(u) for u in urls]
    assert [(got[i].host, got[i].path, got[i].rule) for i in range(len(urls))] == [p[:3] for p in parts]
    # the models: at most 40 distinct labelled texts a class, the same ones again, however often a row repeats
    again = url_filter.fit(pages.repartition(7), sample=40)
    assert again.threshold == model.threshold and again.good.seen == model.good.seen
    yes, no = (sorted({p[0] + p[1] for p in parts if p[3] == v}) for v in ("allow", "block"))
    whole = url_filter.fit(pages, sample=10_000)
    learn = lambda xs: [x for i, x in enumerate(xs) if i % 5 != 4]
    good, bad = plain_markov(learn(yes)), plain_markov(learn(no))
    for p in parts[:60]:
        want = good(p[0] + p[1]) - bad(p[0] + p[1]) - whole.threshold if p[0] + p[1] else 0.0
        assert math.isclose(whole.score(p[0] + p[1]), want, abs_tol=1e-9)
    for i, p in enumerate(parts):
        assert got[i].verdict == (p[3] or ("allow" if got[i].score >= 0 else "block"))
    none = url_filter.judge(pages.limit(0), url_filter.fit(pages.limit(0)))
    assert none.count() == 0


def test_url_models_count_every_labelled_url(spark):
    """More labelled URLs a class than any sample: all of them are counted, and the threshold separates all of them."""
    urls = [f"http://news{i % 97}.org/fr/story-{i}?x={i % 3}" for i in range(6_000)] + [f"http://{'pills' if i % 2 else 'bets'}{i % 89}.net/win/{i}" for i in range(6_000)] * 2
    model = url_filter.fit(spark.createDataFrame([(u,) for u in urls], "url string"))
    texts = {v: {p[0] + p[1] for p in map(plain_url, urls) if p[3] == v} for v in ("allow", "block")}
    for held, verdict in ((model.good, "allow"), (model.bad, "block")):
        want = url_filter.CharModel(texts[verdict])
        assert len(texts[verdict]) == 6_000 and held.seen == want.seen and held.size == want.size == len(set().union(*texts[verdict])) + 2
    assert all(model.score(x) > 0 for x in texts["allow"]) and all(model.score(x) < 0 for x in texts["block"])
    few = url_filter.fit(spark.createDataFrame([("http://a.org/fr/1",), ("http://b.net/2",)], "url string"))
    assert few.ready and few.score("a.org/fr/1") > 0 > few.score("b.net/2")
    assert not url_filter.fit(spark.createDataFrame([("http://a.org/fr/1",)], "url string")).ready


def test_html_text(spark, sf):
    model = html_text.fit()
    wrong = total = 0
    for i in range(80):
        tree, y = html_text.labelled(html_text.Composer(700_000 + i).page())
        kept = np.asarray(tree.decode(model.logit(np.vstack(list(tree.features())))))
        wrong, total = wrong + int((kept != (y > 0)).sum()), total + len(y)
        assert all(kept[p] for p, k in zip(tree.parent[1:], kept[1:]) if k)
    assert wrong / total < 0.03
    page = (
        "<html><head><title>no</title><style>p{}</style></head><body><nav><ul><li><a href=x>Menu</a></li><li><a href=y>More</a></li></ul></nav><article><h1>T</h1><p>One &amp; t<b>wo</b>, of\n\n a story.<p>Next part is here, too."
        "</article><script>var a='</p>'</script><div class=ad>Buy this, now.</div><footer>&copy; Us, you.</footer>"
    )
    pages = spark.createDataFrame([(1, "u", page), (2, None, None), (3, "u", ""), (4, "u", "plain &lt;text"), (5, "u", "<" * 50), (6, "u", "<div>" * 3000 + "deep")], "page_id bigint, url string, html string")
    got = {x.page_id: x for x in html_text.extract(pages, model, ["page_id", "url"]).collect()}
    assert got[1].text == "T One & two, of a story. Next part is here, too." and got[1].n_chars == len(got[1].text)
    assert got[2].text == got[3].text == "" and got[4].text == "plain <text" and len(got) == 6


def test_pages_against_plain_code(spark):
    """Every page of a given table: the article's text by plain patterns, which its one template allows."""
    import html
    import re

    where = "/root/testdata/sf0.01"
    got = {x.page_id: x for x in html_text.op2_html_text(spark, where).collect()}
    for r in spark.read.parquet(f"{where}/pages.parquet").collect():
        found = re.search(r"<article>(.*?)</article>", r.html, re.S)
        flat = re.sub(r"</?b>", "", re.sub(r"</?(?:p|h1|br)>", " ", found.group(1))) if found else ""
        want = " ".join(html.unescape(re.sub(r"<[^>]*>", " ", flat)).split())
        assert (got[r.page_id].text, got[r.page_id].n_chars, got[r.page_id].url) == (want, len(want), r.url)


def test_odd_pages(spark):
    model = html_text.fit(200)
    story = "<p>" + "This is a story, and it goes on. " * 8 + "</p>"
    deep = "<div>" * 20_000 + story + "</div>" * 20_000
    rows = [(1, f"<article>{story}</article>"), (1, f"<article>{story}</article>"), (2, None), (None, ""), (3, deep), (4, "<p>" + "long text, too. " * 40_000), (5, "<b>" * 5000 + story)]
    pages = spark.createDataFrame([(i, "u", h, 1.0, "t", "n") for i, h in rows], "page_id bigint, url string, html string, score double, tag string, names string")
    got = html_text.extract(pages, model, ["page_id", "url"]).collect()
    text = ("This is a story, and it goes on. " * 8).strip()
    assert sorted((x.page_id or 0, x.text == text, x.n_chars) for x in got if x.page_id in (1, 2, None)) == [(0, False, 0), (1, True, len(text)), (1, True, len(text)), (2, False, 0)]
    by = {x.page_id: x.text for x in got}
    assert by[3] in ("", text) and by[5] == text and by[4] == ("long text, too. " * 40_000).strip()
    assert html_text.extract(pages.limit(0), model, ["page_id", "url"]).count() == 0


CONTRACT = {
    "op1_url_filter": "page_id bigint, host string, path string, rule string, verdict string",
    "op2_html_text": "page_id bigint, url string, text string, n_chars bigint",
    "op3_compaction": "doc_id bigint",
    "op4_packing": "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint",
    "op5_token_files": "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint",
    "op6_decontamination": "doc_id bigint, n_words bigint, n_hit bigint, n_items bigint, items_sha256 string, contaminated boolean",
    "op7_language_id": "doc_id bigint, held_out boolean, lang_pred string, score double",
    "op8_token_counts": "doc_id bigint, n_bytes bigint, n_tokens bigint, over_limit boolean",
    "op9_near_dup": "doc_id bigint, n_shingles bigint, component_id bigint, kept boolean",
    "op10_nearest": "query_id bigint, rank int, vec_id bigint, score double",
}


@pytest.mark.parametrize("name", sorted(CONTRACT))
def test_contract(spark, tmp_path, name):
    """Each query on odd tables with extra columns, then on empty ones: columns, kinds and one row where one is due."""
    from lexiflow.llm.queries import QUERIES

    docs = [(i, t, "en" if i % 3 else None, "s", 0, 1, "x", 2.5) for i, t in enumerate(ODD)] + [(100 + i, "the order of words " * i, "en", "s", 1, 1, "x", 2.5) for i in range(12)] + [(200, "the order of words " * 3, None, None, None, None, None, None)]
    tables = {
        "documents": (docs, "doc_id bigint, text string, lang string, source string, n_chars bigint, start int, id string, score double"),
        "benchmark": ([(1, "the order of words the order of words the order"), (2, None), (3, ""), (1, "of words")], "item_id bigint, text string"),
        "pages": ([(i, u, h, 1, "x") for i, (u, h) in enumerate([(None, None), ("http://a.net/x", "<p>One story.</p>"), ("", ""), ("http://a.net/x", "<p>One story.</p>"), ("http://b.org/fr/1", "<nav>x</nav>")])], "page_id bigint, url string, html string, n_chars int, host string"),
        "embeddings": ([(i, [float(i % 7), 1.0, float(i)], 1, "x") for i in range(0, 250)] + [(300, None, 1, "x"), (400, [0.0] * 3, 1, "x"), (100, [9.0, 9.0, 9.0], 1, "x")], "vec_id bigint, embedding array<float>, label int, id string"),
    }
    for kind in ("odd", "empty"):
        for table, (rows, schema) in tables.items():
            spark.createDataFrame(rows if kind == "odd" else [], schema).write.parquet(f"{tmp_path}/{kind}/{table}.parquet")
        got = QUERIES[name](spark, f"{tmp_path}/{kind}")
        want = [tuple(c.strip().split(" ")) for c in CONTRACT[name].split(",")]
        assert {(f.name, f.dataType.simpleString()) for f in got.schema} >= set(want)
        rows = got.collect()
        if kind == "empty":
            assert rows == []
        elif name == "op10_nearest":
            assert {(r.query_id, r["rank"]) for r in rows} == {(q, k) for q in (0, 100, 200) for k in range(1, 11)}
        elif name in ("op1_url_filter", "op2_html_text"):
            assert sorted(r.page_id for r in rows) == [0, 1, 2, 3, 4]
        elif name != "op4_packing":
            assert sorted(r.doc_id for r in rows) == sorted(d[0] for d in docs)
        else:
            assert {r.doc_id for r in rows} == {d[0] for d in docs}


# --- shards, neighbours --------------------------------------------------------
def test_compaction(spark, odd, empty, tmp_path):
    store = compaction.ShardStore(spark, f"file://{tmp_path}/s", odd.schema)
    for k in range(3):
        store.append(odd.repartition(2), F.lit(k))
    before = store.manifest().count()
    assert store.version() == 3 and before >= 6
    assert store.compact(1 << 20) == 4
    assert store.manifest().count() == 1 and store.versions() == [1, 2, 3, 4] and store.read(2).count() == 2 * odd.count()
    key = lambda r: repr(tuple(r))
    assert sorted(map(key, store.read().collect())) == sorted(map(key, odd.collect() * 3))
    with pytest.raises(RuntimeError):
        store.commit(store.manifest(), 3)
    assert store.version() == 4 and store.compact(1 << 20) == 4
    none = compaction.ShardStore(spark, f"file://{tmp_path}/e", odd.schema)
    assert none.read().count() == 0
    none.append(empty)
    assert none.compact(1 << 20) >= 1 and none.read().count() == 0


def test_two_writers_of_a_version(spark, tmp_path):
    """Of many that publish one version at once exactly one succeeds, and its manifest is what stands there."""
    from concurrent.futures import ThreadPoolExecutor

    schema = spark.range(1).schema
    for turn in range(3):
        stores = [compaction.ShardStore(spark, f"file://{tmp_path}/w{turn}", schema) for _ in range(8)]
        with ThreadPoolExecutor(8) as pool:
            won = list(pool.map(lambda s: s[1]._publish(f"m{s[0]}", 1), enumerate(stores)))
        assert won.count(True) == 1 and stores[0]._named(1) == f"m{won.index(True)}" and stores[0].versions() == [1]
    # rename of a file onto one that stands there, as other stores do it
    store = compaction.ShardStore(spark, f"file://{tmp_path}/r", schema)
    store._fs = type("Far", (), {"getScheme": lambda self: "far", "__getattr__": lambda self, name, fs=store._fs: getattr(fs, name)})()
    assert store._publish("a", 1) and not store._publish("b", 1) and store._named(1) == "a"


def test_vacuum_spares_what_is_young_or_named(spark, tmp_path):
    rows = spark.range(10).withColumnRenamed("id", "__run")  # a column of a reserved-looking name
    store = compaction.ShardStore(spark, f"file://{tmp_path}/v", rows.schema)
    for _ in range(3):
        store.append(rows)
    where = store._write(rows.withColumn("r", F.lit(0)), "r")  # written, not yet committed
    base = store.version()
    store.compact(1 << 20)
    assert store.vacuum() == 0 and store.read(1).count() == 10 and store.read().count() == 30
    files = store._files(where, base + 1)
    assert store.commit(store.manifest().unionByName(files), store.version()) == store.version()
    assert store.read().count() == 40
    last = store.version()
    assert store.vacuum(retain=-5, keep=2) >= 1 and store.versions() == [last - 1, last]
    assert sorted(r["__run"] for r in store.read().collect()) == sorted(list(range(10)) * 4) and store.read(last - 1).count() == 30


def test_tiers_join_like_sizes(spark, tmp_path):
    store = compaction.ShardStore(spark, f"file://{tmp_path}/t", spark.range(1).schema)
    sizes = [20_000] * 6 + [400_000] * 4 + [900_000]
    store.commit(spark.createDataFrame([(f"f{i}", s, 1, 1) for i, s in enumerate(sizes)], compaction.MANIFEST), 0)
    groups = {}
    for r in store.plan(1_000_000).collect():
        groups.setdefault(r.grp, []).append(sizes[int(r.path[1:])])
    assert sorted(map(sorted, groups.values())) == [[20_000] * 6, [400_000] * 2, [400_000] * 2]


def test_neighbours(spark):
    r = np.random.default_rng(6)
    centres = r.normal(size=(12, 16)) * 3
    x = centres[r.integers(0, 12, 3000)] + r.normal(size=(3000, 16))
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(5000 + i, x[0].tolist()) for i in range(1500)]
    rows += [(9000, None), (9001, [0.0] * 16), (9002, [float("nan")] * 16), (9003, [1.0] * 3), (9100, [None] * 16), (None, [1.0] * 16)]
    table = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").withColumn("rank", F.lit(3))
    got = ann.nearest(table, table.filter("vec_id % 100 = 0")).collect()
    ids = np.asarray([i for i, _ in rows[:4500]])
    m = np.asarray([v for _, v in rows[:4500]], np.float32).astype(float)
    hit = total = 0
    by = {}
    for g in got:
        by.setdefault(g.query_id, []).append(g)
    assert set(by) == {int(i) for i in ids if i % 100 == 0}
    for q, found in by.items():
        found.sort(key=lambda g: g.rank)
        d = np.sqrt(((m - m[ids == q][0]) ** 2).sum(1))
        d[ids == q] = np.inf
        best = np.lexsort((ids, d))[:10]
        assert [g.rank for g in found] == list(range(1, 11)) and all(math.isclose(g.score, d[ids == g.vec_id][0], abs_tol=1e-12) for g in found)
        hit += len({int(ids[b]) for b in best} & {g.vec_id for g in found})
        total += 10
    assert hit / total >= 0.9
    few = table.filter("vec_id < 4")
    assert ann.nearest(few, few.filter("vec_id = 0")).count() == 3 and ann.nearest(table.limit(0), table.limit(0)).count() == 0


def test_neighbours_of_outliers_and_copies(spark):
    """A query that is a centroid, or one of a few copies that have their own, still gets its ten nearest."""
    r = np.random.default_rng(9)
    x = r.normal(size=(2000, 8))
    x[0] = [900.0] + [0.0] * 7
    x[1999] = [0.0, 700.0] + [0.0] * 6
    x[[500, 501, 502]] = [0.0, 0.0, 800.0] + [0.0] * 5
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    # one id many times over: as a candidate it counts once
    rows += [(3000, (v * 0.01 + [0, 0, 0, -600.0, 0, 0, 0, 0]).tolist()) for v in x[1000:1030]]
    table = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = {}
    for g in ann.nearest(table, table.filter("vec_id in (0, 500, 501, 1999)")).collect():
        got.setdefault(g.query_id, []).append((g.rank, g.vec_id))
    ids, m = np.asarray([i for i, _ in rows]), np.asarray([v for _, v in rows])
    assert set(got) == {0, 500, 501, 1999}
    for q, found in got.items():
        assert [k for k, _ in sorted(found)] == list(range(1, 11))
        d = np.sqrt(((m - x[q]) ** 2).sum(1))
        best = [int(ids[b]) for b in np.lexsort((ids, d)) if ids[b] != q][:10]
        assert len(set(best) & {v for _, v in found}) >= 9
    # all vectors of the sample are centroids, so no distance to the nearest one is usual
    assert ann.usual(np.zeros(5), x[:5]) > 0 and ann.usual(np.zeros(5), np.ones((5, 3))) == 0
    # thirty rows of one id fill the lists next to the query
    many = spark.createDataFrame([(1, [5.0, i / 1000]) for i in range(30)] + [(2, [5.0, 0.5])] + [(10 + i, [-5.0 - i % 7, float(i % 9)]) for i in range(1200)], "vec_id bigint, embedding array<double>")
    assert ann.nearest(many, many.filter("vec_id = 2")).count() == 10


def test_centroid_search_meets_few(spark):
    """The beam meets a fraction of the centroids, finds the nearest, and widens until the lists hold enough."""
    r = np.random.default_rng(3)
    spots = r.normal(size=(40, 24)) * 2
    x = spots[r.integers(0, 40, 12_000)] + r.normal(size=(12_000, 24))
    centroids = ann.tree_means(x, 1500)
    assert abs(len(centroids) - 1500) < 150
    router = ann.Router(centroids, 1.1, 1.0)
    router.homes[:], router.enough = 1, 11
    asked = x[:400]
    ids, _ = router.search(asked, ann.BEAM)
    assert router.met / len(asked) < 0.35 * len(centroids)
    dist = ann.squared(asked, centroids)
    assert (ids[:, 0] == dist.argmin(1)).mean() > 0.95
    router.met = 0
    lists = router.probes(asked)
    assert router.met / len(asked) < 0.6 * len(centroids) and all(len(set(p)) == len(p) >= 11 for p in lists)
    near = (np.maximum(np.sqrt(dist.min(1)), 1.0) * 1.1) ** 2
    assert np.mean([len(set(p) & set(np.flatnonzero(d <= n))) / max(1, (d <= n).sum()) for p, d, n in zip(lists, dist, near)]) > 0.95
    router.homes[:] = 0
    router.homes[7], router.enough = 5, 3
    assert all(7 in p for p in router.probes(asked[:5]))


def test_far_queries_get_their_ten(spark):
    r = np.random.default_rng(21)
    x = r.normal(size=(3000, 8)) * 0.1 + r.integers(0, 5, (3000, 1))
    far = [[1e3, 0, 0, 0, 0, 0, 0, 0], [0, -1e4, 0, 0, 0, 0, 0, 0], [0, 0, 5e3, 0, 0, 0, 0, 1], [2e3] * 8]
    rows = [(i, list(map(float, v))) for i, v in enumerate(x)] + [(10_000 + i, list(map(float, v))) for i, v in enumerate(far)]
    table = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = ann.nearest(table, table.filter("vec_id >= 10000")).groupBy("query_id").count().collect()
    assert sorted((g.query_id, g["count"]) for g in got) == [(10_000 + i, 10) for i in range(4)]


# --- pipeline ------------------------------------------------------------------
def test_pipeline_against_brute_force(spark, tmp_path, sf):
    pipeline = pytest.importorskip("corpus_pipeline")
    base = spark.read.parquet(f"{sf}/documents.parquet")
    extra = spark.createDataFrame([(90_001, None, "en", "s", 0), (90_002, "12 34", "en", "s", 5), (90_003, "", None, None, 0)], base.schema)
    base.unionByName(extra).write.parquet(f"{tmp_path}/documents.parquet")
    spark.read.parquet(f"{sf}/benchmark.parquet").write.parquet(f"{tmp_path}/benchmark.parquet")
    pieces = pipeline.run(spark, str(tmp_path)).collect()
    docs = {r.doc_id: r.text for r in base.collect()}
    scorer = lang_id.Scorer(lang_id.train(base.unionByName(extra).select("lang", "text")))
    docs = {d: t for d, t in docs.items() if scorer.score(t)[0] != "und" and scorer.score(t)[1] >= 0.5}
    classes = brute_classes(docs.items(), 5, 80)
    docs = {d: t for d, t in docs.items() if classes[d][2]}
    bad = {h[1] for h in brute_hits(docs.items(), [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()], 10) if h[-1]}
    check_packing(pieces, [(d, t) for d, t in docs.items() if d not in bad], 2048)


def test_texts_that_share_an_id(spark):
    """Rows that share an id and are no near-duplicates all stay; each class keeps one row; rows repeated stay once."""
    a, b, c = "one two three four five six seven", "entirely different words stand in here now", "x y z"
    rows = [(1, a, "p"), (1, b, "q"), (2, c, "r"), (3, a, "s"), (3, b.upper(), "t"), (1, a, "p"), (None, a, "u"), (None, a, "u"), (4, "", "v"), (4, None, "w"), (5, c + " ", "x"), (6, "other text of six whole words", "y")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, same string")
    kept = near_dup.keep_one(docs)
    assert kept.columns == docs.columns
    want = [(1, a, "p"), (1, b, "q"), (2, c, "r"), (None, a, "u"), (None, a, "u"), (4, "", "v"), (4, None, "w"), (6, "other text of six whole words", "y")]
    assert sorted(map(repr, map(tuple, kept.collect()))) == sorted(map(repr, want))
    got = {(x.doc_id, x.component_id) for x in near_dup.duplicate_classes(docs).collect()}
    assert got == {(1, 1), (2, 2), (3, 1), (None, None), (4, 4), (5, 2), (6, 6)}
