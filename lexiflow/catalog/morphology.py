"""Affix stripping under tag contracts, automata, rules, on the word types of ``documents``."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from lexiflow.catalog.base import TAGGED, VOCAB, lexicon, lexicon_sql, tagged_sentences, word_arrays
from lexiflow.operators import fsa, morph
from lexiflow.packs import LATIN
from lexiflow.packs.latin import LETTER
from lexiflow.plans.staging import written

QUERIES, ORACLES = {}, {}
STEM = 50  # stems must be this frequent
LEAST = 3


def query(sql: str | None = None):
    def put(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return put


MOST = morph.longest(LATIN)


def affix_sql(kind: str | None = None) -> str:
    rows = ", ".join(f"('{g}', '{side}', '{t}', '{y}', {acc!r}, '{back}')" for g, side, t, y, _, acc, back, _ in morph.affix_rows(LATIN, kind))
    return f"aff(lang, side, affix, yields, accepts, back) AS (VALUES {rows})"


#: Stems are frequent words; every type is analysed, rare ones too.
STEMS = f"stems AS (SELECT lang, word, n, cat FROM lexicon WHERE n >= {STEM}), targets AS (SELECT lang, word FROM lexicon)"
BASE = f"{lexicon_sql(1)}, {affix_sql()}, {STEMS}"


def levels_sql(depth: int, mode: str, targets: str = "targets") -> str:
    """Forms after one to ``depth`` affixes are off; the ends of a form are join keys."""
    out = [f"l0 AS (SELECT lang, word, word AS form, '' AS prefixes, '' AS suffixes, CAST(NULL AS VARCHAR[]) AS need, CAST(NULL AS VARCHAR) AS tag, 0 AS k FROM {targets})"]
    fits = "(p.need IS NULL OR list_contains(p.need, s.yields) OR s.yields = 'X')" if mode == "chain" else "TRUE"
    need = "list_distinct(list_concat(s.accepts, coalesce(p.need, [])))" if mode == "union" else "s.accepts"
    for n in range(1, depth + 1):
        sides = []
        for side, end, form, pre, suf in (
            ("suffix", "right(p.form, p.size)", "left(p.form, length(p.form) - p.size) || s.back", "p.prefixes", "CASE WHEN p.suffixes = '' THEN s.affix ELSE s.affix || '+' || p.suffixes END"),
            ("prefix", "left(p.form, p.size)", "substr(p.form, p.size + 1)", "CASE WHEN p.prefixes = '' THEN s.affix ELSE p.prefixes || '+' || s.affix END", "p.suffixes"),
        ):
            sides.append(f"SELECT p.lang, p.word, {form} AS form, {pre} AS prefixes, {suf} AS suffixes, {need} AS need, coalesce(p.tag, s.yields) AS tag, p.k + 1 AS k FROM cut{n} p JOIN aff s ON s.lang = p.lang AND s.side = '{side}' AND s.affix = {end} WHERE {fits} AND length({form}) >= {LEAST}")
        out.append(f"cut{n} AS (SELECT *, unnest(generate_series(1, least({MOST}, length(form) - 1))) AS size FROM l{n - 1} WHERE length(form) > 1)")
        out.append(f"l{n} AS ({' UNION ALL '.join(sides)})")
    union = " UNION ALL ".join(f"SELECT * FROM l{n}" for n in range(1, depth + 1))
    check = "" if mode == "unchecked" else " WHERE list_contains(x.need, st.cat)"
    found = f"analyses AS (SELECT DISTINCT x.lang, x.word, x.form AS stem, st.cat AS stem_tag, x.prefixes, x.suffixes, x.k AS n_affixes, x.tag, st.n FROM ({union}) x JOIN stems st ON st.lang = x.lang AND st.word = x.form{check})"
    return ", ".join([*out, found])


def analyses_sql(depth: int, mode: str, kind: str | None = None) -> str:
    return f"WITH {lexicon_sql(1)}, {affix_sql(kind)}, {STEMS}, {levels_sql(depth, mode)}"


def staged(spark, sf):
    """All word types with count and majority tag, written once."""
    return written(lexicon(spark, sf, 1), "lexicon")


def analyses(spark, sf, depth: int, mode: str, kind: str | None = None):
    """Analyses of all word types over the frequent ones as stems, and the table of types."""
    lex = staged(spark, sf)
    return morph.analyse_table(lex.select("lang", "word"), lex.filter(F.col("n") >= STEM), morph.affix_table(spark, LATIN, kind), MOST, depth, mode, LEAST), lex


def _stems(name: str, depth: int, mode: str, kind: str | None = None) -> None:
    def run(spark, sf):
        return analyses(spark, sf, depth, mode, kind)[0]

    run.__name__ = name
    QUERIES[name] = run
    ORACLES[name] = analyses_sql(depth, mode, kind) + " SELECT lang, word, stem, stem_tag, prefixes, suffixes, n_affixes, tag FROM analyses"


for _name, _depth, _mode, _kind in (
    ("stem_one_affix", 1, "chain", None), ("stem_chain_two", 2, "chain", None), ("stem_chain_three", 3, "chain", None), ("stem_union_mode", 2, "union", None),
    ("stem_no_tag_check", 2, "unchecked", None), ("stem_inflectional", 2, "chain", "infl"), ("stem_derivational", 2, "chain", "deriv"),
):
    _stems(_name, _depth, _mode, _kind)

BEST = """ SELECT lang, word, stem, stem_tag, prefixes, suffixes, tag FROM (SELECT a.*, row_number() OVER (PARTITION BY a.lang, a.word
  ORDER BY (a.tag = o.cat OR (a.tag = 'X' AND o.cat IN ('N', 'V'))) DESC, n_affixes, length(stem) DESC, a.n DESC, stem, prefixes, suffixes, tag) AS r FROM analyses a JOIN lexicon o ON o.lang = a.lang AND o.word = a.word) WHERE r = 1"""


@query(analyses_sql(3, "chain") + BEST)
def stem_best(spark, sf):
    """The best path of each word: whole-word tag, fewest affixes, longest stem, most frequent."""
    found, lex = analyses(spark, sf, 3, "chain")
    return morph.best_stem(found, lex)


@query(f"WITH {BASE}, cut AS (SELECT *, unnest(generate_series(1, least({MOST}, length(word) - 1))) AS size FROM targets WHERE length(word) > 1), f AS (SELECT c.lang, c.word, s.affix, left(c.word, length(c.word) - size) || s.back AS stem FROM cut c JOIN aff s ON s.lang = c.lang AND s.side = 'suffix' AND s.affix = right(c.word, size) WHERE s.back <> '') SELECT f.lang, f.word, f.affix, f.stem, t.cat AS stem_tag FROM f JOIN stems t ON t.lang = f.lang AND t.word = f.stem")
def stem_rewrite(spark, sf):
    """Letters come back when the affix goes: the packs' repairing affixes alone, whatever the stem's tag."""
    lex = staged(spark, sf)
    repairing = morph.affix_table(spark, LATIN).filter("back != ''")
    found = morph.analyse_table(lex.select("lang", "word"), lex.filter(F.col("n") >= STEM), repairing, MOST, 1, "unchecked", 1)
    return found.select("lang", "word", F.col("suffixes").alias("affix"), "stem", "stem_tag")


@query(f"""WITH {BASE}, pair AS (SELECT lang, word AS a, lead(word) OVER (PARTITION BY doc_id, sent_id ORDER BY pos) AS b FROM tok),
cut AS (SELECT *, unnest(generate_series(1, least({MOST}, length(b) - 1))) AS size FROM (SELECT DISTINCT lang, a, b FROM pair WHERE length(b) > 1)),
cand AS (SELECT p.lang, a, b, s.affix, a || left(b, length(b) - size) || s.back AS stem FROM cut p JOIN aff s ON s.lang = p.lang AND s.side = 'suffix' AND s.affix = right(p.b, p.size))
SELECT DISTINCT c.lang, c.a || ' ' || c.b AS phrase, c.stem, c.affix FROM cand c JOIN stems t ON t.lang = c.lang AND t.word = c.stem""")
def stem_half_space_retry(spark, sf):
    """Phrases of two parts whose affix comes off only once the inner space is taken out."""
    from lexiflow.catalog.base import word_arrays

    lex = lexicon(spark, sf, 1)
    pairs = word_arrays(spark, sf).select("lang", F.explode(F.expr("transform(slice(words, 1, size(words) - 1), (w, i) -> struct(w AS a, words[i + 1] AS b))")).alias("p")).select("lang", "p.a", "p.b").distinct()
    cut = pairs.filter("length(b) > 1").select("*", F.explode(F.sequence(F.lit(1), F.least(F.lit(MOST), F.length("b") - 1))).alias("size")).withColumn("affix", F.expr("right(b, size)"))
    suffixes = morph.affix_table(spark, LATIN).filter("side = 'suffix'").select("lang", "affix", "back")
    forms = cut.join(F.broadcast(suffixes), ["lang", "affix"]).withColumn("stem", F.concat("a", F.expr("left(b, length(b) - size)"), "back"))
    known = lex.filter(F.col("n") >= STEM).select("lang", F.col("word").alias("stem"))
    return forms.join(known, ["lang", "stem"]).select("lang", F.concat_ws(" ", "a", "b").alias("phrase"), "stem", "affix").distinct()


#: Affixes of the packs that words of ``documents`` begin or end with.
FOUND = f"""{VOCAB}, pack(lang, side, affix) AS (VALUES {", ".join(f"('{g}', '{side}', '{t}')" for g, side, t in sorted({(g, a.side, a.text) for g, p in LATIN.items() for a in p.affixes}))}),
cuts AS (SELECT lang, word, unnest(generate_series(1, least({MOST}, length(word)))) AS k FROM vocab),
found AS (SELECT DISTINCT p.lang, p.side, p.affix FROM (SELECT DISTINCT lang, 'suffix' AS side, right(word, k) AS affix FROM cuts UNION ALL SELECT DISTINCT lang, 'prefix', left(word, k) FROM cuts) JOIN pack p USING (lang, side, affix))"""


def found_edges(spark, sf, minimal: bool = True):
    """The automata of the affixes that words of ``documents`` begin or end with, as a relation; the packs bound their number."""
    types = word_arrays(spark, sf).select("lang", F.explode("words").alias("word")).distinct()
    sizes = F.sequence(F.lit(1), F.least(F.lit(MOST), F.length("word")))
    ends = lambda side, cut: F.transform(sizes, lambda k: F.struct(F.lit(side).alias("side"), cut(k).alias("affix")))
    cuts = F.concat(ends("prefix", lambda k: F.col("word").substr(F.lit(1), k)), ends("suffix", lambda k: F.col("word").substr(F.length("word") - k + 1, k)))
    pack = morph.affix_table(spark, LATIN).select("lang", "side", "affix").distinct()
    rows = types.select("lang", F.inline(cuts)).join(F.broadcast(pack), ["lang", "side", "affix"]).distinct().collect()
    texts: dict[tuple[str, str], list[str]] = {}
    for r in rows:
        texts.setdefault((r.lang, r.side), []).append(r.affix)
    return fsa.relation(spark, texts, minimal)


def _trie_sql() -> str:
    return f"WITH {FOUND}, aff AS (SELECT lang, side, CASE side WHEN 'suffix' THEN reverse(affix) ELSE affix END AS t FROM found), pre AS (SELECT DISTINCT lang, side, left(t, k) AS p, k FROM (SELECT *, unnest(generate_series(1, length(t))) AS k FROM aff))"


@query(_trie_sql() + " SELECT lang, side, count(*) + 1 AS states, (SELECT count(DISTINCT t) FROM aff a WHERE a.lang = pre.lang AND a.side = pre.side) AS accepting, count(*) AS edges FROM pre GROUP BY lang, side")
def fsa_stats(spark, sf):
    """States, accepting states and edges of each automaton of the affixes that ``documents`` shows (before minimising)."""
    e = found_edges(spark, sf, minimal=False)
    return e.groupBy("lang", "side").agg((F.count_distinct("dst") + 1).alias("states"), F.count_distinct(F.when(F.col("accepting"), F.col("dst"))).alias("accepting"), F.count("*").alias("edges"))


@query(_trie_sql() + " SELECT lang, side, right(p, 1) AS ch, CAST(k AS BIGINT) AS depth, count(*) AS n FROM pre GROUP BY ALL")
def fsa_edges(spark, sf):
    """Edges by character and depth; depths come from walking the relation outward from the start."""
    e = found_edges(spark, sf, minimal=False)
    front, out = e.filter("src = 0").withColumn("depth", F.lit(1).cast("long")), None
    for k in range(2, MOST + 2):
        out = front if out is None else out.unionByName(front)
        reached = front.select("lang", "side", F.col("dst").alias("src"))
        front = e.join(F.broadcast(reached), ["lang", "side", "src"]).withColumn("depth", F.lit(k).cast("long"))
    return out.groupBy("lang", "side", "ch", "depth").agg(F.count("*").alias("n"))


@query(f"WITH {BASE} SELECT DISTINCT t.lang, t.word, s.affix FROM (SELECT *, unnest(generate_series(1, least({MOST}, length(word)))) AS size FROM targets) t JOIN aff s ON s.lang = t.lang AND s.side = 'suffix' AND s.affix = right(t.word, t.size)")
def fsa_accepts(spark, sf):
    """Affixes that the suffix automaton finds at the end of each word, by joins with the edge relation."""
    e = F.broadcast(fsa.edge_table(spark, LATIN, minimal=False).filter("side = 'suffix'").select("lang", "src", "ch", "dst", "accepting"))
    at, out = lexicon(spark, sf, 1).select("lang", "word", F.lit(0).alias("src"), F.lit(0).alias("k")), None
    for _ in range(MOST):
        nxt = at.filter("k < length(word)").withColumn("ch", F.expr("substr(word, length(word) - k, 1)")).join(e, ["lang", "src", "ch"])
        hit = nxt.filter("accepting").select("lang", "word", F.expr("substr(word, length(word) - k)").alias("affix"))
        out = hit if out is None else out.unionByName(hit)
        at = nxt.select("lang", "word", F.col("dst").alias("src"), (F.col("k") + 1).alias("k"))
    return out


CODE = "CASE tag " + " ".join(f"WHEN '{t}' THEN '{c}'" for t, c in LETTER.items()) + " END"
RULES = [(lang, r.rule_id, morph.pattern(r, LETTER)) for lang, p in LATIN.items() for r in p.rules]
RULES_SQL = "rules(lang, rule_id, pattern) AS (VALUES " + ", ".join(map(str, RULES)) + ")"


@query(f"""WITH {TAGGED}, {RULES_SQL}, s AS (SELECT lang, doc_id, sent_id, string_agg({CODE}, '' ORDER BY pos) AS t FROM tagged GROUP BY ALL)
SELECT lang, rule_id, CAST(sum(len(regexp_extract_all(t, pattern))) AS BIGINT) AS n FROM s JOIN rules USING (lang) GROUP BY ALL""")
def rule_match(spark, sf):
    """The packs' constituent rules with optional slots, compiled to patterns over a sentence's tag letters."""
    code = F.create_map(*[F.lit(x) for kv in LETTER.items() for x in kv])
    t = tagged_sentences(spark, sf).select("lang", F.array_join(F.transform("tags", lambda x: code[x]), "").alias("t"))
    rules = F.broadcast(spark.createDataFrame(RULES, "lang string, rule_id string, pattern string"))
    return t.join(rules, "lang").groupBy("lang", "rule_id").agg(F.sum(F.size(F.regexp_extract_all("t", F.col("pattern"), F.lit(0)))).cast("long").alias("n"))


ENDINGS = [(lang, end, *shows) for lang, p in LATIN.items() for end, shows in p.verb_endings.items()]


def _ending_sql(place: int, default: str) -> str:
    arms = [f"WHEN lang = '{e[0]}' AND ends_with(word, '{e[1]}') THEN '{e[place]}'" for e in ENDINGS if e[place]]
    return f"CASE {' '.join(arms)} ELSE '{default}' END"


@query(f"""WITH {TAGGED}, x AS (SELECT *, lag(tag) OVER w AS p FROM tagged WINDOW w AS (PARTITION BY doc_id, sent_id ORDER BY pos))
SELECT lang, CASE WHEN p = 'AUX' THEN 'perfect' ELSE {_ending_sql(2, 'present')} END AS tense, {_ending_sql(3, 'other')} AS person, count(*) AS n FROM x WHERE tag = 'V' GROUP BY ALL""")
def verb_features(spark, sf):
    """Tense and person of verbs: the packs' rule of auxiliary and verb first, then the ending."""
    before = F.concat(F.array(F.lit(None).cast("string")), F.slice("tags", 1, F.size("tags") - 1)).alias("p")
    x = tagged_sentences(spark, sf).select("lang", F.inline(F.arrays_zip("words", "tags", before))).toDF("lang", "word", "tag", "p").filter("tag = 'V'")
    tense = F.when(F.col("p") == "AUX", "perfect").otherwise(F.expr(_ending_sql(2, "present").replace("ends_with", "endswith")))
    return x.select("lang", tense.alias("tense"), F.expr(_ending_sql(3, "other").replace("ends_with", "endswith")).alias("person")).groupBy("lang", "tense", "person").agg(F.count("*").alias("n"))


# --- W3: constructed words with known stems ------------------------------------------
#: Fifty words a language and number of affixes: a stem of three to six letters with one suffix, a prefix and a
#: suffix, or a prefix and two suffixes that the contracts allow.
EACH = 50
PLAIN = "s.side = 'suffix' AND s.back = ''"
GOLD = f"""gold AS (SELECT lang, word, stem, k FROM (SELECT *, row_number() OVER (PARTITION BY lang, k ORDER BY md5(word || '-' || stem), word, stem) AS r FROM (
  SELECT st.lang, st.word || s.affix AS word, st.word AS stem, 1 AS k FROM stems st JOIN aff s ON s.lang = st.lang AND {PLAIN} AND list_contains(s.accepts, st.cat) WHERE length(st.word) BETWEEN 3 AND 6
  UNION SELECT st.lang, p.affix || st.word || s.affix, st.word, 2 FROM stems st JOIN aff s ON s.lang = st.lang AND {PLAIN} AND list_contains(s.accepts, st.cat)
    JOIN aff p ON p.lang = st.lang AND p.side = 'prefix' AND list_contains(p.accepts, s.yields) WHERE length(st.word) BETWEEN 3 AND 6
  UNION SELECT st.lang, p.affix || st.word || s.affix || s2.affix, st.word, 3 FROM stems st JOIN aff s ON s.lang = st.lang AND {PLAIN} AND list_contains(s.accepts, st.cat)
    JOIN aff s2 ON s2.lang = st.lang AND s2.side = 'suffix' AND s2.back = '' AND list_contains(s2.accepts, s.yields)
    JOIN aff p ON p.lang = st.lang AND p.side = 'prefix' AND list_contains(p.accepts, s2.yields) WHERE length(st.word) BETWEEN 3 AND 6)) WHERE r <= {EACH})"""


def gold_words(spark, lex):
    """(lang, word, stem, k): constructed words of one to three affixes whose stem is known."""
    stems = lex.filter((F.col("n") >= STEM) & F.length("word").between(3, 6)).select("lang", F.col("word").alias("stem"), "cat")
    affixes = morph.affix_table(spark, LATIN).filter("back = ''").select("lang", "side", "affix", "yields", "accepts")
    end = lambda k: F.broadcast(affixes.filter("side = 'suffix'").toDF("lang", f"side{k}", f"s{k}", f"y{k}", f"a{k}"))
    front = F.broadcast(affixes.filter("side = 'prefix'").toDF("lang", "pside", "p", "py", "pa"))
    one = stems.join(end(1), "lang").filter(F.array_contains("a1", F.col("cat")))
    two = one.join(front, "lang").filter(F.array_contains("pa", F.col("y1")))
    three = one.join(end(2), "lang").filter(F.array_contains("a2", F.col("y1"))).join(front, "lang").filter(F.array_contains("pa", F.col("y2")))
    made = [d.select("lang", F.concat(*parts).alias("word"), "stem", F.lit(k).alias("k")) for k, (d, parts) in enumerate(((one, ("stem", "s1")), (two, ("p", "stem", "s1")), (three, ("p", "stem", "s1", "s2"))), 1)]
    both = made[0].unionByName(made[1]).unionByName(made[2]).distinct()
    order = W.partitionBy("lang", "k").orderBy(F.md5(F.concat_ws("-", "word", "stem").cast("binary")), "word", "stem")
    return both.withColumn("r", F.row_number().over(order)).filter(F.col("r") <= EACH).drop("r")


def _gold_analyses(spark, sf, mode: str):
    lex = staged(spark, sf)
    gold = written(gold_words(spark, lex), "gold")
    found = morph.analyse_table(gold.select("lang", "word").distinct(), lex.filter(F.col("n") >= STEM), morph.affix_table(spark, LATIN), MOST, 3, mode, LEAST)
    return gold, found.select("lang", "word", "stem").distinct()


def gold_sql(mode: str) -> str:
    return f"WITH {BASE}, {GOLD}, chosen AS (SELECT DISTINCT lang, word FROM gold), {levels_sql(3, mode, 'chosen')}, found AS (SELECT DISTINCT lang, word, stem FROM analyses)"


COUNTS = "(SELECT count(*) FROM (SELECT DISTINCT lang, word, stem FROM gold)) AS wanted, (SELECT count(*) FROM found) AS returned, (SELECT count(*) FROM found f SEMI JOIN gold g USING (lang, word, stem)) AS right"


def analyser_scores(spark, sf, mode: str):
    gold, found = _gold_analyses(spark, sf, mode)
    keys = ["lang", "word", "stem"]
    both = gold.select(*keys).distinct().withColumn("g", F.lit(1)).join(found.withColumn("f", F.lit(1)), keys, "full")
    return both.agg(F.lit(mode).alias("mode"), F.count("g").alias("wanted"), F.count("f").alias("returned"), F.count_if(F.col("g").isNotNull() & F.col("f").isNotNull()).alias("right"))


for _mode in ("chain", "union", "unchecked"):
    QUERIES[f"analyser_pr_{_mode}"] = (lambda mode: lambda spark, sf: analyser_scores(spark, sf, mode))(_mode)
    ORACLES[f"analyser_pr_{_mode}"] = f"{gold_sql(_mode)} SELECT '{_mode}' AS mode, {COUNTS}"


@query(f"{gold_sql('chain')}, c AS (SELECT {COUNTS.replace('AS right', 'AS right_ones')}) SELECT round(c.right_ones / returned, 6) AS precision, round(c.right_ones / wanted, 6) AS recall, round(2 * c.right_ones / (returned + wanted), 6) AS f1 FROM c")
def analyser_f1(spark, sf):
    """Precision, recall and their harmonic mean of the tag-checked analyser."""
    c = analyser_scores(spark, sf, "chain")
    r = F.col("right")
    return c.select(F.round(r / F.col("returned"), 6).alias("precision"), F.round(r / F.col("wanted"), 6).alias("recall"), F.round(2 * r / (F.col("returned") + F.col("wanted")), 6).alias("f1"))


@query(f"{gold_sql('chain')} SELECT g.k AS n_affixes, count(*) AS words, count(*) FILTER (WHERE f.stem IS NOT NULL) AS right FROM (SELECT DISTINCT lang, word, stem, k FROM gold) g LEFT JOIN found f ON f.lang = g.lang AND f.word = g.word AND f.stem = g.stem GROUP BY g.k")
def analyser_by_affixes(spark, sf):
    """Recall of the analyser by the number of affixes that a word was made with."""
    gold, found = _gold_analyses(spark, sf, "chain")
    hit = gold.join(found.withColumn("hit", F.lit(1)), ["lang", "word", "stem"], "left")
    return hit.groupBy(F.col("k").alias("n_affixes")).agg(F.count("*").alias("words"), F.count("hit").alias("right"))


@query(gold_sql("chain") + " SELECT g.lang, count(*) AS returned, count(*) FILTER (WHERE length(f.stem) < length(g.stem)) AS over_stemmed FROM found f JOIN (SELECT lang, word, max(stem) AS stem FROM gold GROUP BY ALL) g USING (lang, word) GROUP BY g.lang")
def overstemming_rate(spark, sf):
    """Returned stems that are shorter than the known one."""
    gold, found = _gold_analyses(spark, sf, "chain")
    g = gold.groupBy("lang", "word").agg(F.max("stem").alias("want"))
    return found.join(g, ["lang", "word"]).groupBy("lang").agg(F.count("*").alias("returned"), F.count_if(F.length("stem") < F.length("want")).alias("over_stemmed"))


SIZES = [(lang, len(p.rules), sum(a.side == "prefix" for a in p.affixes), sum(a.side == "suffix" for a in p.affixes), sum(a.kind == "deriv" for a in p.affixes), len(p.closed_class)) for lang, p in LATIN.items()]


@query(f"WITH {lexicon_sql()}, g(lang, rules, prefixes, suffixes, derivational, closed) AS (VALUES {', '.join(map(str, SIZES))}) SELECT g.*, l.entries FROM g JOIN (SELECT lang, count(*) AS entries FROM lexicon GROUP BY lang) l USING (lang)")
def grammar_size(spark, sf):
    """Rules, affixes by side, derivational ones, function words and lexicon entries of each language."""
    g = spark.createDataFrame(SIZES, "lang string, rules int, prefixes int, suffixes int, derivational int, closed int")
    return lexicon(spark, sf).groupBy("lang").agg(F.count("*").alias("entries")).join(F.broadcast(g), "lang")
