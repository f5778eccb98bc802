"""The whole chain on the tables, and its measures on planted faults and phenomena."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from lexiflow.catalog.base import TAGGED, lexicon_part, quoted, sentences, table, tagged_sentences, word_arrays
from lexiflow.catalog.lexical import LIGHT_MOST, paths_sql, plain_sql
from lexiflow.catalog.morphology import LEAST, MOST, STEM, STEMS, affix_sql, analyses, levels_sql, staged
from lexiflow.catalog.texts import CLASS_SQL, PAGE, RUNS_SQL, SPACED
from lexiflow.functions import text as X
from lexiflow.operators import chain, morph, segment, spell, tagger
from lexiflow.packs import LATIN
from lexiflow.plans.staging import written

QUERIES, ORACLES = {}, {}
KNOWN, PART, TWO = 5, 50, 2


def query(sql: str | None = None):
    def put(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return put


def lexicon_of(spark, sf) -> chain.Lexicon:
    return chain.Lexicon(staged(spark, sf), KNOWN, STEM, PART)


# --- the chain in SQL --------------------------------------------------------------------
MAP = LATIN["en"].char_map
CLOSED_SQL = "closed(lang, word, tag) AS (VALUES " + ", ".join(f"('{g}', '{w}', '{t}')" for (g, w), t in sorted(tagger.closed_words(LATIN).items())) + ")"
LIGHT_SQL = "light(lang, affix, yields) AS (VALUES " + ", ".join(f"('{g}', '{t}', '{y}')" for g, side, t, y, _, _, _, li in morph.affix_rows(LATIN) if li and side == "suffix") + ")"


def clean_sql(col: str) -> str:
    unified = f"translate(lower({col}), '{''.join(MAP).replace(chr(39), chr(39) * 2)}', '{''.join(MAP.values()).replace(chr(39), chr(39) * 2)}')"
    spaced = SPACED.replace("text", unified, 1)
    return rf"regexp_replace(regexp_replace({spaced}, '(\p{{L}})(\d)', '\1 \2', 'g'), '(\d)(\p{{L}})', '\1 \2', 'g')"


HEAD = f"WITH {TAGGED.replace('sent AS', 'RECURSIVE sent AS', 1)}, {lexicon_part(1)}, {affix_sql()}, {STEMS}, {CLOSED_SQL}, {LIGHT_SQL}"


def chain_sql(source: str) -> str:
    """Tokens of ``source`` (key, lang, text), their dictionary, the joined tokens and the texts again."""
    return f"""toks AS (SELECT key, lang, unnest(w) AS word, CAST(unnest(generate_series(0, len(w) - 1)) AS BIGINT) AS pos FROM (SELECT key, lang, regexp_extract_all({clean_sql('text')}, '{RUNS_SQL}') AS w FROM {source}) WHERE len(w) > 0),
types AS (SELECT DISTINCT lang, word FROM toks),
rec AS (SELECT lang, word, CASE WHEN form NOT IN ('word', 'abbreviation') THEN 'form' WHEN closed IS NOT NULL THEN 'closed' WHEN cat IS NOT NULL THEN 'lexicon' WHEN form = 'abbreviation' THEN 'abbreviation' END AS how FROM (
  SELECT y.lang, y.word, {CLASS_SQL.replace('(t,', '(y.word,').replace('WHEN t IN', 'WHEN y.word IN')} AS form, c.tag AS closed, k.cat FROM types y LEFT JOIN closed c ON c.lang = y.lang AND c.word = y.word
  LEFT JOIN (SELECT * FROM lexicon WHERE n >= {KNOWN}) k ON k.lang = y.lang AND k.word = y.word)),
r0 AS MATERIALIZED (SELECT lang, word FROM rec WHERE how IS NULL),
lcut AS (SELECT lang, word, right(word, k) AS affix, left(word, length(word) - k) AS stem FROM (SELECT lang, word, unnest(generate_series(1, {LIGHT_MOST})) AS k FROM r0) WHERE length(word) > k),
lkey AS MATERIALIZED (SELECT c.* FROM lcut c JOIN light l ON l.lang = c.lang AND l.affix = c.affix),
by_light AS (SELECT DISTINCT c.lang, c.word FROM lkey c JOIN (SELECT * FROM lexicon WHERE n >= {KNOWN}) s ON s.lang = c.lang AND s.word = c.stem),
r1 AS MATERIALIZED (SELECT * FROM r0 ANTI JOIN by_light USING (lang, word)),
variants AS (SELECT lang, {plain_sql('lang', 'word')} AS variant, max({{n: n, word: word}}).word AS standard FROM lexicon WHERE n >= {KNOWN} AND {plain_sql('lang', 'word')} <> word GROUP BY 1, 2),
by_variant AS (SELECT r.lang, r.word, v.standard AS std FROM r1 r JOIN variants v ON v.lang = r.lang AND v.variant = r.word),
r2 AS MATERIALIZED (SELECT * FROM r1 ANTI JOIN by_variant USING (lang, word)),
{levels_sql(2, 'chain', 'r2')},
by_stem AS (SELECT DISTINCT lang, word FROM analyses),
r3 AS MATERIALIZED (SELECT * FROM r2 ANTI JOIN by_stem USING (lang, word)),
parts_lex AS MATERIALIZED (SELECT lang, word, n FROM lexicon WHERE n >= {PART}),
{paths_sql('r3', 'parts_lex')},
dict AS MATERIALIZED (SELECT lang, word, how, word AS std FROM rec WHERE how IS NOT NULL UNION ALL SELECT lang, word, 'light', word FROM by_light UNION ALL SELECT lang, word, 'variant', std FROM by_variant
  UNION ALL SELECT lang, word, 'stem', word FROM by_stem UNION ALL SELECT lang, word, 'segment', fewest FROM done
  UNION ALL SELECT lang, word, 'unknown', word FROM r3 ANTI JOIN done USING (lang, word)),
near AS (SELECT t.*, d.how, d.std, lead(t.word) OVER o AS nxt, lead(d.how) OVER o AS how_next FROM toks t JOIN dict d ON d.lang = t.lang AND d.word = t.word WINDOW o AS (PARTITION BY t.key ORDER BY t.pos)),
asked AS (SELECT *, CASE WHEN how <> 'form' AND how_next <> 'form' AND (how NOT IN ('closed', 'lexicon') OR how_next NOT IN ('closed', 'lexicon')) THEN word || nxt END AS whole FROM near),
hits AS (SELECT a.*, k.word IS NOT NULL AS hit FROM asked a LEFT JOIN (SELECT lang, word FROM lexicon WHERE n >= {KNOWN}) k ON k.lang = a.lang AND k.word = a.whole),
runs AS (SELECT *, sum(CASE WHEN hit THEN 0 ELSE 1 END) OVER (PARTITION BY key ORDER BY pos) AS run FROM hits),
placed AS (SELECT *, row_number() OVER (PARTITION BY key, run ORDER BY pos) - max(CASE WHEN hit THEN 0 ELSE 1 END) OVER (PARTITION BY key, run) AS place FROM runs),
joined AS (SELECT *, hit AND place % 2 = 1 AS joins FROM placed),
kept AS (SELECT * FROM (SELECT *, coalesce(lag(joins) OVER (PARTITION BY key ORDER BY pos), FALSE) AS gone FROM joined) WHERE NOT gone),
line AS (SELECT key, string_agg(CASE WHEN joins THEN whole ELSE std END, ' ' ORDER BY pos) AS text, count(*) AS n_tokens FROM kept GROUP BY key),
fixed AS (SELECT key, {SPACED} AS standard, n_tokens FROM line)"""


# --- M19: the whole chain on four tables ---------------------------------------------------
SOURCES = rf"""src AS (SELECT 'documents' AS src, 'documents-' || doc_id AS key, lang, text FROM documents
  UNION ALL SELECT 'conversations', 'conversations-' || conv_id || '-' || turn, 'en', text FROM conversations
  UNION ALL SELECT 'benchmark', 'benchmark-' || item_id, 'en', text FROM benchmark
  UNION ALL SELECT 'pages', 'pages-' || page_id, 'en', trim(regexp_replace({PAGE}, '\s+', ' ', 'g')) FROM pages)"""


def sources(spark, sf):
    """(src, key, lang, text) of documents, conversations, benchmark items and pages' visible text; what has no language goes by the English pack."""
    en, key = F.lit("en").alias("lang"), lambda *c: F.concat_ws("-", *c).alias("key")
    parts = [
        table(spark, sf, "documents").select(F.lit("documents").alias("src"), key(F.lit("documents"), "doc_id"), "lang", "text"),
        table(spark, sf, "conversations").select(F.lit("conversations").alias("src"), key(F.lit("conversations"), "conv_id", "turn"), en, "text"),
        table(spark, sf, "benchmark").select(F.lit("benchmark").alias("src"), key(F.lit("benchmark"), "item_id"), en, "text"),
        table(spark, sf, "pages").select(F.lit("pages").alias("src"), key(F.lit("pages"), "page_id"), en, X.visible_text(F.col("html")).alias("text")),
    ]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3])


@query(f"{HEAD}, {SOURCES}, {chain_sql('src')} SELECT s.src, t.lang, d.how, count(*) AS tokens, count(DISTINCT t.word) AS types FROM toks t JOIN src s USING (key) JOIN dict d ON d.lang = t.lang AND d.word = t.word GROUP BY ALL")
def prepare_tokens(spark, sf):
    """How the chain recognises the tokens of four tables: form, function word, lexicon, single letter, light ending, variant, stem, parts, or not."""
    texts = sources(spark, sf)
    cleaned = texts.withColumn("text", chain.clean(F.lower("text"), LATIN["en"]))
    per = chain.tokens(cleaned, ["src"]).groupBy("src", "lang", "word").agg(F.count("*").alias("k"))
    found = chain.dictionary(per.select("lang", "word").distinct(), lexicon_of(spark, sf), LATIN)
    return per.join(found.select("lang", "word", "how"), ["lang", "word"]).groupBy("src", "lang", "how").agg(F.sum("k").alias("tokens"), F.count("*").alias("types"))


@query(f"{HEAD}, {SOURCES}, {chain_sql('src')} SELECT key, md5(standard) AS standard, n_tokens FROM fixed")
def style_correct(spark, sf):
    """Each text of four tables through the whole chain, put together again in the standard style."""
    out = chain.correct(sources(spark, sf), lexicon_of(spark, sf), LATIN, ["key"])
    return out.select("key", F.md5(F.col("standard").cast("binary")).alias("standard"), "n_tokens")


# --- W1: six kinds of faults, 115 in 400 words -----------------------------------------------
KINDS = ("glue_next", "split", "code_point", "glue_digits", "spacing", "variant")
LOOK = "".join(MAP[k] for k in "аеорсху"), "аеорсху"
FAULTS = f"""hurt AS (SELECT lang, word, nxt, CAST(('0x' || substr(h, 9, 1)) AS INTEGER) % 6 AS pick, CAST(length(word) / 2 AS BIGINT) AS mid FROM (
  SELECT lang, word, lead(word) OVER (PARTITION BY doc_id, sent_id ORDER BY pos) AS nxt, md5(doc_id || '-' || sent_id || '-' || pos) AS h FROM tok) WHERE CAST(('0x' || substr(h, 1, 8)) AS BIGINT) % 400 < 115),
fault_rows AS (SELECT lang, CASE pick {' '.join(f"WHEN {i} THEN '{k}'" for i, k in enumerate(KINDS))} END AS kind, word, nxt,
  CASE pick WHEN 0 THEN word || ' ' || nxt WHEN 1 THEN word WHEN 2 THEN word WHEN 3 THEN word || ' 13' WHEN 4 THEN word || ', ' || nxt ELSE word END AS clean,
  CASE pick WHEN 0 THEN word || nxt WHEN 1 THEN CASE WHEN length(word) >= 4 THEN left(word, length(word) // 2) || ' ' || substr(word, length(word) // 2 + 1) END WHEN 2 THEN translate(word, '{LOOK[0]}', '{LOOK[1]}')
    WHEN 3 THEN word || '13' WHEN 4 THEN word || ' ,' || nxt ELSE {plain_sql('lang', 'word')} END AS dirty FROM hurt),
faults AS (SELECT lang, kind, clean, dirty, any_value(word) AS word, any_value(nxt) AS nxt, lang || '|' || kind || '|' || clean || '|' || dirty AS key, dirty AS text, count(*) AS n FROM fault_rows
  WHERE dirty IS NOT NULL AND clean IS NOT NULL AND dirty <> clean GROUP BY lang, kind, clean, dirty)"""


def faults(spark, sf):
    """(lang, kind, clean, dirty, word, nxt, key, text, n): tokens disturbed in six ways, each distinct fault once with its number."""
    pairs = F.arrays_zip("words", F.concat(F.slice("words", 2, F.size("words") - 1), F.array(F.lit(None).cast("string"))).alias("nxt"))
    t = word_arrays(spark, sf).select("doc_id", "lang", "sent_id", F.posexplode(pairs).alias("pos", "t")).select("doc_id", "sent_id", "pos", "lang", F.col("t.words").alias("word"), F.col("t.nxt").alias("nxt"))
    h = F.md5(F.concat_ws("-", F.col("doc_id").cast("string"), F.col("sent_id").cast("string"), F.col("pos").cast("string")).cast("binary"))
    hurt = t.filter(F.conv(F.substring(h, 1, 8), 16, 10).cast("long") % 400 < 115).withColumn("pick", F.conv(F.substring(h, 9, 1), 16, 10).cast("int") % 6)
    cases = {
        "glue_next": (F.concat("word", F.lit(" "), "nxt"), F.concat("word", "nxt")),
        "split": (F.col("word"), F.when(F.length("word") >= 4, F.expr("concat(left(word, length(word) div 2), ' ', substr(word, length(word) div 2 + 1))"))),
        "code_point": (F.col("word"), F.translate("word", *LOOK)),
        "glue_digits": (F.concat("word", F.lit(" 13")), F.concat("word", F.lit("13"))),
        "spacing": (F.concat("word", F.lit(", "), "nxt"), F.concat("word", F.lit(" ,"), "nxt")),
        "variant": (F.col("word"), spell.plain_spelling(F.col("lang"), F.col("word"))),
    }
    kind = clean = dirty = F.lit(None).cast("string")
    for i, k in enumerate(KINDS):
        kind, clean, dirty = F.when(F.col("pick") == i, k).otherwise(kind), F.when(F.col("pick") == i, cases[k][0]).otherwise(clean), F.when(F.col("pick") == i, cases[k][1]).otherwise(dirty)
    rows = hurt.select("lang", "word", "nxt", kind.alias("kind"), clean.alias("clean"), dirty.alias("dirty")).filter("dirty IS NOT NULL AND clean IS NOT NULL AND dirty != clean")
    once = rows.groupBy("lang", "kind", "clean", "dirty").agg(F.first("word").alias("word"), F.first("nxt").alias("nxt"), F.count("*").alias("n"))
    return once.withColumn("key", F.concat_ws("|", "lang", "kind", "clean", "dirty")).withColumn("text", F.col("dirty"))


def repaired(spark, sf):
    """Distinct faults with what the chain makes of them (``standard``), and the lexicon used."""
    held, lex = written(faults(spark, sf), "faults"), lexicon_of(spark, sf)
    return held.join(chain.correct(held.select("key", "lang", "text"), lex, LATIN, ["key"]).select("key", "standard"), "key"), lex


@query(f"{HEAD}, {FAULTS}, {chain_sql('faults')} SELECT f.kind, CAST(sum(f.n) AS BIGINT) AS present, CAST(coalesce(sum(f.n) FILTER (WHERE x.standard = f.clean), 0) AS BIGINT) AS correct FROM faults f JOIN fixed x USING (key) GROUP BY ROLLUP (kind)")
def tokeniser_performance(spark, sf):
    """Faults present and put right by the whole chain, by kind and in all."""
    done, _ = repaired(spark, sf)
    return done.rollup("kind").agg(F.sum("n").alias("present"), F.coalesce(F.sum(F.when(F.col("standard") == F.col("clean"), F.col("n"))), F.lit(0)).alias("correct"))


@query(f"{HEAD}, {FAULTS}, {chain_sql('faults')}, plain AS (SELECT f.*, array_to_string(regexp_extract_all(f.dirty, '[\\p{{L}}\\p{{M}}]+|\\d+|[^\\s\\p{{L}}\\p{{M}}\\d]'), ' ') AS split FROM faults f) "
       f"SELECT kind, CAST(sum(n) AS BIGINT) AS present, CAST(coalesce(sum(n) FILTER (WHERE {SPACED.replace('text', 'split', 1)} = clean), 0) AS BIGINT) AS correct FROM plain GROUP BY ROLLUP (kind)")  # fmt: skip
def tokeniser_baseline(spark, sf):
    """The same faults through the plain tokeniser alone: split at white space, signs and digits."""
    split = X.space_punct(F.array_join(F.regexp_extract_all("dirty", F.lit(r"[\p{L}\p{M}]+|\d+|[^\s\p{L}\p{M}\d]"), F.lit(0)), " "))
    return faults(spark, sf).rollup("kind").agg(F.sum("n").alias("present"), F.coalesce(F.sum(F.when(split == F.col("clean"), F.col("n"))), F.lit(0)).alias("correct"))


CAUSES = """CASE WHEN kind = 'glue_next' AND whole_known THEN 'form_is_known' WHEN kind IN ('glue_next', 'spacing', 'glue_digits', 'code_point') AND NOT word_known OR kind IN ('glue_next', 'spacing') AND NOT next_known THEN 'missing_lexicon'
  WHEN kind IN ('split', 'variant') AND NOT word_known THEN 'missing_lexicon' ELSE 'heuristic' END"""


@query(f"""{HEAD}, {FAULTS}, {chain_sql('faults')}, lost AS (SELECT f.lang, f.kind, f.n, k.word IS NOT NULL AS word_known, m.word IS NOT NULL AS next_known, w.word IS NOT NULL AS whole_known FROM faults f JOIN fixed x USING (key)
  LEFT JOIN (SELECT * FROM lexicon WHERE n >= {KNOWN}) k ON k.lang = f.lang AND k.word = f.word LEFT JOIN (SELECT * FROM lexicon WHERE n >= {KNOWN}) m ON m.lang = f.lang AND m.word = f.nxt
  LEFT JOIN (SELECT * FROM lexicon WHERE n >= {KNOWN}) w ON w.lang = f.lang AND w.word = f.dirty WHERE x.standard <> f.clean)
SELECT kind, {CAUSES} AS cause, CAST(sum(n) AS BIGINT) AS n FROM lost GROUP BY ALL""")
def error_causes(spark, sf):
    """Why faults stay: a word that the lexicon lacks, a glued form that is a word itself, or a heuristic that chose another way."""
    done, lex = repaired(spark, sf)
    known = lex.least(KNOWN)
    mark = lambda col, name: known.select("lang", F.col("word").alias(col), F.lit(True).alias(name))
    lost = done.filter("standard != clean").join(mark("word", "a"), ["lang", "word"], "left").join(mark("nxt", "b"), ["lang", "nxt"], "left").join(mark("dirty", "c"), ["lang", "dirty"], "left")
    facts = lost.select("kind", "n", *[F.coalesce(x, F.lit(False)).alias(y) for x, y in (("a", "word_known"), ("b", "next_known"), ("c", "whole_known"))])
    return facts.groupBy("kind", F.expr(CAUSES).alias("cause")).agg(F.sum("n").alias("n"))


# --- W2: six phenomena in the first hundred sentences of each language --------------------------
DERIV = [(lang, a.text) for lang, p in LATIN.items() for a in p.affixes if a.side == "suffix" and a.kind == "deriv"]
PRE = [(lang, a.text) for lang, p in LATIN.items() for a in p.affixes if a.side == "prefix"]
POST = [(lang, a.text) for lang, p in LATIN.items() for a in p.affixes if a.side == "suffix" and a.kind == "infl" and not a.restore_to]
PHENOMENA = ("derivational", "verb_prefix", "verb_postfix", "abbreviation", "date_or_number", "concatenated")


def _any(pairs, test: str) -> str:
    """Whether a word of a language begins or ends with one of its affixes and has three letters more, in either dialect."""
    arms = []
    for lang in LATIN:
        own = [a for g, a in pairs if g == lang]
        if own:
            arms.append(f"(lang = '{lang}' AND (" + " OR ".join(f"({test}(word, '{a}') AND length(word) >= {len(a) + 3})" for a in own) + "))")
    return "(" + " OR ".join(arms) + ")"


CLOSED_ALL = quoted(sorted({w for p in LATIN.values() for w in p.closed_class if len(w) > 1}))
PHEN = f"""top AS (SELECT lang, doc_id, sent_id, lower(sentence) AS s FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY doc_id, sent_id) AS r FROM sent WHERE length(sentence) > 0) WHERE r <= 100),
items AS (SELECT lang, unnest(regexp_extract_all(s, '{RUNS_SQL}')) AS word FROM top),
vote AS (SELECT lang, word, arg_max(tag, k * 100 + tag_order) AS cat FROM (SELECT *, row_number() OVER (PARTITION BY lang, word ORDER BY tag) AS tag_order FROM votes_all) GROUP BY lang, word),
glued AS (SELECT DISTINCT lang, a.word || b.word AS word FROM (SELECT lang, word FROM closed WHERE length(word) > 1) a JOIN (SELECT lang, word FROM closed WHERE length(word) > 1) b USING (lang)),
found AS (SELECT i.lang, i.word, g.word IS NOT NULL AS concatenated, v.cat, regexp_matches(i.word, '^\\d') AS number, regexp_matches(i.word, '^\\p{{L}}$') AS letter, c.word IS NOT NULL AS closed FROM items i
  LEFT JOIN glued g ON g.lang = i.lang AND g.word = i.word LEFT JOIN vote v ON v.lang = i.lang AND v.word = i.word LEFT JOIN closed c ON c.lang = i.lang AND c.word = i.word),
phen AS (SELECT lang, word, unnest(list_filter([CASE WHEN NOT closed AND {_any(DERIV, 'ends_with')} THEN 'derivational' END, CASE WHEN NOT closed AND cat = 'V' AND {_any(PRE, 'starts_with')} THEN 'verb_prefix' END,
  CASE WHEN NOT closed AND cat = 'V' AND {_any(POST, 'ends_with')} THEN 'verb_postfix' END, CASE WHEN letter AND NOT closed THEN 'abbreviation' END, CASE WHEN number THEN 'date_or_number' END, CASE WHEN concatenated AND NOT closed THEN 'concatenated' END], lambda x: x IS NOT NULL)) AS phenomenon FROM found)"""


@query(f"""{HEAD}, {PHEN}, {levels_sql(2, 'chain')}, own AS (SELECT DISTINCT lang, word FROM phen WHERE phenomenon = 'concatenated'), parts_lex AS MATERIALIZED (SELECT lang, word, n FROM lexicon WHERE n >= {PART}), {paths_sql('own', 'parts_lex')},
seen AS (SELECT DISTINCT lang, word, suffixes <> '' AS post, prefixes <> '' AS pre FROM analyses)
SELECT p.phenomenon, count(*) AS present, count(*) FILTER (WHERE CASE p.phenomenon WHEN 'concatenated' THEN d.word IS NOT NULL WHEN 'verb_prefix' THEN a.word IS NOT NULL WHEN 'derivational' THEN b.word IS NOT NULL WHEN 'verb_postfix' THEN b.word IS NOT NULL ELSE TRUE END) AS handled FROM phen p
LEFT JOIN done d ON d.lang = p.lang AND d.word = p.word LEFT JOIN (SELECT DISTINCT lang, word FROM seen WHERE pre) a ON a.lang = p.lang AND a.word = p.word LEFT JOIN (SELECT DISTINCT lang, word FROM seen WHERE post) b ON b.lang = p.lang AND b.word = p.word GROUP BY ROLLUP (p.phenomenon)""")
def phenomenon_counts(spark, sf):
    """Six phenomena in the first hundred sentences of each language, by plain tests of form and tag, and how many of
    them the engine handles: affixes that the analyser finds, glued function words that it splits, forms that it classes."""
    s = sentences(spark, sf).filter(F.length("sentence") > 0)
    top = s.withColumn("r", F.row_number().over(W.partitionBy("lang").orderBy("doc_id", "sent_id"))).filter("r <= 100")
    items = top.select("lang", F.explode(X.runs(F.lower("sentence"))).alias("word"))
    closed = spark.createDataFrame([(lang, w) for (lang, w) in sorted(tagger.closed_words(LATIN))], "lang string, word string")
    long = closed.filter("length(word) > 1")
    glued = long.join(long.withColumnRenamed("word", "b"), "lang").select("lang", F.concat("word", "b").alias("word"), F.lit(True).alias("two")).distinct()
    lex = staged(spark, sf)
    found = items.join(F.broadcast(glued), ["lang", "word"], "left").join(F.broadcast(closed.withColumn("closed", F.lit(True))), ["lang", "word"], "left").join(lex.select("lang", "word", "cat"), ["lang", "word"], "left")
    open_, verb = F.col("closed").isNull(), F.col("cat") == "V"
    test = lambda pairs, side: F.expr(_any(pairs, side))
    tests = (
        open_ & test(DERIV, "endswith"), open_ & verb & test(PRE, "startswith"), open_ & verb & test(POST, "endswith"),
        F.col("word").rlike(r"^\p{L}$") & open_, F.col("word").rlike(r"^\d"), F.col("two").isNotNull() & open_,
    )
    phen = found.select("lang", "word", F.explode(F.filter(F.array(*[F.when(t, p) for t, p in zip(tests, PHENOMENA)]), lambda x: x.isNotNull())).alias("phenomenon"))
    types = phen.select("lang", "word").distinct()
    seen = morph.analyse_table(types, lex.filter(F.col("n") >= STEM), morph.affix_table(spark, LATIN), MOST, 2, "chain", LEAST)
    seen = seen.groupBy("lang", "word").agg(F.max(F.col("prefixes") != "").alias("pre"), F.max(F.col("suffixes") != "").alias("post"))
    split = segment.segment_words(phen.filter("phenomenon = 'concatenated'").select("lang", "word").distinct(), lex.filter(F.col("n") >= PART), TWO).filter("n_readings > 0").select("lang", "word", F.lit(True).alias("split"))
    both = phen.join(seen, ["lang", "word"], "left").join(split, ["lang", "word"], "left")
    ok = F.expr("CASE phenomenon WHEN 'concatenated' THEN split WHEN 'verb_prefix' THEN pre WHEN 'derivational' THEN post WHEN 'verb_postfix' THEN post ELSE TRUE END")
    return both.rollup("phenomenon").agg(F.count("*").alias("present"), F.count_if(F.coalesce(ok, F.lit(False))).alias("handled"))


@query(f"""WITH {TAGGED}, x AS (SELECT lang, tag, word, lead(tag) OVER w AS t1, lead(tag, 2) OVER w AS t2, lead(tag, 3) OVER w AS t3 FROM tagged WINDOW w AS (PARTITION BY doc_id, sent_id ORDER BY pos))
SELECT lang, CASE WHEN t1 = 'V' THEN 'adjacent' WHEN t2 = 'V' THEN 'one_apart' WHEN t3 = 'V' THEN 'two_apart' ELSE 'no_verb_near' END AS distance, count(*) AS n FROM x WHERE tag = 'AUX' GROUP BY ALL""")
def verb_distance(spark, sf):
    """How far the verb is from its auxiliary: only adjacent pairs are joined, the others are the reference's long-distance errors."""
    t = tagged_sentences(spark, sf).select("lang", F.explode(F.expr("filter(transform(tags, (t, i) -> struct(t AS tag, get(tags, i + 1) AS t1, get(tags, i + 2) AS t2, get(tags, i + 3) AS t3)), x -> x.tag = 'AUX')")).alias("x"))
    return t.groupBy("lang", F.expr("CASE WHEN x.t1 = 'V' THEN 'adjacent' WHEN x.t2 = 'V' THEN 'one_apart' WHEN x.t3 = 'V' THEN 'two_apart' ELSE 'no_verb_near' END").alias("distance")).agg(F.count("*").alias("n"))


# --- M18b: particles by the packs' rules --------------------------------------------------------
RULES = tuple(r for p in LATIN.values() for r in p.contexts)
PARTICLES = [(lang, r.word) for lang, p in LATIN.items() for r in p.contexts]


@query(f"""WITH {TAGGED}, x AS (SELECT t.* EXCLUDE (prev), lag(tag) OVER w AS prev_tag, lag(word) OVER w AS prev, lead(tag) OVER w AS next_tag, lead(word) OVER w AS next FROM tagged t WINDOW w AS (PARTITION BY doc_id, sent_id ORDER BY pos))
SELECT lang, word, CASE lang {' '.join(f"WHEN '{g}' THEN {chain.rule_sql(p.contexts, 'undecided', 'duckdb')}" for g, p in LATIN.items() if p.contexts)} END AS meaning, count(*) AS n
FROM x WHERE {' OR '.join(f"lang = '{g}' AND word = '{w}'" for g, w in sorted(set(PARTICLES)))} GROUP BY ALL""")
def context_rules(spark, sf):
    """Ambiguous particles by the rules of their language's pack, compiled to one expression."""
    edge = F.lit(None).cast("string")
    shift = lambda c, by: F.concat(F.array(edge), F.slice(c, 1, F.size(c) - 1)) if by < 0 else F.concat(F.slice(c, 2, F.size(c) - 1), F.array(edge))
    zipped = F.arrays_zip("words", shift("words", -1).alias("prev"), shift("tags", -1).alias("prev_tag"), shift("words", 1).alias("next"), shift("tags", 1).alias("next_tag"))
    x = tagged_sentences(spark, sf).select("lang", F.inline(zipped)).toDF("lang", "word", "prev", "prev_tag", "next", "next_tag")
    x = x.filter(" OR ".join(f"(lang = '{g}' AND word = '{w}')" for g, w in sorted(set(PARTICLES))))
    meaning = "CASE lang " + " ".join(f"WHEN '{g}' THEN {chain.rule_sql(p.contexts, 'undecided')}" for g, p in LATIN.items() if p.contexts) + " END"
    return x.groupBy("lang", "word", F.expr(meaning).alias("meaning")).agg(F.count("*").alias("n"))


# --- C11: what splitting costs ------------------------------------------------------------------
@query(f"""{HEAD}, unk AS (SELECT lang, word FROM lexicon WHERE n < {PART}), parts_lex AS MATERIALIZED (SELECT lang, word, n FROM lexicon WHERE n >= {PART}), {paths_sql('unk', 'parts_lex')},
k AS (SELECT lang, count(*) AS types, CAST(sum(greatest(0, length(word) - {TWO} + 1) * greatest(0, length(word) - {TWO} + 2) // 2) AS BIGINT) AS probes, sum(pow(2::DOUBLE, length(word) - 1)) AS exhaustive FROM unk GROUP BY lang)
SELECT k.lang, k.types, k.probes, CAST(e.n AS BIGINT) AS pieces, k.exhaustive FROM k JOIN (SELECT lang, count(*) AS n FROM edge GROUP BY lang) e USING (lang)""")
def engine_cost(spark, sf):
    """Look-ups and known pieces of dynamic programming against the splits that an exhaustive search would try."""
    lex = staged(spark, sf)
    words, known = lex.filter(F.col("n") < PART).select("lang", "word"), lex.filter(F.col("n") >= PART)
    size = F.length("word")
    probes = F.greatest(F.lit(0), size - TWO + 1) * F.greatest(F.lit(0), size - TWO + 2)
    k = words.groupBy("lang").agg(F.count("*").alias("types"), F.sum(F.expr(f"(greatest(0, length(word) - {TWO} + 1) * greatest(0, length(word) - {TWO} + 2)) div 2")).cast("long").alias("probes"), F.sum(F.pow(F.lit(2.0), size - 1)).alias("exhaustive"))
    del probes
    return k.join(segment.known_pieces(words, known, TWO).groupBy("lang").agg(F.count("*").alias("pieces")), "lang").select("lang", "types", "probes", "pieces", "exhaustive")
