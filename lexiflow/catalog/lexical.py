"""Look-up, unknown words, glued words, joined parts, spelling."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from lexiflow.catalog.base import TAGGED, TOK, VOCAB, closed_sql, closed_tag, lexicon, lexicon_sql, table, tagged_tokens, tokens, vocabulary
from lexiflow.functions.text import LETTERS, phon_key
from lexiflow.operators import segment, spell
from lexiflow.packs import LATIN
from lexiflow.packs.latin import ACCENTS
from lexiflow.plans.staging import written

QUERIES, ORACLES = {}, {}
BENCH = r"bench AS (SELECT DISTINCT unnest(regexp_extract_all(lower(text), '\p{L}+')) AS word FROM benchmark)"
#: Lexicon cuts: general look-up and splitting.
LEX, SPLIT = 5, 50
#: Glued-word search: parts of two letters or more.
LEAST = 2


def query(sql: str | None = None):
    def put(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return put


def known_words(spark, sf, least=LEX):
    return vocabulary(spark, sf).filter(F.col("n") >= least)


@query(f"WITH {VOCAB} SELECT t.doc_id, count(*) AS n_tokens, count(*) FILTER (WHERE v.n >= {LEX}) AS n_known FROM tok t JOIN vocab v USING (lang, word) GROUP BY t.doc_id")
def lexicon_lookup(spark, sf):
    """Known tokens of each document. Types are looked up once per document, not once per token."""
    per_doc = tokens(spark, sf).groupBy("doc_id", "lang", "word").agg(F.count("*").alias("k"))
    hit = per_doc.join(known_words(spark, sf).select("lang", "word", F.lit(1).alias("hit")), ["lang", "word"], "left")
    return hit.groupBy("doc_id").agg(F.sum("k").alias("n_tokens"), F.coalesce(F.sum(F.when(F.col("hit").isNotNull(), F.col("k"))), F.lit(0)).alias("n_known"))


LIGHT = [(lang, a.text) for lang, p in LATIN.items() for a in p.affixes if a.side == "suffix" and a.light]
LIGHT_MOST = max(len(a) for _, a in LIGHT)
LIGHT_SQL = ", ".join(f"('{lang}', '{t}')" for lang, t in LIGHT)


@query(f"""WITH {VOCAB}, light(lang, affix) AS (VALUES {LIGHT_SQL}), known AS (SELECT * FROM vocab WHERE n >= {LEX}),
cut AS (SELECT lang, word, right(word, k) AS affix, left(word, length(word) - k) AS stem FROM (SELECT lang, word, unnest(generate_series(1, {LIGHT_MOST})) AS k FROM vocab WHERE n < {LEX}) WHERE length(word) > k),
keyed AS MATERIALIZED (SELECT c.* FROM cut c JOIN light l ON l.lang = c.lang AND l.affix = c.affix)
SELECT c.lang, c.word, c.affix, c.stem, s.n AS stem_n FROM keyed c JOIN known s ON s.lang = c.lang AND s.word = c.stem""")
def light_affix_lookup(spark, sf):
    """Unknown types whose form without a light ending is known: endings become join keys."""
    vocab = vocabulary(spark, sf)
    light = F.broadcast(spark.createDataFrame(LIGHT, "lang string, affix string"))
    cut = vocab.filter(F.col("n") < LEX).select("lang", "word", F.explode(F.sequence(F.lit(1), F.lit(LIGHT_MOST))).alias("k")).filter("length(word) > k")
    keyed = cut.select("lang", "word", F.expr("substr(word, length(word) - k + 1)").alias("affix"), F.expr("substr(word, 1, length(word) - k)").alias("stem"))
    stems = vocab.filter(F.col("n") >= LEX).select("lang", F.col("word").alias("stem"), F.col("n").alias("stem_n"))
    return keyed.join(light, ["lang", "affix"]).join(stems, ["lang", "stem"]).select("lang", "word", "affix", "stem", "stem_n")


@query(f"WITH {TOK} SELECT lang, {closed_sql('lang', 'word')} AS tag, count(*) AS n FROM tok WHERE {closed_sql('lang', 'word')} IS NOT NULL GROUP BY ALL")
def closed_class_tags(spark, sf):
    return tokens(spark, sf).select("lang", closed_tag(F.col("lang"), F.col("word")).alias("tag")).filter("tag is not null").groupBy("lang", "tag").agg(F.count("*").alias("n"))


@query(f"WITH {VOCAB} SELECT lang, word, n FROM vocab WHERE n < {LEX}")
def unknown_words(spark, sf):
    return vocabulary(spark, sf).filter(F.col("n") < LEX).select("lang", "word", "n")


@query("""SELECT s_suppkey, n_name AS name FROM supplier JOIN nation ON s_nationkey = n_nationkey WHERE length(n_name) > 5""")
def proper_nouns(spark, sf):
    """Longer nation names recognised in upper-case notes, by the broadcast gazetteer."""
    nation = table(spark, sf, "nation").select(F.col("n_nationkey"), F.col("n_name").alias("name"))
    notes = table(spark, sf, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", F.concat(F.lit("from "), "name", F.lit("; ok")).alias("note"))
    spans = notes.select("s_suppkey", F.explode(F.regexp_extract_all("note", F.lit(r"\p{Lu}[\p{Lu}\d_ ]+"), F.lit(0))).alias("name"))
    return spans.join(F.broadcast(nation.filter(F.length("name") > 5)), "name", "left_semi").select("s_suppkey", "name")


# --- glued words -----------------------------------------------------------------
def _glued(spark, sf):
    """(unknown types, splitting lexicon)."""
    vocab = written(vocabulary(spark, sf), "vocabulary")
    return vocab.filter(F.col("n") < SPLIT).select("lang", "word"), vocab.filter(F.col("n") >= SPLIT)


GLUED = VOCAB + f", lex AS (SELECT lang, word, n FROM vocab WHERE n >= {SPLIT}), unk AS (SELECT lang, word FROM vocab WHERE n < {SPLIT})"


@query(f"""WITH {GLUED}, cut AS (SELECT lang, word, left(word, k) AS head, substr(word, k + 1) AS tail FROM (SELECT lang, word, unnest(generate_series({LEAST}, length(word) - {LEAST})) AS k FROM unk)),
half AS MATERIALIZED (SELECT c.* FROM cut c JOIN lex a ON a.lang = c.lang AND a.word = c.head)
SELECT h.lang, h.word, h.head, h.tail FROM half h JOIN lex b ON b.lang = h.lang AND b.word = h.tail""")
def segment_two_part(spark, sf):
    words, lex = _glued(spark, sf)
    return segment.two_part(words.filter(F.length("word") >= 2 * LEAST), lex, LEAST)


def paths_sql(source: str, lexicon: str) -> str:
    """Readings of ``source`` words: known pieces as edges, then place by place from the left the number of readings, the
    best by parts and the best by frequency of what is spelled so far. Nothing is listed."""
    return f"""edge AS (SELECT u.lang, u.word, u.a, u.a + u.k AS b, u.piece, l.n FROM (SELECT lang, word, a, k, substr(word, a + 1, k) AS piece FROM (SELECT lang, word, a, unnest(generate_series({LEAST}, length(word) - a)) AS k
  FROM (SELECT lang, word, CAST(unnest(generate_series(0, length(word) - {LEAST})) AS BIGINT) AS a FROM {source}))) u JOIN {lexicon} l ON l.lang = u.lang AND l.word = u.piece WHERE u.k < length(u.word)),
walk(lang, word, spot, ways, few, most) AS (
  SELECT DISTINCT lang, word, CAST(0 AS BIGINT), [CAST(1 AS BIGINT)], [{{n: CAST(0 AS BIGINT), p: CAST([] AS VARCHAR[])}}], [{{n: CAST(0 AS BIGINT), p: CAST([] AS VARCHAR[])}}] FROM edge
  UNION ALL
  SELECT w.lang, w.word, w.spot + 1, list_append(w.ways, CAST(coalesce(sum(w.ways[e.a + 1]), 0) AS BIGINT)),
    list_append(w.few, min({{n: w.few[e.a + 1].n + 1, p: list_append(w.few[e.a + 1].p, e.piece)}}) FILTER (WHERE w.ways[e.a + 1] > 0)),
    list_append(w.most, min({{n: w.most[e.a + 1].n - CAST(round(1000 * ln(e.n)) AS BIGINT), p: list_append(w.most[e.a + 1].p, e.piece)}}) FILTER (WHERE w.ways[e.a + 1] > 0))
  FROM walk w LEFT JOIN edge e ON e.lang = w.lang AND e.word = w.word AND e.b = w.spot + 1 WHERE w.spot < length(w.word) GROUP BY w.lang, w.word, w.spot, w.ways, w.few, w.most),
done AS (SELECT lang, word, ways[spot + 1] AS n_readings, few[spot + 1].n AS n_parts, array_to_string(few[spot + 1].p, ' ') AS fewest, array_to_string(most[spot + 1].p, ' ') AS likeliest FROM walk WHERE spot = length(word) AND ways[spot + 1] > 0)"""


READINGS = f"WITH {GLUED.replace('sent AS', 'RECURSIVE sent AS', 1)}, {paths_sql('unk', 'lex')}"


def _segmented(spark, sf, how="fewest"):
    words, lex = _glued(spark, sf)
    return segment.segment_words(words, lex, LEAST, how)


@query(f"{READINGS} SELECT lang, word, n_readings, n_parts FROM done")
def segment_recursive(spark, sf):
    """All readings of every unknown type, counted by dynamic programming over places, on distinct words of any length."""
    return _segmented(spark, sf).filter("n_readings > 0").select("lang", "word", "n_readings", "n_parts")


@query(f"{READINGS} SELECT lang, word, fewest AS best FROM done")
def segment_rank_fewest(spark, sf):
    return _segmented(spark, sf).filter("n_readings > 0").select("lang", "word", "best")


@query(f"{READINGS} SELECT lang, word, likeliest AS best FROM done")
def segment_rank_freq(spark, sf):
    return _segmented(spark, sf, "freq").filter("n_readings > 0").select("lang", "word", "best")


#: The exhaustive procedure tries 2 ^ (letters - 1) splits, so it takes words of up to so many letters.
SHORT = 12


@query(f"{READINGS} SELECT lang, word, n_readings FROM done WHERE length(word) <= {SHORT}")
def segment_enumerate(spark, sf):
    """The reference's procedure, the foil of dynamic programming: every subset of the cuts is tried, all parts looked up."""
    words, lex = _glued(spark, sf)
    found = segment.segment_words(words.filter((F.length("word") <= SHORT) & (F.length("word") > 1)), lex, LEAST, "exhaustive")
    return found.filter("n_readings > 0").select("lang", "word", "n_readings")


@query(f"""WITH {GLUED.replace('sent AS', 'RECURSIVE sent AS', 1)}, go(lang, word, spot, parts) AS (SELECT lang, word, CAST(0 AS BIGINT), '' FROM unk
  UNION ALL SELECT g.lang, g.word, max({{k: g.spot + g.k, p: g.spot}}).k, any_value(g.parts) || CASE WHEN g.spot = 0 THEN '' ELSE ' ' END || max({{k: g.spot + g.k, w: l.word}}).w
  FROM (SELECT *, substr(word, spot + 1, k) AS piece FROM (SELECT *, unnest(generate_series({LEAST}, length(word) - spot)) AS k FROM go WHERE spot < length(word))) g JOIN lex l ON l.lang = g.lang AND l.word = g.piece WHERE g.spot > 0 OR g.k < length(g.word) GROUP BY g.lang, g.word, g.spot)
SELECT lang, word, parts FROM go WHERE spot = length(word)""")
def segment_greedy(spark, sf):
    """Longest match from the left, the foil of the full search."""
    return _segmented(spark, sf, "greedy").filter("n_readings > 0").select("lang", "word", F.col("best").alias("parts"))


@query(f"""WITH {VOCAB} SELECT lang, CAST(length(word) AS BIGINT) AS size, count(*) AS types, CAST(sum(length(word) - length(translate(left(word, length(word) - 1), 'aeiou', '')) - 1) AS BIGINT) AS vowel_cuts,
  sum(pow(2::DOUBLE, length(word) - 1)) AS all_splits FROM vocab GROUP BY ALL""")
def segment_cutpoint_cost(spark, sf):
    """Cut points after a vowel, and splits that an exhaustive search would try, by word length."""
    size = F.length("word")
    cuts = size - F.length(F.translate(F.expr("left(word, length(word) - 1)"), "aeiou", "")) - 1
    return vocabulary(spark, sf).groupBy("lang", size.cast("long").alias("size")).agg(
        F.count("*").alias("types"), F.sum(cuts).cast("long").alias("vowel_cuts"), F.sum(F.pow(F.lit(2.0), size - 1)).alias("all_splits")
    )


# --- joined parts and particles ----------------------------------------------------
def _pairs(spark, sf):
    """Neighbouring words of a sentence, from the array: no window over the corpus."""
    t = tagged_tokens(spark, sf)
    return t, W.partitionBy("doc_id", "sent_id").orderBy("pos")


@query(f"""WITH {VOCAB}, pair AS (SELECT lang, word AS a, lead(word) OVER (PARTITION BY doc_id, sent_id ORDER BY pos) AS b FROM tok)
SELECT p.lang, a || b AS joined, count(*) AS n_apart, any_value(v.n) AS n_joined FROM pair p JOIN vocab v ON v.lang = p.lang AND v.word = a || b WHERE v.n >= {LEX} GROUP BY p.lang, a || b""")
def compound_join(spark, sf):
    """Two parts written apart whose joined form the lexicon has."""
    from lexiflow.catalog.base import word_arrays

    pairs = word_arrays(spark, sf).select("lang", F.explode(F.expr("transform(slice(words, 1, size(words) - 1), (w, i) -> concat(w, words[i + 1]))")).alias("joined")).groupBy("lang", "joined").agg(F.count("*").alias("n_apart"))
    return pairs.join(known_words(spark, sf).select("lang", F.col("word").alias("joined"), F.col("n").alias("n_joined")), ["lang", "joined"])


@query(f"""WITH {TAGGED}, x AS (SELECT *, lead(tag) OVER w AS next_tag, lead(word) OVER w AS next FROM tagged WINDOW w AS (PARTITION BY doc_id, sent_id ORDER BY pos))
SELECT lang, word || ' ' || next AS verb, count(*) AS n FROM x WHERE tag = 'AUX' AND next_tag = 'V' GROUP BY ALL""")
def multipart_join(spark, sf):
    """Auxiliary and verb as one token, the space kept inside."""
    t, w = _pairs(spark, sf)
    x = t.withColumns({"next_tag": F.lead("tag").over(w), "next": F.lead("word").over(w)})
    return x.filter("tag = 'AUX' and next_tag = 'V'").groupBy("lang", F.concat_ws(" ", "word", "next").alias("verb")).agg(F.count("*").alias("n"))


@query(f"""WITH {TAGGED}, x AS (SELECT *, lead(tag) OVER w AS next_tag, lead(word) OVER w AS next FROM tagged WINDOW w AS (PARTITION BY doc_id, sent_id ORDER BY pos))
SELECT lang, word, CASE WHEN next_tag = 'V' AND NOT (starts_with(next, 're') OR starts_with(next, 'ge') OR starts_with(next, 'co')) THEN 'verbPrefix' ELSE 'noun' END AS tag, count(*) AS n
FROM x WHERE word IN ('to', 'zu', 'pour', 'para') GROUP BY ALL""")
def particle_prefix(spark, sf):
    """A particle is a verb prefix before a verb that has no prefix of its own, else a noun."""
    t, w = _pairs(spark, sf)
    x = t.withColumns({"next_tag": F.lead("tag").over(w), "next": F.lead("word").over(w)}).filter(F.col("word").isin("to", "zu", "pour", "para"))
    bare = ~(F.col("next").startswith("re") | F.col("next").startswith("ge") | F.col("next").startswith("co"))
    return x.select("lang", "word", F.when((F.col("next_tag") == "V") & bare, "verbPrefix").otherwise("noun").alias("tag")).groupBy("lang", "word", "tag").agg(F.count("*").alias("n"))


FOUR = """CASE WHEN prev_tag = 'N' AND next IS NULL THEN 'abbreviation' WHEN prev_tag = 'V' AND ends_with(prev, 'e') AND next_tag = 'N' THEN 'suffix_or_interjection'
 WHEN prev_tag = 'V' AND NOT ends_with(prev, 'e') AND next IS NOT NULL THEN 'interjection' WHEN prev_tag = 'N' AND ends_with(prev, 'e') AND next IS NOT NULL THEN 'article' ELSE 'particle_undecided' END"""


@query(f"""WITH {TAGGED}, x AS (SELECT t.* EXCLUDE (prev), lag(tag) OVER w AS prev_tag, lag(word) OVER w AS prev, lead(tag) OVER w AS next_tag, lead(word) OVER w AS next FROM tagged t WINDOW w AS (PARTITION BY doc_id, sent_id ORDER BY pos))
SELECT lang, word, {FOUR} AS meaning, count(*) AS n FROM x WHERE word IN ('a', 'es', 'en', 'ein') GROUP BY ALL""")
def particle_four_way(spark, sf):
    """The four-way particle shape: the rules are tried in order; what none covers stays undecided."""
    t, w = _pairs(spark, sf)
    x = t.withColumns({"prev_tag": F.lag("tag").over(w), "prev": F.lag("word").over(w), "next_tag": F.lead("tag").over(w), "next": F.lead("word").over(w)}).filter(F.col("word").isin("a", "es", "en", "ein"))
    return x.select("lang", "word", F.expr(FOUR.replace("ends_with", "endswith")).alias("meaning")).groupBy("lang", "word", "meaning").agg(F.count("*").alias("n"))


@query(r"""SELECT lang, letter, CASE WHEN before = '.' OR after = '.' THEN 'abbreviation' ELSE 'preposition' END AS tag, count(*) AS n FROM (
  SELECT lang, s[2:2] AS letter, s[1:1] AS before, s[3:3] AS after FROM (SELECT lang, unnest(regexp_extract_all(' ' || lower(text) || ' ', '[ .][ayé][ .]')) AS s FROM documents)) GROUP BY ALL""")
def letter_or_abbrev(spark, sf):
    """A single letter next to a dot is an abbreviation, else a word."""
    hits = table(spark, sf, "documents", "lang", "text").select("lang", F.explode(F.regexp_extract_all(F.concat(F.lit(" "), F.lower("text"), F.lit(" ")), F.lit("[ .][ayé][ .]"), F.lit(0))).alias("s"))
    dotted = (F.col("s").substr(1, 1) == ".") | (F.col("s").substr(3, 1) == ".")
    return hits.select("lang", F.col("s").substr(2, 1).alias("letter"), F.when(dotted, "abbreviation").otherwise("preposition").alias("tag")).groupBy("lang", "letter", "tag").agg(F.count("*").alias("n"))


# --- spelling ------------------------------------------------------------------------
def plain_sql(lang: str, word: str) -> str:
    wide = word
    for a, b in spell.EXPAND:
        wide = f"replace({wide}, '{a}', '{b}')"
    return f"CASE WHEN {lang} = 'de' THEN {wide} ELSE translate({word}, '{ACCENTS[0]}', '{ACCENTS[1]}') END"


VARIANTS = f"variants AS (SELECT lang, {plain_sql('lang', 'word')} AS variant, max({{n: n, word: word}}).word AS standard, count(*) AS n_standards FROM vocab WHERE n >= {LEX} AND {plain_sql('lang', 'word')} <> word GROUP BY 1, 2)"


@query(f"WITH {VOCAB}, {VARIANTS} SELECT * FROM variants")
def spell_variants(spark, sf):
    return spell.variant_table(known_words(spark, sf))


@query(f"WITH {VOCAB}, {VARIANTS} SELECT v.lang, v.word AS original, a.variant, a.standard, v.n, a.standard = v.word AS right FROM (SELECT *, {plain_sql('lang', 'word')} AS plain FROM vocab) v JOIN variants a ON a.lang = v.lang AND a.variant = v.plain WHERE v.plain <> v.word")
def spelling_standard(spark, sf):
    """Words spelled without their language's letters, rewritten to the standard; ``right`` tells whether the old word comes back."""
    vocab = written(vocabulary(spark, sf), "vocabulary")
    dirty = vocab.withColumn("variant", spell.plain_spelling(F.col("lang"), F.col("word"))).filter("variant != word")
    return dirty.join(spell.variant_table(vocab.filter(F.col("n") >= LEX)), ["lang", "variant"]).select("lang", F.col("word").alias("original"), "variant", "standard", "n", (F.col("standard") == F.col("word")).alias("right"))


PHON = f"replace(translate(lower(word), '{ACCENTS[0]}', '{ACCENTS[1]}'), 'ß', 'ss')"
for _v in "aeiou":
    PHON = f"regexp_replace({PHON}, '{_v}+', '{_v}', 'g')"


@query(f"WITH {VOCAB} SELECT lang, phon, max({{n: n, word: word}}).word AS standard, count(*) AS n_spellings, CAST(sum(n) AS BIGINT) AS n FROM (SELECT *, {PHON} AS phon FROM vocab WHERE n >= {LEX}) GROUP BY lang, phon HAVING count(*) > 1")
def phon_variants(spark, sf):
    """Words of one sound key; the most frequent spelling is the standard."""
    g = known_words(spark, sf).groupBy("lang", phon_key(F.col("word")).alias("phon")).agg(F.max(F.struct("n", "word")).alias("m"), F.count("*").alias("n_spellings"), F.sum("n").alias("n"))
    return g.filter("n_spellings > 1").select("lang", "phon", F.col("m.word").alias("standard"), "n_spellings", "n")


EDIT_MIN = 20
DROPS = "unnest(list_transform(generate_series(0, length(word)), lambda i: {spot: i, key: CASE WHEN i = 0 THEN word ELSE left(word, i - 1) || substr(word, i + 1) END}))"


@query(f"""WITH {VOCAB}, lex AS (SELECT * FROM vocab WHERE n >= {EDIT_MIN} AND length(word) >= 4), odd AS (SELECT * FROM vocab WHERE n < {LEX} AND length(word) >= 4),
k1 AS (SELECT lang, word, n, {DROPS} AS d FROM lex), k2 AS (SELECT lang, word, {DROPS} AS d FROM odd),
c AS (SELECT DISTINCT a.lang, a.word, b.word AS candidate, b.n FROM (SELECT lang, word, d.spot AS spot, d.key AS key FROM k2) a JOIN (SELECT lang, word, n, d.spot AS spot, d.key AS key FROM k1) b ON a.lang = b.lang AND a.key = b.key WHERE a.spot = b.spot OR a.spot = 0 OR b.spot = 0)
SELECT lang, word, max({{n: n, candidate: candidate}}).candidate AS suggestion, count(*) AS candidates FROM c GROUP BY lang, word""")
def spell_edit1(spark, sf):
    """Suggestions at one edit for all rare words of four letters or more."""
    vocab = written(vocabulary(spark, sf), "vocabulary")
    return spell.one_edit(vocab.filter(F.col("n") < LEX), vocab.filter(F.col("n") >= EDIT_MIN))


@query(f"""WITH {VOCAB}, {VARIANTS}, {BENCH}, w AS (SELECT 'en' AS lang, word FROM bench) SELECT w.lang, w.word, v.word IS NOT NULL AS ok, CASE WHEN v.word IS NULL THEN s.standard END AS suggestion,
CASE WHEN v.word IS NOT NULL THEN 'known' WHEN s.standard IS NOT NULL THEN 'variant' ELSE 'unknown' END AS reason
FROM w LEFT JOIN (SELECT * FROM vocab WHERE n >= {LEX}) v ON v.lang = w.lang AND v.word = w.word LEFT JOIN variants s ON s.lang = w.lang AND s.variant = w.word""")
def spell_check(spark, sf):
    """The optional check on the words of ``benchmark`` against the English lexicon."""
    words = table(spark, sf, "benchmark", "text").select(F.lit("en").alias("lang"), F.explode(F.regexp_extract_all(F.lower("text"), F.lit(LETTERS), F.lit(0))).alias("word")).distinct()
    return spell.check(words, known_words(spark, sf))


@query(f"WITH {lexicon_sql()} SELECT lang, {PHON} AS phon, word, cat, n FROM lexicon")
def lexicon_listing(spark, sf):
    """The lexicon: sound key, word, majority tag, frequency."""
    return lexicon(spark, sf).select("lang", phon_key(F.col("word")).alias("phon"), "word", "cat", "n")


@query(f"""WITH {VOCAB}, tri AS (SELECT lang, word AS a, lead(word) OVER w AS b, lead(word, 2) OVER w AS c FROM tok WINDOW w AS (PARTITION BY doc_id, sent_id ORDER BY pos))
SELECT t.lang, a || b || c AS joined, count(*) AS n_apart, any_value(v.n) AS n_joined FROM tri t JOIN vocab v ON v.lang = t.lang AND v.word = a || b || c WHERE v.n >= {LEX} GROUP BY t.lang, a || b || c""")
def compound_join_three(spark, sf):
    """Three parts written apart whose joined form the lexicon has."""
    from lexiflow.catalog.base import word_arrays

    joined = F.explode(F.expr("transform(slice(words, 1, greatest(0, size(words) - 2)), (w, i) -> concat(w, words[i + 1], words[i + 2]))")).alias("joined")
    triples = word_arrays(spark, sf).select("lang", joined).groupBy("lang", "joined").agg(F.count("*").alias("n_apart"))
    return triples.join(known_words(spark, sf).select("lang", F.col("word").alias("joined"), F.col("n").alias("n_joined")), ["lang", "joined"])


