"""Relational surroundings of the methods: joins, aggregates, windows, sets, functions, stream twins."""

from __future__ import annotations

import math

from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from lexiflow.catalog.base import TOK, VOCAB, table, tokens, vocabulary
from lexiflow.catalog.morphology import FOUND, found_edges
from lexiflow.functions.text import LETTERS, md5_number
from lexiflow.packs import LATIN

QUERIES, ORACLES = {}, {}


def query(sql: str | None = None):
    def put(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return put


def words_of(col="text"):
    return F.regexp_extract_all(F.lower(col), F.lit(LETTERS), F.lit(0))


def events(spark, sf):
    """``events`` with ``ts`` as a timestamp (it is read without zone, which watermarks refuse)."""
    return table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))


@query(r"SELECT doc_id, lower(left(text, 50)) AS head, n_chars, CAST(len(regexp_extract_all(text, '\p{L}+')) AS BIGINT) AS n_words FROM documents")
def docs_projection(spark, sf):
    return table(spark, sf, "documents").select("doc_id", F.lower(F.expr("left(text, 50)")).alias("head"), "n_chars", F.size(words_of()).cast("long").alias("n_words"))


@query(r"SELECT doc_id, lang, n_chars FROM documents WHERE lang IN ('de', 'fr') AND n_chars BETWEEN 500 AND 2000 AND regexp_matches(text, '\d')")
def docs_filters(spark, sf):
    return table(spark, sf, "documents").filter(F.col("lang").isin("de", "fr") & F.col("n_chars").between(500, 2000) & F.col("text").rlike(r"\d")).select("doc_id", "lang", "n_chars")


@query(r"SELECT doc_id, CAST(unnest(generate_series(0, len(w) - 1)) AS INTEGER) AS pos, unnest(w) AS word FROM (SELECT doc_id, regexp_extract_all(lower(text), '\p{L}+') AS w FROM documents) WHERE len(w) > 0")
def tokens_exploded(spark, sf):
    return table(spark, sf, "documents").select("doc_id", F.posexplode(words_of()).alias("pos", "word"))


BENCH = r"bench AS (SELECT word, count(*) AS n FROM (SELECT unnest(regexp_extract_all(lower(text), '\p{L}+')) AS word FROM benchmark) GROUP BY word)"


def bench_words(spark, sf):
    return table(spark, sf, "benchmark").select(F.explode(words_of()).alias("word")).groupBy("word").agg(F.count("*").alias("n"))


def _hinted(name: str, hint: str) -> None:
    def run(spark, sf):
        known = vocabulary(spark, sf).select("lang", "word", F.col("n").alias("n_docs"))
        return known.join(bench_words(spark, sf).hint(hint), "word").select("lang", "word", "n_docs", "n")

    QUERIES[name] = run
    ORACLES[name] = f"WITH {VOCAB}, {BENCH} SELECT v.lang, v.word, v.n AS n_docs, b.n FROM vocab v JOIN bench b USING (word)"


for _name, _hint in (("lexicon_broadcast_join", "broadcast"), ("lexicon_merge_join", "merge"), ("lexicon_hash_join", "shuffle_hash")):
    _hinted(_name, _hint)


@query(f"WITH {VOCAB}, {BENCH} SELECT b.word, b.n FROM bench b WHERE EXISTS (SELECT 1 FROM vocab v WHERE v.word = b.word)")
def known_semi(spark, sf):
    return bench_words(spark, sf).join(vocabulary(spark, sf), "word", "left_semi")


@query(f"WITH {VOCAB}, {BENCH} SELECT b.word, b.n FROM bench b WHERE NOT EXISTS (SELECT 1 FROM vocab v WHERE v.word = b.word AND v.n >= 5)")
def unknown_anti(spark, sf):
    return bench_words(spark, sf).join(vocabulary(spark, sf).filter("n >= 5"), "word", "left_anti")


@query(f"WITH {VOCAB}, {BENCH} SELECT coalesce(v.word, b.word) AS word, v.n AS n_docs, b.n AS n_bench FROM (SELECT word, CAST(sum(n) AS BIGINT) AS n FROM vocab GROUP BY word) v FULL JOIN bench b ON b.word = v.word")
def gold_full_outer(spark, sf):
    v = vocabulary(spark, sf).groupBy("word").agg(F.sum("n").alias("n_docs"))
    return v.join(bench_words(spark, sf).withColumnRenamed("n", "n_bench"), "word", "full").select("word", "n_docs", "n_bench")


AFF = sorted({(lang, a.text) for lang, p in LATIN.items() for a in p.affixes if a.side == "suffix"})
MOST = max(len(a) for _, a in AFF)
AFF_SQL = "aff(lang, affix) AS (VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in AFF) + ")"


@query(f"WITH {VOCAB}, {AFF_SQL} SELECT v.lang, affix, count(*) AS types, CAST(sum(n) AS BIGINT) AS n FROM vocab v JOIN aff a ON a.lang = v.lang AND ends_with(v.word, a.affix) GROUP BY ALL")
def theta_affix_join(spark, sf):
    """Ends-with as an equi join: each word's endings, as long as the longest suffix, are the keys."""
    aff = F.broadcast(spark.createDataFrame(AFF, "lang string, affix string"))
    keys = vocabulary(spark, sf).select("lang", "n", F.explode(F.expr(f"transform(sequence(1, least({MOST}, length(word))), k -> right(word, k))")).alias("affix"))
    return keys.join(aff, ["lang", "affix"]).groupBy("lang", "affix").agg(F.count("*").alias("types"), F.sum("n").alias("n"))


@query(rf"""WITH {TOK}, size AS (SELECT doc_id, sent_id, count(*) AS n FROM tok GROUP BY ALL), span AS (SELECT doc_id, sent_id, CAST(sum(n) OVER (PARTITION BY doc_id ORDER BY sent_id) - n AS BIGINT) AS lo, CAST(sum(n) OVER (PARTITION BY doc_id ORDER BY sent_id) - 1 AS BIGINT) AS hi FROM size),
whole AS (SELECT doc_id, unnest(w) AS word, CAST(unnest(generate_series(0, len(w) - 1)) AS BIGINT) AS spot FROM (SELECT doc_id, regexp_extract_all(lower(text), '\p{{L}}+') AS w FROM documents) WHERE len(w) > 0)
SELECT s.doc_id, s.sent_id, count(*) AS n, min(w.spot) AS first, md5(string_agg(w.word, ' ' ORDER BY w.spot)) AS digest FROM span s JOIN whole w ON w.doc_id = s.doc_id AND w.spot BETWEEN s.lo AND s.hi GROUP BY ALL""")
def span_range_join(spark, sf):
    """Tokens, numbered through a document, joined to the sentence span that holds their number: buckets of 64 numbers make the
    range join an equi join with a residual test."""
    size = tokens(spark, sf).groupBy("doc_id", "sent_id").agg(F.count("*").alias("n"))
    end = F.sum("n").over(W.partitionBy("doc_id").orderBy("sent_id"))
    span = size.withColumn("hi", end - 1).withColumn("lo", F.col("hi") - F.col("n") + 1).drop("n")
    span = span.withColumn("bucket", F.explode(F.sequence(F.expr("lo div 64"), F.expr("hi div 64"))))
    flat = table(spark, sf, "documents", "doc_id", "text").select("doc_id", F.posexplode(words_of()).alias("spot", "word")).withColumn("bucket", F.expr("CAST(spot AS BIGINT) div 64"))
    hit = flat.join(span, ["doc_id", "bucket"]).filter("spot BETWEEN lo AND hi")
    held = hit.groupBy("doc_id", "sent_id").agg(F.array_sort(F.collect_list(F.struct("spot", "word"))).alias("t"))
    return held.select("doc_id", "sent_id", F.size("t").cast("long").alias("n"), F.col("t")[0]["spot"].cast("long").alias("first"), F.md5(F.array_join(F.col("t.word"), " ").cast("binary")).alias("digest"))


@query("""SELECT p.event_id, max(e.ts) AS error_ts FROM events p LEFT JOIN events e ON e.user_id = p.user_id AND e.event_type = 'error' AND (e.ts, e.event_id) < (p.ts, p.event_id) WHERE p.event_type = 'purchase' GROUP BY p.event_id""")
def asof_last_error(spark, sf):
    """For each purchase the user's last earlier error: one pass over a window, no range join."""
    e = table(spark, sf, "events", "event_id", "ts", "user_id", "event_type")
    last = F.last(F.when(F.col("event_type") == "error", F.col("ts")), ignorenulls=True).over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1))
    return e.withColumn("error_ts", last).filter("event_type = 'purchase'").select("event_id", "error_ts")


@query("SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON p.user_id = c.user_id AND p.event_type = 'purchase' AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR WHERE c.event_type = 'click'")
def interval_click_purchase(spark, sf):
    """Purchases within an hour of a click: hour buckets make it an equi join with a residual range test."""
    e = table(spark, sf, "events", "event_id", "ts", "user_id", "event_type").withColumn("h", F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 3600))
    c = e.filter("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("at"), F.explode(F.array("h", F.col("h") + 1)).alias("h"))
    p = e.filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", "ts", "h")
    return c.join(p, ["user_id", "h"]).filter((F.col("ts") > F.col("at")) & (F.col("ts") <= F.col("at") + F.expr("INTERVAL 1 HOUR"))).select("click", "purchase")


@query(f"WITH {VOCAB}, {AFF_SQL} SELECT affix, " + ", ".join(f"CAST(coalesce(sum(n) FILTER (WHERE v.lang = '{g}'), 0) AS BIGINT) AS {g}" for g in LATIN) + " FROM vocab v JOIN (SELECT DISTINCT affix FROM aff) a ON ends_with(v.word, a.affix) GROUP BY affix")
def lang_affix_matrix(spark, sf):
    aff = F.broadcast(spark.createDataFrame(sorted({(b,) for _, b in AFF}), "affix string"))
    keys = vocabulary(spark, sf).select("lang", "n", F.explode(F.expr(f"transform(sequence(1, least({MOST}, length(word))), k -> right(word, k))")).alias("affix"))
    return keys.join(aff, "affix").groupBy("affix").pivot("lang", list(LATIN)).agg(F.sum("n")).na.fill(0)


@query(f"WITH {VOCAB} SELECT lang, CAST(sum(n) AS BIGINT) AS tokens, count(*) AS types, CAST(min(length(word)) AS BIGINT) AS shortest, CAST(max(length(word)) AS BIGINT) AS longest, round(avg(length(word)), 6) AS mean_length FROM vocab GROUP BY lang")
def vocab_counts(spark, sf):
    k = F.length("word")
    return vocabulary(spark, sf).groupBy("lang").agg(F.sum("n").alias("tokens"), F.count("*").alias("types"), F.min(k).cast("long").alias("shortest"), F.max(k).cast("long").alias("longest"), F.round(F.avg(k), 6).alias("mean_length"))


@query(f"WITH {VOCAB} SELECT lang, left(word, 6) AS stem, string_agg(word, ' ' ORDER BY word) AS forms FROM vocab GROUP BY ALL")
def word_forms_listagg(spark, sf):
    return vocabulary(spark, sf).groupBy("lang", F.expr("left(word, 6)").alias("stem")).agg(F.array_join(F.array_sort(F.collect_list("word")), " ").alias("forms"))


@query(f"WITH {TOK} SELECT lang, count(DISTINCT word) AS types FROM tok GROUP BY lang")
def vocab_exact(spark, sf):
    return tokens(spark, sf).groupBy("lang").agg(F.count_distinct("word").alias("types"))


@query()
def vocab_approx(spark, sf):
    return tokens(spark, sf).groupBy("lang").agg(F.approx_count_distinct("word", 0.02).alias("types"))


@query(f"""WITH {VOCAB}, d AS (SELECT t.doc_id, count(*) AS k, count(*) FILTER (WHERE v.n < 5) AS u FROM tok t JOIN vocab v USING (lang, word) GROUP BY t.doc_id)
SELECT quality, count(*) AS docs, CAST(sum(k) AS BIGINT) AS tokens, CAST(sum(u) AS BIGINT) AS unknown FROM d JOIN labels USING (doc_id) GROUP BY quality""")
def quality_by_unknown_rate(spark, sf):
    per = tokens(spark, sf).groupBy("doc_id", "lang", "word").agg(F.count("*").alias("k")).join(vocabulary(spark, sf), ["lang", "word"])
    d = per.groupBy("doc_id").agg(F.sum("k").alias("k"), F.coalesce(F.sum(F.when(F.col("n") < 5, F.col("k"))), F.lit(0)).alias("u"))
    return d.join(table(spark, sf, "labels", "doc_id", "quality"), "doc_id").groupBy("quality").agg(F.count("*").alias("docs"), F.sum("k").alias("tokens"), F.sum("u").alias("unknown"))


N_WORDS = r"CAST(sum(len(regexp_extract_all(text, '\p{L}+'))) AS BIGINT) AS n, CAST(grouping(lang) * 2 + grouping(source) AS BIGINT) AS level"


def _grouped(name: str, how: str, sql: str) -> None:
    def run(spark, sf):
        d = table(spark, sf, "documents").select("lang", "source", F.size(words_of()).cast("long").alias("k"))
        aggs = (F.sum("k").alias("n"), F.grouping_id().cast("long").alias("level"))
        if how == "sets":
            return d.groupingSets([["lang"], ["source"], []], "lang", "source").agg(*aggs)
        return getattr(d, how)("lang", "source").agg(*aggs)

    QUERIES[name] = run
    ORACLES[name] = f"SELECT lang, source, {N_WORDS} FROM documents GROUP BY {sql}"


_grouped("vocab_cube", "cube", "CUBE (lang, source)")
_grouped("vocab_rollup", "rollup", "ROLLUP (lang, source)")
_grouped("vocab_grouping_sets", "sets", "GROUPING SETS ((lang), (source), ())")


@query("SELECT lang, CAST(quantile_cont(n_chars, 0.25) AS DOUBLE) AS q25, CAST(median(n_chars) AS DOUBLE) AS q50, CAST(quantile_cont(n_chars, 0.9) AS DOUBLE) AS q90, round(stddev_samp(n_chars), 6) AS sd FROM documents GROUP BY lang")
def length_quantiles(spark, sf):
    q = lambda p: F.percentile("n_chars", F.lit(p))
    return table(spark, sf, "documents").groupBy("lang").agg(q(0.25).alias("q25"), q(0.5).alias("q50"), q(0.9).alias("q90"), F.round(F.stddev_samp("n_chars"), 6).alias("sd"))


@query(f"WITH {VOCAB} SELECT lang, word, n, r FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n DESC, word) AS r FROM vocab) WHERE r <= 10")
def top_words_per_lang(spark, sf):
    """Ten most frequent words of each language (a top-k report)."""
    r = F.row_number().over(W.partitionBy("lang").orderBy(F.desc("n"), "word"))
    return vocabulary(spark, sf).withColumn("r", r).filter("r <= 10")


@query(f"""WITH {TOK} SELECT prev_len, next_len, count(*) AS n FROM (SELECT length(lag(word) OVER w)::BIGINT AS prev_len, length(lead(word) OVER w)::BIGINT AS next_len FROM tok WINDOW w AS (PARTITION BY doc_id, sent_id ORDER BY pos)) GROUP BY ALL""")
def neighbour_tags(spark, sf):
    """Neighbours of each token through a window bounded by its sentence."""
    w = W.partitionBy("doc_id", "sent_id").orderBy("pos")
    t = tokens(spark, sf).select(F.length(F.lag("word").over(w)).cast("long").alias("prev_len"), F.length(F.lead("word").over(w)).cast("long").alias("next_len"))
    return t.groupBy("prev_len", "next_len").agg(F.count("*").alias("n"))


@query(f"WITH {TOK}, firsts AS (SELECT lang, word, min(doc_id) AS doc_id FROM tok GROUP BY ALL), d AS (SELECT lang, doc_id, count(*) AS new FROM firsts GROUP BY ALL) SELECT lang, doc_id, new, CAST(sum(new) OVER (PARTITION BY lang ORDER BY doc_id) AS BIGINT) AS running FROM d")
def running_vocab(spark, sf):
    first = tokens(spark, sf).groupBy("lang", "word").agg(F.min("doc_id").alias("doc_id")).groupBy("lang", "doc_id").agg(F.count("*").alias("new"))
    return first.withColumn("running", F.sum("new").over(W.partitionBy("lang").orderBy("doc_id")))


@query("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS mean3, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 6 HOURS PRECEDING AND CURRENT ROW), 4) AS sum6h FROM events")
def sliding_value(spark, sf):
    e = events(spark, sf)
    rows = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    e = e.withColumn("us", F.unix_micros("ts"))
    hours = W.partitionBy("user_id").orderBy("us").rangeBetween(-6 * 3600 * 1_000_000, 0)
    return e.select("event_id", F.round(F.avg("value").over(rows), 4).alias("mean3"), F.round(F.sum("value").over(hours), 4).alias("sum6h"))


def _sets(name: str, spark_op: str, sql_op: str) -> None:
    def run(spark, sf):
        return getattr(vocabulary(spark, sf).select("word"), spark_op)(bench_words(spark, sf).select("word")).distinct()

    QUERIES[name] = run
    ORACLES[name] = f"WITH {VOCAB}, {BENCH} SELECT word FROM vocab {sql_op} SELECT word FROM bench"


_sets("lexicon_union", "unionByName", "UNION")
_sets("lexicon_common_intersect", "intersect", "INTERSECT")
_sets("lexicon_diff_except", "subtract", "EXCEPT")


@query("SELECT md5(text) AS digest, count(*) AS copies, min(doc_id) AS doc_id FROM documents GROUP BY text")
def distinct_texts(spark, sf):
    return table(spark, sf, "documents", "doc_id", "text").groupBy(F.md5(F.col("text").cast("binary")).alias("digest")).agg(F.count("*").alias("copies"), F.min("doc_id").alias("doc_id"))


@query(f"WITH {VOCAB} SELECT lang, n AS r, count(*) AS types FROM vocab WHERE n <= 20 GROUP BY ALL")
def frequency_spectrum(spark, sf):
    return vocabulary(spark, sf).filter("n <= 20").groupBy("lang", F.col("n").alias("r")).agg(F.count("*").alias("types"))


SUB = "SELECT doc_id, lang FROM {d} d WHERE EXISTS (SELECT 1 FROM {l} l WHERE l.doc_id = d.doc_id) AND n_chars > (SELECT avg(n_chars) FROM {d} x WHERE x.lang = d.lang)"


@query(SUB.format(d="documents", l="labels"))
def exists_subquery(spark, sf):
    """Labelled documents longer than their language's mean: correlated subqueries in SQL."""
    return spark.sql(SUB.format(d="{d}", l="{l}"), d=table(spark, sf, "documents", "doc_id", "lang", "n_chars"), l=table(spark, sf, "labels", "doc_id"))


@query("SELECT doc_id FROM documents WHERE n_chars = (SELECT max(n_chars) FROM documents)")
def scalar_subquery(spark, sf):
    return spark.sql("SELECT doc_id FROM {d} WHERE n_chars = (SELECT max(n_chars) FROM {d})", d=table(spark, sf, "documents", "doc_id", "n_chars"))


@query("WITH a AS (SELECT lang, count(*) AS n FROM documents GROUP BY lang), b AS (SELECT max(n) AS m FROM a) SELECT lang, n, n = m AS most FROM a, b")
def cte_chain(spark, sf):
    return spark.sql("WITH a AS (SELECT lang, count(*) AS n FROM {d} GROUP BY lang), b AS (SELECT max(n) AS m FROM a) SELECT lang, n, n = m AS most FROM a CROSS JOIN b", d=table(spark, sf, "documents", "lang"))


@query(r"""SELECT doc_id, CAST(len(list_distinct(w)) AS BIGINT) AS n_types, CAST(list_max(list_transform(w, lambda x: length(x))) AS BIGINT) AS longest, CAST(len(list_filter(w, lambda x: length(x) > 8)) AS BIGINT) AS n_long
  FROM (SELECT doc_id, regexp_extract_all(lower(text), '\p{L}+') AS w FROM documents) WHERE len(w) > 0""")
def array_functions(spark, sf):
    w = table(spark, sf, "documents", "doc_id", "text").select("doc_id", words_of().alias("w")).filter(F.size("w") > 0)
    return w.select("doc_id", F.size(F.array_distinct("w")).cast("long").alias("n_types"), F.array_max(F.transform("w", lambda x: F.length(x))).cast("long").alias("longest"), F.size(F.filter("w", lambda x: F.length(x) > 8)).cast("long").alias("n_long"))


@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 4) AS norm2 FROM embeddings")
def embedding_norms(spark, sf):
    return table(spark, sf, "embeddings").select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 4).alias("norm2"))


@query(f"WITH {TOK}, c AS (SELECT doc_id, word, count(*) AS n FROM tok GROUP BY ALL) SELECT doc_id, count(*) AS n_keys, max(n) AS top_count, coalesce(max(n) FILTER (WHERE word = 'the'), 0) AS n_the FROM c GROUP BY doc_id")
def map_functions(spark, sf):
    """Word -> count maps of each document."""
    c = tokens(spark, sf).groupBy("doc_id", "word").agg(F.count("*").alias("n")).groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("word", "n"))).alias("m"))
    return c.select("doc_id", F.size("m").cast("long").alias("n_keys"), F.array_max(F.map_values("m")).alias("top_count"), F.coalesce(F.try_element_at("m", F.lit("the")), F.lit(0)).alias("n_the"))


@query("SELECT event_type, count(*) AS n, CAST(sum(CAST(props->>'k' AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY event_type")
def json_props(spark, sf):
    return table(spark, sf, "events").select("event_type", F.from_json("props", "k bigint").alias("p")).groupBy("event_type").agg(F.count("*").alias("n"), F.sum("p.k").alias("total"))


@query("SELECT CAST(date_trunc('month', o_orderdate) AS DATE) AS month, count(*) AS n, CAST(max(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))) AS BIGINT) AS last_day FROM orders GROUP BY 1")
def date_functions(spark, sf):
    d = F.to_date("o_orderdate")
    return table(spark, sf, "orders").groupBy(F.to_date(F.date_trunc("month", "o_orderdate")).alias("month")).agg(F.count("*").alias("n"), F.max(F.datediff(d, F.lit("1992-01-01"))).cast("long").alias("last_day"))


@query("SELECT l_returnflag, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue, CAST(sum(CAST(floor(l_quantity) AS BIGINT) % 7) AS BIGINT) AS mod7, round(max(ln(l_extendedprice)), 6) AS top_ln FROM lineitem GROUP BY l_returnflag")
def math_functions(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"), F.sum(F.pmod(F.floor("l_quantity"), F.lit(7))).cast("long").alias("mod7"), F.round(F.max(F.log("l_extendedprice")), 6).alias("top_ln"))


@query("SELECT doc_id, md5(text) AS digest, sha256(text) AS sha FROM documents")
def hash_functions(spark, sf):
    return table(spark, sf, "documents").select("doc_id", F.md5(F.col("text").cast("binary")).alias("digest"), F.sha2(F.col("text").cast("binary"), 256).alias("sha"))


@query("SELECT event_id, CAST(props->>'k' AS BIGINT) AS k FROM events")
def variant_props(spark, sf):
    """The same properties as a variant value."""
    return table(spark, sf, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "bigint").alias("k"))


SHARES = {"en": 5, "de": 20, "fr": 20, "es": 30}
NUMBER = "CAST(('0x' || substr(md5(text), 1, 8)) AS BIGINT) % 100"


@query(f"SELECT doc_id, lang FROM documents WHERE {NUMBER} < 10")
def bernoulli_sample(spark, sf):
    """A tenth of the documents by their text's digest: the same ones at every run, copies together."""
    return table(spark, sf, "documents", "doc_id", "lang", "text").filter(md5_number(F.col("text")) % 100 < 10).select("doc_id", "lang")


@query(f"SELECT doc_id, lang FROM documents WHERE {NUMBER} < CASE lang {' '.join(f"WHEN '{g}' THEN {n}" for g, n in SHARES.items())} END")
def stratified_sample(spark, sf):
    """A share of its own for each language."""
    share = F.create_map(*[F.lit(x) for kv in SHARES.items() for x in kv])
    return table(spark, sf, "documents", "doc_id", "lang", "text").filter(md5_number(F.col("text")) % 100 < share[F.col("lang")]).select("doc_id", "lang")


@query(f"WITH {FOUND} SELECT lang, side, affix FROM found")
def fsa_paths(spark, sf):
    """The affixes that ``documents`` shows, back out of their automata: a recursive query walks the edge relation from the start to the accepting states."""
    return spark.sql(
        """WITH RECURSIVE walk(lang, side, state, path, accepting) AS (
             SELECT lang, side, dst, ch, accepting FROM {e} WHERE src = 0
             UNION ALL SELECT e.lang, e.side, e.dst, CASE WHEN e.side = 'suffix' THEN e.ch || w.path ELSE w.path || e.ch END, e.accepting FROM walk w JOIN {e} e ON e.lang = w.lang AND e.side = w.side AND e.src = w.state)
           SELECT lang, side, path AS affix FROM walk WHERE accepting""",
        e=found_edges(spark, sf),
    )


@query("SELECT d.doc_id, coalesce(l.quality, -1) AS quality, nullif(l.toxic, 0) AS toxic, CASE WHEN l.doc_id IS NULL THEN 'none' ELSE 'labelled' END AS state FROM documents d LEFT JOIN labels l USING (doc_id)")
def null_functions(spark, sf):
    both = table(spark, sf, "documents", "doc_id").join(table(spark, sf, "labels").withColumn("hit", F.lit(1)), "doc_id", "left")
    return both.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.nullif("toxic", F.lit(0)).alias("toxic"), F.when(F.col("hit").isNull(), "none").otherwise("labelled").alias("state"))


@query(r"SELECT word, count(*) AS n FROM (SELECT unnest(regexp_extract_all(p_name, '\p{L}+')) AS word FROM part) GROUP BY word")
def part_name_lexicon(spark, sf):
    return table(spark, sf, "part").select(F.explode(F.regexp_extract_all("p_name", F.lit(LETTERS), F.lit(0))).alias("word")).groupBy("word").agg(F.count("*").alias("n"))


@query(r"SELECT fold, count(*) AS docs, CAST(sum(n) AS BIGINT) AS tokens FROM (SELECT CAST(CAST(('0x' || substr(md5(text), 1, 8)) AS BIGINT) % 10 AS INTEGER) AS fold, len(regexp_extract_all(text, '\p{L}+')) AS n FROM documents) GROUP BY fold")
def fold_sizes(spark, sf):
    d = table(spark, sf, "documents", "text").select((md5_number(F.col("text")) % 10).cast("int").alias("fold"), F.size(words_of()).alias("k"))
    return d.groupBy("fold").agg(F.count("*").alias("docs"), F.sum("k").cast("long").alias("tokens"))


# --- batch twins of the streaming queries -----------------------------------------------
@query("SELECT date_trunc('hour', ts) AS hour, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def tumbling_events(spark, sf):
    from lexiflow.streaming import tumbling

    return tumbling(events(spark, sf)).select(F.col("hour").cast("timestamp_ntz").alias("hour"), "event_type", "n", "total")


@query("SELECT w AS start, count(*) AS n FROM (SELECT unnest(generate_series(date_trunc('hour', ts) - INTERVAL 5 HOUR, date_trunc('hour', ts), INTERVAL 1 HOUR)) AS w FROM events) GROUP BY w")
def sliding_events(spark, sf):
    from lexiflow.streaming import sliding

    return sliding(events(spark, sf)).select(F.col("start").cast("timestamp_ntz").alias("start"), "n")


@query("""SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (
  SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s""")
def session_events(spark, sf):
    from lexiflow.streaming import sessions

    return sessions(events(spark, sf)).select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT md5(text) AS digest, min(doc_id) AS doc_id FROM documents GROUP BY text")
def dedup_documents(spark, sf):
    return table(spark, sf, "documents", "doc_id", "text").groupBy(F.md5(F.col("text").cast("binary")).alias("digest")).agg(F.min("doc_id").alias("doc_id"))


@query("SELECT count(*) AS n, count(*) FILTER (WHERE ts < top - INTERVAL 10 MINUTE) AS late FROM (SELECT ts, max(ts) OVER (ORDER BY event_id) AS top FROM events)")
def late_rows_count(spark, sf):
    """Rows more than ten minutes behind the latest time seen before them, in arrival order: partial maxima
    of arrival blocks make the running maximum, so no task sorts the whole table."""
    e = table(spark, sf, "events", "event_id", "ts")
    facts = e.agg(F.count("*").alias("n"), F.min("event_id").alias("lo"), F.max("event_id").alias("hi")).first()
    # about as many blocks as rows in a block, so neither side grows with more than the root of the table
    width = max(1, ((facts["hi"] or 0) - (facts["lo"] or 0)) // max(1, math.isqrt(facts["n"] or 1)))
    e = e.withColumn("block", F.floor(F.col("event_id") / width))
    tops = e.groupBy("block").agg(F.max("ts").alias("t"))
    before = tops.withColumn("before", F.max("t").over(W.orderBy("block").rowsBetween(W.unboundedPreceding, -1))).select("block", "before")
    own = F.max("ts").over(W.partitionBy("block").orderBy("event_id"))
    top = e.withColumn("own", own).join(before, "block").withColumn("top", F.greatest("own", "before"))
    return top.agg(F.count("*").alias("n"), F.count_if(F.col("ts") < F.col("top") - F.expr("INTERVAL 10 MINUTES")).alias("late"))
