"""Normalising, splitting and spacing on ``documents`` (and pages, conversations, orders)."""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import functions as F

from lexiflow.catalog.base import table
from lexiflow.functions import text as X
from lexiflow.packs import LATIN, TL
from lexiflow.packs.latin import ACCENTS
from lexiflow.packs.schemas import ZWNJ

QUERIES, ORACLES = {}, {}


def query(sql: str | None = None):
    def put(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return put


def docs(spark, sf):
    return table(spark, sf, "documents", "doc_id", "lang", "text")


LOOK = "".join(LATIN["en"].char_map[k] for k in "аеорсху"), "аеорсху"
MARKS = r"regexp_extract_all(text, '[\p{L}\p{M}\x{200C}]+|\d+|[^\s\p{L}\p{M}\d\x{200C}]')"


@query(f"""SELECT doc_id, CAST(length(text) - length(translate(text, '{LOOK[0]}', '')) AS BIGINT) AS n_changed,
  md5(text) AS restored, md5(translate(text, '{LOOK[0]}', '{LOOK[1]}')) AS dirty FROM documents""")
def unify_codepoints(spark, sf):
    """Letters swapped for look-alikes of another script come back as one code point each."""
    dirty = F.translate("text", *LOOK)
    changed = F.length("text") - F.length(F.translate("text", LOOK[0], ""))
    return docs(spark, sf).select("doc_id", changed.cast("long").alias("n_changed"), F.md5(X.unify_chars(dirty, LATIN["en"]).cast("binary")).alias("restored"), F.md5(dirty.cast("binary")).alias("dirty"))


NATIVE = "".join(chr(0x06F0 + i) for i in range(10))


@query("SELECT doc_id, md5(text) AS restored, CAST(length(regexp_replace(text, '[^0-9]', '', 'g')) AS BIGINT) AS n_digits FROM documents")
def unify_digits(spark, sf):
    native = F.translate("text", "0123456789", NATIVE)
    return docs(spark, sf).select("doc_id", F.md5(X.unify_digits(native).cast("binary")).alias("restored"), F.length(F.regexp_replace("text", "[^0-9]", "")).cast("long").alias("n_digits"))


@query(f"""SELECT key, CAST(count(*) AS BIGINT) AS variants, CAST(sum(n) AS BIGINT) AS n, min(word) AS first FROM (
  SELECT word, replace(translate(word, '{ACCENTS[0]}', '{ACCENTS[1]}'), 'ß', 'ss') AS key, count(*) AS n
  FROM (SELECT unnest(regexp_extract_all(lower(text), '\\p{{L}}+')) AS word FROM documents) GROUP BY ALL) GROUP BY key HAVING count(*) > 1""")
def fold_key(spark, sf):
    """Word types that differ only in accents, case or the sharp s."""
    words = docs(spark, sf).select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit(X.LETTERS), F.lit(0))).alias("word")).groupBy("word").agg(F.count("*").alias("n"))
    return words.groupBy(X.fold_key(F.col("word")).alias("key")).agg(F.count("*").alias("variants"), F.sum("n").alias("n"), F.min("word").alias("first")).filter("variants > 1")


EZAFE = {"canonical": "ه" + ZWNJ + "ی", "literal": "ی" + ZWNJ}
#: Endings of words of ``documents`` that stand for the printed spellings.
HAMZA = dict(zip("nrt", TL.variants))
HAMZA_SQL = "CASE right(x, 1) " + " ".join(f"WHEN '{end}' THEN '{{{i}}}'" for i, end in enumerate(HAMZA)) + " ELSE x END"


def hamza_sql(to) -> str:
    return f"array_to_string(list_transform(w, lambda x: {HAMZA_SQL.format(*to)}), ' ')"


@query(f"""SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(list_filter(w, lambda x: right(x, 1) IN ({", ".join(f"'{e}'" for e in HAMZA)}))) AS BIGINT) AS n_variants,
  md5({hamza_sql(TL.variants)}) AS dirty, md5(replace({hamza_sql(TL.variants.values())}, 'ۀ', '{EZAFE["canonical"]}')) AS standard FROM (SELECT doc_id, regexp_extract_all(lower(text), '\\p{{L}}+') AS w FROM documents) WHERE len(w) > 0""")
def hamza_family(spark, sf):
    """The printed hamza spellings, planted in each text, through the tokeniser's step for variants and linking marks. Foreign words never reach it."""
    from lexiflow.operators.tokenise import Tokeniser

    @F.arrow_udf("array<string>")
    def standard(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        tok, memo = Tokeniser(TL, ("spell",)), {}
        for words in batches:
            flat = words.flatten().dictionary_encode()
            foreign = pc.match_substring_regex(flat.dictionary, r"^\p{Latin}+$").to_pylist()
            types = flat.dictionary.to_pylist()
            for i, w in enumerate(types):
                if not foreign[i]:
                    if (std := memo.get(w)) is None:
                        if len(memo) > 200_000:
                            memo.clear()
                        std = memo[w] = "".join(t.std for t in tok.tokens(w))
                    types[i] = std
            out = pa.array(types, pa.string()).take(flat.indices)
            ends = pc.cumulative_sum(words.value_lengths()).cast(pa.int32())
            yield pa.ListArray.from_arrays(pa.concat_arrays([pa.array([0], pa.int32()), ends]), out)

    def plant(word):
        out = word
        for end, variant in HAMZA.items():
            out = F.when(word.endswith(end), variant).otherwise(out)
        return out

    words = F.regexp_extract_all(F.lower("text"), F.lit(X.LETTERS), F.lit(0))
    w = docs(spark, sf).select("doc_id", words.alias("w")).filter(F.size("w") > 0).withColumn("v", F.transform("w", plant))
    hit = F.size(F.filter("w", lambda x: x.rlike(f"[{''.join(HAMZA)}]$")))
    digest = lambda c: F.md5(F.array_join(c, " ").cast("binary"))
    return w.select("doc_id", F.size("w").cast("long").alias("n_words"), hit.cast("long").alias("n_variants"), digest("v").alias("dirty"), digest(standard("v")).alias("standard"))


def ezafe_sql(to: str) -> str:
    return f"md5(replace(replace(regexp_replace(text, 'ۀ|هٔ', '{to}', 'g'), 'e ', '{to} '), 'a ', '{to} '))"


@query(" UNION ALL ".join(f"SELECT doc_id, '{mode}' AS mode, CAST(len(regexp_extract_all(text, '[ea] |ۀ|هٔ')) AS BIGINT) AS n_marks, {ezafe_sql(to)} AS output FROM documents" for mode, to in EZAFE.items()))
def ezafe_rewrite(spark, sf):
    """Two endings of each text stand for the two writings of heh with the linking mark, which both modes rewrite."""
    base = docs(spark, sf).select("doc_id", F.replace(F.replace("text", F.lit("e "), F.lit("ۀ ")), F.lit("a "), F.lit("هٔ ")).alias("t"))
    modes = F.explode(F.array(*[F.struct(F.lit(mode).alias("mode"), F.md5(X.ezafe(F.col("t"), mode).cast("binary")).alias("output")) for mode in EZAFE])).alias("m")
    return base.select("doc_id", F.regexp_count("t", F.lit("ۀ|هٔ")).cast("long").alias("n_marks"), modes).select("doc_id", "m.mode", "n_marks", "m.output")


@query(f"""SELECT doc_id, CAST(len(w) AS BIGINT) AS n_tokens, w[1] AS first, w[len(w)] AS last, md5(array_to_string(w, '|')) AS digest FROM (SELECT doc_id, {MARKS} AS w FROM documents) WHERE len(w) > 0""")
def coarse_tokens(spark, sf):
    """The plain tokeniser: white space and signs only."""
    w = docs(spark, sf).select("doc_id", X.coarse(F.col("text")).alias("w")).filter(F.size("w") > 0)
    return w.select("doc_id", F.size("w").cast("long").alias("n_tokens"), F.element_at("w", 1).alias("first"), F.element_at("w", -1).alias("last"), F.md5(F.array_join("w", "|").cast("binary")).alias("digest"))


@query(r"""SELECT doc_id, CAST(len(s) AS BIGINT) AS n_sentences, CAST(list_max(list_transform(s, lambda x: length(x))) AS BIGINT) AS longest
  FROM (SELECT doc_id, list_filter(list_transform(regexp_split_to_array(text, '[.!?\n]+'), lambda x: trim(x)), lambda x: x <> '') AS s FROM documents) WHERE len(s) > 0""")
def sentences(spark, sf):
    s = docs(spark, sf).select("doc_id", X.sentences(F.col("text")).alias("s")).filter(F.size("s") > 0)
    return s.select("doc_id", F.size("s").cast("long").alias("n_sentences"), F.array_max(F.transform("s", lambda x: F.length(x))).cast("long").alias("longest"))


GLUED = r"regexp_replace(regexp_replace(text, ' (\d)', '\1', 'g'), '(\d) ', '\1', 'g')"


@query(rf"""SELECT doc_id, md5(regexp_replace(regexp_replace(g, '(\p{{L}})(\d)', '\1 \2', 'g'), '(\d)(\p{{L}})', '\1 \2', 'g')) AS separated,
  CAST(len(regexp_extract_all(g, '\p{{L}}\d|\d\p{{L}}')) AS BIGINT) AS n_glued FROM (SELECT doc_id, {GLUED} AS g FROM documents)""")
def run_separation(spark, sf):
    """Digits glued to their neighbours come off again."""
    glued = F.regexp_replace(F.regexp_replace("text", r" (\d)", "$1"), r"(\d) ", "$1")
    d = docs(spark, sf).select("doc_id", glued.alias("g"))
    return d.select("doc_id", F.md5(X.separate_runs(F.col("g")).cast("binary")).alias("separated"), F.size(F.regexp_extract_all("g", F.lit(r"\p{L}\d|\d\p{L}"), F.lit(0))).cast("long").alias("n_glued"))


def _n(pattern: str) -> str:
    return f"CAST(len(regexp_extract_all(text, '{pattern}')) AS BIGINT)"


@query(rf"SELECT lang, CAST(sum({_n(r'[(\[{]')}) AS BIGINT) AS opening, CAST(sum({_n(r'[)\]}!?,;.:]')}) AS BIGINT) AS closing, CAST(sum({_n('[/-]')}) AS BIGINT) AS between FROM documents GROUP BY lang")
def delimiter_classes(spark, sf):
    n = lambda p: F.sum(F.size(F.regexp_extract_all("text", F.lit(p), F.lit(0)))).cast("long")
    return docs(spark, sf).groupBy("lang").agg(n(r"[(\[{]").alias("opening"), n(r"[)\]}!?,;.:]").alias("closing"), n("[/-]").alias("between"))


@query(rf"""SELECT doc_id, {_n(r'\d[.:]\d')} AS number_number, {_n(r'\b\p{L}\.\p{L}\b')} AS abbreviation_dot, {_n(r'[.:]\s')} AS closing_space FROM documents""")
def dot_colon_retag(spark, sf):
    """Contexts that turn a dot or colon into a delimiter of the between kind, or leave it closing."""
    n = lambda p: F.size(F.regexp_extract_all("text", F.lit(p), F.lit(0))).cast("long")
    return docs(spark, sf).select("doc_id", n(r"\d[.:]\d").alias("number_number"), n(r"(?-U)\b\p{L}\.\p{L}(?-U)\b").alias("abbreviation_dot"), n(r"[.:][\t\n\f\r ]").alias("closing_space"))


SPACED = r"text"
for _p, _r in X.SPACING:
    SPACED = f"regexp_replace({SPACED}, '{_p}', '{_r.replace('$', chr(92))}', 'g')"


@query(f"SELECT doc_id, md5({SPACED}) AS standard, CAST(length({SPACED}) AS BIGINT) AS n_chars FROM documents")
def standard_text(spark, sf):
    """Each document in the standard spacing of marks."""
    out = X.space_punct(F.col("text"))
    return docs(spark, sf).select("doc_id", F.md5(out.cast("binary")).alias("standard"), F.length(out).cast("long").alias("n_chars"))


@query("SELECT lang, count(*) AS n_docs, count(*) AS n_settled FROM documents GROUP BY lang")
def idempotence_check(spark, sf):
    """Documents whose standard form, standardised again, changes no more (after at most three passes)."""
    once = X.space_punct(X.space_punct(X.space_punct(F.col("text"))))
    return docs(spark, sf).select("lang", once.alias("o")).groupBy("lang").agg(F.count("*").alias("n_docs"), F.count_if(X.space_punct(F.col("o")) == F.col("o")).alias("n_settled"))


CLASS_SQL = r"""CASE WHEN regexp_matches(t, '^\d{4}[-/]\d{1,2}[-/]\d{1,2}$') THEN 'date' WHEN regexp_matches(t, '^\d') THEN 'number' WHEN t IN ('(', '[', '{') THEN 'startDelim'
  WHEN t IN (')', ']', '}', '!', '?', ',', ';', '.', ':') THEN 'endDelim' WHEN t IN ('/', '-') THEN 'betwDelim' WHEN regexp_matches(t, '^\p{L}$') THEN 'abbreviation'
  WHEN regexp_matches(t, '^[\p{L}\p{M}\x{200C}]+$') THEN 'word' ELSE 'sign' END"""
RUNS_SQL = X.RUNS.replace("'", "''")


@query(f"""SELECT lang, class, CAST(count(*) AS BIGINT) AS n, CAST(sum(length(t)) AS BIGINT) AS n_chars FROM (
  SELECT lang, t, {CLASS_SQL} AS class FROM (SELECT lang, unnest(regexp_extract_all(text, '{RUNS_SQL}')) AS t FROM documents)) GROUP BY ALL""")
def token_class_profile(spark, sf):
    """Flagship: token classes by language after the runs are detached."""
    t = docs(spark, sf).select("lang", F.explode(X.runs(F.col("text"))).alias("t"))
    return t.select("lang", X.token_class(F.col("t")).alias("class"), F.length("t").alias("k")).groupBy("lang", "class").agg(F.count("*").alias("n"), F.sum("k").cast("long").alias("n_chars"))


def _tag_counts(pattern: str):
    def run(spark, sf):
        n = F.size(F.regexp_extract_all("text", F.lit(pattern), F.lit(0))).cast("long")
        return docs(spark, sf).select("doc_id", n.alias("n")).filter("n > 0")

    return run, f"SELECT doc_id, n FROM (SELECT doc_id, {_n(pattern)} AS n FROM documents) WHERE n > 0"


for _name, _pattern in (("number_tags", r"\d+(?:\.\d+)?"), ("foreign_word_tags", r"[a-zA-Z]+"), ("abbreviation_tags", r"(?:^|[^\p{L}])\p{L}(?:\.|$)")):
    QUERIES[_name], ORACLES[_name] = _tag_counts(_pattern)


#: Letters with an accent, and base letter and mark.
PARTS = {c: unicodedata.normalize("NFD", c) for c in ACCENTS[0] if len(unicodedata.normalize("NFD", c)) == 2}


@query("SELECT doc_id, md5(nfc_normalize(text)) AS composed, CAST(length(text) - length(translate(text, '" + "".join(PARTS) + "', '')) AS BIGINT) AS n_marks FROM documents")
def nfc_compose(spark, sf):
    """Accented letters taken apart into letter and mark come back as one code point."""
    apart = F.col("text")
    for whole, two in PARTS.items():
        apart = F.replace(apart, F.lit(whole), F.lit(two))
    d = docs(spark, sf).select("doc_id", apart.alias("apart"), F.length("text").alias("size"))
    return d.select("doc_id", F.md5(X.nfc(F.col("apart")).cast("binary")).alias("composed"), (F.length("apart") - F.col("size")).cast("long").alias("n_marks"))


@query(rf"""WITH t AS (SELECT lang, doc_id, unnest(w) AS t, unnest(generate_series(1, len(w))) AS i FROM (SELECT lang, doc_id, regexp_extract_all(text, '{RUNS_SQL}') AS w FROM documents) WHERE len(w) > 0),
n AS (SELECT *, lag(t) OVER o AS b, lead(t) OVER o AS a FROM t WINDOW o AS (PARTITION BY doc_id ORDER BY i))
SELECT lang, t AS sign, CASE WHEN (t = ':' AND regexp_matches(b, '^\d') AND regexp_matches(a, '^\d')) OR (t = '.' AND regexp_matches(b, '^\p{{L}}$') AND regexp_matches(a, '^\p{{L}}$')) THEN 'betwDelim' ELSE 'endDelim' END AS tag, count(*) AS n
FROM n WHERE t IN ('.', ':') GROUP BY ALL""")
def dot_colon_tags(spark, sf):
    """Dots and colons as tokens, settled by their neighbours in the token array."""
    w = docs(spark, sf).select("lang", X.runs(F.col("text")).alias("w"))
    flat = w.select("lang", F.inline(F.filter(F.arrays_zip(F.col("w").alias("sign"), X.retag(F.col("w")).alias("tag")), lambda x: x["sign"].isin(".", ":"))))
    return flat.groupBy("lang", "sign", "tag").agg(F.count("*").alias("n"))


@query(f"""SELECT doc_id, CAST(len(c) AS BIGINT) AS n, array_to_string(c, ' ') AS chains FROM (SELECT doc_id, list_transform(regexp_extract_all(text || ' see u . s. a, or b.c', '{X.CHAIN}', 1), lambda x: replace(x, ' ', '')) AS c FROM documents)""")
def abbreviation_chains(spark, sf):
    """Single letters with dots and stray spaces become one token; two are added to each text, as few stand there."""
    c = X.abbreviation_chains(F.concat("text", F.lit(" see u . s. a, or b.c")))
    return docs(spark, sf).select("doc_id", F.size(c).cast("long").alias("n"), F.array_join(c, " ").alias("chains"))


@query(rf"""SELECT lang, CASE WHEN regexp_matches(t, '\p{{Cyrillic}}') AND regexp_matches(t, '\p{{Latin}}') THEN 'mixed' WHEN regexp_matches(t, '\p{{Cyrillic}}') THEN 'cyrillic' WHEN regexp_matches(t, '\p{{Latin}}') THEN 'latin' ELSE 'other' END AS script, count(*) AS n
  FROM (SELECT lang, unnest(regexp_extract_all(translate(text, '{LOOK[0]}', '{LOOK[1]}'), '[\p{{L}}\p{{M}}]+')) AS t FROM documents) GROUP BY ALL""")
def script_tokens(spark, sf):
    """Words by script once letters are swapped for look-alikes: words of two scripts give the swap away."""
    t = docs(spark, sf).select("lang", F.explode(F.regexp_extract_all(F.translate("text", *LOOK), F.lit(r"[\p{L}\p{M}]+"), F.lit(0))).alias("t"))
    both = F.col("t").rlike(r"\p{IsCyrillic}") & F.col("t").rlike(r"\p{IsLatin}")
    return t.groupBy("lang", F.when(both, "mixed").otherwise(X.script_of(F.col("t"))).alias("script")).agg(F.count("*").alias("n"))


MONTHS = "january february march april may june july august september october november december".split()


@query("SELECT o_orderkey, lower(strftime(o_orderdate, '%-d %B')) AS first, lower(strftime(o_orderdate, '%B %-d')) AS second FROM orders")
def day_month_tokens(spark, sf):
    """Day and month in either order, found in a text and kept as one token."""
    text = F.concat(F.lit("From "), F.date_format("o_orderdate", "d MMMM"), F.lit(" (2 pieces) until "), F.date_format("o_orderdate", "MMMM d"), F.lit("."))
    found = X.day_month(text, MONTHS)
    return table(spark, sf, "orders").select("o_orderkey", found[0].alias("first"), found[1].alias("second"))


@query(r"""SELECT o_orderkey, date_text, CAST(try_strptime(date_text, '%Y-%m-%d') AS DATE) AS parsed FROM (
  SELECT o_orderkey, regexp_extract('due' || strftime(o_orderdate, '%Y-%m-%d') || 'or later', '\d{4}-\d{1,2}-\d{1,2}') AS date_text FROM orders)""")
def date_time_tokens(spark, sf):
    """Dates glued to words stay one token, come off, and parse."""
    glued = F.concat(F.lit("due"), F.date_format("o_orderdate", "yyyy-MM-dd"), F.lit("or later"))
    t = table(spark, sf, "orders").select("o_orderkey", F.filter(X.runs(glued), lambda t: X.token_class(t) == "date")[0].alias("date_text"))
    return t.select("o_orderkey", "date_text", F.expr("try_to_date(date_text)").alias("parsed"))


@query(r"""SELECT fmt, count(*) AS n, min(d) AS lo, max(d) AS hi FROM (
  SELECT unnest(['dash', 'slash', 'plain']) AS fmt, CAST(o_orderdate AS DATE) AS d FROM orders) GROUP BY fmt""")
def orders_dates_tokens(spark, sf):
    """Dates rendered in three formats, glued between words, detached and parsed back."""
    forms = {"dash": "yyyy-MM-dd", "slash": "yyyy/MM/dd", "plain": "yyyyMMdd"}
    out = None
    for name, fmt in forms.items():
        glued = F.concat(F.lit("vor"), F.date_format("o_orderdate", fmt), F.lit("nach"))
        token = F.filter(X.runs(glued), lambda t: t.rlike(r"^\d"))[0]
        part = table(spark, sf, "orders").select(F.lit(name).alias("fmt"), F.to_date(F.try_to_timestamp(token, F.lit(fmt))).alias("d"))
        out = part if out is None else out.unionByName(part)
    return out.groupBy("fmt").agg(F.count("d").alias("n"), F.min("d").alias("lo"), F.max("d").alias("hi"))


NAMES = "(SELECT lower(n_name) AS name, 'nation' AS kind FROM nation UNION ALL SELECT lower(r_name), 'region' FROM region)"


@query(f"""SELECT c_custkey, g.name, g.kind FROM (SELECT c_custkey, unnest(regexp_extract_all(lower('client of ' || n_name || ', ' || r_name || '; ' || c_mktsegment), '\\p{{L}}+(?: \\p{{L}}+)?|\\p{{L}}+')) AS t
  FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey) s JOIN {NAMES} g ON g.name = s.t""")
def nation_gazetteer(spark, sf):
    """Names of nations and regions recognised in composed text by a broadcast look-up."""
    nation, region = table(spark, sf, "nation"), table(spark, sf, "region")
    names = nation.select(F.lower("n_name").alias("name"), F.lit("nation").alias("kind")).unionByName(region.select(F.lower("r_name").alias("name"), F.lit("region").alias("kind")))
    text = F.lower(F.concat(F.lit("client of "), "n_name", F.lit(", "), "r_name", F.lit("; "), "c_mktsegment"))
    spans = F.explode(F.regexp_extract_all(text, F.lit(r"\p{L}+(?: \p{L}+)?|\p{L}+"), F.lit(0))).alias("name")
    joined = table(spark, sf, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.select("c_custkey", spans).join(F.broadcast(names), "name").select("c_custkey", "name", "kind")


PAGE = "html"
for _p in (r"(?is)<(script|style|title)\b[^>]*>.*?</(script|style|title)\s*>|<!--.*?-->", r"(?s)<[^>]*>"):
    PAGE = f"regexp_replace({PAGE}, '{_p}', ' ', 'g')"
for _k, _v in (("nbsp", " "), ("lt", "<"), ("gt", ">"), ("quot", '"'), ("copy", "©"), ("middot", "·"), ("amp", "&")):
    PAGE = f"replace({PAGE}, '&{_k};', '{_v}')"


@query(f"SELECT page_id, md5(t) AS text_md5, CAST(len(regexp_extract_all(t, '\\p{{L}}+')) AS BIGINT) AS n_words FROM (SELECT page_id, trim(regexp_replace({PAGE}, '\\s+', ' ', 'g')) AS t FROM pages)")
def page_text_tokens(spark, sf):
    t = table(spark, sf, "pages", "page_id", "html").select("page_id", X.visible_text(F.col("html")).alias("t"))
    return t.select("page_id", F.md5(F.col("t").cast("binary")).alias("text_md5"), F.size(F.regexp_extract_all("t", F.lit(X.LETTERS), F.lit(0))).cast("long").alias("n_words"))


@query(r"""SELECT conv_id, turn, role, n, CAST(sum(n) OVER (PARTITION BY conv_id ORDER BY turn) AS BIGINT) AS running FROM (
  SELECT conv_id, turn, role, CAST(len(regexp_extract_all(text, '\p{L}+')) AS BIGINT) AS n FROM conversations)""")
def turn_tokens(spark, sf):
    from pyspark.sql.window import Window as W

    n = F.size(F.regexp_extract_all("text", F.lit(X.LETTERS), F.lit(0))).cast("long")
    t = table(spark, sf, "conversations").select("conv_id", "turn", "role", n.alias("n"))
    return t.withColumn("running", F.sum("n").over(W.partitionBy("conv_id").orderBy("turn")))
