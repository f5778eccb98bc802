"""Tagger: counts, decoding, cross validation, learning; tokeniser measures on planted faults."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from lexiflow.catalog.base import TAGGED, lexicon_part, majority, tagged_batches, tagged_sentences, tagged_tokens, tokens
from lexiflow.catalog.morphology import LEAST, MOST, STEM, STEMS, affix_sql, levels_sql, staged
from lexiflow.operators import batches, morph, tagger
from lexiflow.packs import LATIN
from lexiflow.packs.latin import LETTER, TAGS
from lexiflow.plans.staging import shared_path, written
from lexiflow.sources import LexiconStore

QUERIES, ORACLES = {}, {}


def query(sql: str | None = None):
    def put(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return put


@query(f"WITH {TAGGED} SELECT lang, tag, count(*) AS n, count(DISTINCT word) AS types FROM tagged GROUP BY ALL")
def planted_tags(spark, sf):
    t = tagged_tokens(spark, sf).groupBy("lang", "tag", "word").agg(F.count("*").alias("k"))
    return t.groupBy("lang", "tag").agg(F.sum("k").alias("n"), F.count("*").alias("types"))


TRANS = "trans AS (SELECT fold, coalesce(p, '^') AS prev, tag, count(*) AS n FROM (SELECT *, lag(tag) OVER (PARTITION BY doc_id, sent_id ORDER BY pos) AS p FROM tagged) GROUP BY ALL)"
EMIT = "emit AS (SELECT fold, lang, word, tag, count(*) AS n FROM tagged GROUP BY ALL)"
FOLDS = "folds AS (SELECT CAST(unnest(generate_series(0, 9)) AS INTEGER) AS fold)"
TRANS_OUT = "trans_out AS (SELECT f.fold, prev, tag, sum(n) AS n FROM trans t, folds f WHERE t.fold <> f.fold GROUP BY ALL)"
EMIT_OUT = "emit_out AS (SELECT f.fold, lang, word, tag, sum(n) AS n FROM emit t, folds f WHERE t.fold <> f.fold GROUP BY ALL)"


@query(f"WITH {TAGGED}, {TRANS}, {FOLDS}, {TRANS_OUT} SELECT fold, prev, tag, CAST(n AS BIGINT) AS n FROM trans_out")
def tag_transitions(spark, sf):
    """Bigram counts of the training part of each fold: one pass, then total minus the fold's own."""
    return tagger.minus_fold(tagger.transition_counts(tagged_sentences(spark, sf)), ["prev", "tag"])


def pairs(spark, sf):
    return tagger.emission_pairs(tagger.emission_counts(tagged_sentences(spark, sf)))


@query(f"WITH {TAGGED}, {EMIT}, {FOLDS}, {EMIT_OUT} SELECT fold, lang, tag, count(*) AS types, CAST(sum(n) AS BIGINT) AS n FROM emit_out GROUP BY ALL")
def tag_emissions(spark, sf):
    return tagger.emission_totals(pairs(spark, sf))


HAPAX = "hapax AS (SELECT fold, tag, count(*) AS n FROM (SELECT fold, lang, word, sum(n) AS s, any_value(tag) AS tag FROM emit_out GROUP BY fold, lang, word) WHERE s = 1 GROUP BY ALL)"


@query(f"WITH {TAGGED}, {EMIT}, {FOLDS}, {EMIT_OUT}, {HAPAX} SELECT * FROM hapax")
def hapax_prior(spark, sf):
    return tagger.hapax_counts(written(pairs(spark, sf), "pairs"))


ENDS = f"ends AS (SELECT fold, ending, tag, count(*) AS n FROM (SELECT fold, tag, right(word, k) AS ending FROM (SELECT DISTINCT fold, lang, word, tag, unnest(generate_series(1, least({tagger.ENDINGS}, length(word)))) AS k FROM emit_out)) GROUP BY fold, ending, tag)"


@query(f"WITH {TAGGED}, {EMIT}, {FOLDS}, {EMIT_OUT}, {ENDS} SELECT fold, ending, tag, n FROM ends")
def ending_probabilities(spark, sf):
    """Tag counts of word types by ending: the last resort for words without a rule."""
    return tagger.ending_counts(written(pairs(spark, sf), "pairs"))


#: Analyses of all types, two affixes deep, as rules of how words are made.
DEPTH = 2
RULES = f"""{affix_sql()}, {lexicon_part(1)}, {STEMS}, {levels_sql(DEPTH, 'chain')},
wr AS (SELECT DISTINCT lang, word, lang || ':' || prefixes || '<' || stem_tag || '>' || suffixes AS rule FROM analyses),
rc AS (SELECT fold, rule, tag, count(*) AS n FROM (SELECT DISTINCT fold, lang, word, tag FROM emit_out) JOIN wr USING (lang, word) GROUP BY ALL)"""


def analysed(spark, sf, lex=None):
    lex = staged(spark, sf) if lex is None else lex
    return morph.analyse_table(lex.select("lang", "word"), lex.filter(F.col("n") >= STEM), morph.affix_table(spark, LATIN), MOST, DEPTH, "chain", LEAST)


@query(f"WITH {TAGGED}, {EMIT}, {FOLDS}, {EMIT_OUT}, {RULES} SELECT fold, rule, tag, n FROM rc")
def rule_probabilities(spark, sf):
    """Tag counts of word types by the morphological rule that makes them (prefixes, category of the stem, suffixes), for each fold's training part."""
    return tagger.rule_counts(written(pairs(spark, sf), "pairs"), written(tagger.word_rules(analysed(spark, sf)), "rules"))


@query(f"""WITH {TAGGED}, {EMIT}, {FOLDS}, {EMIT_OUT}, best AS (SELECT fold, lang, word, max({{n: n, tag: tag}}).tag AS guess FROM emit_out GROUP BY ALL)
SELECT t.fold, count(*) AS tokens, count(*) FILTER (WHERE coalesce(b.guess, 'N') = t.tag) AS right, count(*) FILTER (WHERE b.guess IS NULL) AS unknown FROM tagged t LEFT JOIN best b USING (fold, lang, word) GROUP BY t.fold""")
def unigram_tagger(spark, sf):
    """Most frequent tag of each word in the other folds; unknown words are nouns. Types, not tokens, meet the counts."""
    own = written(pairs(spark, sf), "pairs")
    here = own.select("fold", "lang", "word", "tag", "n")
    every = own.select("fold", "lang", "word").distinct().join(own.select("lang", "word", "tag", "total").distinct(), ["lang", "word"])
    out = every.join(here.withColumnRenamed("n", "own"), ["fold", "lang", "word", "tag"], "left").withColumn("n", F.col("total") - F.coalesce("own", F.lit(0))).filter("n > 0")
    best = out.groupBy("fold", "lang", "word").agg(F.max(F.struct("n", "tag")).alias("m"))
    hit = here.join(best, ["fold", "lang", "word"], "left").withColumn("guess", F.coalesce(F.col("m.tag"), F.lit("N")))
    return hit.groupBy("fold").agg(F.sum("n").alias("tokens"), F.coalesce(F.sum(F.when(F.col("guess") == F.col("tag"), F.col("n"))), F.lit(0)).alias("right"), F.coalesce(F.sum(F.when(F.col("m").isNull(), F.col("n"))), F.lit(0)).alias("unknown"))


@query(f"WITH {TAGGED} SELECT fold, count(DISTINCT doc_id) AS docs, count(*) AS tokens FROM tagged GROUP BY fold")
def cv_folds(spark, sf):
    t = tokens(spark, sf).groupBy("fold", "doc_id").agg(F.count("*").alias("k"))
    return t.groupBy("fold").agg(F.count("*").alias("docs"), F.sum("k").alias("tokens"))


@query(f"""WITH {TAGGED}, {EMIT}, {FOLDS}, {EMIT_OUT}, seen AS (SELECT DISTINCT fold, lang, word FROM emit_out)
SELECT t.fold, count(*) AS tokens, count(*) FILTER (WHERE s.word IS NULL) AS unknown FROM tagged t LEFT JOIN seen s USING (fold, lang, word) GROUP BY t.fold""")
def unknown_rate(spark, sf):
    """Test tokens whose word is absent from the fold's training part; a word of one fold only is unknown there."""
    per = tokens(spark, sf).groupBy("lang", "word", "fold").agg(F.count("*").alias("k"))
    folds = F.count("*").over(W.partitionBy("lang", "word"))
    return per.withColumn("folds", folds).groupBy("fold").agg(F.sum("k").alias("tokens"), F.coalesce(F.sum(F.when(F.col("folds") == 1, F.col("k"))), F.lit(0)).alias("unknown"))


# --- decoding: ten folds, two treatments of unknown words ------------------------------
CLOSED = tagger.closed_words(LATIN)


class Run:
    """Tagged sentences and what is learned from them, written once for all decodings of a query."""

    def __init__(self, spark, sf):
        self.sents = written(tagged_sentences(spark, sf), "tagged")
        own = written(tagger.emission_counts(self.sents), "emissions")
        lex = written(majority(own.groupBy("lang", "word", "tag").agg(F.sum("n").alias("k")), 1), "lexicon")
        self.model = tagger.train(self.sents, analysed(spark, sf, lex), written, own=own)
        self.attached = None

    def decode(self, how: str, nbest: int = 1, fold: int | None = None, learned=None, twice: bool = False, carry: tuple[str, ...] = ()):
        """(doc_id, sent_id, fold, rank, path, score); the baseline is purely statistical. What is attached is written where it is read ``twice``."""
        attached = self.attached
        if attached is None:
            sents = self.sents if fold is None else self.sents.filter(F.col("fold") == fold)
            attached = tagger.attach(sents, self.model.pairs, self.model.rules, learned)
            if twice:
                attached = self.attached = tagger.Attached(written(attached.frame, "attached"), attached.head)
        return tagger.decode(attached, self.model.models, how, nbest, CLOSED if how == "morph" else None, carry)

    def judged(self, how: str, **more):
        """(fold, lang, word, tag, guess): planted and decoded tag of each token."""
        names = F.create_map(*[F.lit(x) for t, c in LETTER.items() for x in (c, t)])
        found = self.decode(how, carry=("lang", "words", "tags"), **more)
        flat = found.select("fold", "lang", F.inline(F.arrays_zip("words", "tags", F.split("path", "").alias("p")))).toDF("fold", "lang", "word", "tag", "letter")
        return flat.filter("word is not null").select("fold", "lang", "word", "tag", names[F.col("letter")].alias("guess"))


class Batches:
    """The same over batches of sentences, for queries that need no words of the tokens."""

    def __init__(self, spark, sf):
        self.batches = written(tagged_batches(spark, sf), "batches")
        types = written(batches.word_types(self.batches), "types")
        rules = morph.word_rules(types, types.filter(F.col("n") >= STEM), LATIN, DEPTH, LEAST)
        self.known = written(batches.with_rules(types, rules), "known")
        self.models = batches.models(self.batches, self.known)

    def paths(self, how: str):
        """(doc_id, sent_id, fold, path, score)"""
        return batches.paths(self.batches, self.known, self.models, CLOSED, how)

    def judged(self, *hows: str):
        """(how, fold, is_unknown, tag, guess, n)"""
        return batches.judged(self.batches, self.known, self.models, CLOSED, hows)


def _milli(x: str) -> str:
    return f"CAST(round(1000 * ln({x})) AS BIGINT)"


TAG_SQL = "tags(tag, letter, free) AS (VALUES " + ", ".join(f"('{t}', '{c}', {t in tagger.OPEN})" for t, c in LETTER.items()) + ")"
N = len(TAGS)
#: Bigram Viterbi as a recursion over positions; unknown words by the tags of words seen once (prior), or by rule, ending and those (morph).
MODEL = f"""{TAGGED.replace('sent AS', 'RECURSIVE sent AS', 1)}, {TRANS}, {EMIT}, {FOLDS}, {TRANS_OUT}, {EMIT_OUT}, {HAPAX}, {TAG_SQL},
outn AS (SELECT fold, prev, sum(n) AS s FROM trans_out GROUP BY ALL), prevs AS (SELECT tag AS prev FROM tags UNION ALL SELECT '^'),
a AS (SELECT f.fold, p.prev, t.tag, t.letter, {_milli(f'(coalesce(x.n, 0) + 1) / (coalesce(o.s, 0) + {N})')} AS s FROM folds f CROSS JOIN prevs p CROSS JOIN tags t
  LEFT JOIN trans_out x ON x.fold = f.fold AND x.prev = p.prev AND x.tag = t.tag LEFT JOIN outn o ON o.fold = f.fold AND o.prev = p.prev),
tn AS (SELECT f.fold, t.tag, greatest(coalesce(sum(e.n), 0), 1) AS n FROM folds f CROSS JOIN tags t LEFT JOIN emit_out e ON e.fold = f.fold AND e.tag = t.tag GROUP BY ALL),
pri AS (SELECT fold, tag, n, n / sum(n) OVER (PARTITION BY fold) AS p FROM tn),
hs AS (SELECT fold, sum(n) AS s FROM hapax GROUP BY fold),
guess AS (SELECT p.fold, p.tag, {_milli(f'(coalesce(h.n, 0) + 0.01::DOUBLE) / (hs.s + 0.01::DOUBLE * {N}) / p.p')} AS s FROM pri p JOIN hs USING (fold) LEFT JOIN hapax h ON h.fold = p.fold AND h.tag = p.tag),
words AS (SELECT DISTINCT t.fold, t.lang, t.word, w.word IS NOT NULL AS known FROM tagged t LEFT JOIN (SELECT DISTINCT fold, lang, word FROM emit_out) w USING (fold, lang, word)),
seen_em AS (SELECT w.fold, w.lang, w.word, t.tag, coalesce({_milli('e.n / p.n')}, {tagger.NEVER}) AS s FROM words w CROSS JOIN tags t JOIN pri p ON p.fold = w.fold AND p.tag = t.tag
  LEFT JOIN emit_out e ON e.fold = w.fold AND e.lang = w.lang AND e.word = w.word AND e.tag = t.tag WHERE w.known)"""
#: Tags that a word can't have make no row: each word has one that it can have, and no best path takes another.
PRIOR_EM = f"em_prior AS MATERIALIZED (SELECT * FROM seen_em WHERE s > {tagger.NEVER} UNION ALL SELECT w.fold, w.lang, w.word, g.tag, g.s FROM words w JOIN guess g ON g.fold = w.fold WHERE NOT w.known)"
CLOSED_SQL = "closed(lang, word, tag) AS (VALUES " + ", ".join(f"('{g}', '{w}', '{t}')" for (g, w), t in sorted(CLOSED.items())) + ")"


def masked_sql(name: str, source: str) -> str:
    return f"""{name} AS MATERIALIZED (SELECT m.fold, m.lang, m.word, m.tag, m.s
  FROM {source} m JOIN tags t ON t.tag = m.tag LEFT JOIN closed c ON c.lang = m.lang AND c.word = m.word WHERE coalesce(c.tag = m.tag, t.free) AND m.s > {tagger.NEVER})"""


SHARE = _milli(f"(coalesce(x.n, 0) + 0.01::DOUBLE) / (tot.n + 0.01::DOUBLE * {N}) / p.p")
MORPH_EM = f"""{ENDS}, {RULES}, {CLOSED_SQL},
es AS (SELECT fold, ending, sum(n) AS n FROM ends GROUP BY ALL HAVING sum(n) >= 2),
pooled AS (SELECT w.fold, w.lang, w.word, rc.tag, sum(rc.n) AS n FROM words w JOIN wr ON wr.lang = w.lang AND wr.word = w.word JOIN rc ON rc.fold = w.fold AND rc.rule = wr.rule WHERE NOT w.known GROUP BY ALL),
made AS (SELECT fold, lang, word, sum(n) AS n FROM pooled GROUP BY ALL),
tail AS (SELECT w.fold, w.lang, w.word, max(k) AS k FROM (SELECT *, unnest(generate_series(1, least({tagger.ENDINGS}, length(word)))) AS k FROM (SELECT * FROM words ANTI JOIN made USING (fold, lang, word)) WHERE NOT known) w
  JOIN es ON es.fold = w.fold AND es.ending = right(w.word, k) GROUP BY ALL),
raw_em AS (SELECT * FROM seen_em
  UNION ALL SELECT tot.fold, tot.lang, tot.word, p.tag, {SHARE} FROM made tot JOIN pri p ON p.fold = tot.fold LEFT JOIN pooled x ON x.fold = tot.fold AND x.lang = tot.lang AND x.word = tot.word AND x.tag = p.tag
  UNION ALL SELECT l.fold, l.lang, l.word, p.tag, {SHARE} FROM tail l JOIN es tot ON tot.fold = l.fold AND tot.ending = right(l.word, l.k) JOIN pri p ON p.fold = l.fold LEFT JOIN ends x ON x.fold = l.fold AND x.ending = tot.ending AND x.tag = p.tag
  UNION ALL SELECT w.fold, w.lang, w.word, g.tag, g.s FROM words w JOIN guess g ON g.fold = w.fold WHERE NOT w.known AND NOT EXISTS (SELECT 1 FROM made m WHERE m.fold = w.fold AND m.lang = w.lang AND m.word = w.word) AND NOT EXISTS (SELECT 1 FROM tail m WHERE m.fold = w.fold AND m.lang = w.lang AND m.word = w.word)),
{masked_sql('em_morph', 'raw_em')}"""


def path_sql(how: str, nbest: int = 1, where: str = "TRUE") -> str:
    """Best paths by position for the emissions ``em_{how}``; the last rows of each sentence are ``done_{how}``."""
    one = nbest == 1
    top = (lambda x: f"max({x})") if one else (lambda x: f"max({x}, {nbest})")
    first = "{s: a.s + k.s, p: a.letter}"
    step = "{s: v.best.s + a.s + k.s, p: v.best.p || a.letter}"
    source = f"v_{how}" if one else f"(SELECT doc_id, sent_id, fold, pos, tag, unnest(best) AS best FROM v_{how})"
    final = "max(best) AS best" if one else f"max(b, {nbest}) AS best"
    rows = f"v_{how} JOIN ends_{how} USING (doc_id, sent_id, pos)" if one else f"(SELECT doc_id, sent_id, fold, pos, unnest(best) AS b FROM v_{how}) JOIN ends_{how} USING (doc_id, sent_id, pos)"
    return f"""tk_{how} AS MATERIALIZED (SELECT k.doc_id, k.sent_id, k.fold, k.pos, e.tag, e.s FROM tagged k JOIN em_{how} e ON e.fold = k.fold AND e.lang = k.lang AND e.word = k.word WHERE {where.replace('fold', 'k.fold')}),
v_{how}(doc_id, sent_id, fold, pos, tag, best) AS (
  SELECT k.doc_id, k.sent_id, k.fold, k.pos, a.tag, {first if one else '[' + first + ']'} FROM tk_{how} k JOIN a ON a.fold = k.fold AND a.prev = '^' AND a.tag = k.tag WHERE k.pos = 0
  UNION ALL
  SELECT k.doc_id, k.sent_id, k.fold, k.pos, a.tag, {top(step)} FROM {source} v JOIN tk_{how} k ON k.doc_id = v.doc_id AND k.sent_id = v.sent_id AND k.pos = v.pos + 1
    JOIN a ON a.fold = k.fold AND a.prev = v.tag AND a.tag = k.tag GROUP BY k.doc_id, k.sent_id, k.fold, k.pos, a.tag),
ends_{how} AS (SELECT doc_id, sent_id, max(pos) AS pos FROM tk_{how} GROUP BY ALL),
done_{how} AS (SELECT doc_id, sent_id, fold, {final} FROM {rows} GROUP BY doc_id, sent_id, fold)"""


PRIOR = f"WITH {MODEL}, {PRIOR_EM}, {path_sql('prior')}"
MORPH = f"WITH {MODEL}, {MORPH_EM}, {path_sql('morph')}"


def judged_sql(how: str) -> str:
    return f"judged_{how} AS (SELECT t.fold, t.lang, t.word, t.tag, g.tag AS guess FROM tagged t JOIN done_{how} d USING (doc_id, sent_id) JOIN tags g ON g.letter = substr(d.best.p, t.pos + 1, 1))"


@query(PRIOR + " SELECT doc_id, sent_id, fold, best.p AS path, best.s AS score FROM done_prior")
def bigram_viterbi(spark, sf):
    """The baseline: unknown words get the tags of words seen once."""
    return Batches(spark, sf).paths("prior")


@query(MORPH + " SELECT doc_id, sent_id, fold, best.p AS path, best.s AS score FROM done_morph")
def morph_viterbi(spark, sf):
    """The hybrid: unknown words by the rules that make them, tags ruled out beforehand, all in context."""
    return Batches(spark, sf).paths("morph")


@query(f"WITH {MODEL}, {MORPH_EM}, {path_sql('morph', 2)} SELECT doc_id, sent_id, best[1].p AS path, best[2].p AS other, best[1].s - best[2].s AS margin FROM done_morph WHERE len(best) = 2 AND best[1].s - best[2].s <= 500")
def nbest_tags(spark, sf):
    """Two best paths where they are close: words whose tag stays undecided carry both."""
    two = Run(spark, sf).decode("morph", 2)
    w = W.partitionBy("doc_id", "sent_id").orderBy("rank")
    both = two.withColumns({"other": F.lead("path").over(w), "second": F.lead("score").over(w)}).filter("rank = 1 and score - second <= 500")
    return both.select("doc_id", "sent_id", "path", "other", (F.col("score") - F.col("second")).alias("margin"))


def _rated(judged, *keys: str):
    return judged.groupBy(*keys).agg(F.sum("n").alias("tokens"), F.sum(F.when(F.col("tag") == F.col("guess"), F.col("n")).otherwise(0)).alias("right"))


@query(MORPH + f", {judged_sql('morph')} SELECT fold, count(*) AS tokens, count(*) FILTER (WHERE tag = guess) AS right FROM judged_morph GROUP BY fold")
def cv_accuracy(spark, sf):
    """Ten-fold cross validation of the hybrid tagger."""
    return _rated(Batches(spark, sf).judged("morph"), "fold")


@query(PRIOR + f", {judged_sql('prior')} SELECT fold, count(*) AS tokens, count(*) FILTER (WHERE tag = guess) AS right FROM judged_prior GROUP BY fold")
def cv_accuracy_baseline(spark, sf):
    return _rated(Batches(spark, sf).judged("prior"), "fold")


@query(f"""WITH {MODEL}, {PRIOR_EM}, {path_sql('prior')}, {judged_sql('prior')}, {MORPH_EM}, {path_sql('morph')}, {judged_sql('morph')},
h AS (SELECT count(*) AS tokens, count(*) FILTER (WHERE tag = guess) AS hybrid FROM judged_morph), b AS (SELECT count(*) FILTER (WHERE tag = guess) AS bigram FROM judged_prior)
SELECT tokens, hybrid, bigram, round(100 * (hybrid - bigram) / tokens, 4) AS gain_points FROM h, b""")
def cv_gain(spark, sf):
    """Hybrid against baseline, all folds: tokens right and the difference in points."""
    right = lambda how: F.sum(F.when((F.col("how") == how) & (F.col("tag") == F.col("guess")), F.col("n")).otherwise(0))
    j = Batches(spark, sf).judged("morph", "prior").agg(F.sum(F.when(F.col("how") == "morph", F.col("n"))).alias("tokens"), right("morph").alias("hybrid"), right("prior").alias("bigram"))
    return j.withColumn("gain_points", F.round(100 * (F.col("hybrid") - F.col("bigram")) / F.col("tokens"), 4))


def _split(how: str, name: str):
    known = "SELECT NOT s.known AS is_unknown, count(*) AS tokens, count(*) FILTER (WHERE tag = guess) AS right FROM judged_{} j JOIN words s USING (fold, lang, word) GROUP BY ALL"

    def run(spark, sf):
        return _rated(Batches(spark, sf).judged(how), "is_unknown")

    QUERIES[name] = run
    ORACLES[name] = (MORPH if how == "morph" else PRIOR) + f", {judged_sql(how)} " + known.format(how)


_split("morph", "known_unknown_accuracy")
_split("prior", "known_unknown_baseline")


@query(MORPH + f", {judged_sql('morph')} SELECT tag, guess, count(*) AS n FROM judged_morph GROUP BY ALL")
def confusion_matrix(spark, sf):
    return Batches(spark, sf).judged("morph").groupBy("tag", "guess").agg(F.sum("n").alias("n"))


FREE = ",".join(t for t in TAGS if t in tagger.OPEN)


@query(f"WITH {TAGGED} SELECT lang, coalesce(closed, '{FREE}') AS mask, count(*) AS n FROM raw GROUP BY ALL")
def constraints_mask(spark, sf):
    """Candidate tags that the rule-based part leaves each token before decoding."""
    t = tokens(spark, sf).groupBy("lang", "word").agg(F.count("*").alias("k"))
    mask = F.udf(lambda lang, word: ",".join(x for x, e in zip(TAGS, tagger.allowed([0] * N, CLOSED.get((lang, word)))) if e == 0), useArrow=True)
    return t.select("lang", mask("lang", "word").alias("mask"), "k").groupBy("lang", "mask").agg(F.sum("k").alias("n"))


# --- learning: words of fold 0 from the tagger's output, then tagging again ---------------
ROUND1 = f"""WITH {MODEL}, {MORPH_EM}, {path_sql('morph', where='fold = 0')}, {judged_sql('morph')},
votes AS (SELECT j.lang, j.word, j.guess AS tag, count(*) AS n FROM judged_morph j JOIN words w ON w.fold = 0 AND w.lang = j.lang AND w.word = j.word AND NOT w.known GROUP BY ALL),
learned AS (SELECT lang, word, max({{n: n, tag: tag}}).tag AS cat, max({{n: n, tag: tag}}).n AS n FROM votes GROUP BY lang, word HAVING sum(n) >= 2 AND max(n) >= 0.8 * sum(n))"""


def learn_round(spark, sf):
    """(run, first judgement, votes, learned) of fold 0, tagged by what the other folds tell. The learned words are
    a version of a written lexicon."""
    run = Run(spark, sf)
    first = written(run.judged("morph", fold=0), "round-1")
    old = run.model.pairs.filter("fold <> 0").select("lang", "word").distinct()
    store = LexiconStore(spark, shared_path(spark, "lexicon-store"))
    new = tagger.learn(old, first.select("lang", "word", F.col("guess").alias("tag")))
    blank = F.lit(None).cast("string")
    store.append(new.select("lang", F.lit("word").alias("kind"), F.col("word").alias("written"), blank.alias("phon"), "cat", F.col("n").alias("freq"), blank.alias("stress"), F.lit("both").alias("scope")), 2)
    learned = store.read(2).select("lang", F.col("written").alias("word"), "cat", F.col("freq").alias("n"))
    votes = first.join(learned.select("lang", "word"), ["lang", "word"], "left_semi").groupBy("lang", "word", F.col("guess").alias("tag")).agg(F.count("*").alias("n"))
    return run, first, votes, learned


@query(f"{ROUND1} SELECT lang, word, cat, n FROM learned")
def learned_words(spark, sf):
    """Unknown words of one fold that the tagger tags steadily enough to enter the lexicon."""
    return learn_round(spark, sf)[3]


LEARNED_EM = f"""raw_again AS (SELECT m.* FROM raw_em m ANTI JOIN learned l USING (lang, word) WHERE m.fold = 0
  UNION ALL SELECT p.fold, l.lang, l.word, p.tag, coalesce({_milli('v.n / p.n')}, {tagger.NEVER}) FROM learned l JOIN pri p ON p.fold = 0 LEFT JOIN votes v ON v.lang = l.lang AND v.word = l.word AND v.tag = p.tag),
{masked_sql('em_again', 'raw_again')}"""


@query(f"""{ROUND1}, {LEARNED_EM}, {path_sql('again', where='fold = 0')}, {judged_sql('again')}
SELECT 1 AS round, count(*) AS tokens, count(*) FILTER (WHERE NOT w.known) AS unknown, count(*) FILTER (WHERE tag = guess) AS right FROM judged_morph j JOIN words w ON w.fold = 0 AND w.lang = j.lang AND w.word = j.word
UNION ALL SELECT 2, count(*), count(*) FILTER (WHERE NOT w.known AND l.word IS NULL), count(*) FILTER (WHERE tag = guess) FROM judged_again j JOIN words w ON w.fold = 0 AND w.lang = j.lang AND w.word = j.word LEFT JOIN learned l ON l.lang = j.lang AND l.word = j.word""")
def self_train_round2(spark, sf):
    """Fold 0 tagged, its steady new words learned, and tagged again with them: unknown and right tokens of both rounds."""
    run, first, votes, learned = learn_round(spark, sf)
    again = run.judged("morph", fold=0, learned=votes)
    old = run.model.pairs.filter("fold <> 0").select("lang", "word").distinct().withColumn("hit", F.lit(1))

    def rate(n, judged, lexicon):
        counts = judged.groupBy("lang", "word").agg(F.count("*").alias("k"), F.count_if(F.col("tag") == F.col("guess")).alias("r"))
        return counts.join(lexicon, ["lang", "word"], "left").agg(F.lit(n).alias("round"), F.sum("k").alias("tokens"), F.coalesce(F.sum(F.when(F.col("hit").isNull(), F.col("k"))), F.lit(0)).alias("unknown"), F.sum("r").alias("right"))

    return rate(1, first, old).unionByName(rate(2, again, old.unionByName(learned.select("lang", "word", F.lit(1).alias("hit")))))


# --- token boundaries -----------------------------------------------------------------------
@query(r"""WITH g AS (SELECT doc_id, regexp_extract_all(text, '[\p{L}\p{M}]+|\d+') AS gold, regexp_extract_all(regexp_replace(text, ' (\d)', '\1', 'g'), '[\p{L}\p{M}\d]+') AS coarse,
  regexp_extract_all(regexp_replace(text, ' (\d)', '\1', 'g'), '[\p{L}\p{M}]+|\d+') AS fine FROM documents)
SELECT doc_id, CAST(len(gold) AS BIGINT) AS gold, CAST(len(coarse) AS BIGINT) AS coarse, CAST(len(fine) AS BIGINT) AS fine FROM g""")
def boundary_f1(spark, sf):
    """Token boundaries once digits are glued: the truth, the plain tokeniser, and run separation."""
    from lexiflow.catalog.base import table

    n = lambda c, p: F.size(F.regexp_extract_all(c, F.lit(p), F.lit(0))).cast("long")
    d = table(spark, sf, "documents", "doc_id", "text").withColumn("g", F.regexp_replace("text", r" (\d)", "$1"))
    return d.select("doc_id", n("text", r"[\p{L}\p{M}]+|\d+").alias("gold"), n("g", r"[\p{L}\p{M}\d]+").alias("coarse"), n("g", r"[\p{L}\p{M}]+|\d+").alias("fine"))


