"""Texts are cleaned and split once by the chain, by expressions that Java runs fast."""

import random

from pyspark.sql import functions as F

from lexiflow.functions import text as X
from lexiflow.operators import chain
from lexiflow.packs import LATIN


def test_texts_are_cleaned_once(spark):
    """A plan that splits the text within a function over its words does so for each of them."""
    texts = spark.createDataFrame([("a", "en", "the walking of the lamp post , 12post"), ("b", "en", ""), ("c", "en", None), ("d", None, "x")], "key string, lang string, text string")
    lexicon = chain.Lexicon(spark.createDataFrame([("en", w, 80, "N") for w in ("lamp", "post", "lamppost", "walk")], "lang string, word string, n bigint, cat string"))
    out = chain.correct(texts, lexicon, LATIN, ["key"])
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "regexp_extract_all" not in plan and "regexp_replace(text" not in plan
    assert [tuple(r) for r in out.orderBy("key").collect()][0] == ("a", "the walking of the lamp post, 12 post", 9)


def test_fast_expressions_are_the_printed_ones(spark):
    rng = random.Random(5)
    signs = ["a", "é", "1", "2", " ", " ", "\t", "-", "/", ".", ",", "(", ")", ":", "\n", "𐐀", "٣", "½"]
    rows = [("".join(rng.choices(signs[: 9 if i % 2 else None], k=rng.randrange(14))),) for i in range(20_000)]
    held = spark.createDataFrame(rows, "t string")
    slow = (*X.SPACING, (r"(\p{L})(\d)", "$1 $2"), (r"(\d)(\p{L})", "$1 $2"))
    fast = (*X.SPACING_JAVA, X.LETTER_DIGIT, X.DIGIT_LETTER)
    assert len(slow) == len(fast)
    both = [(F.regexp_replace("t", *a), F.regexp_replace("t", *b)) for a, b in zip(slow, fast)]
    found = held.agg(*[F.count_if(a != b) for a, b in both], *[F.count_if(a != F.col("t")) for a, _ in both]).first()
    assert not any(found[: len(fast)]) and all(found[len(fast) :])
