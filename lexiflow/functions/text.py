"""Row-local text functions: character unification, splitting, spacing, rendering."""

from __future__ import annotations

import unicodedata

import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F

from lexiflow.packs.schemas import ZWNJ, LanguagePack

#: Word class: letters, marks and the half space; plain letters would split bound words.
WORD = r"[\p{L}\p{M}\x{200C}]+"
LETTERS = r"\p{L}+"
#: One alternation, longest kinds first: date, time, float, integer, Latin run, native run, one sign.
RUNS = r"\d{4}[-/]\d{1,2}[-/]\d{1,2}|\d{1,2}:\d{2}|\d+\.\d+|\d+|\p{Latin}+|[\p{L}\p{M}\x{200C}]+|[^\s\p{L}\p{M}\d]"
RUNS_JAVA = RUNS.replace(r"\p{Latin}", r"\p{IsLatin}")
SENTENCE_END = r"[.!?\n]+"
OPENING, CLOSING, BETWEEN = "([{", ")]}!?,;.:", "/-"


def unify_chars(col: Column, pack: LanguagePack) -> Column:
    """One code point a letter: a single ``translate`` for 1:1 pairs, ``replace`` for the rest."""
    single = {k: v for k, v in pack.char_map.items() if len(v) == 1}
    out = F.translate(col, "".join(single), "".join(single.values())) if single else col
    for k, v in pack.char_map.items():
        if len(v) != 1:
            out = F.replace(out, F.lit(k), F.lit(v))
    return out


def unify_digits(col: Column, zero: int = 0x06F0) -> Column:
    """Digits of the block that starts at ``zero`` to ASCII ones."""
    return F.translate(col, "".join(chr(zero + i) for i in range(10)), "0123456789")


def fold_key(col: Column) -> Column:
    """Key under which spellings with and without accents, case or the sharp s meet."""
    from lexiflow.packs.latin import ACCENTS

    return F.replace(F.translate(F.lower(col), *ACCENTS), F.lit("ß"), F.lit("ss"))


def phon_key(col: Column) -> Column:
    """Rough sound key: folded, with runs of one vowel written once."""
    out = fold_key(col)
    for vowel in "aeiou":
        out = F.regexp_replace(out, f"{vowel}+", vowel)
    return out


def coarse(col: Column) -> Column:
    """Split at white space and signs: words, digit runs, single signs."""
    return F.regexp_extract_all(col, F.lit(rf"{WORD}|\d+|[^\s\p{{L}}\p{{M}}\d\x{{200C}}]"), F.lit(0))


def runs(col: Column) -> Column:
    """Tokens with digits, floats, dates, times and Latin letters detached from their neighbours."""
    return F.regexp_extract_all(col, F.lit(RUNS_JAVA), F.lit(0))


#: The first looks back from the digit, see ``SPACING_JAVA``.
LETTER_DIGIT, DIGIT_LETTER = (r"\d(?<=(?:\p{L}|(?!.)..)\d)", " $0"), (r"(\d)(?=\p{L})", "$1 ")


def separate_runs(col: Column) -> Column:
    """Text form of the same step: a space between a letter and a digit."""
    return F.regexp_replace(F.regexp_replace(col, *LETTER_DIGIT), *DIGIT_LETTER)


def sentences(col: Column) -> Column:
    return F.filter(F.transform(F.split(col, SENTENCE_END), lambda s: F.trim(s)), lambda s: s != "")


def token_class(token: Column) -> Column:
    """Class of a run by its form; words stay ``word`` until they are looked up."""
    return (
        F.when(token.rlike(r"^\d{4}[-/]\d{1,2}[-/]\d{1,2}$"), "date").when(token.rlike(r"^\d"), "number")
        .when(token.isin(*OPENING), "startDelim").when(token.isin(*CLOSING), "endDelim").when(token.isin(*BETWEEN), "betwDelim")
        .when(token.rlike(r"^\p{L}$"), "abbreviation").when(token.rlike(r"^[\p{L}\p{M}\x{200C}]+$"), "word").otherwise("sign")
    )


#: Steps of the standard spacing: pattern and replacement.
SPACING = (
    (r"[ \t]+", " "), (r" +([)\]}!?,;.:])", "$1"), (r"([!?,;)\]}])([\p{L}\d(\[{])", "$1 $2"), (r"([.:])(\p{L}{2})", "$1 $2"),
    (r"([\p{L}\d])([(\[{])", "$1 $2"), (r"([(\[{]) +", "$1"), (r"([\p{L}\d]) ?([/-]) ?([\p{L}\d])", "$1$2$3"),
)
#: The same for Java's expressions, which would otherwise try each letter of a text: each begins with a mark or a space, and letters are looked at
#: from there. A mark whose letter before belongs to the match before is passed over, as it is above.
#: ``(?!.)..`` stands for nothing: Java looks back by code units, and without it misses letters that take two of them.
SPACING_JAVA = (
    (r"\t[ \t]*| [ \t]+", " "), SPACING[1], (r"([!?,;)\]}])(?=[\p{L}\d(\[{])", "$1 "), SPACING[3],
    (r"[(\[{](?<=(?:[\p{L}\d]|(?!.)..)[(\[{])", " $0"), SPACING[5], (r" ?([/-])(?<=(?:[\p{L}\d]|(?!.)..) ?[/-]) ?([\p{L}\d](?: ?[/-] ?(?=[\p{L}\d]))?)", "$1$2"),
)


def space_punct(col: Column) -> Column:
    """Standard spacing of a text: closing marks close up and are followed by a space, opening ones the
    other way round, marks between expressions stand tight; a mark between digits or single letters too."""
    for pattern, to in SPACING_JAVA:
        col = F.regexp_replace(col, pattern, to)
    return col


def retag(tokens: Column) -> Column:
    """Classes of an array of tokens, dot and colon settled by their neighbours: between two numbers, or two single
    letters, they are delimiters of the between kind, else closing ones."""

    def settle(t: Column, i: Column) -> Column:
        before, after = F.get(tokens, i - 1), F.get(tokens, i + 1)
        digits = (t == ":") & before.rlike(r"^\d") & after.rlike(r"^\d")
        letters = (t == ".") & before.rlike(r"^\p{L}$") & after.rlike(r"^\p{L}$")
        return F.when(F.coalesce(digits | letters, F.lit(False)), "betwDelim").otherwise(token_class(t))

    return F.transform(tokens, settle)


CHAIN = r"(?:^|[^\p{L}])((?:\p{L} ?\. ?)+\p{L})(?:[^\p{L}]|$)"


def abbreviation_chains(col: Column) -> Column:
    """Single letters joined by dots, closed up to one token each."""
    return F.transform(F.regexp_extract_all(col, F.lit(CHAIN), F.lit(1)), lambda x: F.replace(x, F.lit(" "), F.lit("")))


def day_month(col: Column, months: list[str]) -> Column:
    """Pairs of day and month name, in either order, as one token each."""
    names = "|".join(months)
    return F.regexp_extract_all(F.lower(col), F.lit(rf"\d{{1,2}} (?:{names})|(?:{names}) \d{{1,2}}"), F.lit(0))


def nfc(col: Column) -> Column:
    """Base letters and marks composed to one code point. Texts without a mark never leave the engine's own columns."""
    @F.arrow_udf("string")
    def compose(texts: pa.Array) -> pa.Array:
        return pa.array([None if t is None else unicodedata.normalize("NFC", t) for t in texts.to_pylist()], pa.string())

    return F.when(col.rlike(r"\p{M}"), compose(F.when(col.rlike(r"\p{M}"), col))).otherwise(col)


def ezafe(col: Column, mode: str = "canonical") -> Column:
    """Heh with the linking mark: heh, half space, yeh (canonical) or yeh, half space (literal)."""
    to = "ه" + ZWNJ + "ی" if mode == "canonical" else "ی" + ZWNJ
    return F.regexp_replace(col, "ۀ|هٔ", to)


def script_of(token: Column) -> Column:
    out = F.lit("other")
    for name in ("Han", "Cyrillic", "Greek", "Arabic", "Latin"):
        out = F.when(token.rlike(rf"\p{{Is{name}}}"), name.lower()).otherwise(out)
    return out


def visible_text(html: Column) -> Column:
    """Visible text of a page: scripts, styles, comments and tags out, the common entities decoded."""
    out = F.regexp_replace(html, r"(?is)<(script|style|title)\b[^>]*>.*?</(script|style|title)\s*>|<!--.*?-->", " ")
    out = F.regexp_replace(out, r"(?s)<[^>]*>", " ")
    for name, char in (("nbsp", " "), ("lt", "<"), ("gt", ">"), ("quot", '"'), ("copy", "©"), ("middot", "·"), ("amp", "&")):
        out = F.replace(out, F.lit(f"&{name};"), F.lit(char))
    return F.trim(F.regexp_replace(out, r"\s+", " "))


def md5_number(col: Column, digits: int = 8) -> Column:
    """The first hex digits of a text's digest as a number; the same in any engine."""
    return F.conv(F.substring(F.md5(col.cast("binary")), 1, digits), 16, 10).cast("long")
