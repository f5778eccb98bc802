"""Packs of the four languages of the given tables (function words and affixes seen there)."""

from __future__ import annotations

from dataclasses import replace

from lexiflow.packs.schemas import Affix, ContextRule, LanguagePack, Rule, Slot, validate


def _closed(**tags: str) -> dict[str, str]:
    return {word: tag for tag, words in tags.items() for word in words.split()}


def _affixes(suffixes: str, prefixes: str, repairs: str = "") -> tuple[Affix, ...]:
    """``text:tag`` items; X yields what context decides. Derivational affixes take nouns and verbs, inflection any stem.
    ``repairs`` are ``text:letters`` items: suffixes whose loss gives those letters back to the stem."""
    out = []
    for item in suffixes.split():
        text, tag = item.split(":")
        kind = "infl" if tag in ("X", "V") else "deriv"
        takes = {"N": ("N", "V", "X"), "A": ("N", "V", "X"), "Ad": ("A", "N"), "V": ("N", "V", "X"), "X": ("N", "V", "A", "X")}[tag]
        out.append(Affix("suffix", text, takes, tag, kind, light=len(text) <= 2))
    out += [Affix("prefix", text, ("N", "V", "A", "X"), "V", "deriv") for text in prefixes.split()]
    for item in repairs.split():
        text, back = item.split(":")
        out.append(replace(next(a for a in out if a.text == text and a.side == "suffix"), light=False, restore_to=back))
    return tuple(out)


VERB_RULES = (
    Rule("perfect", (Slot(cat="AUX"), Slot(cat="V")), tense="perfect", gloss="auxiliary and verb"),
    Rule("phrase", (Slot(cat="DET"), Slot(cat="A", optional=True), Slot(cat="N")), gloss="determiner, perhaps adjective, noun"),
    Rule("place", (Slot(cat="PREP"), Slot(cat="DET", optional=True), Slot(cat="N")), gloss="preposition, perhaps determiner, noun"),
)


def _contexts(prefix: str, particle: str, letter: str) -> tuple[ContextRule, ...]:
    """The reference's three shapes for a language: a verb prefix or noun, a particle of four meanings, a letter or word."""
    return (
        ContextRule("prefix", prefix, "verbPrefix", next_tag="V", next_not_start=("re", "ge", "co")), ContextRule("prefix-else", prefix, "noun"),
        ContextRule("letter", particle, "abbreviation", prev_tag="N", next_word="."), ContextRule("suffix", particle, "suffix_or_interjection", prev_tag="V", prev_end="e", next_tag="N", both=True),
        ContextRule("call", particle, "interjection", prev_tag="V", prev_end="!e", next_word="!."), ContextRule("article", particle, "article", prev_tag="N", prev_end="e", next_word="!."),
        ContextRule("dotted", letter, "abbreviation", either_word="."), ContextRule("dotted-else", letter, "preposition"),
    )


TYPOGRAPHY = {"“": '"', "”": '"', "’": "'", "‘": "'", "–": "-", "—": "-", " ": " "}
LOOKALIKES = {"а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "х": "x", "у": "y"}

EN = LanguagePack(
    "en", TYPOGRAPHY | LOOKALIKES,
    _closed(DET="the a this that", PREP="of in on at to for with by from as", CONJ="and", AUX="is was are be", PRON="it"),
    _affixes("tion:N ble:A ing:X ed:V ly:Ad er:X es:X en:V st:A", "re an", "ing:e"), rules=VERB_RULES, verb_endings={"ed": ("past", ""), "s": ("", "third"), "t": ("", "third")}, contexts=_contexts("to", "a", "and"),
)
DE = LanguagePack(
    "de", TYPOGRAPHY | LOOKALIKES,
    _closed(DET="der die das den des dem ein eine", PREP="in von zu mit auf für im als", CONJ="und", AUX="ist", PRON="sich", NEG="nicht"),
    _affixes("keit:N heit:N ung:N lich:A en:X te:V er:X st:V", "ge be ver ein zu", "en:e"), rules=VERB_RULES, verb_endings={"te": ("past", ""), "s": ("", "third"), "t": ("", "third")}, contexts=_contexts("zu", "ein", "und"),
)
FR = LanguagePack(
    "fr", TYPOGRAPHY | LOOKALIKES,
    _closed(DET="la le les des un du une", PREP="de en pour par dans avec sur au", CONJ="et", AUX="est", PRON="qui que", NEG="pas"),
    _affixes("ment:Ad tion:N eux:A elle:A eau:N aux:N ier:X tre:V ré:V", "re en", "eux:eu"), rules=VERB_RULES, verb_endings={"ré": ("past", ""), "s": ("", "third"), "t": ("", "third")}, contexts=_contexts("pour", "en", "et"),
)
ES = LanguagePack(
    "es", TYPOGRAPHY | LOOKALIKES,
    _closed(DET="la el los las un una lo", PREP="de en del por con para al", CONJ="y", AUX="es", PRON="se que su", NEG="no"),
    _affixes("mente:Ad ción:N ado:A ar:V os:X as:X es:X ez:N", "co as", "es:e"), rules=VERB_RULES, verb_endings={"s": ("", "third"), "t": ("", "third")}, contexts=_contexts("para", "es", "y"),
)
LATIN: dict[str, LanguagePack] = {p.lang: validate(p) for p in (EN, DE, FR, ES)}
#: Tags in their fixed order; a tag's letter stands for it in path strings.
TAGS = ("A", "AUX", "Ad", "CONJ", "DET", "N", "NEG", "PREP", "PRON", "V")
LETTER = {t: chr(97 + i) for i, t in enumerate(TAGS)}
#: The swap that keeps suffixes from telling everything.
SWAP = {"N": "V", "V": "N", "A": "Ad", "Ad": "A"}
ACCENTS = ("àâäáéèêëíîïóôöúùûüñç", "aaaaeeeeiiiooouuuunc")
