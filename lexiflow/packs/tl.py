"""The target-language pack: only words and rules that the reference prints.

Fixed values: code points, seven cut letters and the example words.
"""

from __future__ import annotations

from lexiflow.packs.schemas import ZWNJ, Affix, ContextRule, LanguagePack, Rule, Slot, validate

DIGITS = {chr(base + i): str(i) for base in (0x06F0, 0x0660) for i in range(10)}
LETTERS = {"\u0649": "\u06cc", "\u064a": "\u06cc", "\u0643": "\u06a9"}
CUT_AFTER = "ادذرزژو"

LEXICON = {
    "از": ("P",), "تو": ("PRON",), "روز": ("N1",), "شب": ("N1",), "و": ("P",), "کار": ("N1",), "بر": ("P",), "کاربر": ("N1",), "میگشتیم": ("V",), "برمیگشتیم": ("V",),
    "در": ("P",), "ابر": ("N1",), "باد": ("N1",), "برابر": ("N1",), "تمیز": ("A0",), "کتاب": ("N1",), "مهره": ("N1",), "خانه": ("N1",), "جام": ("N1",), "می": ("N1",),
    "دیدم": ("V",), "بیافتاد": ("V",), "خریدم": ("V",), "رفته": ("V",), "است": ("AUX",), "بچه": ("N1",), "پسر": ("N1",), "علی": ("N1",), "را": ("P",), "کجا": ("Ad",), "چه": ("Ad",),
    "خورد": ("V2",), "خواند": ("V2",), "خوان": ("V1",), "رفت": ("V2",), "دان": ("V1",), "دانش": ("N1",), "دانشکده": ("N1",), "روزنامه": ("N1",), "داشت": ("AUXV",),
    "دانش" + ZWNJ + "آموز": ("N1",), "مسئولان": ("N1",), "آمریکایی": ("A0",), "مؤثر": ("A0",), "میخوری": ("V",), "خوری": ("V",),
    "او": ("PRON",), "شنبه": ("N1",), "ساعت": ("N1",), "دقیقه": ("N1",), "به": ("P",), "مسافرت": ("N1",), "این": ("A0",), "ساختمان": ("N1",), "ما": ("PRON",), "نساختهایم": ("V", "A0"),
}
VARIANTS = {"مسؤولان": "مسئولان", "آمریکائی": "آمریکایی", "موثر": "مؤثر"}
AFFIXES = (
    Affix("suffix", "ها", ("N1",), "N1", bind="half", light=True),
    Affix("suffix", "ان", ("N1",), "N1"),
    Affix("suffix", "گان", ("N1",), "N1", restore_to="ه"),
    Affix("suffix", "تر", ("A0",), "A0", light=True, bind="half"),
    Affix("suffix", "م", ("V2",), "V", light=True),
    Affix("suffix", "د", ("V1",), "V", light=True),
    Affix("suffix", "هایم", ("N1",), "N1", bind="half"),
    Affix("suffix", "کده", ("N1", "NV"), "N1", "deriv"),
    Affix("suffix", "ش", ("V1",), "NV", "deriv"),
    Affix("prefix", "بی", ("N1",), "A0", "deriv"),
    Affix("prefix", "می", ("V", "V2"), "V", bind="half"),
)
RULES = (
    Rule("past_progressive", (Slot(literal="می"), Slot(cat="V2"), Slot(cat="PERSON"), Slot(cat="CLITIC", optional=True)), tense="past progressive", gloss="particle, past root, person"),
    Rule("past_in_progress", (Slot(cat="AUXV"), Slot(cat="PERSON", optional=True), Slot(literal="می"), Slot(cat="V2")), tense="past in progress", gloss="auxiliary, particle, past root"),
    Rule("plural", (Slot(cat="N1"), Slot(literal="ها")), gloss="noun and plural sign"),
)
CONTEXTS = (
    ContextRule("mi-prefix", "می", "verb", next_tag="verb", next_not_start=("بی", "می"), right="half"), ContextRule("mi-noun", "می", "noun"),
    ContextRule("letter", "ای", "abbreviation", prev_tag="noun", next_word="."), ContextRule("second-person", "ای", "verb", prev_tag="verb", prev_end="ه", next_tag="noun", left="half", both=True),
    ContextRule("call", "ای", "interjection", prev_tag="verb", prev_end="!ه", next_word="!."), ContextRule("article", "ای", "noun", prev_tag="noun", prev_end="ه", next_word="!.", left="half"),
    ContextRule("dotted", "و", "abbreviation", either_word="."), ContextRule("and", "و", "preposition"),
)
TL = validate(
    LanguagePack(
        "tl", LETTERS | DIGITS, {"از": "preposition", "در": "preposition"}, AFFIXES, LEXICON, VARIANTS,
        letter_names={"پی": "P", "تی": "T", "ای": "A", "بی": "B", "سی": "C"},
        compounds={("روز", "نامه"): "روزنامه"}, multipart={("رفته", "است"): "V"}, rules=RULES, contexts=CONTEXTS, cut_letters=CUT_AFTER, latin=False,
    )
)
