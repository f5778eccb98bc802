"""The reference's worked examples, on the target-language pack."""

import pytest

from lexiflow.operators import fsa, morph, segment
from lexiflow.operators.tokenise import DEPTHS, Tokeniser, standard_text
from lexiflow.packs import TL
from lexiflow.packs.schemas import ZWNJ, Affix, LanguagePack, validate

tok = Tokeniser(TL)


def std(text, **kw):
    return standard_text(tok.tokens(text), **kw)


def known(w):
    return w in TL.lexicon


@pytest.mark.parametrize("word,points,want", [
    ("ازتو", 2, {("از", "تو")}),
    ("روزوشب", 4, {("روز", "و", "شب")}),
    ("ازکاربرمیگشتیم", 5, {("از", "کار", "برمیگشتیم"), ("از", "کار", "بر", "میگشتیم"), ("از", "کاربر", "میگشتیم")}),
    ("دربرابرباد", 6, {("در", "بر", "ابر", "باد"), ("در", "برابر", "باد")}),
])
def test_glued_words(word, points, want):
    assert len(segment.cut_points(word, TL.cut_letters)) == points
    found, cut = segment.readings(word, known, TL.cut_letters)
    assert set(found) == want and not cut and set(segment.enumerate_all(word, known, TL.cut_letters)) == want
    assert all("".join(r) == word for r in found)


def test_brackets_show_alternatives():
    assert std("دربرابرباد", alternatives=True) == "در برابر باد [در بر ابر باد]"
    assert std("ازکاربرمیگشتیم", alternatives=True) == "از کار برمیگشتیم [از کاربر میگشتیم، از کار بر میگشتیم]"
    assert segment.render([("a", "b"), ("ab",)]) == "a b [ab]"


def test_runs_detached_and_time_kept():
    got = [t.std for t in Tokeniser(TL, DEPTHS["split"]).tokens("شنبه(march13)ساعت2:30دقیقه،به")]
    assert got == ["شنبه", "(", "march", "13", ")", "ساعت", "2:30", "دقیقه", "،", "به"]


def test_code_points():
    assert [t.std for t in tok.tokens("كتاب")] == ["کتاب"] and tok.tokens("علي")[0].std == "علی" and tok.tokens("۱۲")[0].std == "12"


def test_negation_plural_and_repaired_letter():
    best = morph.Analyser(TL).analyse("بیمهرگان")[0]
    assert (best.stem, best.prefixes, best.suffixes) == ("مهره", ("بی",), ("گان",))


def test_comparative_needs_an_adjective():
    a = morph.Analyser(TL)
    assert a.analyse("تمیزتر")[0].stem == "تمیز" and a.analyse("کتابتر") == []
    assert morph.Analyser(TL, "unchecked").analyse("کتابتر")[0].stem == "کتاب"


def test_half_space_retry():
    a = morph.Analyser(TL)
    assert a.analyse("دانش آموزان", retry_half_space=False) == [] and a.analyse("دانش آموزان")[0].stem == "دانش" + ZWNJ + "آموز"


def test_several_stems():
    stems = {(x.stem, x.suffixes) for x in morph.Analyser(TL).analyse("دانشکدههایم")}
    assert stems == {("دانشکده", ("هایم",)), ("دانش", ("کده", "هایم")), ("دان", ("ش", "کده", "هایم"))}
    assert {x.stem for x in morph.Analyser(TL).analyse("می" + ZWNJ + "خواند")} == {"خواند", "خوان"}


def test_modes_are_nested():
    for w in ("دانشکدههایم", "بیمهرگان", "تمیزتر", "کتابتر", "میخواند"):
        chain, union, loose = ({(x.stem, x.suffixes) for x in morph.Analyser(TL, m).analyse(w)} for m in ("chain", "union", "unchecked"))
        assert chain <= union <= loose


@pytest.mark.parametrize("text,want", [
    ("مسؤولان آمریکائی موثر", "مسئولان آمریکایی مؤثر"),
    ("روز نامه", "روزنامه"),
    ("جام می بیافتاد.", "جام می بیافتاد."),
    ("علی را می دیدم.", "علی را می" + ZWNJ + "دیدم."),
    ("کتاب ای . بی . سی", "کتاب ای.بی.سی"),
    ("خانه ای خریدم.", "خانه" + ZWNJ + "ای خریدم."),
    ("چه میخوری ای پسر ! !", "چه میخوری ای پسر!!"),
])
def test_rewriting(text, want):
    assert std(text) == want


def test_two_readings_of_the_suffix():
    got = tok.tokens("کجا رفته ای بچه !")
    assert got[1].std == "رفته" + ZWNJ + "ای" and got[1].alternatives == ("رفته ای",)


def test_tags():
    tags = {t.std: t.tag for t in tok.tokens("جام می بیافتاد.")}
    assert tags["می"] == "noun" and tags["بیافتاد"] == "verb"
    assert [t.tag for t in tok.tokens("رفته است")] == ["verb"] and tok.tokens("رفته است")[0].std == "رفته است"
    assert [t.tag for t in tok.tokens("تو و علی")][1] == "preposition" and [t.tag for t in tok.tokens(". و")][1] == "abbreviation"


def test_solid_affix_is_bound():
    assert morph.Analyser(TL).bind("کتابها") == "کتاب" + ZWNJ + "ها" and morph.Analyser(TL).bind("میخواند") == "می" + ZWNJ + "خواند"


def test_rules_with_optional_slots():
    items = [("می", "VPr"), ("خورد", "V2"), ("م", "PERSON")]
    assert [r.tense for r in morph.features(TL.rules, items)] == ["past progressive"]
    assert [r.tense for r in morph.features(TL.rules, [*items, ("ش", "CLITIC")])] == ["past progressive"]
    assert [r.rule_id for r in morph.features(TL.rules, [("داشت", "AUXV"), ("می", "VPr"), ("رفت", "V2")])] == ["past_in_progress"]
    assert [r.rule_id for r in morph.features(TL.rules, [("کتاب", "N1"), ("ها", "")])] == ["plural"] and morph.features(TL.rules, items[:2]) == []


@pytest.mark.parametrize("minimal", [True, False])
def test_automata_accept_exactly_the_affixes(minimal):
    for side in ("prefix", "suffix"):
        texts = {a.text for a in TL.affixes if a.side == side}
        a = fsa.build(list(texts), side == "suffix", minimal)
        assert all(a.accepts(t[::-1] if side == "suffix" else t) for t in texts)
        assert not any(a.accepts(t) for t in ("", "زز", "هاها", "ا"))
    assert fsa.of_pack(TL, "suffix").states <= fsa.of_pack(TL, "suffix", False).states


def test_idempotent_and_nothing_lost():
    for text in ("علی را می دیدم.", "کتاب ای . بی . سی", "ازکاربرمیگشتیم", "شنبه(march13)ساعت2:30دقیقه،به"):
        once = std(text)
        assert std(once) == once
        assert once.replace(" ", "").replace(ZWNJ, "") == text.replace(" ", "").replace(ZWNJ, "")


def test_the_worked_sentence():
    """The glued sentence with a date, a time and a two-part verb, its time in logical order."""
    got = tok.tokens("اوازشنبه(march13 )ساعت۲:۳۰دقیقه،به مسافرت رفته است.")
    assert [t.std for t in got] == ["او", "از", "شنبه", "(", "march", "13", ")", "ساعت", "2:30", "دقیقه", "،", "به", "مسافرت", "رفته است", "."]
    assert {t.std: t.tag for t in got}["march"] == "englishWord" and got[-2].tag == "verb" and got[8].tag == "number"
    assert standard_text(got) == "او از شنبه (march 13) ساعت 2:30 دقیقه، به مسافرت رفته است."


@pytest.mark.parametrize("word,tags", [("این", ("adjective",)), ("ساختمانها", ("noun",)), ("را", ("preposition",)), ("ما", ("pronoun",)), ("نساختهایم", ("verb", "adjective"))])
def test_tags_of_words(word, tags):
    assert tok.candidates(word) == tags


def test_words_keep_their_accents():
    from lexiflow.packs import LATIN

    for lang, text, want in (("de", "Die Prüfung ist schön.", "Die Prüfung ist schön ."), ("fr", "Un célèbre garçon", "Un célèbre garçon"), ("es", "El año, señor", "El año , señor"), ("fr", "cafe\u0301 13h", "café 13 h")):
        assert " ".join(t.std for t in Tokeniser(LATIN[lang], DEPTHS["split"]).tokens(text)) == want
        assert all(t.tag != "englishWord" for t in Tokeniser(LATIN[lang]).tokens(text))
    assert {t.std: t.tag for t in Tokeniser(LATIN["de"]).tokens("Die Prüfung ist schön.")}["Die"] == "DET"
    assert [t.std for t in Tokeniser(TL, DEPTHS["split"]).tokens("کتابmarché13")] == ["کتاب", "marché", "13"]


def test_ezafe_and_affixes_that_stand_alone():
    assert std("خانۀ من") == "خانه" + ZWNJ + "ی من" and std(std("خانۀ من")) == std("خانۀ من")
    tags = {t.std: t.tag for t in tok.tokens("ها بی تر")}
    assert tags["ها"] == "Postfix" and tags["تر"] == "Postfix"


def test_parts_that_the_recogniser_accepts():
    loose = Tokeniser(TL, accept="recogniser")
    assert [t.std.replace(ZWNJ, "") for t in loose.tokens("ازکتابها")] == ["از", "کتابها"]
    assert [t.tag for t in tok.tokens("ازکتابها")] == ["unknown"]


def test_schema_is_checked():
    with pytest.raises(ValueError):
        validate(LanguagePack("x", affixes=(Affix("middle", "a", (), "N"),)))
