"""The standardising tokeniser on one sentence, for packs with half spaces.

Used through Arrow batches on distinct sentences; the relational steps for large
corpora are in the catalogue. Each step can be switched off.
"""

from __future__ import annotations

import unicodedata
from dataclasses import dataclass, field, replace

import regex

from lexiflow.functions.text import BETWEEN, CLOSING, OPENING
from lexiflow.operators import morph, segment
from lexiflow.packs.schemas import ZWNJ, LanguagePack

SERVICES = ("unify", "split", "recognise", "rescue", "spell", "join", "disambiguate")
DEPTHS = {"split": SERVICES[:2], "recognise": SERVICES[:3], "rescue": SERVICES[:4], "full": SERVICES}
NUMBERS = r"\d{4}[-/]\d{1,2}[-/]\d{1,2}|\d{1,2}:\d{2}|\d+\.\d+|\d+"
#: Letters with their marks and half spaces are one run; a script other than Latin ends where Latin letters begin.
LATIN_PIECE = regex.compile(NUMBERS + r"|\p{L}[\p{L}\p{M}\u200c]*|[^\s]")
OTHER_PIECE = regex.compile(NUMBERS + r"|\p{Latin}[\p{Latin}\p{M}]*|(?!\p{Latin})\p{L}(?:(?!\p{Latin})[\p{L}\p{M}\u200c])*|[^\s]")
EZAFE = regex.compile("ۀ|هٔ")
FOREIGN = regex.compile(r"\p{Latin}[\p{Latin}\p{M}]*")
TAG_NAMES = {"N1": "noun", "N": "noun", "A0": "adjective", "A": "adjective", "V": "verb", "V1": "verb", "V2": "verb", "AUX": "verb", "AUXV": "verb", "Ad": "adverb", "P": "preposition", "PRON": "pronoun"}


@dataclass(frozen=True)
class Token:
    surface: str
    std: str
    tag: str = ""
    join_left: str = "space"
    alternatives: tuple[str, ...] = field(default_factory=tuple)


class Tokeniser:
    """``accept`` tells what the parts of a split string must be: words of the ``lexicon``, or whatever the ``recogniser`` can tag."""

    def __init__(self, pack: LanguagePack, services: tuple[str, ...] = SERVICES, accept: str = "lexicon"):
        self.pack, self.services, self.accept = pack, set(services), accept
        self.analyser = morph.Analyser(pack)
        self.light = replace(pack, affixes=tuple(a for a in pack.affixes if a.light))
        self.light_analyser = morph.Analyser(self.light, depth=1)
        self.table = str.maketrans(pack.char_map)

    def tokens(self, text: str) -> list[Token]:
        on = self.services
        if "unify" in on:
            text = unicodedata.normalize("NFC", text).translate(self.table)
        if "spell" in on and not self.pack.latin:
            text = EZAFE.sub("ه" + ZWNJ + "ی", text)
        out = [Token(p, p, self._form(p)) for p in (LATIN_PIECE if self.pack.latin else OTHER_PIECE).findall(text)]
        if "recognise" in on:
            out = [self._recognise(t) for t in out]
            out = self._chain_abbreviations(out)
        if "spell" in on:
            out = [replace(t, std=self.pack.variants[t.std], tag="noun") if t.std in self.pack.variants else t for t in out]
        if "join" in on:
            out = self._join(self._join(out, self.pack.compounds, "noun", ""), {k: " ".join(k) for k in self.pack.multipart}, "verb", " ")
        if "rescue" in on:
            out = [x for t in out for x in self._rescue(t)]
        if "disambiguate" in on:
            out = self._particles(out)
        return self._space(out)

    def _form(self, p: str) -> str:
        if p[0].isdigit():
            return "number"
        if p in OPENING:
            return "startDelim"
        if p in CLOSING or p in "؟،؛":
            return "endDelim"
        if p in BETWEEN:
            return "betwDelim"
        if not self.pack.latin and FOREIGN.fullmatch(p):
            return "englishWord"
        return "" if regex.match(r"\p{L}", p) else "sign"

    def _classes(self, word: str) -> str:
        tags = self.pack.lexicon.get(word) or self.pack.lexicon.get(word.lower(), ())
        return TAG_NAMES.get(tags[0], "other") if tags else ""

    def candidates(self, word: str) -> tuple[str, ...]:
        """All tags that a word can have, as names: its own in the lexicon, else those its analyses yield."""
        tags = self.pack.lexicon.get(word) or dict.fromkeys(a.tag for a in self.analyser.analyse(word))
        return tuple(dict.fromkeys(TAG_NAMES.get(t, "other") for t in tags))

    def _recognise(self, t: Token) -> Token:
        if t.tag == "englishWord":
            return replace(t, tag="abbreviation") if len(t.std) == 1 else t
        if t.tag:
            return t
        if (closed := self.pack.closed_class.get(t.std) or self.pack.closed_class.get(t.std.lower())) is not None:
            return replace(t, tag=closed)
        if found := self._classes(t.std):
            return replace(t, tag=found)
        if len(t.std) == 1 or t.std in self.pack.letter_names:
            return replace(t, tag="abbreviation")
        if any(a.text == t.std for a in self.pack.affixes) and t.std not in self.pack.lexicon and len(t.std) > 1:
            # an affix that stands alone: the reference's own classes
            verbal = any(a.text == t.std and a.side == "prefix" and a.yields == "V" for a in self.pack.affixes)
            sides = {a.side for a in self.pack.affixes if a.text == t.std}
            return replace(t, tag="verbPrefix" if verbal else "Prefix" if "prefix" in sides else "Postfix")
        if found := self.light_analyser.analyse(t.std):
            return replace(t, tag=TAG_NAMES.get(found[0].tag, "other"))
        return t

    def _chain_abbreviations(self, ts: list[Token]) -> list[Token]:
        """A dot between abbreviations stands tight: it becomes a delimiter of the between kind."""
        out = list(ts)
        for i in range(1, len(ts) - 1):
            letters = ts[i - 1].tag == "abbreviation" and ts[i + 1].tag == "abbreviation"
            digits = ts[i - 1].tag == "number" and ts[i + 1].tag == "number"
            if (ts[i].std == "." and letters) or (ts[i].std == ":" and digits):
                out[i] = replace(ts[i], tag="betwDelim")
        return out

    def _rescue(self, t: Token) -> list[Token]:
        if t.tag:
            return [replace(t, std=self.analyser.bind(t.std))] if t.tag == "verb" and t.std not in self.pack.lexicon else [t]
        if found := self.analyser.analyse(t.std):
            return [replace(t, std=self.analyser.bind(t.std), tag=TAG_NAMES.get(found[0].tag, "verb"))]
        known = self._accepted if self.accept == "recogniser" else lambda w: bool(self._classes(w))
        found, _ = segment.readings(t.std, known, self.pack.cut_letters, 1, 1000)
        if not found:
            return [replace(t, tag="unknown")]
        ranked = segment.rank(found, "fewest")
        first, rest = ranked[0], tuple(" ".join(r) for r in ranked[1:])
        # the other readings are of the whole string: they stand behind its last part
        return [replace(self._recognise(Token(p, p)), alternatives=rest if k == len(first) - 1 else ()) for k, p in enumerate(first)]

    def _accepted(self, word: str) -> bool:
        """Whether the recogniser finds a tag for a part: lexicon, function word, letter name, light ending or stem."""
        return bool(self._recognise(Token(word, word)).tag) or bool(self.analyser.analyse(word, retry_half_space=False))

    def _join(self, ts: list[Token], table: dict[tuple[str, ...], str], tag: str, by: str) -> list[Token]:
        """Longest runs of parts first; the joined form is the table's."""
        out, i = [], 0
        longest = max(map(len, table), default=0)
        while i < len(ts):
            for n in range(longest, 1, -1):
                key = tuple(t.std for t in ts[i : i + n])
                if key in table:
                    out.append(Token(" ".join(t.surface for t in ts[i : i + n]), table[key], tag))
                    i += n
                    break
            else:
                out.append(ts[i])
                i += 1
        return out

    def _particles(self, ts: list[Token]) -> list[Token]:
        """The pack's contextual rules, in order; the first that holds says what a particle is and what it joins."""
        rules: dict[str, list] = {}
        for r in self.pack.contexts:
            rules.setdefault(r.word, []).append(r)
        out: list[Token] = []
        i = 0
        while i < len(ts):
            t, i = ts[i], i + 1
            if t.std not in rules:
                out.append(t)
                continue
            before, after = out[-1] if out else None, ts[i] if i < len(ts) else None
            neighbours = [None if x is None else (x.std, x.tag) for x in (before, after)]
            rule = next((r for r in rules[t.std] if r.holds(*neighbours)), None)
            if rule is None:
                out.append(replace(t, tag="particle_undecided"))
            elif rule.right == "half" and after is not None:
                out.append(Token(f"{t.surface} {after.surface}", t.std + ZWNJ + after.std, after.tag))
                i += 1
            elif rule.left == "half" and before is not None:
                apart = (f"{before.std} {t.std}",) if rule.both else ()
                out[-1] = replace(before, surface=f"{before.surface} {t.surface}", std=before.std + ZWNJ + t.std, alternatives=apart)
            else:
                out.append(replace(t, tag=rule.tag))
        return self._chain_abbreviations(out)

    def _space(self, ts: list[Token]) -> list[Token]:
        out: list[Token] = []
        for i, t in enumerate(ts):
            before = ts[i - 1] if i else None
            tight = t.tag in ("endDelim", "betwDelim") or (before is not None and before.tag in ("startDelim", "betwDelim"))
            out.append(replace(t, join_left="none" if tight or before is None else "space"))
        return out


def standard_text(tokens: list[Token], alternatives: bool = False) -> str:
    """Tokens as one string in the standard spacing."""
    gap = {"none": "", "space": " ", "half": ZWNJ}
    shown = (t.std + (f" [{'، '.join(t.alternatives)}]" if alternatives and t.alternatives else "") for t in tokens)
    return "".join(gap[t.join_left] + s for t, s in zip(tokens, shown)).lstrip()
