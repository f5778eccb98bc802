"""Pack structure and validation."""

from __future__ import annotations

from dataclasses import dataclass, field

ZWNJ = "‌"
SIDES, KINDS, BINDS = ("prefix", "suffix"), ("infl", "deriv"), ("none", "half", "space")


@dataclass(frozen=True)
class Affix:
    """An affix, the stem tags it takes, the tag it yields, and a letter repair at the cut."""

    side: str
    text: str
    accepts: tuple[str, ...]
    yields: str
    kind: str = "infl"
    light: bool = False
    strip_from: str = ""
    restore_to: str = ""
    bind: str = "none"


@dataclass(frozen=True)
class Slot:
    """A place of a morphological rule: a category, or a literal word; perhaps optional."""

    cat: str = ""
    literal: str = ""
    optional: bool = False


@dataclass(frozen=True)
class Rule:
    rule_id: str
    slots: tuple[Slot, ...]
    tense: str = ""
    person: str = ""
    gloss: str = ""


@dataclass(frozen=True)
class ContextRule:
    """What a particle is between its neighbours, and how it joins the word before (``left``) or after (``right``).

    Tests that are empty always hold. ``prev_end`` and ``next_end`` may begin with ``!``: the word must not
    end so. ``next_word`` and ``either_word`` (before or after) likewise. ``next_not_start`` lists beginnings
    that the next word must not have. ``both`` keeps the unjoined reading as an alternative.
    """

    rule_id: str
    word: str
    tag: str
    prev_tag: str = ""
    prev_end: str = ""
    next_tag: str = ""
    next_word: str = ""
    either_word: str = ""
    next_not_start: tuple[str, ...] = ()
    left: str = ""
    right: str = ""
    both: bool = False

    def holds(self, prev: tuple[str, str] | None, nxt: tuple[str, str] | None) -> bool:
        """``prev`` and ``nxt`` are (word, tag) of the neighbours, None at an edge."""
        before, after = prev or ("", ""), nxt or ("", "")

        def end(text: str, want: str) -> bool:
            return not want or (not text.endswith(want[1:]) if want[0] == "!" else text.endswith(want))

        def same(text: str, want: str) -> bool:
            return not want or (text != want[1:] if want[0] == "!" else text == want)

        return (
            (not self.prev_tag or before[1] == self.prev_tag) and (not self.next_tag or after[1] == self.next_tag) and end(before[0], self.prev_end)
            and same(after[0], self.next_word) and (not self.either_word or self.either_word in (before[0], after[0])) and not after[0].startswith(self.next_not_start or ("\0",))
        )


@dataclass(frozen=True)
class LanguagePack:
    lang: str
    char_map: dict[str, str] = field(default_factory=dict)
    closed_class: dict[str, str] = field(default_factory=dict)
    affixes: tuple[Affix, ...] = ()
    lexicon: dict[str, tuple[str, ...]] = field(default_factory=dict)
    variants: dict[str, str] = field(default_factory=dict)
    letter_names: dict[str, str] = field(default_factory=dict)
    compounds: dict[tuple[str, ...], str] = field(default_factory=dict)
    multipart: dict[tuple[str, ...], str] = field(default_factory=dict)
    rules: tuple[Rule, ...] = ()
    #: ending of a verb -> (tense, person) that it shows; empty where it tells nothing
    verb_endings: dict[str, tuple[str, str]] = field(default_factory=dict)
    #: contextual rules of ambiguous particles, tried in order
    contexts: tuple[ContextRule, ...] = ()
    #: letters after which a glued string may be cut; None: anywhere
    cut_letters: str | None = None
    #: whether the language is written in Latin letters; elsewhere runs of them are foreign words
    latin: bool = True


def validate(pack: LanguagePack) -> LanguagePack:
    """Raises ``ValueError`` at the first row that breaks the pack's schema."""
    for a in pack.affixes:
        if a.side not in SIDES or a.kind not in KINDS or a.bind not in BINDS or not a.text:
            raise ValueError(f"bad affix {a}")
    for k, v in pack.char_map.items():
        if len(k) != 1:
            raise ValueError(f"not a character: {k!r} -> {v!r}")
    for r in pack.rules:
        if not r.slots or any(bool(s.cat) == bool(s.literal) for s in r.slots):
            raise ValueError(f"bad rule {r.rule_id}")
    for word in (*pack.lexicon, *pack.closed_class):
        if not word or word != word.strip():
            raise ValueError(f"bad word {word!r}")
    return pack
