"""Language packs: plain tables that state a language's letters, words, affixes and rules."""

from lexiflow.packs.latin import LATIN
from lexiflow.packs.schemas import LanguagePack, validate
from lexiflow.packs.tl import TL

__all__ = ["LATIN", "TL", "LanguagePack", "validate"]
