"""Exact token ids from the ``tokenizers`` library with a bounded piece memo.

Both public vocabularies split a text into pieces and encode each piece alone,
so the ids of a text are the ids of its pieces one after the other. Pieces
repeat; the memo calls the library's model once for each new piece. Characters whose
class or lower case differs between Python and the library's engine never take
the short way: such a text is given to the library whole.
"""

from __future__ import annotations

import os
import re
import struct

import numpy as np

from lexiflow.llm.common import only, worker_memo

END_ID = 1
#: Only these characters take the memo: ASCII without the separators 1C-1F, the
#: letters of Latin-1 and of Latin Extended-A (but the dotted capital I).
UNSAFE = re.compile("[^\x00-\x1b\x20-\x7fÀ-ÖØ-öø-įı-ſ]")
#: How the two vocabularies split a text, written for safe characters.
BYTE_SPLIT = re.compile(r" ?[^\W\d_]+|'(?:[stmd]|re|ve|ll)| ?\d+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+")
WORD_SPLIT = re.compile(r"[^\W\d_]+|'s|'t|'re|'ve|'m|'ll|'d|\d|(?:[^\s\w]|_)+")
LONGEST = 48
#: Pieces that a worker's memo holds: fewer where sorting and file building need the executor's memory too.
MEMO = {"byte": 500_000, "word": 220_000}


def byte_alphabet() -> dict[str, int]:
    """Printable stand-ins of the 256 bytes: Latin-1's visible ones stand for themselves, the rest follow from U+0100."""
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


class PieceEncoder:
    """``packed(texts)`` gives each text's ids as little-endian bytes, ``width`` (4, or 2 where the
    vocabulary allows it) for an id."""

    def __init__(self, path: str, kind: str, width: int = 4, cap: int = 400_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.lib = Tokenizer.from_file(path)
        if hasattr(self.lib.model, "_resize_cache"):
            self.lib.model._resize_cache(0)  # the memo here stands in for the library's own
        self.split = {"byte": BYTE_SPLIT, "word": WORD_SPLIT}[kind].findall
        self.lower = kind == "word"
        if width == 2 and self.lib.get_vocab_size() > 1 << 16:
            raise ValueError("the vocabulary does not fit two bytes")
        self.code, self.dtype = {4: ("I", "<u4"), 2: ("H", "<u2")}[width]
        self.cap = cap
        self.memo = Memo(self.lib.model, self.code)
        self.special = [t.content for t in self.lib.get_added_tokens_decoder().values()]

    def _library(self, text: str) -> bytes:
        return np.asarray(self.lib.encode(text, add_special_tokens=False).ids, self.dtype).tobytes()

    def packed(self, texts: list[str | None]) -> list[bytes]:
        out: list[bytes] = [b""] * len(texts)
        split, lower, unsafe, special, memo = self.split, self.lower, UNSAFE.search, self.special, self.memo
        get = memo.__getitem__
        for i, text in enumerate(texts):
            if not text:
                continue
            if unsafe(text) or ("<|" in text and any(s in text for s in special)):
                out[i] = self._library(text)
            else:
                out[i] = b"".join(map(get, split(text.lower() if lower else text)))
                if len(memo) > self.cap:
                    memo.shrink(self.cap // 3)
        return out


class Memo(dict):
    """Piece -> packed ids; a new piece is encoded when it is asked for."""

    def __init__(self, model, code: str):
        self.tokenize, self.code = model.tokenize, code
        self.shown = {b: c for c, b in byte_alphabet().items()}

    def __missing__(self, piece: str) -> bytes:
        found = self.tokenize(piece.encode().decode("latin-1").translate(self.shown))
        known = struct.pack(f"<{len(found)}{self.code}", *[t.id for t in found])
        if len(piece) <= LONGEST:
            self[piece] = known
        return known

    def shrink(self, keep: int) -> None:
        """Keeps the pieces that came first: frequent ones come early."""
        for piece in list(self)[keep:]:
            del self[piece]


_encoders: dict[tuple[str, str, int], PieceEncoder] = worker_memo()


def encoder(path: str, kind: str, width: int = 4) -> PieceEncoder:
    """One encoder a Python worker, so that tasks share its memo."""
    if (path, kind, width) not in _encoders:
        only(_encoders)
        _encoders[path, kind, width] = PieceEncoder(path, kind, width, MEMO[kind])
    return _encoders[path, kind, width]


def vocabulary_size(path: str) -> int:
    """Ids that a vocabulary file has, added tokens included."""
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path).get_vocab_size()


def vocabulary(name: str) -> str:
    from lexiflow import _tokenizer_assets

    return _tokenizer_assets.path(name)
