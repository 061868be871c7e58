"""Ids of a whole text from a public tokenizer file, as little-endian unsigned 32-bit bytes.

The tokenizer drops white space and never merges across it, so a text's ids are those of its words one after another.
It also lower-cases, and splits runs of letters, single digits and runs of marks from each other; so a word's ids are
those of such pieces, of which a corpus has far fewer than words. Each Python worker keeps the ids of the words and
pieces it has met lately, within a fixed number of them; ids depend on nothing else, so results don't depend on what is
kept.
"""

from __future__ import annotations

import os
import re
from array import array

import numpy as np

KEPT_WORDS = 150_000
KEPT_LENGTH = 64
#: Runs of ASCII and Latin letters (U+0130 grows when lower-cased), runs of ASCII marks, single digits, each where the
#: tokenizer cuts too: not before an apostrophe or a character that may join it. What is left of a word stays whole.
_LETTERS = rb"(?:[a-z]|\xc3[\x80-\x96\x98-\xb6\xb8-\xbf]|\xc4[\x80-\xaf\xb1-\xbf]|[\xc5-\xc8][\x80-\xbf]|\xc9[\x80-\x8f])++"
_PIECES = re.compile(rb"(?:" + _LETTERS + rb"|[^\sa-z0-9'\x80-\xff]++|[0-9])(?!['\x80-\xff])|\S+")
_ONLY_LETTERS = re.compile(_LETTERS)
#: Leads of combining marks, which letters may join, and the start of the tokenizer's special tokens.
_UNSAFE = re.compile(rb"[\xcc\xcd]|<\|")


def default_path(name: str = "word_bpe_49k.json") -> str:
    from ranklens import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _byte_letters() -> list[str]:
    """The printable stand-ins of bytes in byte-level vocabularies: printable Latin-1 bytes are themselves, the others
    follow from U+0100 on in their order."""
    out, n = [], 0
    for b in range(256):
        if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174:
            out.append(chr(b))
        else:
            out.append(chr(256 + n))
            n += 1
    return out


_STAND_INS = dict(enumerate(_byte_letters()))


class WordIds(dict):
    """word bytes -> id bytes, filled on first use. The last `kept` words met and those met again since the ones
    before them are kept: two generations."""

    def __init__(self, path: str, kept: int = KEPT_WORDS):
        super().__init__()
        self.kept = kept
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.older: dict[bytes, bytes] = {}

    def _encode(self, word: bytes) -> bytes:
        return np.array(self.tokenizer.encode(word.decode("utf-8", "replace"), add_special_tokens=False).ids, "<u4").tobytes()

    def _one(self, letters: bytes) -> bytes:
        """Ids of lower-case letters, which are one piece to the splitter: straight from the vocabulary's merges."""
        text = letters.decode() if letters.isascii() else letters.decode("latin-1").translate(_STAND_INS)
        return array("I", [t.id for t in self.model.tokenize(text)]).tobytes()

    def _parts(self, word: bytes) -> bytes:
        low = word.lower()
        if word.isalpha():  # ASCII letters
            return self._one(low) if low == word else self[low]
        if _UNSAFE.search(word):
            return self._encode(word)
        pieces = _PIECES.findall(low)
        if len(pieces) > 1:
            return b"".join(map(self.__getitem__, pieces))
        if _ONLY_LETTERS.fullmatch(low):
            return self._one(low.decode().lower().encode())
        return self._encode(word)

    def __missing__(self, word: bytes) -> bytes:
        if len(word) > KEPT_LENGTH:
            return self._encode(word)
        ids = self.older.get(word)
        if ids is None:
            ids = self._parts(word)
        if len(self) >= self.kept:
            self.older = dict(self)
            self.clear()
        self[word] = ids
        return ids

    def text(self, text: bytes, end: int) -> bytes:
        return b"".join(map(self.__getitem__, text.split())) + end.to_bytes(4, "little")


_OPEN: dict[tuple[str, int], WordIds] = {}


def word_ids(path: str, kept: int = KEPT_WORDS) -> WordIds:
    """One table of words for each tokenizer file, size and Python worker."""
    if (path, kept) not in _OPEN:
        _OPEN[path, kept] = WordIds(path, kept)
    return _OPEN[path, kept]
