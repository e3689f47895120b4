"""Token ids of whole texts with public vocabularies, remembered piece by piece.

The vocabularies cut a text by a fixed rule and merge inside the pieces only, so the pieces' ids, joined, are the text's ids.
Texts of ASCII and Latin letters are cut here by the same rule over those characters, and a piece that isn't
remembered goes to the tokenizer's own model. Any other text is cut at white space only, where the rules always cut, and its units go
through the whole tokenizer. Ids travel as little-endian unsigned 32-bit integers in bytes."""

from __future__ import annotations

import os
import re
import sys
from array import array
from collections.abc import Callable
from functools import lru_cache

import numpy as np

from treematch.llm.common import Memo, forget, remembered

# White space of the splitting rules (Unicode White_Space, which differs from Python's), the contractions they cut off,
# and the letters outside ASCII that are cut here.
_SPACE = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
_SHORT = "'s|'t|'re|'ve|'m|'ll|'d"
_LATIN = "À-ÖØ-öø-ÿ"
_LOWER_LATIN = "ß-öø-ÿ"

_SIMPLE = re.compile(rf"[\x00-\x7f{_LATIN}]*")
# White space to Python, but not to the splitting rules; such a text is cut piece by piece.
_SEPARATORS = re.compile(r"[\x1c-\x1f]").search
_UNITS = re.compile(rf" ?[^{_SPACE}]+|[{_SPACE}]+(?![^{_SPACE}])|[{_SPACE}]+")
_BYTE_PIECES = re.compile(rf"{_SHORT}| ?[A-Za-z{_LATIN}]+| ?[0-9]+| ?[^\t-\r A-Za-z0-9{_LATIN}]+|[\t-\r ]+(?![^\t-\r ])|[\t-\r ]+")
_WORD_PIECES = re.compile(rf"{_SHORT}|[a-z{_LOWER_LATIN}]+|[0-9]|[^\t-\r a-z0-9{_LOWER_LATIN}]+")


def _byte_letters() -> list[str]:
    """The printable letter that stands for each byte: printable bytes stand for themselves, the others follow from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = iter(range(256, 512))
    return [chr(b) if b in set(plain) else chr(next(others)) for b in range(256)]


def _load(path: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


class _Pieces:
    def __init__(self, path: str):
        tokenizer = _load(path)
        model, letters = tokenizer.model, _byte_letters()

        if sys.byteorder != "little" or array("I").itemsize != 4:
            raise RuntimeError("ids are kept as little-endian integers of four bytes")

        def of_piece(piece: str) -> bytes:
            spelled = piece if piece.isascii() and piece.isalnum() else "".join(letters[b] for b in piece.encode())
            return array("I", [t.id for t in model.tokenize(spelled)]).tobytes()

        # A text with the string of an added token goes to the tokenizer as a whole.
        added = [re.escape(t.content) for t in tokenizer.get_added_tokens_decoder().values() if t.content]
        self.special = re.compile("|".join(sorted(added, key=len, reverse=True)) or r"(?!)").search
        self.whole = lambda text: np.array(tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        self.pieces = Memo(of_piece, 200_000).__getitem__
        self.units = Memo(self.whole, 20_000).__getitem__
        # A run without white space is remembered as a whole, as no piece crosses white space.
        pieces, cut = self.pieces, _WORD_PIECES.findall
        self.runs = Memo(lambda run: b"".join(map(pieces, cut(run))), 300_000).__getitem__


@remembered
@lru_cache(maxsize=2)
def _pieces(path: str) -> _Pieces:
    """One per worker process, so that its tasks share what is remembered."""
    return _Pieces(path)


def word_encoder(path: str) -> Callable[[str | None], bytes]:
    """For lower-casing vocabularies that drop white space."""
    forget(_pieces)
    memo = _pieces(path)

    def encode(text: str | None) -> bytes:
        if not text:
            return b""
        if memo.special(text):
            return memo.whole(text)
        if _SIMPLE.fullmatch(text):
            if _SEPARATORS(text):
                return b"".join(map(memo.pieces, _WORD_PIECES.findall(text.lower())))
            return b"".join(map(memo.runs, text.lower().split()))
        return b"".join(map(memo.units, text.split(" ")))

    return encode


def byte_encoder(path: str) -> Callable[[str | None], bytes]:
    """For byte-level vocabularies, where one space belongs to the word that follows."""
    forget(_pieces)
    memo = _pieces(path)

    def encode(text: str | None) -> bytes:
        if not text:
            return b""
        if memo.special(text):
            return memo.whole(text)
        if _SIMPLE.fullmatch(text):
            return b"".join(map(memo.pieces, _BYTE_PIECES.findall(text)))
        return b"".join(map(memo.units, _UNITS.findall(text)))

    return encode


def vocabulary(name: str) -> str:
    from treematch import _tokenizer_assets

    return _tokenizer_assets.path(name)
