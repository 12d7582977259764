"""Token ids of whole texts by the ``tokenizers`` library, with a cache of the pieces that text repeats.

A single space between two characters that are no white space always starts a
new pre-token of byte-level BPE, so pieces cut there are encoded apart and
their ids joined; a piece seen before comes from the cache.
"""

from __future__ import annotations

import re
import sys
import zlib
from array import array

from slicegraph import _tokenizer_assets
from tokenizers import Tokenizer

END_ID = 2
# White space beyond space and line feed (a superset of what the tokenizer's splitter knows).
_WHITE = [9, 11, 12, 13, 28, 29, 30, 31, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]
_ODD = re.compile(f"[{''.join(map(chr, _WHITE))}]")
_CUT = re.compile(r"(?<=\S) (?=\S)")
# Runs that byte-level BPE never joins: Latin letters, digits, ASCII marks, one line feed between other signs.
_RUN = re.compile('[A-Za-z\xc0-\xd6\xd8-\xf6\xf8-ɏ]+|[0-9]+|\n(?=[^\\s])|[!-&(-/:-@\\[-`{-~]+')


def vocabulary(name: str = "byte_bpe_50k.json") -> str:
    return _tokenizer_assets.path(name)


def _byte_symbols() -> dict[int, str]:
    # Byte-level BPE shows a printable byte as its own Latin-1 sign
    # and the n-th of the others as the sign 256 + n.
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    other = [b for b in range(256) if b not in own]
    return {b: chr(256 + i) for i, b in enumerate(other)}


class _Pieces(dict):
    """Ids of pieces that follow a space; a piece not held is encoded on demand and kept while there is room."""

    def __init__(self, path: str, entries: int):
        super().__init__()
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        self.model, self.symbols, self.entries = self.tokenizer.model, _byte_symbols(), entries
        if hasattr(self.model, "_resize_cache"):
            # What repeats is held here; the model's own cache would only copy it.
            self.model._resize_cache(0)
        self.tails: dict[str, bytes] = {}

    def _word(self, word: str) -> bytes:
        """A run of letters, digits or marks after a space: one pre-token."""
        shown = word if word.isascii() else word.encode().decode("latin-1").translate(self.symbols)
        return _packed([x.id for x in self.model.tokenize("Ġ" + shown)])

    def _tail(self, run: str) -> bytes:
        """A run that follows another without a space."""
        ids = self.tails.get(run)
        if ids is None:
            ids = _packed([x.id for x in self.model.tokenize(run.encode().decode("latin-1").translate(self.symbols))])
            if len(self.tails) < self.entries // 4:
                self.tails[run] = ids
        return ids

    def first(self, text: str) -> bytes:
        """What stands at the very start, without a space before it."""
        runs = _RUN.findall(text)
        if sum(map(len, runs)) == len(text):
            return b"".join(map(self._tail, runs))
        return _packed(self.tokenizer.encode(text, add_special_tokens=False).ids)

    def __missing__(self, piece: str) -> bytes:
        if piece.isalpha():
            ids = self._word(piece)
        elif piece[-1] in ".," and piece[:-1].isalpha():
            word = piece[:-1]
            ids = self.get(word)
            if ids is None:
                ids = self._word(word)
                if len(self) < self.entries:
                    self[word] = ids
            ids += self._tail(piece[-1])
        else:
            runs = _RUN.findall(piece)
            if runs and runs[0] != "\n" and sum(map(len, runs)) == len(piece):
                ids = self.get(runs[0]) or self._word(runs[0])
                if len(runs) > 1:
                    ids += b"".join(map(self._tail, runs[1:]))
            else:
                ids = _packed(self.tokenizer.encode(f" {piece}", add_special_tokens=False).ids)
        if len(self) < self.entries:
            self[piece] = ids
        return ids


_held: dict[str, _Pieces] = {}


class CachedEncoder:
    """``ids(text)`` gives a text's ids as little-endian unsigned 32-bit integers; special strings are plain text.

    The cache belongs to the worker process and outlives a task; ``entries`` bounds it, the largest of a worker's encoders.
    """

    def __init__(self, path: str | None = None, entries: int = 300_000):
        self.path, self.entries = path or vocabulary(), entries

    def ids(self, text: str | None) -> bytes:
        if not text:
            return b""
        pieces = _held.get(self.path)
        if pieces is None:
            pieces = _held[self.path] = _Pieces(self.path, self.entries)
        pieces.entries = max(pieces.entries, self.entries)
        plain = not ("  " in text or "\n " in text or " \n" in text or text[0] == " " or text[-1] == " " or _ODD.search(text))
        first, *parts = text.split(" ") if plain else _CUT.split(text)
        return pieces.first(first) + b"".join(map(pieces.__getitem__, parts))


def _packed(ids: list[int]) -> bytes:
    packed = array("I", ids)
    if sys.byteorder == "big":
        packed.byteswap()
    return packed.tobytes()


def crc(ids: bytes) -> int:
    return zlib.crc32(ids)
