"""Token ids by public tokenizers, a chunk at a time.

Both vocabularies cut a text into pieces that never reach over certain places, so ids of a text are the
ids of its chunks, and chunks that come again need no second run of the merges. One memory a Python
worker serves all its tasks; it is bounded.
"""

from __future__ import annotations

import re
from array import array
from functools import cache

import numpy as np
from tokenizers import Tokenizer

#: Places that no piece reaches over: one space, or one line feed, between characters that no engine takes for white space.
_SPLIT = re.compile(r"(?<=\S)(?= \S)|(?<=\S)(?=\n\S)|(?<=\S\n)(?=\S)")
#: White space other than single spaces and line feeds between words: ASCII pieces to look for, and the rest; \0 is a mark below.
_DOUBLE = ("  ", "\n\n", " \n", "\n ", "\t", "\r", "\x0b", "\x0c", "\x1c", "\x1d", "\x1e", "\x1f", "\0")
_WIDE = re.compile("[\x85\xa0\u1680\u180e\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]")
#: Python takes these for white space, other engines may not.
_UNSURE = re.compile("[\x1c-\x1f\x85\u180e]")
_WORD = re.compile(r"[^\x20\x09-\x0D]+")
#: Letters that are one piece in either vocabulary, then marks that are another; both go to the merges alone.
_PLAIN = re.compile("( ?[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0131-\u017e]+)([.,;:!?]*)")


def _alphabet() -> dict[int, int]:
    """The vocabularies' stand-ins for bytes: printable Latin-1 for itself, the others from 256 on in order."""
    same = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in same]
    return {b: b for b in same} | {b: 256 + i for i, b in enumerate(rest)}


_BYTES = _alphabet()
_SPACE = chr(_BYTES[32])
#: Chunks in a generation, for words and for bytes, whose users hold more beside; longer chunks aren't kept.
MOST_CHUNKS, LONGEST_CHUNK = {True: 600_000, False: 350_000}, 64


class Encoder(dict):
    """ids(texts) -> uint32 arrays, equal to the tokenizer's own without special tokens. The mapping is chunk to ids.

    Two generations: when the young one is full it becomes the old one, whose entries come back as they are asked for,
    so frequent chunks stay.
    """

    def __init__(self, path: str, words: bool):
        super().__init__()
        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.words = words  # white space is dropped by the vocabulary: chunks are words
        self.old: dict[str, bytes] = {}

    def chunks(self, text: str) -> list[str]:
        if self.words:
            return _WORD.findall(text) if _UNSURE.search(text) else text.split()
        odd = text[0] in " \n" or text[-1] in " \n" or any(x in text for x in _DOUBLE) or (not text.isascii() and bool(_WIDE.search(text)))
        if odd:
            return _SPLIT.split(text)
        return text.replace(" ", "\0 ").replace("\n", "\0\n\0").split("\0")

    def _merged(self, piece: str) -> bytes:
        """Ids of a piece that the vocabulary's cutting leaves whole, in its alphabet."""
        return array("I", [t.id for t in self.model.tokenize(piece)]).tobytes()

    def __missing__(self, chunk: str) -> bytes:
        if (found := self.old.get(chunk)) is None:
            if chunk.isascii() and (chunk if self.words else chunk.removeprefix(" ")).isalpha():
                found = self._merged(chunk.lower() if self.words else chunk.replace(" ", _SPACE))
            elif not (m := _PLAIN.fullmatch(chunk)):
                found = array("I", self.tokenizer.encode(chunk, add_special_tokens=False).ids).tobytes()
            elif m[2]:
                found = self[m[1]] + self[m[2]]
            else:
                found = self._merged((chunk.lower() if self.words else chunk).encode().decode("latin-1").translate(_BYTES))
        if len(chunk) <= LONGEST_CHUNK:
            if len(self) >= MOST_CHUNKS[self.words]:
                self.old = dict(self)
                self.clear()
            self[chunk] = found
        return found

    def ids(self, texts: list[str | None]) -> list[np.ndarray]:
        return [np.frombuffer(b"".join(map(self.__getitem__, self.chunks(t))), "<u4") if t else np.empty(0, "<u4") for t in texts]


@cache
def encoder(path: str, words: bool) -> Encoder:
    return Encoder(path, words)


def grouped(items: list, size, most: int):
    """Consecutive runs of items whose sizes sum to about the bound."""
    run, total = [], 0
    for x in items:
        run.append(x)
        total += size(x)
        if total >= most:
            yield run
            run, total = [], 0
    if run:
        yield run
