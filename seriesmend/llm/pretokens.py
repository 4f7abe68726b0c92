"""Token ids of whole texts by way of distinct pieces.

Byte-level BPE never merges across pre-tokens. A blank that stands before a character other than white
space always begins a pre-token, and so does a line feed that stands after one; what lies between two such
places is a piece, and a text's ids are those of its pieces end to end. Where a text has other white space
or runs of it, its pre-tokens are the pieces. Each worker keeps the ids of pieces it has met in one growing
array; a text is then a gather. The memo is emptied when it is full, so memory stays bounded and results
don't depend on it.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from itertools import chain

import numpy as np
import regex

#: White space other than blank and line feed (fixed values).
_other_space = re.compile("[\t\x0b\x0c\r\x1c-\x1f\x85\xa0  -     　]").search


def pieces_of(text: str, find: Callable[[str], list[str]]) -> list:
    """A piece that follows a blank as the string after it; one that begins with a line feed as it is;
    any other as a tuple of one string."""
    if "  " in text or "\n\n" in text or " \n" in text or text.endswith(" ") or _other_space(text):
        return [(x,) for x in find(text)]
    pieces = text.replace("\n", " \n").split(" ")
    pieces[0] = (pieces[0],)
    return pieces


def spelled(piece) -> str:
    """The text of a piece."""
    return piece[0] if type(piece) is tuple else piece if piece[:1] == "\n" else f" {piece}"


class PieceMemo:
    """encode_many: pieces -> the same in any order, their ids end to end, and how many each has.
    split: how a text falls into pieces, by default as above."""

    def __init__(self, pattern: str, encode_many: Callable[[list], tuple[list, np.ndarray, np.ndarray]], most: int = 1_400_000, split: Callable = pieces_of):
        self.find, self.encode_many, self.most, self.split = regex.compile(pattern).findall, encode_many, most, split
        self.clear()

    def clear(self) -> None:
        self.slot: dict = {}
        self.starts, self.lengths = np.zeros(1 << 12, np.int32), np.zeros(1 << 12, np.int32)
        self.ids, self.used = np.zeros(1 << 14, np.uint32), 0

    def _learn(self, pieces: list) -> None:
        first, (pieces, found, lengths) = len(self.slot), self.encode_many(pieces)
        last = first + len(pieces)
        while self.used + len(found) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        while last > len(self.starts):
            self.starts, self.lengths = (np.concatenate([x, np.zeros_like(x)]) for x in (self.starts, self.lengths))
        self.ids[self.used : self.used + len(found)] = found
        self.starts[first:last] = self.used + np.cumsum(lengths) - lengths
        self.lengths[first:last] = lengths
        self.used += len(found)
        self.slot.update(zip(pieces, range(first, last)))

    def __call__(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts end to end (uint32), and how many each has."""
        split = [self.split(x, self.find) for x in texts]
        if len(self.slot) > self.most:
            self.clear()
        flat = list(chain.from_iterable(split))
        if fresh := list(set(flat).difference(self.slot)):
            self._learn(fresh)
        slots = np.array(list(map(self.slot.__getitem__, flat)), np.int32)
        lengths = self.lengths[slots]
        ends = np.append(0, np.cumsum(lengths, dtype=np.int64))
        ids = self.ids[np.repeat(self.starts[slots] - ends[:-1], lengths) + np.arange(ends[-1])]
        upto = np.append(0, np.cumsum(np.fromiter(map(len, split), np.int64, len(split))))
        return ids, ends[upto[1:]] - ends[upto[:-1]]
