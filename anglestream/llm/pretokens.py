"""Cutting texts into pre-tokens and looking their token ids up, vectorised over code points.

Both public vocabularies cut a text by character class before byte-pair merging, so
a text's ids are those of its pre-tokens in a row. Pre-tokens are found with array operations,
told apart by 64-bit hashes, and only new ones are handed to an encoder; a ``Lexicon`` keeps
their ids for the life of a worker, up to a bounded number.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import cache
from itertools import chain

import numpy as np

from anglestream.llm import kernel

CHARS = 1 << 20
SPACE, LETTER, NUMBER, OTHER = range(4)
#: fixed values: code points with the White_Space property
WHITE = (*range(0x09, 0x0E), 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)
#: fixed values: endings that an apostrophe takes along
ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")


@cache
def classes() -> np.ndarray:
    """Character class of each code point."""
    import unicodedata

    table = np.full(0x110000, OTHER, np.uint8)
    for c in range(0x110000):
        kind = unicodedata.category(chr(c))[0]
        if kind == "L":
            table[c] = LETTER
        elif kind == "N":
            table[c] = NUMBER
    table[list(WHITE)] = SPACE
    return table


class Cut:
    """Pre-tokens of some texts: starts and ends in the joined code points, and per text the first one's index."""

    def __init__(self, texts: list[str], spaces: bool):
        """spaces: a space goes with what follows and white space is kept (one vocabulary's way); else white space goes and numbers are single (the other's)."""
        self.joined = "".join(texts)
        points = np.frombuffer(self.joined.encode("utf-32-le"), np.uint32)
        offsets = np.concatenate([[0], np.cumsum([len(x) for x in texts])]).astype(np.int64)
        n = len(points)
        kind = classes()[points]
        new = np.ones(n, bool)
        new[1:] = kind[1:] != kind[:-1]
        opens = np.zeros(n + 1, bool)
        opens[offsets] = True
        new |= opens[:n]
        run = np.flatnonzero(new)
        ends = np.append(run[1:], n)
        of = kind[run]
        start = np.zeros(n + 1, bool)
        start[run] = True
        if spaces:
            gap = (of == SPACE) & (ends < n) & ~opens[ends]
            start[ends[gap] - 1] = True
            joined = np.zeros(n + 1, bool)
            tail = ends[gap][points[ends[gap] - 1] == 0x20]
            joined[tail] = True
            start[tail] = False
        else:
            joined = np.zeros(n + 1, bool)
            start[:n] |= kind == NUMBER
        self._apostrophes(points, run, ends, of, start, joined, opens)
        starts = np.flatnonzero(start[:n])
        stops = np.append(starts[1:], n)[: len(starts)]
        if not spaces:
            use = kind[starts] != SPACE
            starts, stops = starts[use], stops[use]
        self.starts, self.ends = starts, stops
        self.first = np.searchsorted(starts, offsets)
        sums = kernel.prefix(kernel.mix(points.astype(kernel.U) + kernel.U(1)))
        self.hashes = kernel.spans(sums, starts, stops)

    @staticmethod
    def _apostrophes(points, run, ends, of, start, joined, opens) -> None:
        n = len(points)
        at = run[(of == OTHER) & (ends - run == 1) & (points[np.minimum(run, n - 1)] == 0x27)] if n else run
        at = at[~joined[at] & (at + 1 < n)]
        at = at[~opens[at + 1]]
        done = np.zeros(len(at), bool)
        for ending in ENDINGS:
            size = len(ending)
            ok = ~done & (at + size < n)
            for i, c in enumerate(ending):
                ok &= points[np.minimum(at + 1 + i, n - 1)] == ord(c)
                if i:
                    ok &= ~opens[np.minimum(at + 1 + i, n)]
            here = at[ok]
            start[here + 1] = False
            start[here + 1 + size] = True
            done |= ok


class Lexicon:
    """Ids of pre-tokens by hash. ``encode`` gets the new ones of a chunk, sorted, and gives the ids of each."""

    def __init__(self, encode: Callable[[list[str]], list[list[int]]], limit: int = 600_000):
        self.encode, self.limit = encode, limit
        self.clear()

    def clear(self) -> None:
        self.hashes = np.empty(0, np.uint64)
        self.slots = np.empty(0, np.int64)
        self.ids = np.empty(0, np.uint32)
        self.at = np.zeros(1, np.int64)

    def look_up(self, cut: Cut) -> np.ndarray:
        """Index of each pre-token among the known ones."""
        unique, place, inverse = np.unique(cut.hashes, return_index=True, return_inverse=True)
        if len(self.hashes) + len(unique) > self.limit:
            self.clear()
        place_of = np.searchsorted(self.hashes, unique)
        known = np.append(self.hashes, np.uint64(0))[place_of] == unique
        known &= place_of < len(self.hashes)
        got = np.where(known, np.append(self.slots, -1)[place_of], -1)
        missing = np.flatnonzero(~known)
        if len(missing):
            texts = [cut.joined[i:j] for i, j in zip(cut.starts[place[missing]].tolist(), cut.ends[place[missing]].tolist(), strict=True)]
            order = sorted(range(len(texts)), key=texts.__getitem__)
            found = self.encode([texts[i] for i in order])
            base = len(self.at) - 1
            got[missing[order]] = base + np.arange(len(order))
            self.hashes = np.insert(self.hashes, place_of[missing], unique[missing])
            self.slots = np.insert(self.slots, place_of[missing], got[missing])
            size = np.fromiter(map(len, found), np.int64, len(found))
            self.ids = np.concatenate([self.ids, np.fromiter(chain.from_iterable(found), np.uint32, int(size.sum()))])
            self.at = np.concatenate([self.at, self.at[-1] + np.cumsum(size)])
        return got[inverse]

    def word(self, k: int) -> list[int]:
        return self.ids[self.at[k] : self.at[k + 1]].tolist()

    def expand(self, known: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids in a row, and the number of each pre-token."""
        size = self.at[known + 1] - self.at[known]
        into = np.cumsum(size) - size
        at = np.repeat(self.at[known] - into, size) + np.arange(int(size.sum()))
        return self.ids[at], size


def groups(texts: list[str], limit: int = CHARS) -> Iterator[tuple[int, list[str]]]:
    """(first index, texts) of consecutive texts with about ``limit`` characters; a longer text stands alone."""
    begin, size = 0, 0
    for i, x in enumerate(texts):
        if i > begin and size + len(x) > limit:
            yield begin, texts[begin:i]
            begin, size = i, 0
        size += len(x)
    if begin < len(texts):
        yield begin, texts[begin:]


def split_special(texts: list[str], special: dict[str, int]) -> tuple[list[str], list[int], dict[int, int]]:
    """Texts cut at the strings of special tokens: (segments, text of each, id of the segments that are special)."""
    segments, owner, ids = [], [], {}
    for i, text in enumerate(texts):
        if not any(x in text for x in special):
            segments.append(text)
            owner.append(i)
            continue
        import re

        for part in re.split("(" + "|".join(map(re.escape, special)) + ")", text):
            if part in special:
                ids[len(segments)] = special[part]
            segments.append("" if part in special else part)
            owner.append(i)
    return segments, owner, ids
