"""Vectorised text kernels shared by the operators of this subpackage.

Everything here works on the UTF-8 bytes of Arrow string columns, so no Python
object is made per word. Words are maximal runs of bytes other than
``\\x20`` and ``\\x09``-``\\x0D``; all of those are single bytes in UTF-8, so
byte runs and code-point runs are the same thing.

Hashes are polynomial in an odd base modulo 2**64 over randomly mapped bytes,
read off prefix sums, then finalised by a 64-bit mixer. ``seed`` picks the byte
map, so two seeds give 128 independent bits.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
BASE = 0x9E3779B97F4A7C15 | 1
INVERSE = pow(BASE, -1, 1 << 64)
CHUNK_BYTES = 1 << 20

SEPARATOR = np.zeros(256, bool)
SEPARATOR[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash: every input bit reaches every output bit."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


_powers = {True: np.ones(1, U), False: np.ones(1, U)}


def powers(n: int, forward: bool = True) -> np.ndarray:
    """``BASE ** i`` (or its inverse) for i < n, kept and doubled on demand."""
    have = _powers[forward]
    base = BASE if forward else INVERSE
    while len(have) < n:
        have = np.concatenate([have, have * U(pow(base, len(have), 1 << 64))])
    _powers[forward] = have
    return have[:n]


_tables: dict[int, np.ndarray] = {}


def byte_table(seed: int) -> np.ndarray:
    if seed not in _tables:
        _tables[seed] = mix(np.arange(1, 257, dtype=U) * U(0xD6E8FEB86659FD93) + U(seed * 0xA0761D6478BD642F % (1 << 64)))
    return _tables[seed]


def prefix(values: np.ndarray) -> np.ndarray:
    """Prefix sums of ``values[i] * BASE**i``; entry i covers what is before i."""
    out = np.zeros(len(values) + 1, U)
    np.cumsum(values * powers(len(values)), out=out[1:])
    return out


def spans(sums: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int = 0) -> np.ndarray:
    """Hash of each half-open span, from ``prefix`` sums."""
    if not len(starts):
        return np.empty(0, U)
    raw = (sums[ends] - sums[starts]) * powers(int(starts.max()) + 1, False)[starts]
    return mix(raw ^ ((ends - starts).astype(U) * U(0x8EBC6AF09C88C6E3) + U(seed)))


class Chunk:
    """Some consecutive rows of a batch, as bytes and word boundaries."""

    def __init__(self, row: int, data: np.ndarray, offsets: np.ndarray, lower: bool = False):
        self.row, self.offsets, self.n = row, offsets, len(offsets) - 1
        self.data = LOWER[data] if lower else data
        inside = ~SEPARATOR[data]
        first = inside.copy()
        first[1:] &= ~inside[:-1]
        last = inside.copy()
        last[:-1] &= ~inside[1:]
        cuts = offsets[1:-1]
        cuts = cuts[(cuts > 0) & (cuts < len(data))]
        first[cuts] = inside[cuts]
        last[cuts - 1] = inside[cuts - 1]
        self.inside = inside
        self.starts, self.ends = np.flatnonzero(first), np.flatnonzero(last) + 1
        #: of each row, the index of its first word; one more entry closes the last row
        self.words = np.searchsorted(self.starts, offsets)

    def counts(self) -> np.ndarray:
        return np.diff(self.words)

    def word_rows(self) -> np.ndarray:
        return np.repeat(np.arange(self.n), self.counts())

    def word_hashes(self, seed: int = 0) -> np.ndarray:
        return spans(prefix(byte_table(seed)[self.data]), self.starts, self.ends, seed)

    def ngrams(self, words: np.ndarray, n: int, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """(start word, hash) of each run of n words inside one row."""
        starts = np.arange(max(0, len(words) - n + 1))
        if len(starts):
            left = np.repeat(self.words[1:], self.counts()) - np.arange(len(words))
            starts = starts[left[: len(starts)] >= n]
        return starts, spans(prefix(words), starts, starts + n, seed)

    def row_sums(self, flags: np.ndarray, cuts: np.ndarray | None = None) -> np.ndarray:
        """Per row, the sum of a value per byte (or per whatever ``cuts`` counts)."""
        cuts = self.offsets if cuts is None else cuts
        total = np.zeros(len(flags) + 1, np.float64 if flags.dtype.kind == "f" else np.int64)
        np.cumsum(flags, out=total[1:])
        return np.diff(total[cuts])


def chunks(column: pa.Array, lower: bool = False, limit: int = CHUNK_BYTES) -> Iterator[Chunk]:
    """Splits a string column (null: empty) into chunks of about ``limit`` bytes; a longer row has a chunk of its own."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    if not len(column):
        return
    _, off, body = column.buffers()
    offsets = np.frombuffer(off, np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(body, np.uint8) if body is not None and body.size else np.empty(0, np.uint8)
    row = 0
    while row < len(column):
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + limit, "right")) - 1)
        end = min(end, len(column))
        yield Chunk(row, data[offsets[row] : offsets[end]], (offsets[row : end + 1] - offsets[row]).astype(np.int64), lower)
        row = end


def take_words(chunk: Chunk, row: int, keep: np.ndarray) -> bytes:
    """The kept words of one row joined by single spaces; ``keep`` has a flag per word of the row."""
    lo, hi = chunk.words[row], chunk.words[row + 1]
    starts, ends = chunk.starts[lo:hi][keep], chunk.ends[lo:hi][keep]
    if not len(starts):
        return b""
    begin = chunk.offsets[row]
    size = ends - starts + 1
    at = np.repeat(starts - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum())
    at = np.minimum(at, len(chunk.data) - 1)
    out = chunk.data[at].copy()
    out[np.cumsum(size) - 1] = 0x20
    assert begin <= starts[0]
    return out[:-1].tobytes()


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)
