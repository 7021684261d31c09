"""Growing store of sparse rows: flat arrays of columns and values, with slots that are used again once a row is let go."""

from __future__ import annotations

import numpy as np


class Rows:
    """Rows over local column numbers. A row lives while something holds it; a column while a row has it.

    Values stay as given (counts stay whole), so dot products of counts are exact and cosines do not depend on the order of work."""

    def __init__(self):
        self.columns: dict = {}
        self.free_columns: list[int] = []
        self.uses = np.zeros(64, np.int64)
        self.names: list = []
        self.buffer = np.zeros(64)
        self.cols, self.vals = np.zeros(1024, np.int64), np.zeros(1024)
        self.start, self.size, self.norm2 = np.zeros(64, np.int64), np.zeros(64, np.int64), np.ones(64)
        self.held = np.zeros(64, np.int64)
        self.free_rows: list[int] = []
        self.like: dict = {}
        self.key: dict = {}
        self.top, self.live_values, self.count = 0, 0, 0

    def _column(self, name) -> int:
        c = self.columns.get(name)
        if c is None:
            if self.free_columns:
                c = self.free_columns.pop()
                self.names[c] = name
            else:
                c = len(self.names)
                self.names.append(name)
                if c >= len(self.buffer):
                    self.buffer, self.uses = np.zeros(2 * c), np.concatenate([self.uses, np.zeros(2 * c - len(self.uses), np.int64)])
            self.columns[name] = c
        return c

    def add(self, names, values) -> int:
        """A new row, held once."""
        cols = np.fromiter((self._column(n) for n in names), np.int64, len(names))
        x = np.asarray(values, float)
        n = len(cols)
        if self.top + n > len(self.cols):
            self._compact(n)
        row = self.free_rows.pop() if self.free_rows else self.count
        if row == self.count:
            self.count += 1
            if row >= len(self.start):
                more = len(self.start)
                for a in ("start", "size", "held"):
                    setattr(self, a, np.concatenate([getattr(self, a), np.zeros(more, np.int64)]))
                self.norm2 = np.concatenate([self.norm2, np.ones(more)])
        self.cols[self.top : self.top + n], self.vals[self.top : self.top + n] = cols, x
        self.start[row], self.size[row], self.norm2[row], self.held[row] = self.top, n, float((x * x).sum()), 1
        self.uses[cols] += 1
        self.top += n
        self.live_values += n
        return row

    def share(self, names, values) -> int:
        """The row of these entries, held once more: the one that has them already, or a new one."""
        key = (tuple(names), tuple(values))
        row = self.like.get(key)
        if row is not None:
            return self.hold(row)
        row = self.add(names, values)
        self.like[key], self.key[row] = row, key
        return row

    def hold(self, row: int) -> int:
        self.held[row] += 1
        return row

    def drop(self, row: int) -> None:
        self.held[row] -= 1
        if self.held[row] == 0:
            cols = self.cols[self.start[row] : self.start[row] + self.size[row]]
            self.uses[cols] -= 1
            for c in cols[self.uses[cols] == 0].tolist():
                del self.columns[self.names[c]]
                self.free_columns.append(c)
            self.live_values -= len(cols)
            self.size[row] = 0
            if row in self.key:
                del self.like[self.key.pop(row)]
            self.free_rows.append(row)

    def _compact(self, more: int) -> None:
        """Moves the live values together, into larger arrays if they fill over half."""
        used = np.flatnonzero(self.held[: self.count] > 0)
        at, cuts = self._places(used)
        room = max(len(self.cols), 2 * (self.live_values + more))
        cols, vals = np.zeros(room, np.int64), np.zeros(room)
        cols[: len(at)], vals[: len(at)] = self.cols[at], self.vals[at]
        self.cols, self.vals, self.top = cols, vals, len(at)
        self.start[used] = cuts

    def _places(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(places of the values of some rows, where each row's begin among them)."""
        size = self.size[rows]
        ends = size.cumsum()
        cuts = ends - size
        return (self.start[rows] - cuts).repeat(size) + np.arange(int(ends[-1]) if len(ends) else 0), cuts

    def live_rows(self) -> int:
        return self.count - len(self.free_rows)

    def sparse(self, row: int) -> tuple[np.ndarray, np.ndarray]:
        a, b = self.start[row], self.start[row] + self.size[row]
        return self.cols[a:b], self.vals[a:b]

    def cosines(self, row: int, others: np.ndarray) -> np.ndarray:
        """Cosines of a row with others; exactly 1 for parallel rows of counts."""
        cols, x = self.sparse(row)
        self.buffer[cols] = x
        at, cuts = self._places(others)
        dot = np.add.reduceat(self.buffer[self.cols[at]] * self.vals[at], cuts) if len(at) else np.zeros(len(others))
        self.buffer[cols] = 0
        n2 = self.norm2[row] * self.norm2[others]
        out = dot / np.sqrt(n2)
        parallel = dot * dot == n2
        if parallel.any():
            out[parallel] = np.sign(dot[parallel])
        return np.minimum(np.maximum(out, -1.0), 1.0)

    def angles(self, row: int, others) -> np.ndarray:
        others = np.asarray(others, np.int64)
        if not len(others):
            return np.zeros(0)
        return np.arccos(self.cosines(row, others))

    def units(self, rows) -> np.ndarray:
        """Dense unit rows over the columns that they use."""
        rows = np.asarray(rows, np.int64)
        at, _ = self._places(rows)
        used, col = np.unique(self.cols[at], return_inverse=True)
        out = np.zeros((len(rows), len(used)))
        out[np.repeat(np.arange(len(rows)), self.size[rows]), col] = self.vals[at]
        return out / np.sqrt(self.norm2[rows])[:, None]
