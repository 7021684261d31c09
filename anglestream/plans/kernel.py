"""Serial insertion into clusters whose members are pairwise within an angle: reference semantics and kernel of a shard.

A cluster keeps members and references; a reference keeps its own row, which outlives the vector, and its reach: the largest
angle to a member. A vector within theta - reach of a reference is within theta of every member.

A vector goes to the first cluster, by its nearest reference, whose members are all within theta; a reference that covers it saves comparing
them. Two searches are cut short by rings and sectors:

* References are opened from the cell with the lowest bound on. A cluster with a reference that lies, or whose whole cell lies, over theta away
  is barred and its other references are left alone; a cluster is tried as soon as no unopened cell can hold a nearer reference.
* For the largest angle to a cluster's members, cells are opened from the highest bound on until none can hold a larger one.

References are placed by the first vector of the shard, members by the first reference of their cluster (``anchor="hybrid"``), or both by
the former (``"global"``). Angles between the references of a cluster are kept: a reference whose reach cannot grow by the triangle
inequality, or by its cell, is not compared with a newcomer. A promotion is often refused before the largest angle is known: a reference that
covers the newcomer (angle a < slack s) refuses it for every slack under s + a, as its cone then either holds the newcomer's or
overlaps it by more than the newcomer's own slack. None of this changes a cluster, a reach or a promotion.

Vectors with the same entries share a row, which is compared once for all of them and counted as often as they are; so do references of one row,
cluster and reach. A vector like one that came in the same slide is not searched for again as long as nothing came that could send it elsewhere: clusters
that turned the former away still do, and the one that took it still holds it. Its comparisons count as those of the last search for its row.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np

from anglestream import schema
from anglestream.functions import geometry as G
from anglestream.plans.rows import Rows

METHODS = ("exhaustive", "fixed_ref", "refreshed_ref", "optimal_ref", "multi_ref", "multi_ref_expire")
CHOICES = {"choice": ("first", "nearest", "largest"), "admit": ("nearest", "any_cover"), "fallback": ("all", "nearest_only"), "anchor": ("hybrid", "global"), "bounds": ("sound", "none", None)}
#: clusters of up to this many members are compared without their cells
SMALL = 8


class Anchor:
    """Base row and a second row that is not parallel to it; angles to the base, and of projections to the second's, come from two dots."""

    def __init__(self, rows: Rows, base: int):
        self.rows, self.base, self.second, self.between, self.height = rows, rows.hold(base), None, 0.0, 1.0
        self.places = np.array([base])

    def polar(self, row: int) -> tuple[float, float]:
        """(alpha, gamma); gamma is 0 for a row parallel to the base."""
        both = self.rows.cosines(row, self.places)
        c = float(both[0])
        alpha = math.acos(c)
        s = math.sqrt(max(0.0, 1 - c * c))
        if s < 1e-9:
            return alpha, 0.0
        if self.second is None:
            self.second, self.between = self.rows.hold(row), c
            self.places = np.array([self.base, row])
            self.height = math.sqrt(1 - c * c)
            return alpha, 0.0
        return alpha, math.acos(max(-1.0, min(1.0, (float(both[1]) - self.between * c) / (s * self.height))))

    def close(self) -> None:
        self.rows.drop(self.base)
        if self.second is not None:
            self.rows.drop(self.second)


class Cells:
    """Rows by (ring, sector)."""

    def __init__(self):
        self.held: dict[tuple, list[int]] = {}
        self._keys: np.ndarray | None = None

    def put(self, cell: tuple, row: int) -> None:
        if cell not in self.held:
            self.held[cell] = []
            self._keys = None
        self.held[cell].append(row)

    def take(self, cell: tuple, row: int) -> None:
        own = self.held[cell]
        own.remove(row)
        if not own:
            del self.held[cell]
            self._keys = None

    def keys(self) -> np.ndarray:
        if self._keys is None:
            self._keys = np.array(list(self.held), np.int64).reshape(-1, 2)
        return self._keys


class References:
    """Table of references in columns; a number is a place, used again once the reference is let go."""

    COLUMNS = {"row": np.int64, "cluster": np.int64, "ring": np.int64, "sector": np.int64, "reach": float, "live": bool, "times": np.int64, "alive": np.int64}

    def __init__(self):
        for name, kind in self.COLUMNS.items():
            setattr(self, name, np.zeros(16, kind))
        self.vectors: dict[int, list] = {}  # in order of birth
        self.free: list[int] = []
        self.count, self.total = 0, 0
        self._all: np.ndarray | None = None

    def add(self, row: int, cluster: int, cell: tuple, reach: float, vector) -> int:
        k = self.free.pop() if self.free else self.count
        if k == self.count:
            self.count += 1
            if k >= len(self.row):
                for name in self.COLUMNS:
                    have = getattr(self, name)
                    setattr(self, name, np.concatenate([have, np.zeros_like(have)]))
        self.row[k], self.cluster[k], self.reach[k], self.live[k] = row, cluster, reach, True
        self.ring[k], self.sector[k] = cell
        self.times[k], self.alive[k] = 0, 0
        self.vectors[k] = []
        self._all = None
        self.again(k, vector)
        return k

    def again(self, k: int, vector) -> None:
        """One more reference that is alike in all."""
        self.vectors[k].append(vector)
        self.times[k] += 1
        self.alive[k] += 1
        self.live[k] = True
        self.total += 1

    def less(self, k: int, vector) -> None:
        self.vectors[k].remove(vector)
        self.times[k] -= 1
        self.total -= 1

    def expire(self, k: int) -> None:
        self.alive[k] -= 1
        self.live[k] = self.alive[k] > 0

    def drop(self, k: int) -> None:
        self.total -= len(self.vectors.pop(k))
        self.free.append(k)
        self._all = None

    @property
    def vector(self) -> dict:
        """The first vector of each."""
        return {k: vs[0] for k, vs in self.vectors.items()}

    def different(self) -> np.ndarray:
        if self._all is None:
            self._all = np.fromiter(self.vectors, np.int64, len(self.vectors))
        return self._all

    def numbers(self) -> np.ndarray:
        """One for each reference: those alike have the same."""
        return np.repeat(self.different(), self.times[self.different()])

    def __len__(self) -> int:
        return self.total


@dataclass
class Cluster:
    members: dict = field(default_factory=dict)  # vector -> row
    times: dict = field(default_factory=dict)  # row -> members that have it
    cell_of: dict = field(default_factory=dict)  # row -> cell
    cells: Cells = field(default_factory=Cells)
    refs: list = field(default_factory=list)  # numbers of references
    between: np.ndarray = field(default_factory=lambda: np.zeros((0, 0)))  # angles between them
    anchor: Anchor | None = None
    version: int = 0  # goes on with every change of its rows, references and reaches
    flat: np.ndarray | None = None

    def rows(self) -> np.ndarray:
        if self.flat is None:
            self.flat = np.fromiter(self.times, np.int64, len(self.times))
        return self.flat


@dataclass
class Memory:
    """What the last search for a row found; turn: of the state then, version: of the cluster if its admission changed nothing that counts for a like vector;
    again: the reference that one more became alike to."""

    turn: int
    number: int
    angle: float
    polar: tuple
    known: dict
    version: int | None = None
    again: int | None = None
    via: str = ""
    spent: dict = field(default_factory=dict)


@dataclass
class State:
    """One shard.

    admit: the nearest reference decides (nearest), or any that covers the vector (any_cover: the one with most slack left). choice: which fitting
    cluster the exhaustive method takes. fallback: all clusters by their nearest reference, or only the nearest one's. refresh: reaches shrink
    at slides. keep_empty: references outlive the last member. bounds None: sound for the methods with several references, none for the others.
    early: comparing a cluster's members stops at the first that is too far away; None: as the methods are described, so for those with several
    references only. It changes how many comparisons are counted, not a cluster."""

    theta: float
    method: str = "multi_ref"
    tau: tuple = (50, 50)
    span: float = math.pi / 2
    bounds: str | None = None
    admit: str = "nearest"
    choice: str = "first"
    fallback: str = "all"
    anchor: str = "hybrid"
    refresh: bool = False
    keep_empty: bool = False
    early: bool | None = None
    rows: Rows = field(default_factory=Rows)
    clusters: dict = field(default_factory=dict)
    of: dict = field(default_factory=dict)  # vector -> cluster
    refs: References = field(default_factory=References)
    ref_of: dict = field(default_factory=dict)  # vector -> number of its live reference
    counters: dict = field(default_factory=lambda: dict.fromkeys(schema.COUNTERS, 0))
    base: Anchor | None = None
    opened: int = 0
    changed: set = field(default_factory=set)
    kept: dict = field(default_factory=dict)
    memory: dict = field(default_factory=dict)  # row -> what is known of it in this slide
    turn: int = 0  # goes on with every new reference that is not alike to another, and with removals

    def __post_init__(self):
        if self.method not in METHODS:
            raise ValueError(f"method is one of {METHODS}")
        for option, values in CHOICES.items():
            if getattr(self, option) not in values:
                raise ValueError(f"{option} is one of {values}")
        if self.method == "exhaustive":
            self.bounds = "none"
        elif self.bounds is None:
            self.bounds = "sound" if self.method.startswith("multi_ref") else "none"
        if self.early is None:
            self.early = self.method.startswith("multi_ref")

    # ---- cells
    def _cell(self, alpha: float, gamma: float) -> tuple[int, int]:
        return min(int(alpha / (self.span / self.tau[0])), self.tau[0] - 1), min(int(gamma / (math.pi / self.tau[1])), self.tau[1] - 1)

    def _polar(self, row: int) -> tuple[float, float]:
        if self.bounds == "none":
            return 0.0, 0.0
        if self.base is None:
            self.base = Anchor(self.rows, row)
        self.counters["anchor_comparisons"] += 2
        return self.base.polar(row)

    def _own_polar(self, row: int, cluster: Cluster, polar) -> tuple[float, float]:
        """Place of a row by its cluster's anchor."""
        if self.bounds == "none" or self.anchor == "global":
            return polar
        if cluster.anchor is None:
            cluster.anchor = Anchor(self.rows, row)
        self.counters["anchor_comparisons"] += 2
        return cluster.anchor.polar(row)

    # ---- expiry
    def remove(self, vector) -> None:
        """Takes a vector out of its cluster: no angle is computed, and no other member is looked at."""
        number = self.of.pop(vector, None)
        if number is None:
            return
        cluster = self.clusters[number]
        row = cluster.members.pop(vector)
        cluster.times[row] -= 1
        if not cluster.times[row]:
            del cluster.times[row]
            cluster.cells.take(cluster.cell_of.pop(row), row)
            cluster.flat = None
        cluster.version += 1
        self.turn += 1
        self.memory.clear()
        self.changed.add(number)
        ref = self.ref_of.pop(vector, None)
        if ref is not None:
            if self.method != "multi_ref_expire":
                self.refs.expire(ref)
            elif self.refs.times[ref] > 1:
                self.refs.less(ref, vector)
                self.refs.expire(ref)
            else:
                self._forget(ref)
                if not cluster.refs and cluster.members:
                    self._succeed(number)
        self.rows.drop(row)
        if not cluster.members:
            if self.keep_empty and cluster.refs:
                self.refs.reach[cluster.refs] = 0.0
            else:
                self._close(number)

    def _succeed(self, number: int) -> None:
        """The oldest member becomes the reference of a cluster that has none left, which would be out of reach otherwise."""
        cluster = self.clusters[number]
        vector, row = next(iter(cluster.members.items()))
        rows = cluster.rows()
        self.counters["member_comparisons"] += len(cluster.members) - 1
        self._refer(vector, row, number, float(self.rows.angles(row, rows).max()) + G.EPS, self._polar(row))

    def _close(self, number: int) -> None:
        cluster = self.clusters.pop(number)
        for r in list(cluster.refs):
            self._forget(r, cluster)
        if cluster.anchor is not None:
            cluster.anchor.close()
        self.changed.discard(number)

    def _refer(self, vector, row: int, number: int, reach: float, polar, to=()) -> None:
        """A new reference; to: its angles to those that the cluster has."""
        cluster = self.clusters[number]
        cluster.version += 1
        for ref in cluster.refs:
            if self.refs.row[ref] == row and self.refs.reach[ref] == reach:
                self.refs.again(ref, vector)
                self.ref_of[vector] = ref
                return
        self.turn += 1
        ref = self.refs.add(self.rows.hold(row), number, self._cell(*polar), reach, vector)
        self.ref_of[vector] = ref
        n = len(cluster.refs)
        if n >= len(cluster.between):
            wider = np.zeros((2 * n + 2, 2 * n + 2))
            wider[:n, :n] = cluster.between[:n, :n]
            cluster.between = wider
        cluster.between[n, :n] = cluster.between[:n, n] = to
        cluster.between[n, n] = 0.0
        cluster.refs.append(ref)

    def _forget(self, ref: int, cluster: Cluster | None = None) -> None:
        cluster = cluster or self.clusters[int(self.refs.cluster[ref])]
        at = cluster.refs.index(ref)
        cluster.refs.pop(at)
        cluster.between = np.delete(np.delete(cluster.between, at, 0), at, 1)
        for vector in self.refs.vectors[ref]:
            if self.ref_of.get(vector) == ref:
                del self.ref_of[vector]
        self.turn += 1
        self.rows.drop(int(self.refs.row[ref]))
        self.refs.drop(ref)

    # ---- searches
    def _max_angle(self, row: int, number: int, polar=None, stop: float = math.inf, refused=None) -> float:
        """Largest angle to the members; infinity once over ``stop``; -1 once ``refused(largest so far)``."""
        cluster = self.clusters[number]
        if not cluster.members:
            return 0.0
        if self.bounds == "none" or len(cluster.times) <= SMALL:
            rows = cluster.rows()
            most = 0.0
            for lo in range(0, len(rows), 64):
                angles = self.rows.angles(row, rows[lo : lo + 64])
                over = np.flatnonzero(angles > stop)
                if len(over):
                    self.counters["member_comparisons"] += self._members_of(cluster, rows[: lo + int(over[0])]) + 1 if self.early else len(cluster.members)
                    return math.inf
                most = max(most, float(angles.max()))
            self.counters["member_comparisons"] += len(cluster.members)
            return most
        own = self._own_polar(row, cluster, polar)
        keys = cluster.cells.keys()
        high = G.np_upper(own[0], own[1], keys[:, 0], keys[:, 1], *self.tau, self.span)
        order = np.argsort(-high, kind="stable")
        most, k, want = 0.0, 0, 4
        while k < len(order) and high[order[k]] > most:
            rows: list[int] = []
            begin = k
            while k < len(order) and (not rows or (len(rows) < want and high[order[k]] > most)):
                rows += cluster.cells.held[tuple(keys[order[k]].tolist())]
                k += 1
            want = min(64, 2 * want)
            self.counters["cells_visited"] += k - begin
            angles = self.rows.angles(row, rows)
            over = np.flatnonzero(angles > stop)
            self.counters["member_comparisons"] += self._members_of(cluster, rows[: int(over[0])]) + 1 if len(over) else self._members_of(cluster, rows)
            if len(over):
                self.counters["cells_skipped"] += len(order) - k
                return math.inf
            most = max(most, float(angles.max()))
            if refused is not None and refused(most):
                self.counters["cells_skipped"] += len(order) - k
                return -1.0
        self.counters["cells_skipped"] += len(order) - k
        return most

    @staticmethod
    def _members_of(cluster: Cluster, rows) -> int:
        return sum(cluster.times[r] for r in (rows.tolist() if isinstance(rows, np.ndarray) else rows))

    # ---- insertion
    def insert(self, vector, names, values) -> tuple[int, str, float]:
        """(cluster, via, angle to what admitted it)."""
        row = self.rows.share(names, values)
        return self._first_fit(vector, row) if self.method == "exhaustive" else self._by_references(vector, row)

    def _fits(self, row: int) -> list[tuple]:
        """(cluster, largest angle) of clusters that may take a row, up to the first if that is the choice. A cluster that turned a like vector away in this slide
        does so again; of those that did not, only what changed is looked at."""
        first = self.choice == "first"
        if self.early:  # how far a comparison goes depends on the order of members: all is done again
            fits = []
            for number in self.clusters:
                most = self._max_angle(row, number, stop=self.theta)
                if most <= self.theta:
                    fits.append((number, most))
                    if first:
                        break
            return fits
        seen, known = self.memory.get(row, (0, {}))  # clusters from ``seen`` on are not tried yet
        before = self.counters["member_comparisons"]
        for number, (most, version) in list(known.items()):
            now = self.clusters[number].version
            if now != version:
                most = self._max_angle(row, number, stop=self.theta)
                if most <= self.theta:
                    known[number] = (most, now)
                else:
                    del known[number]
        if not (first and known):
            numbers = [k for k in range(seen, self.opened) if k in self.clusters] if seen else list(self.clusters)
            seen = self.opened
            for number, most in zip(numbers, self._largest(row, numbers), strict=True):
                if most <= self.theta:
                    known[number] = (most, self.clusters[number].version)
                    if first:
                        seen = number + 1
                        break
        self.memory[row] = (seen, known)
        fits = [(number, most) for number, (most, _) in known.items()]
        compared = len(self.of)
        if first and fits:
            compared = 0
            for number, cluster in self.clusters.items():
                compared += len(cluster.members)
                if number == fits[0][0]:
                    break
        self.counters["member_comparisons"] = before + compared
        return fits

    def _largest(self, row: int, numbers: list[int]) -> list[float]:
        """Largest angle to the members of each cluster."""
        if not numbers:
            return []
        parts = [self.clusters[k].rows() for k in numbers]
        ends = np.cumsum([len(p) for p in parts])
        cosines = self.rows.cosines(row, np.concatenate(parts))
        return np.arccos(np.minimum.reduceat(cosines, np.concatenate([[0], ends[:-1]]))).tolist()

    def _first_fit(self, vector, row: int) -> tuple[int, str, float]:
        fits = self._fits(row)
        if not fits:
            return self._open(vector, row, (0.0, 0.0))
        if self.choice == "largest":
            number, most = max(fits, key=lambda f: (len(self.clusters[f[0]].members), -f[0]))
        else:
            number, most = min(fits, key=lambda f: (f[1], f[0])) if self.choice == "nearest" else fits[0]
        self._join(vector, row, number, (0.0, 0.0))
        return number, "fallback", most

    def _by_references(self, vector, row: int) -> tuple[int, str, float]:
        known = self.memory.get(row)
        if known is not None and known.turn == self.turn:
            return self._like_the_last(vector, row, known)
        before, turn = dict(self.counters), self.turn
        polar = self._polar(row)
        search = Search(self, row, polar)
        while True:
            found = search.settle()
            if found is not None or not search.more():
                break
        if found is None:
            return self._open(vector, row, polar)
        number, via, angle, reach = found
        self.counters["hits" if via == "reference" else "fallbacks"] += 1
        self._admit(vector, row, number, polar, search.known, reach)
        if self.admit == "nearest" and self.fallback == "all" and not self.keep_empty:
            spent = {k: self.counters[k] - before[k] for k in before if k not in ("hits", "fallbacks", "new_clusters")}
            self.memory[row] = Memory(turn, number, angle, polar, search.known, spent=spent)
        return number, via, angle

    def _like_the_last(self, vector, row: int, known: Memory) -> tuple[int, str, float]:
        """Into the cluster of the last vector of this row: no reference came since. Its references and members are looked at again if they changed."""
        cluster, refs = self.clusters[known.number], self.refs
        before, after = dict(self.counters), {k: self.counters[k] + n for k, n in known.spent.items()}
        if known.version == cluster.version:
            self._join(vector, row, known.number, known.polar)
            if known.again is not None:
                refs.again(known.again, vector)
                self.ref_of[vector] = known.again
                cluster.version += 1
                known.version = cluster.version
        else:
            version, reach, turn, total = cluster.version, None, self.turn, refs.total
            own = np.array(cluster.refs, np.int64)
            to = np.array([known.known.get(i, math.inf) for i in cluster.refs])
            known.via = "reference" if ((refs.reach[own] <= self.theta) & (to <= self.theta - refs.reach[own] - G.EPS)).any() else "fallback"
            if known.via == "fallback":
                reach = self._max_angle(row, known.number, known.polar)
            self._admit(vector, row, known.number, known.polar, known.known, reach)
            # a reference of the row itself does not count when a like vector is weighed, so the next one will be promoted as well
            again = self.turn == turn and refs.total == total + 1 and cluster.version == version + 1
            known.version = cluster.version if again or cluster.version == version else None
            known.again = self.ref_of[vector] if again else None
        self.counters.update(before | after)
        self.counters["hits" if known.via == "reference" else "fallbacks"] += 1
        return known.number, known.via, known.angle

    def _join(self, vector, row: int, number: int, polar) -> None:
        cluster = self.clusters[number]
        cluster.members[vector] = row
        if row in cluster.times:
            cluster.times[row] += 1
            if self.method != "exhaustive" and self.bounds != "none" and self.anchor != "global":
                self.counters["anchor_comparisons"] += 2
        else:
            cell = self._cell(*self._own_polar(row, cluster, polar)) if self.method != "exhaustive" else (0, 0)
            cluster.times[row] = 1
            cluster.cell_of[row] = cell
            cluster.cells.put(cell, row)
            cluster.version += 1
            cluster.flat = None
        self.of[vector] = number
        self.changed.add(number)

    def _open(self, vector, row: int, polar) -> tuple[int, str, float]:
        number, self.opened = self.opened, self.opened + 1
        self.clusters[number] = Cluster()
        self._join(vector, row, number, polar)
        self.counters["new_clusters"] += 1
        if self.method != "exhaustive":
            self._refer(vector, row, number, 0.0, polar)
        return number, "new", 0.0

    def _admit(self, vector, row: int, number: int, polar, known: dict, reach: float | None) -> None:
        """Grows the reaches of the cluster's references and promotes the vector if that is worth it."""
        cluster, refs = self.clusters[number], self.refs
        own = np.array(cluster.refs, np.int64)
        to = np.array([known.get(i, math.nan) for i in cluster.refs])
        promoted = False
        if self.method.startswith("multi_ref"):
            floor = 0.0 if reach is None else reach

            def refused(most: float) -> bool:
                has = np.flatnonzero(~np.isnan(to))
                s = self.theta - np.maximum(refs.reach[own[has]], to[has] + G.EPS)
                slack = self.theta - most
                return slack < 0 or bool(((to[has] < s - 1e-9) & (slack < s + to[has] - 1e-9)).any())

            live = refs.live[own] & ~np.isnan(to)
            floor = max(floor, float(to[live].max())) if live.any() else floor
            if refused(floor):
                self._compare(row, polar, cluster, own, to, only_growing=True)
            else:
                self._compare(row, polar, cluster, own, to)
                floor = max(floor, float(to[refs.live[own]].max(initial=0.0)))
                if reach is None and not refused(floor):
                    reach = self._max_angle(row, number, polar, refused=lambda most: refused(max(floor, most)))
                if reach is not None and reach >= 0:
                    promoted = worth(self.theta - reach, list(zip(to.tolist(), (self.theta - np.maximum(refs.reach[own], to + G.EPS)).tolist(), refs.times[own].tolist(), strict=True)))
        else:
            self._compare(row, polar, cluster, own, to)
        self._join(vector, row, number, polar)
        reaches = np.fmax(refs.reach[own], to + G.EPS)
        if (reaches != refs.reach[own]).any():
            refs.reach[own] = reaches
            cluster.version += 1
        if promoted:
            self._refer(vector, row, number, reach + G.EPS, polar, to)

    def _compare(self, row: int, polar, cluster: Cluster, own: np.ndarray, to: np.ndarray, only_growing: bool = False) -> None:
        """Fills in the angles to a cluster's references that are not known; only_growing: where the reach might grow."""
        lacking = np.flatnonzero(np.isnan(to))
        if not len(lacking):
            return
        if only_growing:
            has = np.flatnonzero(~np.isnan(to))
            high = (to[has][:, None] + cluster.between[np.ix_(has, lacking)]).min(0) if len(has) else np.full(len(lacking), math.pi)
            if self.bounds != "none":
                high = np.minimum(high, G.np_upper(polar[0], polar[1], self.refs.ring[own[lacking]], self.refs.sector[own[lacking]], *self.tau, self.span))
            lacking = lacking[high + G.ROUNDING > self.refs.reach[own[lacking]]]
        self.counters["ref_comparisons"] += int(self.refs.times[own[lacking]].sum())
        to[lacking] = self.rows.angles(row, self.refs.row[own[lacking]])

    # ---- slides
    def _rechoose(self) -> None:
        """One reference per cluster again, of least mean angle (refreshed_ref) or least largest angle (optimal_ref); unchanged clusters keep theirs."""
        for number in sorted(self.changed & self.clusters.keys()):
            cluster = self.clusters[number]
            if not cluster.members:
                continue
            first: dict = {}  # row -> its first member
            for v, r in cluster.members.items():
                first.setdefault(r, v)
            rows, n = np.fromiter(first, np.int64, len(first)), len(cluster.members)
            table = np.array([self.rows.angles(r, rows) for r in rows.tolist()])
            self.counters["member_comparisons"] += n * (n - 1) // 2
            times = np.array([cluster.times[r] for r in first])
            best = int(np.argmin((table @ times / n if self.method == "refreshed_ref" else table.max(1)).round(9)))
            for r in list(cluster.refs):
                self._forget(r)
            self._refer(list(first.values())[best], int(rows[best]), number, float(table[best].max()) + G.EPS, self._polar(int(rows[best])))

    def _shrink(self) -> None:
        """Reaches over the members that are left, for clusters that changed."""
        for number in sorted(self.changed & self.clusters.keys()):
            for i in self.clusters[number].refs:
                row = int(self.refs.row[i])
                self.refs.reach[i] = min(self.refs.reach[i], self._max_angle(row, number, self._polar(row)) + G.EPS)

    def slide(self, window: dict) -> list[tuple]:
        """window: vector -> (order, names, values). Removes what is gone or changed, inserts in order; rows (vector, cluster, via, angle)."""
        for v in list(self.of):
            if v not in window or self.kept.get(v) != (window[v][1], window[v][2]):
                self.remove(v)
        self.kept = {v: (x[1], x[2]) for v, x in window.items()}
        if self.method in ("refreshed_ref", "optimal_ref"):
            self._rechoose()
        elif self.refresh:
            self._shrink()
        self.changed = set()
        self.memory.clear()
        out = {}
        for v in sorted(window, key=lambda v: (window[v][0], v)):
            if v not in self.of:
                out[v] = self.insert(v, window[v][1], window[v][2])
        self.counters["refs"] = len(self.refs)
        return [(v, self.of[v], *(out[v][1:] if v in out else ("kept", 0.0))) for v in window]


class Search:
    """The clusters that may take a vector, nearest reference first, found while as few references as possible are compared."""

    def __init__(self, state: State, row: int, polar):
        self.state, self.row, self.polar, self.known = state, row, polar, {}
        refs = state.refs
        numbers = refs.different()
        #: a reference may be that far away without ruling its cluster out
        self.limit = state.theta + np.where(refs.live[: refs.count], 0.0, refs.reach[: refs.count])
        self.barred = np.zeros(state.opened + 1, bool)
        self.open: dict[int, float] = {}  # clusters that were not tried yet, with the (rounded) angle of the nearest reference
        self.covering: dict[int, float] = {}
        self.tried: set[int] = set()
        self.want, self.focus = 8, None
        if state.bounds == "none":
            self.low = np.zeros(refs.count)
            self.left = numbers
        else:
            self.low = G.np_lower(polar[0], polar[1], refs.ring[: refs.count], refs.sector[: refs.count], *state.tau, state.span)
            far = numbers[self.low[numbers] > self.limit[numbers]]
            self.barred[refs.cluster[far]] = True
            self.left = numbers[np.argsort(self.low[numbers], kind="stable")]
            self._drop_barred()

    def _drop_barred(self) -> None:
        before = len(self.left)
        self.left = self.left[~self.barred[self.state.refs.cluster[self.left]]]
        self.state.counters["cells_skipped"] += before - len(self.left)

    def more(self) -> bool:
        """Compares some more references; False if none is left."""
        if not len(self.left):
            return False
        state, refs = self.state, self.state.refs
        if state.bounds == "none":
            batch, self.left = self.left, self.left[:0]
        else:
            at = np.arange(min(self.want, len(self.left))) if self.focus is None else self.focus.nonzero()[0][: self.want]
            batch = self.left[at]
            low = self.low[batch]
            if low[-1] > low[0] + 0.05:
                at = at[low <= low[0] + 0.05]
                batch = self.left[at]
            state.counters["cells_visited"] += len(set((refs.ring[batch] * state.tau[1] + refs.sector[batch]).tolist()))
            rest = np.ones(len(self.left), bool)
            rest[at] = False
            self.left = self.left[rest]
            self.want = min(64, 2 * self.want)
        state.counters["ref_comparisons"] += int(refs.times[batch].sum())
        angles = state.rows.angles(self.row, refs.row[batch])
        for i, c, a, reach in zip(batch.tolist(), refs.cluster[batch].tolist(), angles.tolist(), refs.reach[batch].tolist(), strict=True):
            self.known[i] = a
            a9 = round(a, 9)
            if c not in self.tried and a9 < self.open.get(c, math.inf):
                self.open[c] = a9
            if reach <= state.theta and a <= state.theta - reach - G.EPS:
                self.covering[c] = min(self.covering.get(c, math.inf), a - state.theta + reach)
        over = angles > self.limit[batch]
        if over.any():
            self.barred[refs.cluster[batch[over]]] = True
            self._drop_barred()
        return True

    def settle(self):
        """(cluster, via, angle, largest angle or None) if what is known decides; else which unopened references matter is noted."""
        state, refs = self.state, self.state.refs
        self.focus = None
        if state.admit == "any_cover":
            if len(self.left) and self.low[self.left[0]] <= state.theta:
                return None
            if self.covering:
                c = min(self.covering, key=lambda c: (round(self.covering[c], 9), c))
                return c, "reference", self.open.get(c, 0.0), None
        while self.open:
            c = min(self.open, key=lambda c: (self.open[c], c))
            if state.fallback == "nearest_only" and self.tried and c not in self.covering:
                del self.open[c]
                continue
            nearest = self.open[c]
            if len(self.left):
                other = refs.cluster[self.left] != c
                first = int(other.argmax())
                if other[first] and self.low[self.left[first]] <= nearest + 1e-8:
                    self.focus = other  # another cluster may be nearer
                    return None
                if c not in self.covering and not self.barred[c]:
                    may_cover = ~other & (self.low[self.left] <= state.theta - refs.reach[self.left])
                    if may_cover.any():
                        self.focus = may_cover
                        return None
            del self.open[c]
            self.tried.add(c)
            if c in self.covering:
                return c, "reference", nearest, None
            if self.barred[c] or not state.clusters[c].members:
                continue
            most = state._max_angle(self.row, c, self.polar, state.theta)
            if most <= state.theta:
                return c, "fallback", nearest, most
        return None


def worth(slack: float, to: list[tuple[float, float, int]]) -> bool:
    """Whether a newcomer of this slack becomes a reference; to: (angle, slack, how many are alike) of its cluster's references."""
    total = 0.0
    for a, s, times in to:
        if s < 0:
            continue
        if a <= s - slack:
            return False
        if slack - s < a < s + slack:
            total += times * (s + slack - a)
    return slack >= 0 and total <= slack
