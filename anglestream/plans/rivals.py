"""The compared methods as states of a shard, window by window: angular grid, micro-clusters, linked subclusters, hierarchical spherical means.

Each keeps its own structure over the slides and proposes groups. Under ``definition="pairwise"`` a group is split by first fit, so that
all pairs of a cluster are within theta; under "original" groups stay as the method's own rule gives them. A cluster is named by its
smallest vector's order and id. All take ``slide(window)`` as the engine's kernel does, and count the angles they compute.
"""

from __future__ import annotations

import math
import zlib

import numpy as np

from anglestream import schema
from anglestream.functions import geometry as G
from anglestream.plans.kernel import State
from anglestream.plans.rows import Rows

METHODS = ("angular_grid", "micro_cluster", "linked_subclusters", "hierarchical_spherical")


def find(root: dict, x):
    while root[x] != x:
        root[x] = root[root[x]]
        x = root[x]
    return x


def draw(vector) -> int:
    """Order of sampling: a hash of the id."""
    return zlib.crc32(str(vector).encode())


#: vectors that are held against each other at once, values of a dense step
FIT, FIT_VALUES = 256, 1 << 22


def first_fit(size: np.ndarray, column: np.ndarray, x: np.ndarray, width: int, theta: float) -> np.ndarray:
    """Number of the cluster of each vector by first fit in the order given: the first cluster all of whose members are within theta. Vectors are
    given as one after the other's entries: how many each has, their columns (under width) and values.

    Cluster by cluster: its members are those that first fit takes from all that earlier clusters left, so what is over theta away from a member is
    a candidate no more, and only candidates are held against newcomers."""
    n = len(size)
    ends = np.cumsum(size)
    starts = ends - size
    norm2 = np.bincount(np.repeat(np.arange(n), size), x * x, n)
    dense = None
    if n * width <= FIT_VALUES * 16:
        dense = np.zeros((n, width))
        dense[np.repeat(np.arange(n), size), column] = x

    def places(some: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        cuts = np.cumsum(size[some]) - size[some]
        return (starts[some] - cuts).repeat(size[some]) + np.arange(int(size[some].sum())), cuts

    def dots(some: np.ndarray, others: np.ndarray) -> np.ndarray:
        if dense is not None:
            return dense[some] @ dense[others].T
        at, _ = places(others)
        used, place = np.unique(column[at], return_inverse=True)
        wide = np.zeros((len(used) + 1, len(others)))
        wide[place, np.repeat(np.arange(len(others)), size[others])] = x[at]
        out = np.zeros((len(some), len(others)))
        step = max(1, int(FIT_VALUES // max(1, len(others) * int(size[some].max(initial=1)))))
        for k in range(0, len(some), step):
            at, cuts = places(some[k : k + step])
            have = np.minimum(np.searchsorted(used, column[at]), len(used) - 1)
            have = np.where(used[have] == column[at], have, len(used))
            out[k : k + step] = np.add.reduceat(wide[have] * x[at, None], cuts)
        return out

    least = math.cos(theta)

    def within(some: np.ndarray, others: np.ndarray) -> np.ndarray:
        dot, n2 = dots(some, others), norm2[some, None] * norm2[None, others]
        cosine = dot / np.sqrt(n2)
        near = cosine > least
        # what the rounding could change goes by the angle, as elsewhere
        close = np.nonzero(np.abs(cosine - least) <= 1e-9)
        if len(close[0]):
            exact = np.where(dot[close] * dot[close] == n2[close], np.sign(dot[close]), cosine[close])
            near[close] = np.arccos(np.clip(exact, -1, 1)) <= theta
        return near

    number, left, cluster = np.full(n, -1, np.int64), np.arange(n), 0
    while len(left):
        rest, block = left, 1
        while len(rest):
            some, rest = rest[:block], rest[block:]
            if len(some) > 1:
                near, ok, taken = within(some, some), np.ones(len(some), bool), []
                for k in range(len(some)):
                    if ok[k]:
                        taken.append(k)
                        ok &= near[k]
                some = some[taken]
            number[some] = cluster
            step = max(1, FIT_VALUES // len(some))
            rest = np.concatenate([r[within(r, some).all(1)] for r in (rest[k : k + step] for k in range(0, len(rest), step))]) if len(rest) else rest
            block = min(FIT, 8 * block)
        left, cluster = left[number[left] < 0], cluster + 1
    return number


class Rival:
    """Shared: which vectors are live, first fit inside proposed groups, counters."""

    def __init__(self, theta: float, definition: str = "pairwise", metric: str = "angle"):
        if definition not in ("pairwise", "original") or metric not in ("angle", "euclidean"):
            raise ValueError("definition is pairwise or original, metric is angle or euclidean")
        self.theta, self.definition, self.metric = theta, definition, metric
        self.rows = Rows()
        self.row: dict = {}
        self.order: dict = {}
        self.kept: dict = {}
        self.counters = dict.fromkeys(schema.COUNTERS, 0)
        self.slides = 0

    def slide(self, window: dict) -> list[tuple]:
        for v in list(self.row):
            if v not in window or self.kept.get(v) != (window[v][1], window[v][2]):
                self.remove(v)
                self.rows.drop(self.row.pop(v))
        self.kept = {v: (x[1], x[2]) for v, x in window.items()}
        self.order = {v: (x[0], v) for v, x in window.items()}
        new = sorted((v for v in window if v not in self.row), key=self.order.get)
        for v in new:
            self.row[v] = self.rows.share(window[v][1], window[v][2])
            self.insert(v, self.row[v])
        self.slides += 1
        out = []
        for group in self.groups():
            group = sorted(group, key=self.order.get)
            for part in self.split(group) if self.definition == "pairwise" else [group]:
                least = min(part)
                out += [(v, least, "group", 0.0) for v in part]
        return out

    def split(self, group: list) -> list[list]:
        """First fit in order of arrival. Vectors alike share a row, go to the part of the first of them, and count as often as they are."""
        parts: list[list] = []
        rows: list[np.ndarray] = []
        used: list[int] = []
        sizes: list[int] = []
        at: dict[int, int] = {}
        if len(group) == 1:
            return [group]
        for v in group:
            row = self.row[v]
            k = at.get(row)
            if k is None:
                k = len(parts)
                if parts:
                    cosines = self.rows.cosines(row, np.concatenate([r[:n] for r, n in zip(rows, used, strict=True)]))
                    far = np.arccos(np.minimum.reduceat(cosines, np.cumsum([0, *used[:-1]])))
                    fits = np.flatnonzero(far <= self.theta)
                    k = int(fits[0]) if len(fits) else k
                if k == len(parts):
                    parts.append([])
                    sizes.append(0)
                    rows.append(np.zeros(4, np.int64))
                    used.append(0)
                if used[k] == len(rows[k]):
                    rows[k] = np.concatenate([rows[k], np.zeros_like(rows[k])])
                rows[k][used[k]] = row
                used[k] += 1
                at[row] = k
            self.counters["member_comparisons"] += sum(sizes[: k + 1])
            parts[k].append(v)
            sizes[k] += 1
        return parts

    def insert(self, vector, row: int) -> None: ...

    def remove(self, vector) -> None: ...

    def groups(self) -> list[list]:
        raise NotImplementedError


class AngularGrid(Rival):
    """Cells by quantised angles to pivots (euclidean: by axis values); densities decay with the slides since a vector came.

    A cell is dense from ``dense`` times the mean density of the cells on, and sparse under ``sparse`` times it. Neighbouring dense cells form
    a group; a cell in between joins the densest dense neighbour; sparse cells are pruned, their vectors are groups of one cell."""

    def __init__(self, theta: float, definition: str = "pairwise", metric: str = "angle", pivots: int = 4, dense: float = 3.0, sparse: float = 0.5, decay: float = 0.998):
        super().__init__(theta, definition, metric)
        self.n, self.dense, self.sparse, self.decay = pivots, dense, sparse, decay
        self.pivots: list[int] = []
        self.cell: dict = {}
        self.cell_of: dict = {}  # row -> cell, of rows that some vector has
        self.born: dict = {}

    def slide(self, window: dict) -> list[tuple]:
        if not self.pivots and self.metric == "angle":
            for v in sorted(window, key=lambda v: (draw(v), str(v)))[: self.n]:
                self.pivots.append(self.rows.add(window[v][1], window[v][2]))
        return super().slide(window)

    def insert(self, vector, row: int) -> None:
        if self.metric == "angle":
            self.counters["ref_comparisons"] += len(self.pivots)
        if row in self.cell_of and self.rows.held[row] > 1:
            self.cell[vector] = self.cell_of[row]
        elif self.metric == "angle":
            # the rounding keeps equal angles in one cell
            self.cell[vector] = tuple(np.floor(np.round(self.rows.angles(row, self.pivots), 9) / self.theta).astype(int).tolist())
        else:
            cols, x = self.rows.sparse(row)
            self.cell[vector] = tuple(sorted((self.rows.names[c], int(k)) for c, k in zip(cols.tolist(), np.floor(x).tolist(), strict=True) if k))
        self.cell_of[row] = self.cell[vector]
        self.born[vector] = self.slides

    def remove(self, vector) -> None:
        del self.cell[vector], self.born[vector]

    def neighbours(self, cell: tuple) -> list[tuple]:
        if self.metric == "angle":
            return [(*cell[:i], cell[i] + s, *cell[i + 1 :]) for i in range(len(cell)) for s in (-1, 1)]
        steps = []
        for i, (name, k) in enumerate(cell):
            for s in (-1, 1):
                steps.append((*cell[:i], *(((name, k + s),) if k + s else ()), *cell[i + 1 :]))
        return [tuple(sorted(x)) for x in steps]

    def groups(self) -> list[list]:
        held: dict[tuple, list] = {}
        for v, c in self.cell.items():
            held.setdefault(c, []).append(v)
        density = {c: sum(self.decay ** (self.slides - 1 - self.born[v]) for v in vs) for c, vs in held.items()}
        mean = sum(density.values()) / max(1, len(density))
        dense = {c for c in held if density[c] >= self.dense * mean}
        root = {c: c for c in held}
        for c in dense:
            for d in self.neighbours(c):
                if d in dense:
                    root[max(find(root, c), find(root, d))] = min(find(root, c), find(root, d))
        for c in held:
            if c not in dense and density[c] >= self.sparse * mean:
                near = [d for d in self.neighbours(c) if d in dense]
                if near:
                    root[c] = find(root, max(near, key=lambda d: (density[d], d)))
        out: dict[tuple, list] = {}
        for c, vs in held.items():
            out.setdefault(find(root, c), []).extend(vs)
        return list(out.values())


class MicroCluster(Rival):
    """Online: a vector goes to the nearest centre (mean direction of its members) whose safe region holds it. Offline, after each slide: centres
    of enough weight within theta are linked.

    The centre moves with its members; its reach grows by the move, so it stays an upper bound and the safe region stays safe. Under the
    original definition a vector is absorbed within theta of the centre; with euclidean distances, within the given radius."""

    links_all = False

    def __init__(self, theta: float, definition: str = "pairwise", metric: str = "angle", min_weight: float = 1.0, weight: float = 1.0, scale: float = 1.0, radius: float = 2.0):
        super().__init__(theta * scale, definition, metric)
        self.min_weight, self.weight, self.radius = min_weight, weight, radius
        self.centres = np.zeros((16, 64))
        self.size: dict[int, int] = {}
        self.reach: dict[int, float] = {}
        self.of: dict = {}
        self.next = 0
        self.free: list[int] = []

    def _vector(self, row: int) -> tuple[np.ndarray, np.ndarray]:
        """Columns and values as the metric sees them; columns let go are cleared before they are used again."""
        cols, x = self.rows.sparse(row)
        if len(cols) and cols.max() >= self.centres.shape[1]:
            wider = np.zeros((len(self.centres), 2 * int(cols.max())))
            wider[:, : self.centres.shape[1]] = self.centres
            self.centres = wider
        return cols, x / math.sqrt(self.rows.norm2[row]) if self.metric == "angle" else x

    def _away(self, cols: np.ndarray, x: np.ndarray, live: np.ndarray) -> np.ndarray:
        """Angle, or distance, to the centres."""
        c = self.centres[live]
        if self.metric == "angle":
            norms = np.sqrt((c * c).sum(1))
            return np.arccos(np.clip(c[:, cols] @ x / np.maximum(norms * math.sqrt(float(x @ x)), 1e-300), -1, 1))
        mean = c / np.array([self.size[k] for k in live.tolist()])[:, None]
        return np.sqrt(np.maximum(0, (mean * mean).sum(1) - 2 * mean[:, cols] @ x + float(x @ x)))

    def insert(self, vector, row: int) -> None:
        cols, x = self._vector(row)
        live = np.fromiter(self.size, np.int64, len(self.size))
        best = -1
        if len(live):
            away = self._away(cols, x, live)
            self.counters["ref_comparisons"] += len(live)
            k = int(np.argmin(np.round(away, 9)))
            if self.metric == "euclidean":
                room = self.radius
            else:
                room = self.theta - self.reach[int(live[k])] - G.EPS if self.definition == "pairwise" else self.theta
            if away[k] <= room:
                best = int(live[k])
                self.counters["hits"] += 1
        if best < 0:
            best = self.free.pop() if self.free else self.next
            self.next = max(self.next, best + 1)
            if best >= len(self.centres):
                self.centres = np.concatenate([self.centres, np.zeros_like(self.centres)])
            self.centres[best], self.size[best], self.reach[best] = 0, 0, 0.0
            self.counters["new_clusters"] += 1
        self._move(best, cols, x, 1)
        if self.size[best] > 1 and self.metric == "angle":
            self.reach[best] = max(self.reach[best], float(self._away(cols, x, np.array([best]))[0]) + G.EPS)
        self.of[vector] = best

    def _move(self, k: int, cols: np.ndarray, x: np.ndarray, sign: int) -> None:
        before = self.centres[k].copy()
        self.centres[k, cols] += sign * x
        self.size[k] += sign
        if self.size[k] and before.any():
            a, b = before, self.centres[k]
            turn = math.acos(max(-1.0, min(1.0, float(a @ b) / max(1e-300, math.sqrt(float(a @ a) * float(b @ b))))))
            self.reach[k] = min(math.pi, self.reach[k] + turn)

    def remove(self, vector) -> None:
        k = self.of.pop(vector)
        cols, x = self._vector(self.row[vector])
        self._move(k, cols, x, -1)
        if self.size[k] == 0:
            del self.size[k], self.reach[k]
            self.centres[k] = 0
            self.free.append(k)
        elif self.size[k] == 1:
            self.reach[k] = min(self.reach[k], 1e-7)

    def groups(self) -> list[list]:
        members: dict[int, list] = {}
        for v, k in self.of.items():
            members.setdefault(k, []).append(v)
        ids = np.array(sorted(members), np.int64)
        if not len(ids):
            return []
        heavy = ids if self.links_all else np.array([k for k in ids.tolist() if len(members[k]) * self.weight > self.min_weight], np.int64)
        root = {int(k): int(k) for k in ids}
        if len(heavy):
            c = self.centres[heavy]
            self.counters["ref_comparisons"] += len(heavy) * (len(heavy) - 1) // 2
            if self.metric == "angle":
                c = c / np.sqrt((c * c).sum(1))[:, None]
                near = c @ c.T >= math.cos(self.theta)
            else:
                c = c / np.array([self.size[k] for k in heavy.tolist()])[:, None]
                n2 = (c * c).sum(1)
                near = n2[:, None] + n2[None] - 2 * c @ c.T <= (2 * self.radius) ** 2
            for i, j in zip(*np.nonzero(np.triu(near, 1)), strict=True):
                a, b = find(root, int(heavy[i])), find(root, int(heavy[j]))
                root[max(a, b)] = min(a, b)
        out: dict[int, list] = {}
        for k, vs in members.items():
            out.setdefault(find(root, k), []).extend(vs)
        return list(out.values())


class LinkedSubclusters(MicroCluster):
    """Subclusters that absorb through their boundary angle; all centres within theta are linked, without weights."""

    links_all = True

    def __init__(self, theta: float, definition: str = "pairwise"):
        super().__init__(theta, definition)


def spherical_means(unit: np.ndarray, start: np.ndarray, iterations: int, times: np.ndarray | None = None) -> np.ndarray:
    """Number of the nearest mean direction of each unit row, from some rows as first centres; a row counts as often as ``times`` says."""
    weighed = unit if times is None else unit * times[:, None]
    centres = unit[start]
    near = np.zeros(len(unit), np.int64)
    for _ in range(iterations):
        near = np.argmax(np.round(unit @ centres.T, 9), axis=1)
        sums = np.zeros_like(centres)
        np.add.at(sums, near, weighed)
        norms = np.sqrt((sums * sums).sum(1))
        centres = np.where(norms[:, None] > 0, sums / np.maximum(norms, 1e-300)[:, None], centres)
    return near


def tree_groups(unit: np.ndarray, ids: list, theta: float, k: int, share: float, iterations: int, narrow, times: np.ndarray | None = None) -> list[np.ndarray]:
    """Groups of rows of a clustering tree.

    From the root down, spherical means cut a node into up to k. A node of a level is represented by a share of its members, and nodes whose
    representatives lie within theta of each other's mean direction are merged again, so that a cut through a dense place is undone. Nodes that
    ``narrow`` accepts are groups; others are cut further until one member, or parallel members, are left."""
    waiting, done = [np.arange(len(unit))], []
    rank = np.array([draw(v) for v in ids], np.int64)
    times = np.ones(len(unit)) if times is None else times
    while waiting:
        node = waiting.pop()
        if len(node) == 1 or narrow(node):
            done.append(node)
            continue
        start = node[np.argsort(rank[node], kind="stable")[: min(k, len(node))]]
        near = spherical_means(unit[node], np.searchsorted(node, start), iterations, times[node])
        parts = [node[near == c] for c in np.unique(near)]
        if len(parts) == 1:
            half = np.array_split(node, 2)
            waiting += [h for h in half if len(h)]
            continue
        picked = [p[np.argsort(rank[p], kind="stable")[: max(1, math.ceil(share * len(p)))]] for p in parts]
        means = np.array([times[p] @ unit[p] for p in picked])
        means /= np.maximum(np.sqrt((means * means).sum(1)), 1e-300)[:, None]
        merged: list[np.ndarray] = []
        used = np.zeros(len(parts), bool)
        for i in range(len(parts)):
            if used[i]:
                continue
            together = parts[i]
            for j in range(i + 1, len(parts)):
                if not used[j] and (unit[picked[j]] @ means[i] >= math.cos(theta)).all() and (unit[picked[i]] @ means[j] >= math.cos(theta)).all():
                    both = np.sort(np.concatenate([together, parts[j]]))
                    if narrow(both):
                        together, used[j] = both, True
            merged.append(together)
        waiting += merged
    return done


class HierarchicalSpherical(Rival):
    """A clustering tree by spherical means, k to a node, built anew at each slide. A node is a cluster if all its pairs are within theta (original:
    all its members are within theta of its mean direction)."""

    def __init__(self, theta: float, definition: str = "pairwise", k: int = 10, share: float = 0.2, iterations: int = 4):
        super().__init__(theta, definition)
        self.k, self.share, self.iterations = k, share, iterations
        self.times: dict = {}  # vector -> how many it stands for, if not for itself alone

    def groups(self) -> list[list]:
        ids = sorted(self.row, key=self.order.get)
        if not ids:
            return []
        unit = self.rows.units([self.row[v] for v in ids])
        least = math.cos(self.theta)
        times = np.array([self.times.get(v, 1) for v in ids], float)

        def narrow(node: np.ndarray) -> bool:
            u = unit[node]
            mean = times[node] @ u
            mean /= max(1e-300, math.sqrt(float(mean @ mean)))
            self.counters["member_comparisons"] += len(node)
            away = float((u @ mean).min())
            if self.definition == "original":
                return away >= least
            if away < least:  # no pair can make up for a member that far from the mean
                return False
            if away >= math.cos(self.theta / 2):
                return True
            self.counters["member_comparisons"] += len(node) * (len(node) - 1) // 2
            return all(float((u[lo : lo + 256] @ u.T).min()) >= least for lo in range(0, len(u), 256))

        return [[ids[i] for i in node.tolist()] for node in tree_groups(unit, ids, self.theta, self.k, self.share, self.iterations, narrow, times)]


def state(theta: float, method: str, **options):
    """The state of a method, of the engine's own or of a compared one."""
    own = {"angular_grid": AngularGrid, "micro_cluster": MicroCluster, "linked_subclusters": LinkedSubclusters, "hierarchical_spherical": HierarchicalSpherical}
    return own[method](theta, **options) if method in own else State(theta, method, **options)
