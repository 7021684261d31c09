"""Plain versions of the clustering methods for tests: dense vectors, every angle computed, no tables and no early stops."""

import math
import zlib

import numpy as np


def angle(a, b):
    names = set(a) | set(b)
    dot = sum(a.get(n, 0.0) * b.get(n, 0.0) for n in names)
    na, nb = sum(x * x for x in a.values()), sum(x * x for x in b.values())
    return 0.0 if dot * dot == na * nb and dot > 0 else math.acos(max(-1.0, min(1.0, dot / math.sqrt(na * nb))))


class Plain:
    """One list of clusters; a cluster is a dict with its members and references, in order of coming."""

    def __init__(self, theta, method):
        self.theta, self.method, self.clusters, self.number, self.held = theta, method, [], 0, {}

    def farthest(self, v, cluster):
        return max((angle(v, m) for m in cluster["members"].values()), default=0.0)

    def slide(self, window):
        for key in list(self.held):
            if key not in window or self.held[key] != window[key][1]:
                self.remove(key)
        for c in self.clusters:
            if self.method in ("refreshed_ref", "optimal_ref") and c.pop("changed", False):
                self.rechoose(c)
        for key in sorted(window, key=lambda k: (window[k][0], k)):
            if key not in self.held:
                self.insert(key, window[key][1])
        self.held = {k: x for k, (_, x) in window.items()}
        return {k: c["number"] for c in self.clusters for k in c["members"]}

    def rechoose(self, c):
        far = {k: [angle(v, w) for w in c["members"].values()] for k, v in c["members"].items()}
        score = (lambda a: round(float(np.mean(a)), 9)) if self.method == "refreshed_ref" else (lambda a: round(max(a), 9))
        best = min(far, key=lambda k: score(far[k]))
        c["refs"] = [{"v": c["members"][best], "reach": max(far[best]) + 1e-12, "of": best}]

    def remove(self, key):
        del self.held[key]
        c = next(c for c in self.clusters if key in c["members"])
        del c["members"][key]
        c["changed"] = True
        if not c["members"]:
            self.clusters.remove(c)
        elif self.method == "multi_ref_expire":
            c["refs"] = [r for r in c["refs"] if r["of"] != key]
            if not c["refs"]:
                first, v = next(iter(c["members"].items()))
                c["refs"] = [{"v": v, "reach": self.farthest(v, c) + 1e-12, "of": first}]

    def insert(self, key, v):
        self.held[key] = v
        if self.method == "exhaustive":
            order = self.clusters
        else:
            near = {c["number"]: min(round(angle(v, r["v"]), 9) for r in c["refs"]) for c in self.clusters}
            order = sorted(self.clusters, key=lambda c: (near[c["number"]], c["number"]))
        for c in order:
            reach = self.farthest(v, c)
            if reach <= self.theta or (self.method != "exhaustive" and any(angle(v, r["v"]) <= self.theta - r["reach"] - 1e-12 for r in c["refs"])):
                break
        else:
            self.clusters.append({"number": self.number, "members": {key: v}, "refs": [{"v": v, "reach": 0.0, "of": key}], "changed": True})
            self.number += 1
            return
        c["changed"] = True
        for r in c["refs"]:
            r["reach"] = max(r["reach"], angle(v, r["v"]) + 1e-12)
        if self.method.startswith("multi_ref"):
            slack, total, inside = self.theta - reach, 0.0, False
            for r in c["refs"]:
                s, a = self.theta - r["reach"], angle(v, r["v"])
                if s >= 0:
                    inside |= a <= s - slack
                    total += s + slack - a if slack - s < a < s + slack and a > s - slack else 0.0
            if slack >= 0 and not inside and total <= slack:
                c["refs"].append({"v": v, "reach": reach + 1e-12, "of": key})
        c["members"][key] = v


def first_fit(group, theta):
    parts = []
    for key, v in group:
        for part in parts:
            if all(angle(v, w) <= theta for _, w in part):
                part.append((key, v))
                break
        else:
            parts.append([(key, v)])
    return [[k for k, _ in p] for p in parts]


def linked(n, near):
    """Smallest member of the component of each of n things."""
    label = list(range(n))
    changed = True
    while changed:
        changed = False
        for i in range(n):
            for j in range(n):
                if near(i, j) and label[j] < label[i]:
                    label[i], changed = label[j], True
    return label


def grid(vectors, theta, definition, pivots=4, dense=3.0, sparse=0.5, weights=None):
    """vectors: id -> dict, in order. -> set of frozensets."""
    chosen = sorted(vectors, key=lambda k: (zlib.crc32(str(k).encode()), str(k)))[:pivots]
    cell = {k: tuple(int(round(angle(v, vectors[p]), 9) // theta) for p in chosen) for k, v in vectors.items()}
    cells = sorted(set(cell.values()))
    density = {c: sum((weights or {}).get(k, 1.0) for k in cell if cell[k] == c) for c in cells}
    mean = sum(density.values()) / len(cells)
    full = [c for c in cells if density[c] >= dense * mean]
    step = lambda a, b: sum(abs(x - y) for x, y in zip(a, b)) == 1
    label = linked(len(full), lambda i, j: step(full[i], full[j]))
    group = {c: ("dense", label[full.index(c)]) if c in full else ("cell", c) for c in cells}
    for c in cells:
        near = [d for d in full if step(c, d)]
        if c not in full and density[c] >= sparse * mean and near:
            group[c] = group[max(near, key=lambda d: (density[d], d))]
    return groups({k: group[c] for k, c in cell.items()}, vectors, theta, definition)


def absorbing(vectors, theta, definition, weighed):
    """Micro-clusters (weighed) and linked subclusters: centres as sums of unit vectors, reaches that grow with every move of the centre."""
    unit = lambda v: {n: x / math.sqrt(sum(y * y for y in v.values())) for n, x in v.items()}
    centres, of = [], {}
    for k, v in vectors.items():
        u = unit(v)
        away = [round(angle(u, c["sum"]), 9) for c in centres]
        best = away.index(min(away)) if away else None
        if best is None or angle(u, centres[best]["sum"]) > (theta - centres[best]["reach"] - 1e-12 if definition == "pairwise" else theta):
            centres.append({"sum": dict(u), "reach": 0.0, "n": 1})
            of[k] = len(centres) - 1
            continue
        c = centres[best]
        new = {n: c["sum"].get(n, 0.0) + u.get(n, 0.0) for n in set(c["sum"]) | set(u)}
        c["reach"] = max(c["reach"] + angle(c["sum"], new), angle(u, new) + 1e-12)
        c["sum"], c["n"], of[k] = new, c["n"] + 1, best
    heavy = [i for i, c in enumerate(centres) if c["n"] > 1 or not weighed]
    label = linked(len(heavy), lambda i, j: angle(centres[heavy[i]]["sum"], centres[heavy[j]]["sum"]) <= theta)
    name = {i: ("light", i) for i in range(len(centres))} | {h: ("heavy", label[i]) for i, h in enumerate(heavy)}
    return groups({k: name[i] for k, i in of.items()}, vectors, theta, definition)


def groups(of, vectors, theta, definition):
    out = {}
    for k in vectors:
        out.setdefault(of[k], []).append(k)
    if definition == "original":
        return {frozenset(g) for g in out.values()}
    return {frozenset(p) for g in out.values() for p in first_fit([(k, vectors[k]) for k in g], theta)}
