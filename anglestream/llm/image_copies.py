"""Copies among images by local descriptors, also cropped, turned, shifted, brightened or drawn over.

Corners are found on each level of a pyramid, down to the size of a patch. One is kept if fewer than ``PEERS`` stronger ones lie within
``SPREAD`` pixels: their number grows with the area, a crop keeps those away from its edges and an overlay only displaces those next to it.
A disc of pixels around each gives its direction (the centroid of intensity), and ``TESTS`` comparisons of pixel pairs, turned by that
direction, give a binary descriptor.

Candidates come from Hamming tables: a descriptor is cut into ``TABLES`` words, of which two descriptors at a small distance share some. One word alone
is shared by very many unrelated corners, so a key holds the words of two neighbouring corners (each corner with its ``NEAR`` nearest
of the level) in the same table, with how they lie to each other in steps that no turn, shift or scale changes. Two images meet where they share a
key; images that share one are compared, there is no count to reach and no limit on partners.

1. Equal images (by SHA-256 of the pixels) are one class first.
2. Of a key's images each is paired with the first and with the one before it, which links most of a group of copies at as many pairs as it
   has members, and covers keys of two or three images whole.
3. Of larger keys, every two images that are still in different components are paired, in blocks of ``BLOCK`` members.
4. Pairs are verified: mutually nearest descriptors vote for a similarity transform (turn, scale, shift), and ``INLIERS`` of them must agree on one.

All pairs that share a key are thus verified, but those that step 2 has already put into one class. n_links counts the verified links and
the equal copies of an image. Keys and pairs travel as packed blocks, dealt to their partitions, and images to the cells (two groups of
images) that hold pairs of theirs, so nothing travels once a pair.

The given tables hold no images. The query draws one from each row of ``embeddings``: its values are the coefficients of
low-frequency cosine waves, whose sum is cut at zero into black and white.

Defined results: an image that is null, flat or too small has no corners and is its own class unless pixels are equal; one with a single corner on
each level has no keys. Null ids are left out. Rows that repeat an id are one image: the one with the smallest pixel hash.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache, reduce

import numpy as np
import pyarrow as pa
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession

from anglestream.llm import kernel
from anglestream.llm.shared import partitions, persist_checkpoint, salted_first
from anglestream.plans.components import components

#: The first two levels of the pyramid; each further one halves the one two before it.
SCALES, PEERS, SPREAD = (1.0, 0.7), 3, 16
RADIUS, TESTS, TABLES = 9, 256, 16
#: Nearest corners that a corner forms keys with; steps of the difference of directions, of the bearing and of the doubling of distance.
NEAR, TURNS, BEARINGS, DOUBLINGS = 3, 16, 16, 2
MATCH, INLIERS, TOLERANCE = 48, 6, 3.0
SIDE = 64
#: Members of a key that meet in one task, images of a group in verification, and groups at least.
BLOCK, GROUP, GROUPS = 256, 16384, 5
#: Images whose keys are dealt together.
DEAL = 4096


@cache
def test_pairs() -> np.ndarray:
    """(TESTS, 2, 2) offsets of the compared pixels, normally spread around the corner."""
    draw = np.random.default_rng(20210).normal(0, RADIUS / 2.2, (TESTS, 2, 2))
    return np.clip(draw, -RADIUS * 0.7, RADIUS * 0.7)


@cache
def disc() -> tuple[np.ndarray, np.ndarray]:
    y, x = np.mgrid[-RADIUS : RADIUS + 1, -RADIUS : RADIUS + 1]
    inside = x * x + y * y <= RADIUS * RADIUS
    return y[inside], x[inside]


def _box(a: np.ndarray, r: int) -> np.ndarray:
    """Means over squares of side 2 r + 1."""
    p = np.pad(a, r + 1, mode="edge").cumsum(0).cumsum(1)
    n = 2 * r + 1
    return (p[n:, n:] - p[:-n, n:] - p[n:, :-n] + p[:-n, :-n])[: a.shape[0], : a.shape[1]] / (n * n)


def _resized(image: np.ndarray, scale: float) -> np.ndarray:
    if scale == 1.0:
        return image
    h, w = (max(1, int(round(s * scale))) for s in image.shape)
    y, x = (np.arange(h) + 0.5) / scale - 0.5, (np.arange(w) + 0.5) / scale - 0.5
    y0, x0 = np.clip(np.floor(y).astype(int), 0, image.shape[0] - 1), np.clip(np.floor(x).astype(int), 0, image.shape[1] - 1)
    y1, x1 = np.minimum(y0 + 1, image.shape[0] - 1), np.minimum(x0 + 1, image.shape[1] - 1)
    fy, fx = np.clip(y - y0, 0, 1)[:, None], np.clip(x - x0, 0, 1)[None]
    return image[y0][:, x0] * (1 - fy) * (1 - fx) + image[y1][:, x0] * fy * (1 - fx) + image[y0][:, x1] * (1 - fy) * fx + image[y1][:, x1] * fy * fx


def _levels(image: np.ndarray) -> Iterator[tuple[float, np.ndarray]]:
    """(scale, image) down to the smallest that holds a patch."""
    held = [(scale, _resized(image.astype(float), scale)) for scale in SCALES]
    while held and min(held[0][1].shape) >= 2 * RADIUS + 3:
        scale, level = held.pop(0)
        yield scale, level
        held.append((scale / 2, _resized(level, 0.5)))


def _kept(y: np.ndarray, x: np.ndarray, strength: np.ndarray) -> np.ndarray:
    """Numbers of the corners with fewer than PEERS stronger ones within SPREAD pixels and not far weaker than the strongest there; strongest first."""
    order = np.lexsort((x, y))
    y, x, strength = y[order], x[order], strength[order]
    use = np.zeros(len(y), bool)
    for lo in range(0, len(y), 256):
        hi = min(lo + 256, len(y))
        first, last = np.searchsorted(y, y[lo] - SPREAD), np.searchsorted(y, y[hi - 1] + SPREAD, side="right")
        near = (y[lo:hi, None] - y[None, first:last]) ** 2 + (x[lo:hi, None] - x[None, first:last]) ** 2 <= SPREAD * SPREAD
        stronger = near & (strength[None, first:last] > strength[lo:hi, None])
        most = np.where(near, strength[None, first:last], 0).max(1)
        use[lo:hi] = (stronger.sum(1) < PEERS) & (strength[lo:hi] > 1e-3 * most)
    use = np.flatnonzero(use)
    return order[use[np.lexsort((x[use], y[use], -strength[use]))]]


def describe(image: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places: x, y, direction, scale; descriptors of TESTS / 8 bytes) of a grey image, level by level, strongest corners first."""
    places, bits = [np.empty((0, 4))], [np.empty((0, TESTS // 8), np.uint8)]
    for scale, level in _levels(image):
        a = _box(level, 1)
        h, w = a.shape
        gy, gx = np.gradient(a)
        xx, yy, xy = _box(gx * gx, 2), _box(gy * gy, 2), _box(gx * gy, 2)
        response = xx * yy - xy * xy - 0.05 * (xx + yy) ** 2
        core = response[RADIUS : h - RADIUS, RADIUS : w - RADIUS]
        peak = core.copy()
        for dy in range(-2, 3):
            for dx in range(-2, 3):
                peak = np.maximum(peak, response[RADIUS + dy : h - RADIUS + dy, RADIUS + dx : w - RADIUS + dx])
        y, x = np.nonzero((core == peak) & (core > 1.0))
        best = _kept(y, x, core[y, x])
        if not len(best):
            continue
        y, x = y[best] + RADIUS, x[best] + RADIUS
        dy, dx = disc()
        patch = a[y[:, None] + dy, x[:, None] + dx]
        turn = np.arctan2((patch * dy).sum(1), (patch * dx).sum(1))
        c, s = np.cos(turn)[:, None, None], np.sin(turn)[:, None, None]
        t = test_pairs()
        py = np.clip(np.rint(y[:, None, None] + t[..., 1] * c + t[..., 0] * s).astype(int), 0, h - 1)
        px = np.clip(np.rint(x[:, None, None] + t[..., 0] * c - t[..., 1] * s).astype(int), 0, w - 1)
        v = _box(a, 1)[py, px]
        bits.append(np.packbits(v[..., 0] < v[..., 1], axis=1))
        places.append(np.stack([(x + 0.5) / scale - 0.5, (y + 0.5) / scale - 0.5, turn, np.full(len(x), scale)], 1))
    return np.concatenate(places), np.concatenate(bits)


def consensus(one: tuple, other: tuple) -> int:
    """Most mutually nearest descriptors that agree on one similarity transform."""
    (pa_, da), (pb, db) = one, other
    if not len(da) or not len(db):
        return 0
    to, back, least, best = np.zeros(len(da), int), np.zeros(len(db), int), np.zeros(len(da), int), np.full(len(db), TESTS + 1)
    wa, wb = (np.ascontiguousarray(d).view("<u8") for d in (da, db))
    for lo in range(0, len(da), 256):
        distance = np.zeros((len(wa[lo : lo + 256]), len(db)), np.int16)
        for k in range(TESTS // 64):
            distance += np.bitwise_count(wa[lo : lo + 256, None, k] ^ wb[None, :, k])
        to[lo : lo + 256], least[lo : lo + 256] = distance.argmin(1), distance.min(1)
        nearer = distance.min(0) < best
        back[nearer], best[nearer] = lo + distance.argmin(0)[nearer], distance.min(0)[nearer]
    i = np.flatnonzero((back[to] == np.arange(len(da))) & (least <= MATCH))
    if len(i) < INLIERS:
        return 0
    p, q = pa_[i], pb[to[i]]
    return max(_agreed(p, q, np.arange(lo, min(lo + 256, len(i)))) for lo in range(0, len(i), 256))


def _agreed(p: np.ndarray, q: np.ndarray, by: np.ndarray) -> int:
    """Most matches that agree on the transform of one of the matches numbered ``by``."""
    turn, zoom = q[by, 2] - p[by, 2], p[by, 3] / q[by, 3]
    c, s = (zoom * np.cos(turn))[:, None], (zoom * np.sin(turn))[:, None]
    x = c * (p[None, :, 0] - p[by, None, 0]) - s * (p[None, :, 1] - p[by, None, 1]) + q[by, None, 0]
    y = s * (p[None, :, 0] - p[by, None, 0]) + c * (p[None, :, 1] - p[by, None, 1]) + q[by, None, 1]
    return int((np.hypot(x - q[None, :, 0], y - q[None, :, 1]) <= TOLERANCE * np.maximum(zoom, 1)[:, None]).sum(1).max())


def packed(values: np.ndarray) -> bytes:
    """Whole numbers by byte planes, compressed; sorted columns should come as differences."""
    import zstandard

    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(values.astype("<i8").view(np.uint8).reshape(-1, 8).T).tobytes())


def unpacked(blob: bytes) -> np.ndarray:
    import zstandard

    return np.ascontiguousarray(np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8).reshape(8, -1).T).view("<i8").ravel()


def _descriptors(places: np.ndarray, bits: np.ndarray) -> bytes:
    """One image's corners: places in 16ths of a pixel, directions in 65536ths of a turn, levels, bits."""
    levels = np.rint(-np.log2(np.maximum(places[:, 3], 1e-9)) * 1024)
    fixed = [places[:, 0] * 16, places[:, 1] * 16, places[:, 2] * 65536 / (2 * np.pi), levels]
    return b"".join([np.rint(np.concatenate(fixed)).astype("<i4").view(np.uint8).reshape(-1, 4).T.tobytes(), bits.tobytes()])


def _corners(blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    n = len(blob) // (16 + TESTS // 8)
    fixed = np.ascontiguousarray(np.frombuffer(blob, np.uint8, 16 * n).reshape(4, -1).T).view("<i4").reshape(4, n).astype(float)
    places = np.stack([fixed[0] / 16, fixed[1] / 16, fixed[2] * 2 * np.pi / 65536, np.exp2(-fixed[3] / 1024)], 1)
    return places, np.frombuffer(blob, np.uint8, offset=16 * n).reshape(n, TESTS // 8)


def _described(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out = []
        for pixels, w, h in zip(*(batch.column(c).to_pylist() for c in ("pixels", "width", "height")), strict=True):
            whole = pixels and w and h and w > 0 and h > 0 and len(pixels) == w * h
            out.append(_descriptors(*describe(np.frombuffer(pixels, np.uint8).reshape(h, w) if whole else np.zeros((1, 1), np.uint8))))
        yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(out, pa.binary())], ["id", "corners"])


def _steps(x: np.ndarray, steps: int) -> np.ndarray:
    """Numbers of an angle's step of a turn."""
    return np.floor(np.mod(x, 2 * np.pi) / (2 * np.pi) * steps).astype(np.uint64) % np.uint64(steps)


def pair_keys(places: np.ndarray, bits: np.ndarray) -> np.ndarray:
    """Distinct keys of an image: a key of each table for every two neighbouring corners of a level."""
    words = np.ascontiguousarray(bits).view("<u2").reshape(len(bits), TABLES).astype(np.uint64)
    ones, others = [], []
    for level in np.unique(places[:, 3]):
        at = np.flatnonzero(places[:, 3] == level)
        if len(at) < 2:
            continue
        for lo in range(0, len(at), 512):
            some = at[lo : lo + 512]
            away = np.hypot(places[some, None, 0] - places[None, at, 0], places[some, None, 1] - places[None, at, 1])
            away[np.arange(len(some)), lo + np.arange(len(some))] = np.inf
            nearest = np.argsort(away, axis=1, kind="stable")[:, : min(NEAR, len(at) - 1)]
            ones.append(np.repeat(some, nearest.shape[1]))
            others.append(at[nearest.ravel()])
    if not ones:
        return np.empty(0, np.uint64)
    i, j = np.concatenate(ones), np.concatenate(others)
    i, j = np.unique(np.stack([np.minimum(i, j), np.maximum(i, j)]), axis=1)
    # the corner with the smaller word comes first, so both images put a pair in the same order
    swap = words[i] > words[j]
    x, y = np.where(swap, j[:, None], i[:, None]), np.where(swap, i[:, None], j[:, None])
    dx, dy = places[y, 0] - places[x, 0], places[y, 1] - places[x, 1]
    doubling = np.floor(np.log2(np.maximum(np.hypot(dx, dy) * places[x, 3], 1)) * DOUBLINGS).astype(np.uint64)
    shape = (_steps(places[y, 2] - places[x, 2], TURNS) * np.uint64(BEARINGS) + _steps(np.arctan2(dy, dx) - places[x, 2], BEARINGS)) * np.uint64(64) + np.minimum(doubling, np.uint64(63))
    table = np.arange(TABLES, dtype=np.uint64)[None]
    low, high = np.minimum(words[i], words[j]), np.maximum(words[i], words[j])
    return np.unique(kernel.mix(kernel.mix((low << np.uint64(16)) | high) ^ (shape * np.uint64(TABLES) + table + np.uint64(1))))


def _dealt(parts: int):
    """Images -> (part, keys, ids): the keys of some images at a time, by the part that their highest bits name, as sorted 48-bit numbers."""

    def deal(keys: list, ids: list) -> Iterator[pa.RecordBatch]:
        key, image = np.concatenate(keys), np.repeat(np.array(ids, np.int64), [len(k) for k in keys])
        part = ((key >> np.uint64(48)).astype(np.int64) * parts) >> 16
        value = (key & np.uint64((1 << 48) - 1)).astype(np.int64)
        order = np.lexsort((value, part))
        part, value, image = part[order], value[order], image[order]
        cuts = np.append(np.flatnonzero(np.append(True, part[1:] != part[:-1])), len(part))
        rows = [(int(part[a]), packed(np.diff(value[a:b], prepend=0)), packed(image[a:b])) for a, b in zip(cuts[:-1], cuts[1:], strict=True)] if len(part) else []
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), *(pa.array([r[k] for r in rows], pa.binary()) for k in (1, 2))], ["part", "keys", "ids"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, ids = [], []
        for batch in batches:
            for image, blob in zip(batch.column("id").to_pylist(), batch.column("corners").to_pylist(), strict=True):
                keys.append(pair_keys(*_corners(blob)))
                ids.append(image)
                if len(ids) == DEAL:
                    yield from deal(keys, ids)
                    keys, ids = [], []
        if ids:
            yield from deal(keys, ids)

    return run


def group_of(ids: np.ndarray, groups: int) -> np.ndarray:
    return (kernel.mix(ids.astype(np.int64).view(np.uint64)) % np.uint64(groups)).astype(np.int64)


def celled(a: np.ndarray, b: np.ndarray, groups: int) -> Iterator[tuple[int, bytes, bytes]]:
    """(cell, packed a, packed b) of distinct pairs, by the two groups that their images belong to."""
    a, b = np.unique(np.stack([a, b]), axis=1) if len(a) else (a, b)
    g, h = group_of(a, groups), group_of(b, groups)
    cell = np.minimum(g, h) * groups + np.maximum(g, h)
    order = np.argsort(cell, kind="stable")
    cell, a, b = cell[order], a[order], b[order]
    cuts = np.append(np.flatnonzero(np.append(True, cell[1:] != cell[:-1])), len(cell)) if len(cell) else []
    for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
        yield int(cell[lo]), packed(np.diff(a[lo:hi], prepend=0)), packed(b[lo:hi])


MET = "cell long, a binary, b binary, run long, id long"


def _batch(pairs: list, run: np.ndarray, image: np.ndarray) -> pa.RecordBatch:
    """Pair blocks and members of larger keys in one table: either cell, a, b or run, id is set."""
    n, m = len(pairs), len(run)
    none = lambda k, kind: pa.nulls(k, kind)
    columns = [
        pa.concat_arrays([pa.array([p[0] for p in pairs], pa.int64()), none(m, pa.int64())]),
        pa.concat_arrays([pa.array([p[1] for p in pairs], pa.binary()), none(m, pa.binary())]),
        pa.concat_arrays([pa.array([p[2] for p in pairs], pa.binary()), none(m, pa.binary())]),
        pa.concat_arrays([none(n, pa.int64()), pa.array(run, pa.int64())]),
        pa.concat_arrays([none(n, pa.int64()), pa.array(image, pa.int64())]),
    ]
    return pa.RecordBatch.from_arrays(columns, [x.split()[0] for x in MET.split(", ")])


def _meet(groups: int):
    """Dealt keys of one part after another -> pairs of each key's images with its first and the one before, and the members of keys of over three images."""

    def of_part(part: int, blocks: list) -> pa.RecordBatch:
        value = np.concatenate([np.cumsum(unpacked(k)) for k, _ in blocks])
        image = np.concatenate([unpacked(i) for _, i in blocks])
        order = np.lexsort((image, value))
        value, image = value[order], image[order]
        first = np.append(True, value[1:] != value[:-1])
        begin = np.flatnonzero(first)
        size = np.diff(np.append(begin, len(value)))
        at, wide = np.repeat(begin, size), np.repeat(size, size)
        rest = np.flatnonzero(~first)
        head, before, own = image[at[rest]], image[rest - 1], image[rest]
        far = head != before
        large = wide > 3
        run = kernel.mix(value[large].view(np.uint64) ^ kernel.mix(np.full(int(large.sum()), part, np.uint64))).view(np.int64)
        return _batch(list(celled(np.concatenate([before, head[far]]), np.concatenate([own, own[far]]), groups)), run, image[large])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        for batch in batches:
            for part, keys, ids in zip(*(batch.column(c).to_pylist() for c in ("part", "keys", "ids")), strict=True):
                if part != now:
                    if held:
                        yield of_part(now, held)
                    now, held = part, []
                held.append((keys, ids))
        if held:
            yield of_part(now, held)

    return run


def agreeing(places: list, bits: list, one: np.ndarray, other: np.ndarray) -> np.ndarray:
    """``consensus`` of many pairs of numbers of images; pairs of about as many descriptors are held against each other in one step."""
    size = np.array([len(b) for b in bits])
    padded = -(-size // 8) * 8
    most = np.zeros(len(one), np.int64)
    small = (padded[one] <= 64) & (padded[other] <= 64)
    for i in np.flatnonzero(~small):
        most[i] = consensus((places[one[i]], bits[one[i]]), (places[other[i]], bits[other[i]]))
    for n, m in np.unique(np.stack([padded[one[small]], padded[other[small]]], 1), axis=0):
        if not n or not m:
            continue
        rows = np.flatnonzero(small & (padded[one] == n) & (padded[other] == m))
        sides = []
        for side, k in ((one, n), (other, m)):
            used, at = np.unique(side[rows], return_inverse=True)
            words, spots = np.zeros((len(used), k, TESTS // 64), np.uint64), np.zeros((len(used), k, 4))
            for j, u in enumerate(used):
                words[j, : size[u]], spots[j, : size[u]] = np.ascontiguousarray(bits[u]).view("<u8"), places[u]
            sides.append((words, spots, at))
        (wa, pa_, ia), (wb, pb, ib) = sides
        step = max(1, (1 << 19) // int(n * m))
        for lo in range(0, len(rows), step):
            x, y, r = ia[lo : lo + step], ib[lo : lo + step], rows[lo : lo + step]
            distance = np.zeros((len(r), n, m), np.int16)
            for k in range(TESTS // 64):
                distance += np.bitwise_count(wa[x, :, None, k] ^ wb[y, None, :, k])
            distance[np.arange(n)[None] >= size[one[r]][:, None]] = TESTS + 1
            distance.transpose(0, 2, 1)[np.arange(m)[None] >= size[other[r]][:, None]] = TESTS + 1
            to, back = distance.argmin(2), distance.argmin(1)
            good = (np.take_along_axis(back, to, 1) == np.arange(n)) & (np.take_along_axis(distance, to[:, :, None], 2)[:, :, 0] <= MATCH)
            live = np.flatnonzero(good.sum(1) >= INLIERS)
            if not len(live):
                continue
            p, q = pa_[x[live]], np.take_along_axis(pb[y[live]], to[live][:, :, None], 1)
            most[r[live]] = _votes(p, q, good[live])
    return most


def _votes(p: np.ndarray, q: np.ndarray, good: np.ndarray) -> np.ndarray:
    """Most matches (p, q: pairs x matches x place) that agree on the transform of one of them."""
    zoom = p[..., 3] / np.where(q[..., 3] > 0, q[..., 3], 1)
    c, s = zoom * np.cos(q[..., 2] - p[..., 2]), zoom * np.sin(q[..., 2] - p[..., 2])
    dx, dy = p[:, None, :, 0] - p[:, :, None, 0], p[:, None, :, 1] - p[:, :, None, 1]
    x = c[:, :, None] * dx - s[:, :, None] * dy + q[:, :, None, 0] - q[:, None, :, 0]
    y = s[:, :, None] * dx + c[:, :, None] * dy + q[:, :, None, 1] - q[:, None, :, 1]
    agree = (np.hypot(x, y) <= TOLERANCE * np.maximum(zoom, 1)[:, :, None]) & good[:, None] & good[:, :, None]
    return agree.sum(2).max(1)


def _agree(key: tuple, pairs: pa.Table, images: pa.Table) -> pa.Table:
    a = np.concatenate([np.cumsum(unpacked(x)) for x in pairs.column("a").to_pylist()] or [np.empty(0, np.int64)])
    b = np.concatenate([unpacked(x) for x in pairs.column("b").to_pylist()] or [np.empty(0, np.int64)])
    a, b = np.unique(np.stack([a, b]), axis=1) if len(a) else (a, b)
    ids = images.column("id").to_numpy()
    order = np.argsort(ids)
    corners = [_corners(x) for x in images.column("corners").to_pylist()]
    find = lambda c: order[np.searchsorted(ids, c, sorter=order)] if len(c) else np.empty(0, np.int64)
    good = agreeing([p for p, _ in corners], [d for _, d in corners], find(a), find(b)) >= INLIERS
    a, b = a[good], b[good]
    return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64()), "tree": pa.array(forest(a, b), pa.bool_())})


def forest(a: np.ndarray, b: np.ndarray) -> list[bool]:
    """Flags of links that join two parts not joined by those before: a group of copies has many links, but a tree of them says the same classes."""
    root: dict[int, int] = {}

    def top(x: int) -> int:
        while root.setdefault(x, x) != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    out = []
    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        x, y = top(x), top(y)
        out.append(x != y)
        root[max(x, y)] = min(x, y)
    return out


def _ids_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Images that a cell's pairs name."""
    for batch in batches:
        for cell, a, b in zip(*(batch.column(c).to_pylist() for c in ("cell", "a", "b")), strict=True):
            ids = np.unique(np.concatenate([np.cumsum(unpacked(a)), unpacked(b)]))
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), cell)), pa.array(ids)], ["to", "id"])


def _verified(pairs: DataFrame, described: DataFrame) -> DataFrame:
    """Links (a, b, tree) among the pairs (cell, a, b) of which INLIERS descriptors agree. Images go once to each cell in which they have pairs, not once a pair."""
    images = pairs.mapInArrow(_ids_of, "to long, id long").distinct().join(described, "id").select("to", "id", "corners")
    return persist_checkpoint(pairs.groupBy("cell").cogroup(images.groupBy("to")).applyInArrow(_agree, "a long, b long, tree boolean"))


def _across(runs: DataFrame, linked: DataFrame, groups: int) -> DataFrame:
    """(cell, a, b): all pairs that share a key and lie in different components of what is linked so far; runs: (run, id), members of a key.

    Keys within one component are left out: least and most root of each are counted by salted parts first, so no task holds a hot key. The
    members of the others are cut into blocks by a hash, and a member goes to the cell of its own and each other block, so that a task
    holds two blocks of a hot key and every two members meet once."""
    found = components(linked.select("src", "dst"))
    labelled = persist_checkpoint(runs.join(found, F.col("id") == F.col("node"), "left").select("run", "id", F.coalesce("root", "id").alias("root")))
    spans = labelled.groupBy("run").agg(F.min("root").alias("least"), F.max("root").alias("most"), F.count("*").alias("size")).where("least < most")
    blocks = spans.select("run", F.ceil(F.col("size") / BLOCK).cast("int").alias("blocks"))
    kept = labelled.join(blocks, "run").withColumn("block", F.pmod(F.xxhash64("id"), "blocks").cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other")
    dealt = kept.select("run", "id", "root", "block", other).select("run", F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"), "block", "id", "root")
    n = partitions(runs.sparkSession)
    dealt = dealt.repartition(n, "run", "lo", "hi").sortWithinPartitions("run", "lo", "hi")

    def pairs_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held, found_a, found_b, many = None, [], [], [], 0

        def flush() -> pa.RecordBatch:
            rows = list(celled(np.concatenate(found_a), np.concatenate(found_b), groups))
            return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), *(pa.array([r[k] for r in rows], pa.binary()) for k in (1, 2))], ["cell", "a", "b"])

        def close() -> int:
            ids, roots, block = np.array(held, np.int64).T
            i, j = np.triu_indices(len(ids), 1)
            use = (roots[i] != roots[j]) & ((now[1] == now[2]) | (block[i] != block[j]))
            x, y = ids[i[use]], ids[j[use]]
            found_a.append(np.minimum(x, y))
            found_b.append(np.maximum(x, y))
            return len(x)

        for batch in batches:
            for run, lo, hi, block, image, root in zip(*(batch.column(c).to_pylist() for c in ("run", "lo", "hi", "block", "id", "root")), strict=True):
                if (run, lo, hi) != now:
                    if held:
                        many += close()
                    if many > 1 << 20:
                        yield flush()
                        found_a, found_b, many = [], [], 0
                    now, held = (run, lo, hi), []
                held.append((image, root, block))
        if held:
            close()
        if found_a:
            yield flush()

    return persist_checkpoint(dealt.mapInArrow(pairs_of, "cell long, a binary, b binary"))


def copies(images: DataFrame) -> DataFrame:
    """(image_id, class_id, n_links) of (image_id, pixels, width, height); class_id: smallest id of the class."""
    rows = images.select(F.col("image_id").cast("long").alias("id"), "pixels", "width", "height").where("id is not null")
    hashed = persist_checkpoint(rows.select("id", F.sha2(F.concat_ws(":", F.hex("pixels"), "width", "height"), 256).alias("h")).groupBy("id").agg(F.min("h").alias("h")))
    # the first id of each hash, by salted parts: a third of all rows may be one image
    first = salted_first(hashed, "h", "id", "rep")
    same = first.where("id <> rep").select(F.col("id").alias("src"), F.col("rep").alias("dst"))
    reps = first.where("id = rep").select("id", "h")
    alone = rows.withColumn("h", F.sha2(F.concat_ws(":", F.hex("pixels"), "width", "height"), 256)).join(reps, ["id", "h"], "left_semi").dropDuplicates(["id"])
    described = persist_checkpoint(alone.select("id", "pixels", "width", "height").mapInArrow(_described, "id long, corners binary"))
    groups = max(GROUPS, -(-described.count() // GROUP))
    parts = partitions(images.sparkSession)
    dealt = described.mapInArrow(_dealt(parts), "part int, keys binary, ids binary").repartition(parts, "part").sortWithinPartitions("part")
    met = persist_checkpoint(dealt.mapInArrow(_meet(groups), MET))
    tree = lambda links: links.where("tree").select(F.col("b").alias("src"), F.col("a").alias("dst"))
    near = _verified(met.where("cell is not null").select("cell", "a", "b"), described)
    more = _verified(_across(met.where("run is not null").select("run", "id"), tree(near), groups), described)
    found = components(tree(near).unionByName(tree(more)).unionByName(same))
    # the second step pairs images of different components only, so no link comes twice; equal copies count as links too
    ends = [df.select(F.col(c).alias("id")) for df, both in ((near, "ab"), (more, "ab"), (same, ("src", "dst"))) for c in both]
    links = reduce(DataFrame.unionByName, ends).groupBy("id").agg(F.count("*").alias("n_links"))
    return hashed.select("id").join(found, F.col("id") == F.col("node"), "left").join(links, "id", "left").select(F.col("id").alias("image_id"), F.coalesce("root", "id").alias("class_id"), F.coalesce("n_links", F.lit(0)).alias("n_links"))


def drawn(values: np.ndarray) -> np.ndarray:
    """Grey image of a vector of 64 values: cosine waves cut at zero."""
    k = np.arange(8)
    wave = np.cos(np.pi * (np.arange(SIDE)[:, None] + 0.5) * (k + 1) / SIDE)
    field = wave @ np.resize(np.nan_to_num(values), 64).reshape(8, 8) @ wave.T
    return np.where(field > 0, 220, 30).astype(np.uint8)


def draw_embeddings(embeddings: DataFrame) -> DataFrame:
    """(image_id, pixels, width, height) of (vec_id, embedding)."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                part = batch.slice(k, 512)
                pixels = [drawn(np.array(v, float)).tobytes() if v else None for v in part.column("embedding").to_pylist()]
                side = pa.array([SIDE] * part.num_rows, pa.int32())
                yield pa.RecordBatch.from_arrays([part.column("vec_id").cast(pa.int64()), pa.array(pixels, pa.binary()), side, side], ["image_id", "pixels", "width", "height"])

    return embeddings.select("vec_id", "embedding").mapInArrow(rows, "image_id long, pixels binary, width int, height int")


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return copies(draw_embeddings(spark.read.parquet(f"{sf_dir}/embeddings.parquet")))
