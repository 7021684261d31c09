"""Packing of documents into token sequences by a grouping genetic algorithm.

Documents become token ids (their last id closes them) and, where longer than a sequence, pieces; a piece is an
item to put in a bin of ``CAPACITY`` tokens. A piece as long as a bin is a sequence of its own. The other items are dealt at random into blocks of about
``BLOCK`` items. Each block starts from best-fit decreasing; a block that has not
reached its lower bound of bins is evolved on several islands:

* a chromosome is a list of bins (groups), fewer are fitter, then the larger sum of squared fills;
* the first population holds best-fit decreasing, mutants of it, and packings of items in more or less random orders;
* crossover injects whole well-filled bins of one parent into the other, removes the bins that now hold duplicates, and puts the displaced
  items back: first they are traded for shorter items of bins that they fill better, then what is loose goes in by best fit, longest first;
* mutation empties some of the worst-filled bins and puts their items back the same way;
* after each epoch an island's best solution migrates to the others of its block.

Each block's least-filled bin is then opened, and the items of all of them form new, fewer blocks, until
one is left; so the whole corpus wastes about as much as one block does.

A task holds one block, whatever the corpus. Random draws depend on block and island only, so a task that
is run again gives the same bins.

Defined results: a null or empty text is the closing id alone. Rows that repeat a doc_id are packed each; doc_id may be null.
"""

from __future__ import annotations

import random
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession

from anglestream.llm import pretokens
from anglestream.llm.shared import documents, persist_checkpoint

CAPACITY = 1024
CLOSING = 2
BLOCK = 4096
ISLANDS, EPOCHS, GENERATIONS, POPULATION, STALE = 3, 2, 20, 6, 4

_lexicons: dict[str, tuple] = {}


def byte_lexicon(path: str) -> tuple[pretokens.Lexicon, dict[str, int]]:
    """Known pre-tokens of this worker, and the special tokens, of a byte-level vocabulary of the tokenizers library."""
    if path not in _lexicons:
        import json
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        coder = Tokenizer.from_file(path)
        coder.no_truncation()
        coder.no_padding()
        special = {x["content"]: x["id"] for x in json.load(open(path, encoding="utf-8"))["added_tokens"]}
        _lexicons[path] = pretokens.Lexicon(lambda words: [x.ids for x in coder.encode_batch_fast(words, add_special_tokens=False)]), special
    return _lexicons[path]


def token_ids(texts: list[str], path: str) -> Iterator[np.ndarray]:
    lexicon, special = byte_lexicon(path)
    for _, some in pretokens.groups(texts):
        segments, owner, at_special = pretokens.split_special(some, special)
        cut = pretokens.Cut(segments, spaces=True)
        ids, size = lexicon.expand(lexicon.look_up(cut))
        at = np.concatenate([[0], np.cumsum(size)])
        parts: list[list] = [[] for _ in some]
        for s, i in enumerate(owner):
            parts[i].append(ids[at[cut.first[s]] : at[cut.first[s + 1]]])
            if s in at_special:
                parts[i].append(np.array([at_special[s]], np.uint32))
        for x in parts:
            yield np.concatenate(x) if len(x) != 1 else x[0]


def piece_lengths(n: int, capacity: int = CAPACITY) -> list[int]:
    """Lengths of the pieces of n tokens: only the first may be shorter than the capacity."""
    full, rest = divmod(n, capacity)
    return ([rest] if rest else []) + [capacity] * full


PIECE = "doc_id long, piece int, start long, length long, ids_crc32 long"


def pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, closing: int = CLOSING) -> DataFrame:
    names = [x.split()[0] for x in PIECE.split(", ")]

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            docs_ = batch.column("doc_id").cast(pa.int64()).to_pylist()
            for doc, ids in zip(docs_, token_ids(batch.column("text").fill_null("").to_pylist(), path), strict=True):
                data = np.append(ids, closing).astype("<u4")
                start = 0
                for k, n in enumerate(piece_lengths(len(data), capacity)):
                    out.append((doc, k, start, n, zlib.crc32(data[start : start + n].tobytes())))
                    start += n
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            columns = zip(*out, strict=True) if out else [[] for _ in names]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), kind) for c, kind in zip(columns, kinds, strict=True)], names)

    return docs.select("doc_id", "text").mapInArrow(rows, PIECE)


class Bins:
    """A partial packing in which best fit finds a bin in constant time: one bit for each amount of room that some bin has."""

    def __init__(self, lengths: list[int], capacity: int):
        self.lengths, self.capacity = lengths, capacity
        self.bins: list[list[int]] = []
        self.fills: list[int] = []
        self.mask = 0
        self.by_room: dict[int, list[int]] = {}

    def add_bin(self, items: list[int], fill: int) -> None:
        self._offer(self.capacity - fill, len(self.bins))
        self.bins.append(items)
        self.fills.append(fill)

    def _offer(self, room: int, k: int) -> None:
        if room:
            self.by_room.setdefault(room, []).append(k)
            self.mask |= 1 << room

    def best_fit(self, items: list[int]) -> None:
        """Puts items in, longest first, each where least room is left."""
        for i in sorted(items, key=lambda i: (-self.lengths[i], i)):
            n = self.lengths[i]
            above = self.mask >> n
            if above:
                room = n + (above & -above).bit_length() - 1
                stack = self.by_room[room]
                k = stack.pop()
                if not stack:
                    self.mask &= ~(1 << room)
                self.bins[k].append(i)
                self.fills[k] += n
                self._offer(room - n, k)
            else:
                self.add_bin([i], n)


def least_bins(lengths: list[int], capacity: int) -> int:
    """Lower bound on the bins: for each k up to half the capacity, items over half of it lie alone, and those under k are left out.

    Items longer than capacity - k take no other counted item; of the rest, what does not fit beside the items over half needs further bins."""
    if not lengths:
        return 0
    number = np.bincount(np.asarray(lengths, np.int64), minlength=capacity + 1)
    total = number * np.arange(capacity + 1)
    up_to = lambda x: np.concatenate([[0], np.cumsum(x)])  # noqa: E731  sums of lengths under an index
    n, s = up_to(number), up_to(total)
    k = np.arange(capacity // 2 + 1)
    half = capacity // 2 + 1
    middle, middle_sum = n[capacity - k + 1] - n[half], s[capacity - k + 1] - s[half]
    middle, middle_sum = np.maximum(middle, 0), np.maximum(middle_sum, 0)
    over = s[half] - s[k] - (middle * capacity - middle_sum)
    return int((n[-1] - n[half] + np.maximum(0, -(-over // capacity))).max())


class Genetic:
    """The population of one island. A solution is a list of bins: (fill, items)."""

    def __init__(self, lengths: list[int], capacity: int, seed: int):
        self.lengths, self.capacity, self.random = lengths, capacity, random.Random(seed)
        self.bound = least_bins(lengths, capacity)

    def bins(self, groups: list[list[int]]) -> list[tuple[int, list[int]]]:
        return [(sum(self.lengths[i] for i in b), b) for b in groups]

    def rank(self, solution: list) -> tuple[int, int]:
        """Fewer bins first; of equally many, more uneven fills, which leave more room in one place."""
        return len(solution), -sum(fill * fill for fill, _ in solution)

    def first(self) -> list[tuple[int, list[int]]]:
        return self.rebuild([], range(len(self.lengths)))

    def rebuild(self, kept: list, loose) -> list[tuple[int, list[int]]]:
        """Full bins stay as they are; others first trade items with the loose ones, then take those that are left by best fit."""
        full = [b for b in kept if b[0] == self.capacity]
        open_, loose = self.trade([b for b in kept if b[0] < self.capacity], loose)
        out = Bins(self.lengths, self.capacity)
        for fill, items in open_:
            if fill == self.capacity:
                full.append((fill, items))
            else:
                out.add_bin(items, fill)
        out.best_fit(loose)
        return full + list(zip(out.fills, out.bins, strict=True))

    def trade(self, bins: list, loose) -> tuple[list, list[int]]:
        """Replaces an item of a bin by a longer loose one that still fits, the one that fills most, as long as there is one. Shorter items come out, which
        are easier to place, and room gathers in fewer places. One bit for each length that a loose item has finds the longest that fits."""
        held: dict[int, list[int]] = {}
        mask = 0
        for i in loose:
            held.setdefault(self.lengths[i], []).append(i)
            mask |= 1 << self.lengths[i]
        order = list(range(len(bins)))
        self.random.shuffle(order)
        out = [(fill, list(items)) for fill, items in bins]
        for k in order if mask else ():
            fill, items = out[k]
            room = self.capacity - fill
            while room:
                best = (0, -1, 0)
                for at, i in enumerate(items):
                    n = self.lengths[i]
                    longest = (mask & ((1 << (n + room + 1)) - 1)).bit_length() - 1
                    if longest - n > best[0]:
                        best = (longest - n, at, longest)
                        if best[0] == room:
                            break
                gain, at, length = best
                if not gain:
                    break
                old, stack = items[at], held[length]
                items[at] = stack.pop()
                if not stack:
                    mask &= ~(1 << length)
                held.setdefault(self.lengths[old], []).append(old)
                mask |= 1 << self.lengths[old]
                room -= gain
            out[k] = (self.capacity - room, items)
        return out, [i for stack in held.values() for i in stack]

    def varied(self) -> list[tuple[int, list[int]]]:
        """Another start: items in an order between random and longest first, each where it fits best or first."""
        jitter = self.random.choice([0.1, 0.3, 1.0]) * self.capacity
        order = sorted(range(len(self.lengths)), key=lambda i: -self.lengths[i] + self.random.uniform(0, jitter))
        cut = self.random.choice([0.5, 0.8, 1.0])
        out = Bins(self.lengths, self.capacity)
        # the first of them one by one, the others longest first
        head = order[: int(len(order) * cut)]
        for i in head:
            out.best_fit([i])
        out.best_fit(order[len(head) :])
        return list(zip(out.fills, out.bins, strict=True))

    def cross(self, one: list, other: list) -> list:
        """Some of the best-filled bins of one go into the other as they are."""
        ranked = sorted(one, key=lambda b: b[0], reverse=True)
        share = self.random.uniform(0.1, 0.5)
        injected = [b for b in ranked[: max(1, len(ranked) // 2)] if self.random.random() < share]
        taken = {i for _, b in injected for i in b}
        clean, loose = [], []
        for bin_ in other:
            if taken.isdisjoint(bin_[1]):
                clean.append(bin_)
            else:
                loose += [i for i in bin_[1] if i not in taken]
        return self.rebuild(injected + clean, loose)

    def mutate(self, solution: list) -> list:
        """The worst-filled bins and as many at random are emptied."""
        order = sorted(range(len(solution)), key=lambda k: solution[k][0])
        n = max(2, len(order) // 50)
        gone = {*order[:n], *self.random.sample(order, min(n, len(order)))}
        return self.rebuild([b for k, b in enumerate(solution) if k not in gone], [i for k in sorted(gone) for i in solution[k][1]])

    def evolve(self, elites: list[list], generations: int, size: int) -> list:
        """The best solution that starts from the elites, mutants of them and varied starts, after some generations or ``STALE`` of them without a better one."""
        people = [(self.rank(x), x) for x in elites]
        add = lambda x: people.append((self.rank(x), x))
        while len(people) < size and min(r for r, _ in people)[0] > self.bound:
            add(self.mutate(self.random.choice(elites)) if len(people) % 2 else self.varied())
        order = lambda x: x[0]
        people.sort(key=order)
        stale = 0
        for _ in range(generations):
            if people[0][0][0] <= self.bound or stale >= STALE:
                break
            before = people[0][0]
            pick = lambda: min(self.random.sample(people, min(2, len(people))), key=order)[1]  # noqa: E731  a tournament of two
            for _ in range(max(1, size // 4)):
                a, b = pick(), pick()
                add(self.cross(a, b))
                add(self.mutate(pick()))
            people.sort(key=order)
            del people[size:]
            stale = 0 if people[0][0] < before else stale + 1
        return people[0][1]


def _bin_numbers(solution: list[tuple[int, list[int]]], n: int) -> list[int]:
    out = [0] * n
    for k, (_, b) in enumerate(solution):
        for i in b:
            out[i] = k
    return out


def _as_bins(numbers: list[int]) -> list[list[int]]:
    out: dict[int, list[int]] = {}
    for i, k in enumerate(numbers):
        out.setdefault(k, []).append(i)
    return list(out.values())


SOLVED = "block long, row array<long>, length array<int>, bin array<int>, bins int, bound int"


def _solve_blocks(items: DataFrame, capacity: int) -> DataFrame:
    """items: (block, row, length) -> SOLVED, a row for each block."""
    import pandas as pd

    def start(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["length", "row"], ascending=[False, True], kind="stable")
        lengths = frame["length"].tolist()
        found = Genetic(lengths, capacity, int(key[0]))
        best = found.first()
        return pd.DataFrame({"block": [key[0]], "row": [frame["row"].tolist()], "length": [lengths], "bin": [_bin_numbers(best, len(lengths))], "bins": [len(best)], "bound": [found.bound]})

    solved = persist_checkpoint(items.groupBy("block").applyInPandas(start, SOLVED))
    for epoch in range(EPOCHS):
        open_ = solved.where("bins > bound")
        if open_.isEmpty():
            break

        def island(batches: Iterator[pd.DataFrame], epoch=epoch) -> Iterator[pd.DataFrame]:
            for frame in batches:
                for x in frame.itertuples(index=False):
                    lengths = [int(v) for v in x.length]
                    found = Genetic(lengths, capacity, hash((int(x.block), int(x.island), epoch)))
                    best = found.evolve([found.bins(_as_bins([int(v) for v in e])) for e in x.elites], GENERATIONS, POPULATION)
                    yield pd.DataFrame({"block": [x.block], "row": [x.row], "length": [lengths], "bin": [_bin_numbers(best, len(lengths))], "bins": [len(best)], "bound": [x.bound]})

        if epoch == 0:
            started = open_.withColumn("elites", F.array("bin"))
        else:
            started = open_.join(elites, "block")  # noqa: F821  of the epoch before
        islands = started.withColumn("island", F.explode(F.sequence(F.lit(1), F.lit(ISLANDS)))).repartition("block", "island")
        evolved = persist_checkpoint(islands.select("block", "island", "row", "length", "bound", "elites").mapInPandas(island, SOLVED))
        elites = evolved.groupBy("block").agg(F.collect_list("bin").alias("elites"))
        best = evolved.groupBy("block").agg(F.min_by(F.struct("row", "length", "bin", "bins", "bound"), "bins").alias("x")).select("block", "x.*")
        solved = persist_checkpoint(solved.where("bins <= bound").unionByName(best))
    return solved


def pack(found: DataFrame, capacity: int = CAPACITY, block: int = BLOCK) -> DataFrame:
    """Of pieces: the same rows with sequence_id and offset."""
    rows = persist_checkpoint(found.withColumn("row", F.monotonically_increasing_id()))
    alone, rows = rows.where(F.col("length") >= capacity), rows.where(F.col("length") < capacity)
    total = rows.count()
    items = rows.select("row", F.col("length").cast("int").alias("length"))
    placed, level = None, 0
    while True:
        blocks = max(1, -(-total // block))
        dealt = items.withColumn("block", F.pmod(F.xxhash64("row", F.lit(level)), F.lit(blocks)))
        solved = _solve_blocks(dealt, capacity)
        flat = solved.select("block", F.explode(F.arrays_zip("row", "length", "bin")).alias("x")).select("block", "x.*")
        flat = flat.withColumn("sequence_id", (F.lit(level).cast("long") * (1 << 56)) + F.col("block") * (1 << 24) + F.col("bin"))
        if blocks == 1:
            now = flat.select("row", "length", "sequence_id")
            placed = now if placed is None else placed.unionByName(now)
            break
        fill = flat.groupBy("block", "bin").agg(F.sum("length").alias("fill"))
        worst = fill.groupBy("block").agg(F.min_by("bin", F.struct("fill", "bin")).alias("worst"))
        split = persist_checkpoint(flat.join(worst, "block").withColumn("again", F.col("bin") == F.col("worst")))
        now = split.where("not again").select("row", "length", "sequence_id")
        placed = now if placed is None else placed.unionByName(now)
        items = split.where("again").select("row", "length")
        total, level = items.count(), level + 1
    from pyspark.sql import Window

    at = Window.partitionBy("sequence_id").orderBy("row").rowsBetween(Window.unboundedPreceding, -1)
    placed = placed.withColumn("offset", F.coalesce(F.sum("length").over(at), F.lit(0)).cast("long")).select("row", "sequence_id", "offset")
    alone = alone.withColumn("sequence_id", -1 - F.col("row")).withColumn("offset", F.lit(0).cast("long"))
    return rows.join(placed, "row").unionByName(alone).drop("row")


def packed(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece."""
    if path is None:
        from anglestream import _tokenizer_assets

        path = _tokenizer_assets.path("byte_bpe_50k.json")
    return pack(pieces(docs, path, capacity), capacity).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed(documents(spark, sf_dir))
