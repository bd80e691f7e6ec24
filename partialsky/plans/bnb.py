"""Branch and bound over boxes.

``traverse`` is the form over any tree of boxes and rows, one entry at a time,
with a trace.  ``packed_scan`` is the same search over a packed tree in arrays:
boxes come up by least score, the rows of the leaves that are opened wait, and
those settle whose score lies below all boxes that are left, since whatever
dominates them has been seen.  ``branch_waves`` runs that search over a block
index in Spark: boxes on the driver (their number is bounded by the index),
tiles read in waves by the files that hold them, rows settled wave by wave.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partialsky.dominance import Block, DominanceIndex, Order, block_dominated, z_sorted
from partialsky.domains.labels import RangeLabels
from partialsky.operators.crossfilter import BROADCAST_ROWS, Confirmed
from partialsky.operators.kernels import local_skylines
from partialsky.plans.blockindex import BlockIndex, build_block_index
from partialsky.plans.encode import order_columns
from partialsky.spec import SkylineSpec
from partialsky.storage import written

WAVE = 64  # tiles read at once, at most


@dataclass
class Box:
    """A node: its corner in TO coordinates, its ordinal ranges, and boxes or rows below."""

    name: str
    low: np.ndarray
    first: tuple[int, ...]
    last: tuple[int, ...]
    below: list[Box] = field(default_factory=list)
    rows: list[tuple[str, np.ndarray, tuple[int, ...]]] = field(default_factory=list)

    @staticmethod
    def over(name: str, below: list[Box] | None = None, rows: list | None = None) -> Box:
        below, rows = below or [], [(n, np.asarray(t, float), tuple(o)) for n, t, o in rows or []]
        t = [b.low for b in below] + [r[1] for r in rows]
        lo = [b.first for b in below] + [r[2] for r in rows]
        hi = [b.last for b in below] + [r[2] for r in rows]
        return Box(name, np.min(t, axis=0), tuple(map(min, zip(*lo))), tuple(map(max, zip(*hi))), below, rows)

    @property
    def key(self) -> float:
        return float(self.low.sum() + sum(self.first))


@dataclass
class Trace:
    """heap: contents after each step; found: rows in the order they were given out; pruned: names; steps of the run."""

    found: list[str] = field(default_factory=list)
    pruned: list[str] = field(default_factory=list)
    heaps: list[list[tuple[str, float]]] = field(default_factory=list)


def traverse(root: Box, spec: SkylineSpec, order: Order | None = None, memory_index: bool = True, range_labels: str = "dyadic", emit: Callable[[str], None] | None = None, eager: bool = False, trace: bool = True) -> Trace:
    """Opens boxes by their least L1 score; rows and boxes are tested when they come up, and a row that passes is final.

    eager tests what a box holds as soon as it is opened, rows all at once, and
    when it comes up again only against what has been found since.
    """
    order = order or Order.of(spec)
    index = DominanceIndex(spec) if memory_index else None
    ranges = [RangeLabels(t, range_labels) for t in spec.labels]
    found = _Found(spec)
    out, count = Trace(), 0
    heap: list = []

    def push(key: float, entry, seen: int) -> None:
        nonlocal count
        heapq.heappush(heap, (key, count, entry, seen))
        count += 1

    def note() -> None:
        if trace:
            out.heaps.append([(e.name if isinstance(e, Box) else e[0], k) for k, _, e, _ in sorted(heap, key=lambda x: x[:2])])

    def opened(box: Box) -> None:
        order.counters.accesses += 1
        held = found.since(0)
        for b in box.below:
            if eager and block_dominated(b.low, b.first, b.last, held, order, ranges):
                out.pruned.append(b.name)
            else:
                push(b.key, b, len(held) if eager else 0)
        if box.rows:
            block = Block(np.array([r[1] for r in box.rows]).reshape(len(box.rows), spec.m), np.array([r[2] for r in box.rows], np.int64).reshape(len(box.rows), spec.k), np.array([float(r[1].sum() + sum(r[2])) for r in box.rows]), np.arange(len(box.rows)))
            beaten = order.dominated(block, held) if eager and len(held) else np.zeros(len(block), dtype=bool)
            for i, (name, *_) in enumerate(box.rows):
                if beaten[i]:
                    out.pruned.append(name)
                else:
                    push(float(block.score[i]), (name, block.take(slice(i, i + 1))), len(held) if eager else 0)
        note()

    opened(root)
    while heap:
        _, _, entry, seen = heapq.heappop(heap)
        newer = found.since(seen)
        if isinstance(entry, Box):
            if len(newer) and block_dominated(entry.low, entry.first, entry.last, newer if eager else found.since(0), order, ranges):
                out.pruned.append(entry.name)
                note()
            else:
                opened(entry)
            continue
        name, row = entry
        if index is not None and not eager and not found.holds(row):
            order.counters.checks += 1
            beaten = index.any_dominator(row.t[0], row.o[0])
        else:
            beaten = bool(len(newer)) and bool(order.dominated(row, newer)[0])
        if beaten:
            out.pruned.append(name)
        else:
            out.found.append(name)
            found.add(row)
            order.counters.peak = max(order.counters.peak, found.n)
            order.counters.emitted += 1
            if index is not None and not eager:
                index.insert(row.t[0], row.o[0])
            if emit:
                emit(name)
        note()
    return out


class _Found:
    """Skyline rows so far, in arrays that grow by doubling."""

    def __init__(self, spec: SkylineSpec):
        self.n, self.rows = 0, Block(np.zeros((64, spec.m)), np.zeros((64, spec.k), np.int64), np.zeros(64), np.zeros(64, np.int64))

    def add(self, row: Block) -> None:
        if self.n == len(self.rows):
            self.rows = Block.concat((self.rows, self.rows))
        for f in ("t", "o", "score", "at"):
            getattr(self.rows, f)[self.n] = getattr(row, f)[0]
        self.n += 1

    def since(self, n: int) -> Block:
        return self.rows.take(slice(n, self.n))

    def holds(self, row: Block) -> bool:
        held = self.since(0)
        return bool(((held.t == row.t).all(axis=1) & (held.o == row.o).all(axis=1)).any())


@dataclass
class PackedTree:
    """Rows in Z-order, cut into leaves of equal length; levels of (least, greatest) corners over coordinates and ordinals, leaves first."""

    rows: Block
    levels: list[tuple[np.ndarray, np.ndarray]]
    leaf: int
    fanout: int

    @staticmethod
    def over(rows: Block, leaf: int = 64, fanout: int = 16) -> PackedTree:
        points = np.hstack((rows.t, rows.o.astype(float)))
        order = z_sorted(points) if len(rows) else np.zeros(0, np.int64)
        points, out, step = points[order], [], leaf
        lo = hi = points
        while len(lo) > 1 or not out:
            cut = np.arange(0, len(lo), step)
            lo, hi = (np.minimum.reduceat(lo, cut, axis=0), np.maximum.reduceat(hi, cut, axis=0)) if len(lo) else (lo, hi)
            out.append((lo, hi))
            step = fanout
            if not len(lo):
                break
        return PackedTree(rows.take(order), out, leaf, fanout)


def packed_scan(tree: PackedTree, spec: SkylineSpec, order: Order, emit: Callable[[Block], None], memory_index: bool = False, range_labels: str = "dyadic", given: Block | None = None) -> Block:
    """Hands out the skyline's rows as they settle and returns them; rows that ``given`` dominates are none."""
    m = tree.rows.t.shape[1]
    index = DominanceIndex(spec) if memory_index else None
    ranges = [RangeLabels(t, range_labels) for t in spec.labels] if order.reach else None
    found = given if given is not None else tree.rows.take(slice(0, 0))
    out, wait = [tree.rows.take(slice(0, 0))], tree.rows.take(slice(0, 0))
    l1 = lambda b: b.t.sum(axis=1) + b.o.sum(axis=1)
    keys = [lo.sum(axis=1) for lo, _ in tree.levels]
    heap = [(k, len(keys) - 1, i) for i, k in enumerate(keys[-1].tolist())]
    heapq.heapify(heap)
    most = 1
    while heap or len(wait):
        leaves = []
        while heap and len(leaves) < most:
            _, level, i = heapq.heappop(heap)
            lo, hi = tree.levels[level][0][i], tree.levels[level][1][i]
            rows_below = tree.leaf * tree.fanout**level
            if len(found) and block_dominated(lo[:m], lo[m:].astype(np.int64), hi[m:].astype(np.int64), found, order, ranges, budget=rows_below * len(found) / 16):
                continue
            order.counters.accesses += 1
            if level:
                for c in range(i * tree.fanout, min((i + 1) * tree.fanout, len(keys[level - 1]))):
                    heapq.heappush(heap, (float(keys[level - 1][c]), level - 1, c))
            else:
                leaves.append(i)
        most = min(2 * most, 16)
        if leaves:
            rows = tree.rows.take(np.concatenate([np.arange(i * tree.leaf, min((i + 1) * tree.leaf, len(tree.rows))) for i in leaves]))
            wait = Block.concat((wait, rows.take(~(index.dominated(rows) if index is not None else order.dominated(rows, found)))))
        limit = heap[0][0] if heap else np.inf
        ready = l1(wait) < limit - 1e-9 * abs(limit) if heap else np.ones(len(wait), dtype=bool)
        new = order.skyline(wait.take(ready))
        wait = wait.take(~ready)
        if len(new):
            emit(new)
            out.append(new)
            found = Block.concat((found, new))
            wait = wait.take(~order.dominated(wait, new))
            if index is not None:
                for t, o in zip(new.t, new.o):
                    index.insert(t, o)
        order.counters.peak = max(order.counters.peak, len(found) + len(wait))
    return Block.concat(out)


def branch_waves(df: DataFrame | None, spec: SkylineSpec, index: BlockIndex | None = None, wave: int = WAVE, range_labels: str = "dyadic", memory_index: bool = False, order: Order | None = None, rows: int = BROADCAST_ROWS) -> Iterator[DataFrame]:
    """Disjoint frames of encoded skyline rows of an index; each is final when it is given out, and the first comes before most tiles are read.

    A wave reads the next tiles (2, 4, ... up to ``wave``) that the skyline so
    far does not beat.  Rows wait until all boxes that are left have larger
    scores; those that settle are compared among themselves and joined to the
    skyline.  Up to ``rows`` of its rows, those of least score, are kept on the
    driver to test boxes and are broadcast to test tiles; more are compared by
    joins of blocks.
    """
    index = index or build_block_index(df, spec)
    spec, order = index.spec, order or Order.of(index.spec)
    boxes = {(r.level, r.block_id): r for r in index.blocks.collect()}  # bounded by the index
    below: dict[tuple[int, int], list] = {}
    for (level, _), r in boxes.items():
        if r.parent is not None:
            below.setdefault((level + 1, r.parent), []).append(r)
    ranges = [RangeLabels(t, range_labels) for t in spec.labels]
    top = max((k[0] for k in boxes), default=0)
    heap = [(sum(r.lo), k[0], k[1]) for k, r in boxes.items() if k[0] == top]
    heapq.heapify(heap)
    sky, held, wait, take = Confirmed(spec, rows), Block.empty(spec.m, spec.k), None, 2
    while heap or wait is not None:
        tiles = []
        while heap and len(tiles) < take:
            _, level, block = heapq.heappop(heap)
            r = boxes[level, block]
            low = np.array(r.lo[: spec.m])
            first, last = ([int(x) for x in side[spec.m :]] for side in (r.lo, r.hi))
            known = all(1 <= a and b <= t.n for a, b, t in zip(first, last, spec.labels))
            if known and len(held) and block_dominated(low, first, last, held, order, ranges):
                continue
            order.counters.accesses += 1
            if level:
                for b in below.get((level, block), ()):
                    heapq.heappush(heap, (sum(b.lo), level - 1, b.block_id))
            else:
                tiles.append(r)
        take = min(2 * take, wave)
        if tiles:
            part = index.tiles([r.file for r in tiles], [r.block_id for r in tiles]).drop("_z", "_block")
            kept = local_skylines(part, spec, held if len(held) else None, memory_index=memory_index)
            wait = kept if wait is None else wait.unionByName(kept)
        if wait is None:
            break
        l1 = sum((F.col(c).cast("double") for c in order_columns(spec)[1:]), F.lit(0.0))
        limit = heap[0][0] if heap else None
        wait = written(wait.withColumn("_ready", F.lit(True) if limit is None else l1 < limit - 1e-9 * abs(limit)), "wave")
        done = sky.add(wait.where("_ready").drop("_ready"))
        wait = None if limit is None else wait.where("NOT _ready").drop("_ready")
        held = sky.strongest
        if done is not None:
            yield done


def branch_bound(df: DataFrame | None, spec: SkylineSpec, index: BlockIndex | None = None, **how) -> DataFrame:
    """Skyline of an index's rows (encoded), in settled waves."""
    index = index or build_block_index(df, spec)
    out = None
    for part in branch_waves(None, index.spec, index, **how):
        out = part if out is None else out.unionByName(part)
    return index.data.limit(0).drop("_z", "_block") if out is None else out
