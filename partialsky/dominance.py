"""Vectorised dominance over blocks of encoded rows.

A row dominates another one if it is no worse in every attribute (on a
partially ordered one: equal or preferred, which labels decide exactly) and
differs.  An incomparable value never dominates.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np

from partialsky.domains.labels import RangeLabels
from partialsky.spec import SkylineSpec

ROWS, COLS = 512, 2048
SWEPT, CELLS = 1024, 1 << 23  # rows that a sweep takes in at once; entries of its table (64 MB)


def growing(n: int, most: int, first: int = 32) -> Iterator[tuple[int, int]]:
    """Bounds of parts that double in length up to ``most``."""
    lo, size = 0, min(first, most)
    while lo < n:
        hi = min(n, lo + size)
        yield lo, hi
        lo, size = hi, min(most, 2 * size)


@dataclass
class Counters:
    """checks: pairs compared; accesses: blocks opened; peak: most candidates held; emitted: rows given out."""

    checks: int = 0
    accesses: int = 0
    peak: int = 0
    emitted: int = 0

    def row(self) -> tuple[int, int, int, int]:
        return self.checks, self.accesses, self.peak, self.emitted


@dataclass
class Block:
    """Encoded rows: coordinates, ordinals, scores, and any number that names the row."""

    t: np.ndarray
    o: np.ndarray
    score: np.ndarray
    at: np.ndarray

    def __len__(self) -> int:
        return len(self.score)

    def take(self, rows: np.ndarray) -> Block:
        return Block(self.t[rows], self.o[rows], self.score[rows], self.at[rows])

    def sorted(self) -> Block:
        """By score, then coordinates, so that a dominator comes before what it dominates even where scores tie."""
        keys = [self.o[:, j] for j in range(self.o.shape[1] - 1, -1, -1)] + [self.t[:, j] for j in range(self.t.shape[1] - 1, -1, -1)] + [self.score]
        return self.take(np.lexsort(keys))

    def in_order(self, last: np.ndarray | None = None) -> np.ndarray:
        """Places by coordinates, then ordinals, then ``last``: a dominator comes before what it dominates."""
        keys = [self.o[:, j] for j in range(self.o.shape[1] - 1, -1, -1)] + [self.t[:, j] for j in range(self.t.shape[1] - 1, -1, -1)]
        keys = keys if last is None else [last, *keys]
        return np.lexsort(keys) if keys else np.arange(len(self))

    @staticmethod
    def concat(blocks: Sequence[Block]) -> Block:
        return Block(*(np.concatenate([getattr(b, f) for b in blocks]) for f in ("t", "o", "score", "at")))

    @staticmethod
    def empty(m: int, k: int) -> Block:
        return Block(np.zeros((0, m)), np.zeros((0, k), np.int64), np.zeros(0), np.zeros(0, np.int64))


@dataclass
class Order:
    """What deciding dominance takes: the reach matrices by ordinals."""

    reach: list[np.ndarray]
    counters: Counters = field(default_factory=Counters)

    @staticmethod
    def of(spec: SkylineSpec, tree_only: bool = False) -> Order:
        return Order(spec.tree_reach if tree_only else spec.reach)

    def matrix(self, a: Block, b: Block) -> np.ndarray:
        """[i, j]: row i of a dominates row j of b."""
        better = np.ones((len(a), len(b)), dtype=bool)
        for j in range(a.t.shape[1]):
            better &= np.ascontiguousarray(a.t[:, j])[:, None] <= np.ascontiguousarray(b.t[:, j])[None, :]
        for j, reach in enumerate(self.reach):  # of a matrix whole rows are copied, which is much faster than single entries
            better &= reach.take(b.o[:, j], axis=1).take(a.o[:, j], axis=0) if isinstance(reach, np.ndarray) else reach[a.o[:, j, None], b.o[None, :, j]]
        at = np.flatnonzero(better)
        if len(at):
            i, j = np.divmod(at, len(b))
            same = (a.t[i] == b.t[j]).all(axis=1) & (a.o[i] == b.o[j]).all(axis=1)
            better[i[same], j[same]] = False
        self.counters.checks += better.size
        return better

    def dominated(self, b: Block, by: Block) -> np.ndarray:
        """Marks the rows of b that some row of ``by`` dominates.  Rows that are found beaten are not compared again."""
        if len(by) > 4 * SWEPT and Sweep.pays(self, len(b), by):
            return self._swept(b, by)
        return self._pairwise(b, by)

    def _pairwise(self, b: Block, by: Block) -> np.ndarray:
        out = np.zeros(len(b), dtype=bool)
        if len(b) * len(by) > ROWS * COLS:
            b, by = _narrowed(b, by)
        for lo in range(0, len(b), COLS):
            alive = np.arange(lo, min(lo + COLS, len(b)))
            for k in range(0, len(by), ROWS):
                if not len(alive):
                    break
                beaten = self.matrix(by.take(slice(k, k + ROWS)), b.take(alive)).any(axis=0)
                out[alive[beaten]] = True
                alive = alive[~beaten]
        return out

    def _swept(self, b: Block, by: Block) -> np.ndarray:
        """The same by a sweep: both sides in order of their coordinates, in which a dominator comes before what it dominates and equal rows do not."""
        nb, both = len(b), Block.concat((b, by))
        order = both.in_order(np.arange(len(both)) >= nb)
        given = order >= nb
        before, probes = np.cumsum(given)[~given], order[~given]
        by = by.take(order[given] - nb)
        sweep, out = Sweep(self, by), np.zeros(nb, dtype=bool)
        cuts = np.searchsorted(before, np.arange(0, len(by) + SWEPT, SWEPT))
        for i, k in enumerate(range(0, len(by) + 1, SWEPT)):
            at = probes[cuts[i] : cuts[i + 1] if i + 1 < len(cuts) else nb]
            part = by.take(slice(k, k + SWEPT))
            if len(at):
                beaten = sweep.beats(b.take(at))
                left = np.flatnonzero(~beaten)
                if len(left) and len(part):
                    beaten[left] = self._pairwise(b.take(at[left]), part)
                out[at] = beaten
            if i + 1 >= len(cuts) or cuts[i + 1] >= nb:
                break
            sweep.insert(part)
        return out

    def skyline(self, rows: Block, given: Block | None = None) -> Block:
        """Rows that no row of the block, and no row of ``given``, dominates; sorted, so that nothing is ever revoked."""
        rows = rows.sorted()
        if given is not None and len(given):
            rows = rows.take(~self.dominated(rows, given))
        if len(rows) > 4 * SWEPT and Sweep.pays(self, len(rows), rows):
            return self._swept_skyline(rows)
        done: list[Block] = []
        for lo, hi in growing(len(rows), ROWS):
            part = rows.take(slice(lo, hi))
            for d in done:
                if not len(part):
                    break
                part = part.take(~self.dominated(part, d))
            part = part.take(~self.matrix(part, part).any(axis=0))
            if len(part):
                done.append(part)
            self.counters.peak = max(self.counters.peak, sum(map(len, done)))
        out = Block.concat(done) if done else rows.take(slice(0, 0))
        self.counters.emitted += len(out)
        return out

    def _swept_skyline(self, rows: Block) -> Block:
        rows = rows.take(~self._pairwise(rows, rows.take(slice(0, ROWS))))
        sweep, every, keep = Sweep(self, rows), rows.in_order(), np.zeros(len(rows), dtype=bool)
        t, o = rows.t[every], rows.o[every]
        first = np.ones(len(every), dtype=bool)  # of equal rows one is compared, and all share its fate
        first[1:] = (t[1:] != t[:-1]).any(axis=1) | (o[1:] != o[:-1]).any(axis=1)
        order, lo = every[first], 0
        while lo < len(order):  # what the sweep beats at once makes room for more rows in a step
            at, taken = [], 0
            while lo < len(order) and taken < SWEPT:
                new = order[lo : lo + SWEPT - taken]
                lo += len(new)
                new = new[~sweep.beats(rows.take(new))]
                at.append(new)
                taken += len(new)
            at = np.concatenate(at)
            part = rows.take(at)
            fine = ~self._pairwise(part, part)
            keep[at[fine]] = True
            sweep.insert(part.take(fine))
        keep[every] = keep[order][np.cumsum(first) - 1]
        out = rows.take(keep)
        self.counters.peak = max(self.counters.peak, len(out))
        self.counters.emitted += len(out)
        return out

    def counts(self, rows: Block, by: Block) -> np.ndarray:
        """How many rows of ``by`` dominate each row."""
        out = np.zeros(len(rows), np.int64)
        for lo in range(0, len(rows), COLS):
            for k in range(0, len(by), ROWS):
                out[lo : lo + COLS] += self.matrix(by.take(slice(k, k + ROWS)), rows.take(slice(lo, lo + COLS))).sum(axis=0)
        return out


def _narrowed(b: Block, by: Block) -> tuple[Block, Block]:
    """Coordinates as ranks in the smallest type that holds them: comparisons say the same."""
    out = np.empty((len(b) + len(by), b.t.shape[1]), np.uint16)
    for j in range(b.t.shape[1]):
        values, ranks = np.unique(np.concatenate((b.t[:, j], by.t[:, j])), return_inverse=True)
        if len(values) > 1 << 16:
            return b, by
        out[:, j] = ranks
    return Block(np.asfortranarray(out[: len(b)]), b.o, b.score, b.at), Block(np.asfortranarray(out[len(b) :]), by.o, by.score, by.at)


class Sweep:
    """Rows taken in along the first coordinate, for up to three coordinates and few combinations of PO values.

    For each combination of PO values the table holds the least last coordinate
    among the rows taken in whose values reach it; with three coordinates one
    for each node of a tree of prefixes over the ranks of the middle one.  A row
    that comes later in order of its coordinates is dominated if its entry is no
    larger than its own last coordinate.  An entry without rows is not a number.
    """

    def __init__(self, order: Order, by: Block):
        self.order, self.m, self.k = order, by.t.shape[1], by.o.shape[1]
        self.sides = [r.shape[1] for r in order.reach]
        self.middle = np.unique(by.t[:, 1]) if self.m == 3 else np.zeros(0)
        self.below = [[np.flatnonzero(x) for x in r] for r in order.reach]
        self.least = np.full(int(np.prod(self.sides, dtype=np.int64)) * (len(self.middle) + 1 if self.m == 3 else 1), np.nan)

    @staticmethod
    def pays(order: Order, probes: int, by: Block) -> bool:
        """Whether a sweep can be made, and costs fewer steps than comparing pairs."""
        m, k = by.t.shape[1], len(order.reach)
        if not 1 <= m <= 3 or not all(isinstance(r, np.ndarray) for r in order.reach) or k != by.o.shape[1]:
            return False
        cells = float(np.prod([r.shape[1] for r in order.reach])) if k else 1.0
        if m == 3:
            if cells * (len(by) + 1) > CELLS and cells * (len(np.unique(by.t[:, 1])) + 1) > CELLS:
                return False
            spread = np.prod([max(1.0, float(r.sum()) / len(r)) for r in order.reach]) if k else 1.0
            taken = SWEPT * spread * 64
        else:
            if cells > CELLS:
                return False
            taken = sum(cells * float(r.sum()) / len(r) for r in order.reach) + cells
        return taken * len(by) / SWEPT + probes * SWEPT < probes * len(by) / 4

    def _last(self, rows: Block) -> np.ndarray:
        return rows.t[:, -1] if self.m > 1 else np.zeros(len(rows))

    def insert(self, rows: Block) -> None:
        if not len(rows):
            return
        if self.m == 3:
            return self._insert_ranked(rows)
        now = np.full(len(self.least), np.nan)
        np.fmin.at(now, self._cells(rows), self._last(rows))
        now = now.reshape(self.sides)
        for j, below in enumerate(self.below):
            own = np.ascontiguousarray(np.moveaxis(now, j, 0))
            reached = np.full_like(own, np.nan)
            for v in np.unique(rows.o[:, j]):
                reached[below[v]] = np.fmin(reached[below[v]], own[v])
            now = np.moveaxis(reached, 0, j)
        self.least = np.fmin(self.least, np.ascontiguousarray(now).reshape(-1))

    def _cells(self, rows: Block) -> np.ndarray:
        cell = np.zeros(len(rows), np.int64)
        for j, side in enumerate(self.sides):
            cell = cell * side + rows.o[:, j]
        return cell

    def _insert_ranked(self, rows: Block) -> None:
        cell, row = np.zeros(len(rows), np.int64), np.arange(len(rows))
        for j, below in enumerate(self.below):
            sizes = np.array([len(below[v]) for v in rows.o[row, j]], np.int64)
            reached = np.concatenate([below[v] for v in rows.o[row, j]]) if len(row) else np.zeros(0, np.int64)
            cell, row = np.repeat(cell, sizes) * self.sides[j] + reached, np.repeat(row, sizes)
        rank, last = np.searchsorted(self.middle, rows.t[row, 1]) + 1, rows.t[row, 2]
        n = len(self.middle)
        while len(rank):
            np.fmin.at(self.least, cell * (n + 1) + rank, last)
            rank = rank + (rank & -rank)
            on = rank <= n
            cell, rank, last = cell[on], rank[on], last[on]

    def beats(self, rows: Block) -> np.ndarray:
        """Which rows, all later in order than those taken in, one of these dominates."""
        self.order.counters.checks += len(rows)
        cell = self._cells(rows)
        if self.m < 3:
            return self.least[cell] <= self._last(rows)
        rank = np.searchsorted(self.middle, rows.t[:, 1], side="right")
        best, start = np.full(len(rows), np.nan), cell * (len(self.middle) + 1)
        while rank.any():
            best = np.fmin(best, self.least[start + rank])
            rank = rank & (rank - 1)
        return best <= rows.t[:, 2]


class DominanceIndex:
    """Skyline rows as virtual points (coordinates, lo, hi), asked by Boolean range queries.

    A row has a virtual point for each combination of its values' intervals.
    New points wait in a buffer; a full buffer is packed, together with all runs
    that are no larger, into one run of tight blocks along a Z-order, so there
    are logarithmically many runs.  A query opens the blocks whose least corner
    lies in its range and stops at the first point it finds.
    """

    def __init__(self, spec: SkylineSpec, capacity: int = 64):
        self.spec, self.capacity = spec, capacity
        self.buffer: list[np.ndarray] = []
        self.runs: list[tuple[np.ndarray, np.ndarray]] = []  # points, least corner of each capacity of them
        self.rows: set[bytes] = set()
        self.visited = 0

    def _virtual(self, t: np.ndarray, intervals: Sequence[Sequence[tuple[int, int]]]) -> np.ndarray:
        """Coordinates to be no larger in: TO coordinates, lo and -hi of each attribute."""
        rows = [list(map(float, t))]
        for label in intervals:
            rows = [r + [float(lo), -float(hi)] for r in rows for lo, hi in label]
        return np.array(rows).reshape(len(rows), -1)

    def labels_of(self, o: np.ndarray) -> list[list[tuple[int, int]]]:
        """The intervals of a row's values; null, numbered after the last value, is one that all values reach if it counts as worst."""
        null = lambda t: [(t.n + 1, t.n + 1)]
        worst = null if self.spec.nulls == "worst" else lambda t: []
        return [[*t.intervals[t.by_ordinal[x]], *worst(t)] if x <= t.n else null(t) for t, x in zip(self.spec.labels, o)]

    @staticmethod
    def _name(t: np.ndarray, o: np.ndarray) -> bytes:
        return np.asarray(t, np.float64).tobytes() + np.asarray(o, np.int64).tobytes()

    def insert(self, t: np.ndarray, o: np.ndarray) -> None:
        self.rows.add(self._name(t, o))
        self.buffer.append(self._virtual(t, self.labels_of(o)))
        if sum(map(len, self.buffer)) >= self.capacity:
            points, self.buffer = np.concatenate(self.buffer), []
            while self.runs and len(self.runs[-1][0]) <= len(points):
                points = np.concatenate((self.runs.pop()[0], points))
            points = points[z_sorted(points)]
            self.runs.append((points, np.minimum.reduceat(points, np.arange(0, len(points), self.capacity), axis=0)))

    def __len__(self) -> int:
        return sum(map(len, self.buffer)) + sum(len(p) for p, _ in self.runs)

    def _blocks(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(least corner, points) of all blocks."""
        for points, corners in self.runs:
            for i, corner in enumerate(corners):
                yield corner, points[i * self.capacity : (i + 1) * self.capacity]
        for points in self.buffer:
            yield points.min(axis=0), points

    def any_in(self, probe: np.ndarray) -> bool:
        """Whether some point is no larger than the probe in all coordinates."""
        return bool(self.any_of(np.asarray(probe)[None, :])[0])

    def any_of(self, probes: np.ndarray) -> np.ndarray:
        """The same for many probes; those that are answered leave the search."""
        out = np.zeros(len(probes), dtype=bool)
        for corner, points in self._blocks():
            asked = np.flatnonzero(~out & (corner <= probes).all(axis=1))
            self.visited += len(asked)
            if len(asked):
                hit = np.ones((len(asked), len(points)), dtype=bool)
                for j in range(points.shape[1]):
                    hit &= points[None, :, j] <= probes[asked, None, j]
                out[asked[hit.any(axis=1)]] = True
        return out

    def dominated(self, rows: Block) -> np.ndarray:
        """Marks rows that an inserted row dominates: one stab for each PO attribute's own number.  A row equal to an inserted one never is."""
        posts = []
        for j, table in enumerate(self.spec.labels):
            post = np.array([0, *(table.tree[v][1] for v in table.by_ordinal[1:]), table.n + 1], float)[rows.o[:, j]]
            posts += [post, -post]
        found = self.any_of(np.column_stack([rows.t, *posts])) if len(self) else np.zeros(len(rows), dtype=bool)
        for i in np.flatnonzero(found):
            found[i] = self._name(rows.t[i], rows.o[i]) not in self.rows
        return found

    def any_dominator(self, t: np.ndarray, o: np.ndarray) -> bool:
        """Whether an inserted row dominates this one."""
        t, o = np.asarray(t, float), np.asarray(o, np.int64)
        return bool(self.dominated(Block(t[None, :], o[None, :], np.zeros(1), np.zeros(1, np.int64)))[0])

    def covers(self, t: np.ndarray, ranges: Sequence[Sequence[tuple[int, int]]]) -> bool:
        """Whether for every combination of a block's range labels some point is no larger than its corner: closed test."""
        return all(self.any_in(p) for p in self._virtual(t, ranges))


def z_sorted(points: np.ndarray, bits: int = 8) -> np.ndarray:
    """Positions of points along a Z-order of their coordinates' ranks; ties by the coordinates."""
    n, d = points.shape
    bits = min(bits, 62 // max(1, d))
    code = np.zeros(n, np.int64)
    for j in range(d):
        rank = np.searchsorted(np.sort(points[:, j]), points[:, j]) * (1 << bits) // max(1, n)
        for bit in range(bits):
            code |= (rank >> bit & 1) << (bit * d + j)
    return np.lexsort([*(points[:, j] for j in range(d - 1, -1, -1)), code])


def block_dominated(corner: np.ndarray, first: Sequence[int], last: Sequence[int], rows: Block, order: Order, ranges: Sequence[RangeLabels] | None = None, budget: float = np.inf) -> bool:
    """Whether every possible row of a block (TO corner, ordinal ranges) is dominated by some row.

    Strict: a row counts against the block if a TO coordinate is strictly
    smaller or one of its values lies outside the block's ordinal range, so that
    ties are never pruned.  A test whose last step would cost more than
    ``budget`` row comparisons is given up: opening the block is cheaper then.
    """
    order.counters.checks += len(rows)
    near = (rows.t <= corner).all(axis=1)
    strict = (rows.t < corner).any(axis=1)
    for j in range(rows.o.shape[1]):
        strict |= (rows.o[:, j] < first[j]) | (rows.o[:, j] > last[j])
    rows = rows.take(near & strict)
    if not len(rows):
        return False
    if not order.reach:
        return True
    spans = [np.arange(a, b + 1) for a, b in zip(first, last)]
    if ranges is not None and len(spans) == 1:  # a row whose label holds the whole merged range covers it alone
        labels = ranges[0].labels
        need = ranges[0](first[0], last[0])
        for o in np.unique(rows.o[:, 0]):
            if o > labels.n:
                continue
            own = labels.intervals[labels.by_ordinal[o]]
            if all(any(lo <= a and b <= hi for lo, hi in own) for a, b in need):
                return True
    for edge in (0, -1):  # the block's first and last values alone refute most blocks
        one = np.ones(len(rows), dtype=bool)
        for j, reach in enumerate(order.reach):
            one &= reach[rows.o[:, j], spans[j][edge]]
        if not one.any():
            return False
    if len(rows) * np.prod([float(len(x)) for x in spans]) / 16 > budget:
        return False
    hits = [reach[rows.o[:, j, None], spans[j][None, :]] for j, reach in enumerate(order.reach)]
    if len(hits) == 1:
        return bool(hits[0].any(axis=0).all())
    if len(hits) == 2:  # some row covers both values of a pair: a product of counts
        return bool((hits[0].T.astype(np.float32) @ hits[1].astype(np.float32) > 0).all())
    covered = np.zeros([len(s) for s in spans], dtype=bool)
    for i in range(len(rows)):
        hit = hits[0][i]
        for h in hits[1:]:
            hit = hit[..., None] & h[i]
        covered |= hit
        if covered.all():
            return True
    return False
