"""The methods compared with, as kernels over a block of encoded rows, and their distributed form.

The methods over tree intervals, and their strata, are rebuilt from remarks and
from the published skyline literature: the text at hand does not describe them.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from partialsky.dominance import Block, Counters, Order, growing
from partialsky.operators.crossfilter import BROADCAST_ROWS, Confirmed, exact_filter
from partialsky.operators.dynamic import DynamicQuery, GroupStore
from partialsky.operators.grid import cell_of, extent, least_below, unbeaten
from partialsky.operators.kernels import filtered, local_skylines
from partialsky.operators.static import _finish, brute_force
from partialsky.plans.blockindex import z_order
from partialsky.plans.bnb import PackedTree, packed_scan
from partialsky.plans.encode import completed, encode
from partialsky.spec import DENSE, SkylineSpec, po
from partialsky.storage import new_path, written

FILE_ROWS = 1_000_000  # rows of a file of a rebuild: a stratum is read by as many tasks as it has files


@dataclass
class Run:
    """rows: places of the skyline's rows in the order they were given out; events: (seconds, rows given out, checks, accesses)."""

    rows: np.ndarray
    counters: Counters
    events: list[tuple[float, int, int, int]] = field(default_factory=list)
    false_hits: int = 0
    strata: int = 1
    seconds: float = 0.0


class _Clock:
    def __init__(self, counters: Counters):
        self.began, self.counters, self.events, self.out = time.perf_counter(), counters, [], []

    def emit(self, at: np.ndarray) -> None:
        if len(at):
            self.out.append(at)
            self.events.append((time.perf_counter() - self.began, sum(map(len, self.out)), self.counters.checks, self.counters.accesses))

    def run(self, **more) -> Run:
        rows = np.concatenate(self.out) if self.out else np.zeros(0, np.int64)
        self.counters.emitted = len(rows)
        return Run(rows, self.counters, self.events, seconds=time.perf_counter() - self.began, **more)


PAGE = 1024


def _pages(rows: Block, counters: Counters, size: int = PAGE):
    """Parts of growing length up to a page, so that the first rows beat others early; a page counts as one access."""
    for lo, hi in growing(len(rows), size):
        counters.accesses += -(-hi // size) - -(-lo // size)
        yield rows.take(slice(lo, hi))


def nested_loop(rows: Block, spec: SkylineSpec) -> Run:
    """Candidates are kept in a window and evicted by later rows; all output at the end."""
    order = Order.of(spec)
    clock, window = _Clock(order.counters), rows.take(slice(0, 0))
    for page in _pages(rows, order.counters):
        page = page.take(~order.dominated(page, window))
        page = page.take(~order.dominated(page, page))
        window = Block.concat((window.take(~order.dominated(window, page)), page))
        order.counters.peak = max(order.counters.peak, len(window))
    clock.emit(window.at)
    return clock.run()


def _in_order(rows: Block, order: Order, clock: _Clock, stop: Callable[[Block], bool] | None = None) -> Run:
    """Pages in a monotone order: what passes is final."""
    held = rows.take(slice(0, 0))
    for page in _pages(rows, order.counters):
        if stop is not None and stop(page):
            break
        page = page.take(~order.dominated(page, held))
        page = page.take(~order.matrix(page, page).any(axis=0)) if len(page) else page
        held = Block.concat((held, page))
        order.counters.peak = max(order.counters.peak, len(held))
        clock.emit(page.at)
    return clock.run()


def sorted_filter(rows: Block, spec: SkylineSpec) -> Run:
    """Sort by a monotone score, then scan."""
    order = Order.of(spec)
    clock = _Clock(order.counters)
    return _in_order(rows.sorted(), order, clock)


def eliminated_filter(rows: Block, spec: SkylineSpec, window: int = 64) -> Run:
    """Strong rows eliminate others while the input is read for sorting; then the sorted scan."""
    order = Order.of(spec)
    clock, strong, kept = _Clock(order.counters), rows.take(slice(0, 0)), []
    for page in _pages(rows, order.counters):
        page = page.take(~order.dominated(page, strong))
        kept.append(page)
        strong = order.skyline(Block.concat((strong, page.take(np.argsort(page.score)[:window])))).take(slice(0, window))
    order.counters.emitted = 0
    return _in_order((Block.concat(kept) if kept else rows).sorted(), order, clock)


def _shifted(rows: Block) -> np.ndarray:
    return rows.t - rows.t.min(axis=0) if len(rows) else rows.t


def least_coordinate(rows: Block, spec: SkylineSpec, stop: bool = True) -> Run:
    """Sort by the least coordinate, ties by the sum; stop when a row is sure to beat all that is unread.

    The row has its largest coordinate below every unread least coordinate, and
    values that are preferred to, or equal, all values of each PO attribute.
    """
    order = Order.of(spec)
    clock, t = _Clock(order.counters), _shifted(rows)
    if not spec.m:
        return _in_order(rows.sorted(), order, clock)
    least, greatest = t.min(axis=1, initial=np.inf), t.max(axis=1, initial=-np.inf)
    by = np.lexsort([*(rows.o[:, j] for j in range(spec.k)), *(t[:, j] for j in range(spec.m)), rows.score, least])
    whole = np.ones(len(rows), dtype=bool)
    for j, (reach, label) in enumerate(zip(order.reach, spec.labels)):
        top = reach[:, 1 : label.n + 1].all(axis=1) if isinstance(reach, np.ndarray) else reach.top
        whole &= top[rows.o[:, j]]
    best = np.minimum.accumulate(np.where(whole, greatest, np.inf)[by]) if len(rows) else greatest
    place = {int(a): i for i, a in enumerate(rows.at[by])}

    def ended(page: Block) -> bool:
        i = place[int(page.at[0])]
        return stop and i > 0 and best[i - 1] < least[by][i]

    return _in_order(rows.take(by), order, clock, ended)


def coordinate_lists(rows: Block, spec: SkylineSpec) -> Run:
    """Rows stand in the list of the attribute where they are best; the lists are scanned in step."""
    order = Order.of(spec)
    clock = _Clock(order.counters)
    if not spec.m or not len(rows):
        return _in_order(rows.sorted(), order, clock)
    t = _shifted(rows)
    where, least = t.argmin(axis=1), t.min(axis=1)
    lists = [np.flatnonzero(where == j) for j in range(spec.m)]
    lists = [x[np.lexsort((rows.score[x], least[x]))] for x in lists]
    at, held = [0] * spec.m, rows.take(slice(0, 0))
    while any(a < len(x) for a, x in zip(at, lists)):
        level = min(least[x[a]] for a, x in zip(at, lists) if a < len(x))
        batch = []
        for j, x in enumerate(lists):
            end = int(np.searchsorted(least[x], level, side="right"))
            if end > at[j]:
                order.counters.accesses += 1
                batch.append(x[at[j] : end])
                at[j] = end
        page = order.skyline(rows.take(np.concatenate(batch)), held)  # equal least coordinates: in order of the sum
        held = Block.concat((held, page))
        order.counters.peak = max(order.counters.peak, len(held))
        clock.emit(page.at)
    return clock.run()


def boxes(rows: Block, spec: SkylineSpec, memory_index: bool = False, range_labels: str = "dyadic") -> Run:
    """Branch and bound over a packed tree with exact labels; rows are given out as they settle."""
    order = Order.of(spec)
    clock = _Clock(order.counters)
    packed_scan(PackedTree.over(rows), spec, order, lambda new: clock.emit(new.at), memory_index, range_labels)
    return clock.run()


def as_intervals(rows: Block, spec: SkylineSpec) -> Block:
    """Every PO attribute as two TO ones, by its tree interval: a value covers another one if it is no larger in both."""
    t = [rows.t]
    for j, table in enumerate(spec.labels):
        of = np.full((table.n + 2, 2), table.n + 1.0)  # null, after the last value, lies inside all
        for v, (lo, hi) in enumerate(table.tree):
            of[table.ordinals[v]] = lo, table.n - hi
        t.append(of[rows.o[:, j]])
    t = np.hstack(t)
    return Block(t, np.zeros((len(rows), 0), np.int64), t.sum(axis=1), rows.at)


class ByTrees(Order):
    """Comparisons of rows in the transformed space by the tree matrices of their values, which relate the same pairs.

    Rows name their places in ``own``; boxes are compared in the transformed space.
    """

    def __init__(self, own: Block, spec: SkylineSpec, counters: Counters):
        super().__init__([], counters)
        self.own, self.values = own, Order(spec.tree_reach, counters)

    def dominated(self, b: Block, by: Block) -> np.ndarray:
        return self.values.dominated(self.own.take(b.at), self.own.take(by.at))

    def skyline(self, rows: Block, given: Block | None = None) -> Block:
        own = self.own.take(rows.at)
        found = self.values.skyline(Block(own.t, own.o, own.score, np.arange(len(own))), None if given is None else self.own.take(given.at))
        return rows.take(found.at).sorted()


def tree_candidates(rows: Block, spec: SkylineSpec, counters: Counters) -> np.ndarray:
    """Places in the block of rows that tree intervals let pass, in the order in which boxes over the transformed space bring them up."""
    own, found = Block(rows.t, rows.o, rows.score, np.arange(len(rows))), []
    loose = ByTrees(own, spec, counters) if all(t.n <= DENSE for t in spec.labels) else Order([], counters)
    packed_scan(PackedTree.over(as_intervals(own, spec)), spec, loose, lambda new: found.append(new.at))
    return np.concatenate(found) if found else np.zeros(0, np.int64)


def tree_interval(rows: Block, spec: SkylineSpec) -> Run:
    """Boxes over tree intervals bring up candidates, out of precedence; then all are cross-examined, and all output comes at the end."""
    exact = Order.of(spec)
    clock = _Clock(exact.counters)
    found = rows.take(tree_candidates(rows, spec, exact.counters))
    final = found.take(~exact.dominated(found, found))
    clock.emit(final.at)
    return clock.run(false_hits=len(found) - len(final))


def strata_of(rows: Block, spec: SkylineSpec, fine: bool) -> np.ndarray:
    """The sum over PO attributes of the most non-tree edges on a path to the value; or whether there are any."""
    out = np.zeros(len(rows), np.int64)
    for j, table in enumerate(spec.labels):
        crossings = np.zeros(table.n + 2, np.int64)
        for v, c in enumerate(table.crossings):
            crossings[table.ordinals[v]] = c
        crossings[table.n + 1] = max(table.crossings, default=0)
        out += crossings[rows.o[:, j]]
    return out if fine else (out > 0).astype(np.int64)


def strata(rows: Block, spec: SkylineSpec, fine: bool = True) -> Run:
    """Strata one after the other, each with a tree of its own: its candidates are cross-examined with earlier strata and among themselves, and output when the stratum is done."""
    exact = Order.of(spec)
    clock, held, false_hits = _Clock(exact.counters), rows.take(slice(0, 0)), 0
    level = strata_of(rows, spec, fine)
    names = np.unique(level)
    for s in names:
        part = rows.take(np.flatnonzero(level == s))
        part = part.take(tree_candidates(part, spec, exact.counters))
        final = part.take(~exact.dominated(part, held))
        final = final.take(~exact.dominated(final, final))
        false_hits += len(part) - len(final)
        held = Block.concat((held, final))
        exact.counters.peak = max(exact.counters.peak, len(held))
        clock.emit(final.at)
    return clock.run(false_hits=false_hits, strata=len(names))


def strata_coarse(rows: Block, spec: SkylineSpec) -> Run:
    return strata(rows, spec, fine=False)


KINDS: dict[str, Callable[[Block, SkylineSpec], Run]] = {
    "nested_loop": nested_loop,
    "sorted_scan": sorted_filter,
    "eliminated_scan": eliminated_filter,
    "early_stop_scan": least_coordinate,
    "coordinate_lists": coordinate_lists,
    "branch_bound": boxes,
    "tree_interval": tree_interval,
    "strata_coarse": strata_coarse,
    "strata_fine": strata,
}


def baseline_skyline(df: DataFrame, spec: SkylineSpec, kind: str, rows: int = BROADCAST_ROWS) -> DataFrame:
    """A baseline's skyline: its kernel on each partition, then the exact filter among what is left, however much that is."""
    spec = completed(df, spec)
    if kind == "brute_force":
        return _finish(brute_force(df, spec), spec)
    run = KINDS[kind]
    left = local_skylines(encode(df, spec), spec, kernel=lambda block, order: run(block, spec).rows)
    return _finish(exact_filter(left, spec, rows), spec)


@dataclass
class Rebuilt:
    """What a rebuild makes for one query: rows sorted by stratum and boxes, the boxes of each stratum's tree, and a row's cell and the table of a grid over all rows."""

    spec: SkylineSpec
    data: DataFrame
    boxes: DataFrame
    strata: list[int]
    cell: Column
    beaten: tuple | None


def rebuild(store: GroupStore, query: DynamicQuery, fine: bool = True) -> Rebuilt:
    """For a query's orders: new labels, all rows dealt anew to strata, a directory for each, in Z-order, and a tree bulk-loaded for each stratum; then a grid over what was written."""
    spec = SkylineSpec([*store.to_attrs, *(po(c, query.orders[c]) for c in store.po_names)])
    rows = encode(store.data.select(*store.columns()), spec)
    level = F.lit(0)
    for j, table in enumerate(spec.labels):
        crossings = [0] * (table.n + 2)
        for v, c in enumerate(table.crossings):
            crossings[table.ordinals[v]] = c
        crossings[-1] = max(table.crossings, default=0)
        level = level + F.element_at(F.array(*map(F.lit, crossings)), F.col(f"_o{j}") + 1)
    rows = rows.withColumn("_stratum", level if fine else (level > 0).cast("int"))
    work = [f"_t{j}" for j in range(spec.m)] + [f"_o{j}" for j in range(spec.k)]
    n = max(int(store.spark.conf.get("spark.sql.shuffle.partitions")), -(-(store.corners.agg(F.sum("rows")).first()[0] or 0) // FILE_ROWS))
    ranged = rows.withColumn("_z", z_order(rows, spec)).repartitionByRange(n, "_stratum", "_z", *work).sortWithinPartitions("_stratum", "_z")
    path = new_path(store.spark, "rebuilt")
    ranged.write.partitionBy("_stratum").parquet(path)
    data = store.spark.read.schema(ranged.schema).parquet(path)
    boxes = written(data.groupBy("_stratum", F.floor(F.col("_z") / F.lit(1 << 8)).alias("box")).agg(*(f(c).alias(f"{name}{c}") for c in work for name, f in (("lo", F.min), ("hi", F.max))), F.count(F.lit(1)).alias("rows")), "boxes")
    cell, beaten = F.lit(0), None
    if spec.m > 1:
        cell = cell_of(data.agg(*extent(spec.m)).first().asDict(), spec.m)
        ordinals, last = [f"_o{j}" for j in range(spec.k)], f"_t{spec.m - 1}"
        beaten = least_below(data.select(cell.alias("_cell"), *ordinals, last), spec)
    return Rebuilt(spec, data, boxes, sorted(r[0] for r in boxes.select("_stratum").distinct().collect()), cell, beaten)


def baseline_dynamic(store: GroupStore, query: DynamicQuery, kind: str = "strata_fine") -> DataFrame:
    """The rebuild for every query, and then the strata, each from its tree: boxes that confirmed rows beat are not read, and of the others no row that the grid shows to be beaten."""
    if kind not in ("strata_fine", "strata_coarse"):
        spec = SkylineSpec([*store.to_attrs, *(po(c, query.orders[c]) for c in store.po_names)])
        return baseline_skyline(store.data.select(*store.columns()), spec, kind)
    built = rebuild(store, query, kind == "strata_fine")
    spec, sky, out = built.spec, Confirmed(built.spec), None
    work = [f"_t{j}" for j in range(spec.m)] + [f"_o{j}" for j in range(spec.k)]
    for s in built.strata:
        part = built.data.where(F.col("_stratum") == s)
        if len(sky.strongest):
            # a box falls by a row that is no worse than its least corner and whose values reach all others, whatever the box holds
            roots = sky.strongest.take(_reaching_all(sky.strongest, spec))
            if len(roots):
                corner = built.boxes.where(F.col("_stratum") == s).select("box", *(F.col(f"lo{c}").alias(c) for c in work), F.lit(0.0).alias("_score"))
                left = filtered(corner, spec, roots).select("box")
                part = part.join(F.broadcast(left), F.floor(F.col("_z") / F.lit(1 << 8)) == F.col("box"), "left_semi")
        kernel = lambda block, order: tree_candidates(block, spec, order.counters)
        part = unbeaten(part.drop("_stratum", "_z"), built.cell, built.beaten, spec)
        done = sky.add(local_skylines(part, spec, kernel=kernel))
        if done is not None:
            out = done if out is None else out.unionByName(done)
    return built.data.limit(0).select("_row.*") if out is None else out.select("_row.*")


def _reaching_all(rows: Block, spec: SkylineSpec) -> np.ndarray:
    """Places of rows whose values are preferred to, or equal, all values."""
    whole = np.ones(len(rows), dtype=bool)
    for j, (reach, label) in enumerate(zip(spec.reach, spec.labels)):
        whole &= (reach[:, 1 : label.n + 1].all(axis=1) if isinstance(reach, np.ndarray) else reach.top)[rows.o[:, j]]
    return np.flatnonzero(whole)


def false_hits(df: DataFrame, spec: SkylineSpec) -> DataFrame:
    """Rows that tree intervals let pass although all preferences together beat them."""
    spec = completed(df, spec)
    loose = written(exact_filter(local_skylines(encode(df, spec), spec, tree_only=True), spec, tree_only=True), "loose")
    work = [*(f"_t{j}" for j in range(spec.m)), *(f"_o{j}" for j in range(spec.k))]
    exact = exact_filter(loose, spec).select(*work).distinct()
    return loose.join(exact, work, "left_anti").select("_row.*")
