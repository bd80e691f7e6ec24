"""Properties of visiting orders, and of dominance checks on small data."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partialsky.dominance import COLS, ROWS, Block, Order
from partialsky.domains.labels import LabelTable, prefers
from partialsky.operators.crossfilter import FEW_PAIRS, _block, in_blocks
from partialsky.plans.encode import completed, encode
from partialsky.spec import SkylineSpec
from partialsky.storage import written

VISIT_ROWS = 20_000  # rows of a block


@dataclass(frozen=True)
class Exactness:
    pairs: int
    missed: int
    invented: int


def check_exactness(labels: LabelTable, check: str = "intervals") -> Exactness:
    """Compares a preference check with path existence for all pairs of nodes: stab, intervals (containment) or tree."""
    below = labels.domain.closure()
    n = labels.n
    if check == "intervals":
        said = {(x, y) for x in range(n) for y in range(n) if x != y and prefers(labels.intervals[x], labels.intervals[y])}
    else:
        reach = labels.reach if check == "stab" else labels.tree_reach
        said = {(int(labels.by_ordinal[a]), int(labels.by_ordinal[b])) for a, b in np.argwhere(reach[1:, 1:]) + 1 if a != b}
    true = {(x, y) for x in range(n) for y in below[x]}
    return Exactness(len(true), len(true - said), len(said - true))


def precedence_violations(df: DataFrame, spec: SkylineSpec, order: str = "ordinal") -> DataFrame:
    """(n): pairs in which a row would be visited no later than one of its dominators.

    order: ordinal (score over ordinals) or tree (score over the tree interval's
    lo and n - hi, as a transformation of PO attributes into two TO ones has it).
    """
    spec = completed(df, spec)
    rows = encode(df, spec)
    if order == "tree":
        key = F.lit(0.0)
        for j in range(spec.m):
            key = key + F.col(f"_t{j}")
        for j, t in enumerate(spec.labels):
            at = F.create_map(*(F.lit(x) for v, o in enumerate(t.ordinals) for x in (o, float(t.tree[v][0] + t.n - t.tree[v][1]))))
            key = key + at[F.col(f"_o{j}")]
    else:
        key = F.col("_score")
    return violating_pairs(rows.withColumn("_visit", key), spec)


def violating_pairs(rows: DataFrame, spec: SkylineSpec, size: int = VISIT_ROWS) -> DataFrame:
    """(n): pairs of encoded rows with ``_visit`` in which a row dominates another one and comes up no earlier.

    Equal rows are counted once, with their number.  The rest is cut into blocks
    by coordinates and ``_visit``; a summary of the blocks rules out most pairs
    of them, and a join compares the others.
    """
    m, k, reach = spec.m, spec.k, spec.reach
    work = [f"_t{j}" for j in range(m)] + [f"_o{j}" for j in range(k)]
    each = written(rows.groupBy(*work, "_visit").agg(F.count(F.lit(1)).alias("_times")), "visits")
    blocks = in_blocks(each, ["_visit", *work[:m]], each.count(), size)
    names = [*work, "_visit"]
    box = lambda side: blocks.groupBy("_block").agg(*(f(c).alias(f"{side}{name}{i}") for i, c in enumerate(names) for name, f in (("lo", F.min), ("hi", F.max)))).withColumnRenamed("_block", f"_{side}")
    able = F.col(f"ahi{m + k}") >= F.col(f"blo{m + k}")
    for i in range(m + k):  # ordinals are a linear extension
        able = able & (F.col(f"alo{i}") <= F.col(f"bhi{i}"))
    pairs = written(box("a").join(box("b"), able).select("_a", "_b"), "pairs")
    near = F.broadcast(pairs) if pairs.count() <= FEW_PAIRS else pairs
    left = blocks.select(F.col("_block").alias("_a"), *names, "_times").join(near, "_a")
    right = blocks.select(F.col("_block").alias("_b"), *names, "_times").join(near, "_b")
    right = right.select(*(F.col(c).alias(c) for c in right.columns))

    def met(a: pa.Table, b: pa.Table) -> pa.Table:
        n = 0
        if a.num_rows and b.num_rows:
            n = _violations(_block(a, m, k), a["_visit"].to_numpy(), a["_times"].to_numpy(), _block(b, m, k), b["_visit"].to_numpy(), b["_times"].to_numpy(), Order(reach))
        return pa.table({"n": pa.array([n], pa.int64())})

    return left.groupBy("_a", "_b").cogroup(right.groupBy("_a", "_b")).applyInArrow(met, "n long").agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("n"))


def _violations(a: Block, visit_a: np.ndarray, times_a: np.ndarray, b: Block, visit_b: np.ndarray, times_b: np.ndarray, order: Order) -> int:
    """Pairs (a dominates b, a is visited no earlier than b), each with its number of times.

    With one coordinate, visits of equal PO values come in its order, so that
    the rows of one combination of values that meet a row are a run of it.
    """
    n = 0
    if a.t.shape[1] != 1:
        for i in range(0, len(a), ROWS):
            for j in range(0, len(b), COLS):
                x, y = slice(i, i + ROWS), slice(j, j + COLS)
                hit = order.matrix(a.take(x), b.take(y)) & (visit_a[x, None] >= visit_b[None, y])
                n += int(times_a[x] @ (hit @ times_b[y]))
        return n
    values_a, of_a = np.unique(a.o, axis=0, return_inverse=True)
    values_b, of_b = np.unique(b.o, axis=0, return_inverse=True)
    of_a, of_b = of_a.reshape(-1), of_b.reshape(-1)
    ranks = lambda t, v: np.lexsort((v, t))
    for x, o in enumerate(values_a):
        at = np.flatnonzero(of_a == x)
        at = at[ranks(a.t[at, 0], visit_a[at])]
        t, visit, upto = a.t[at, 0], visit_a[at], np.concatenate(([0], np.cumsum(times_a[at])))
        for y, p in enumerate(values_b):
            if not all(bool(r[int(o[j]), int(p[j])]) for j, r in enumerate(order.reach)):
                continue
            mine = np.flatnonzero(of_b == y)
            end = np.searchsorted(t, b.t[mine, 0], side="left" if (o == p).all() else "right")
            begin = np.searchsorted(visit, visit_b[mine], side="left")
            n += int(((upto[end] - upto[np.minimum(begin, end)]) * times_b[mine]).sum())
    return n


def is_skyline(all_rows: Block, found: Block, spec: SkylineSpec) -> bool:
    """No found row is dominated, and every other row is."""
    order = Order.of(spec)
    if order.dominated(found, all_rows).any():
        return False
    rest = all_rows.take(~np.isin(all_rows.at, found.at))
    return bool(order.dominated(rest, found).all())
