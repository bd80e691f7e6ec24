"""Column forms of the label operations: built-in expressions only, no Python in the plan."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from partialsky.domains.labels import LabelTable

MASK_BITS = 62


def merge_intervals_col(intervals: Column) -> Column:
    """array<struct<lo, hi>>: overlapping, nested and adjacent integer intervals become one."""
    empty = F.filter(intervals, lambda x: F.lit(False))

    def step(done: Column, x: Column) -> Column:
        last = F.try_element_at(done, F.lit(-1))
        wider = F.struct(last["lo"].alias("lo"), F.greatest(last["hi"], x["hi"]).alias("hi"))
        touches = (F.size(done) > 0) & (x["lo"] <= last["hi"] + 1)
        return F.when(touches, F.concat(F.slice(done, F.lit(1), F.size(done) - 1), F.array(wider))).otherwise(F.concat(done, F.array(x)))

    return F.aggregate(F.array_sort(intervals), empty, step)


def prefers_col(ix: Column, iy: Column) -> Column:
    """Containment form over interval arrays."""
    return (ix != iy) & F.forall(iy, lambda y: F.exists(ix, lambda x: (x["lo"] <= y["lo"]) & (y["hi"] <= x["hi"])))


def reaches_col(ix: Column, post_y: Column) -> Column:
    """Stab form: a label that holds a postorder number."""
    return F.exists(ix, lambda x: (x["lo"] <= post_y) & (post_y <= x["hi"]))


def intervals_literal(labels: LabelTable, node: int) -> Column:
    return F.array(*(F.struct(F.lit(lo).alias("lo"), F.lit(hi).alias("hi")) for lo, hi in labels.intervals[node]))


def dominates_col(a: str, b: str, m: int, k: int, masks: list[bool]) -> Column:
    """Row a dominates row b, over working columns of two aliases; masks: which PO attributes have bit masks."""
    no_worse, strict = F.lit(True), F.lit(False)
    for j in range(m):
        x, y = F.col(f"{a}._t{j}"), F.col(f"{b}._t{j}")
        no_worse, strict = no_worse & (x <= y), strict | (x < y)
    for j in range(k):
        x, y = F.col(f"{a}._o{j}"), F.col(f"{b}._o{j}")
        if masks[j]:
            better = F.col(f"{a}._m{j}").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), y.cast("int"))) != 0
        else:
            better = reaches_col(F.col(f"{a}._i{j}"), F.col(f"{b}._p{j}"))
        no_worse, strict = no_worse & better, strict | (x != y)
    return no_worse & strict
