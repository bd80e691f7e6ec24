"""A grid over all coordinates but the last: the least last coordinate in each cell, by PO values.

A row is beaten for certain if a row of an equal or preferred value, in a cell
that is lower in every coordinate of the grid, is no larger in the last one.
The grid so drops most beaten rows before they reach a kernel, and never
another row; rows that tie share a cell, which is not lower than itself.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from partialsky.spec import SkylineSpec

BITS, ENTRIES = 14, 1 << 20  # bits of a cell's number; entries, at most, of the table that is broadcast (8 MB)


def cell_bits(m: int) -> int:
    """Bits of each coordinate in a cell's number; 0 without a grid."""
    return min(10, BITS // (m - 1)) if m > 1 else 0


def extent(m: int) -> list[Column]:
    """The aggregates that ``cell_of`` takes."""
    return [f(f"_t{j}").alias(f"{name}{j}") for j in range(m - 1) for name, f in (("lo", F.min), ("hi", F.max))]


def cell_of(found: dict, m: int) -> Column:
    """The cell's number, monotone in each coordinate; 0 for all rows where a coordinate has no finite range."""
    bits, out = cell_bits(m), F.lit(0)
    if not bits or not all(found[f"{name}{j}"] is not None and math.isfinite(found[f"{name}{j}"]) for j in range(m - 1) for name in ("lo", "hi")):
        return out
    for j in range(m - 1):
        lo, hi = found[f"lo{j}"], found[f"hi{j}"]
        scale = (1 << bits) / (hi - lo) if hi > lo else 0.0
        place = (F.col(f"_t{j}") - F.lit(lo)) * F.lit(scale if math.isfinite(scale) else 0.0)
        out = F.shiftleft(out, bits).bitwiseOR(F.least(F.floor(place), F.lit((1 << bits) - 1)).cast("int"))
    return out


def least_below(cells: DataFrame, spec: SkylineSpec) -> tuple[np.ndarray, int] | None:
    """From (_o0.., _cell, _t<last>): the table by ordinals and cells, and the bits by which cells were merged; None where it would be too large."""
    bits, m, k = cell_bits(spec.m), spec.m, spec.k
    if not bits or not all(isinstance(r, np.ndarray) for r in spec.reach):
        return None
    sides = [r.shape[1] for r in spec.reach]
    merged = 0
    while math.prod(sides) << ((bits - merged) * (m - 1)) > ENTRIES:
        merged += 1
        if merged == bits:
            return None
    own, side = F.lit(0), (1 << bits) - 1
    for j in range(m - 1):
        part = F.shiftright("_cell", bits * (m - 2 - j)).bitwiseAND(F.lit(side))
        own = F.shiftleft(own, bits - merged).bitwiseOR(F.shiftright(part, merged))
    names = [f"_o{j}" for j in range(k)]
    found = cells.groupBy(*names, own.alias("_own")).agg(F.min(f"_t{m - 1}").alias("_last")).toArrow()
    least = np.full((*sides, 1 << ((bits - merged) * (m - 1))), np.nan)  # not a number: no rows, which beat nothing
    least[(*(found[c].to_numpy() for c in names), found["_own"].to_numpy())] = found["_last"].to_numpy()
    for j, reach in enumerate(spec.reach):
        before = np.ascontiguousarray(np.moveaxis(least, j, 0))
        after = np.full_like(before, np.nan)
        for u in range(len(before)):
            below = np.flatnonzero(reach[u])
            after[below] = np.fmin(after[below], before[u])
        least = np.moveaxis(after, 0, j)
    least = np.ascontiguousarray(least).reshape(*sides, *[1 << (bits - merged)] * (m - 1))
    for j in range(k, k + m - 1):  # cells that are lower in this coordinate
        lower = np.moveaxis(np.fmin.accumulate(least, axis=j), j, 0)
        shifted = np.full_like(lower, np.nan)
        shifted[1:] = lower[:-1]
        least = np.moveaxis(shifted, 0, j)
    return np.ascontiguousarray(least), merged


def unbeaten(rows: DataFrame, cell: Column, table: tuple[np.ndarray, int] | None, spec: SkylineSpec) -> DataFrame:
    """Encoded rows less those that the grid shows to be beaten."""
    if table is None:
        return rows
    sent, merged = rows.sparkSession.sparkContext.broadcast(table[0]), table[1]
    bits, m, k = cell_bits(spec.m), spec.m, spec.k

    def over(cell: pa.Array, last: pa.Array, *o: pa.Array) -> pa.Array:
        cell = cell.to_numpy(zero_copy_only=False)
        at = (*(x.to_numpy(zero_copy_only=False) for x in o), *((cell >> (bits * (m - 2 - j)) & (1 << bits) - 1) >> merged for j in range(m - 1)))
        return pa.array(~(sent.value[at] <= last.to_numpy(zero_copy_only=False)))

    return rows.where(F.arrow_udf(over, "boolean")(cell, F.col(f"_t{m - 1}"), *(F.col(f"_o{j}") for j in range(k))))
