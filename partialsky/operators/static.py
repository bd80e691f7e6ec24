"""Static skylines: the partial orders are known, and all rows are there."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from partialsky.dominance import Block, Order
from partialsky.functions.columns import dominates_col
from partialsky.operators.crossfilter import BROADCAST_ROWS, exact_filter, final_slices, pairwise, reduce_by_group
from partialsky.operators.kernels import block_of, gathered, local_skylines
from partialsky.plans.encode import completed, encode, masks_of, order_columns
from partialsky.spec import SkylineSpec
from partialsky.storage import written

SEED_ROWS, SALT = 256, 8


def seeds(encoded: DataFrame, spec: SkylineSpec, rows: int = SEED_ROWS) -> Block:
    """The skyline of the rows of least score: they are skyline rows or beaten by such, and beat most others."""
    if not rows:
        return Block.empty(spec.m, spec.k)
    first = encoded.select(*order_columns(spec)).orderBy(*order_columns(spec)).limit(rows)
    return Order.of(spec).skyline(gathered(first, spec))


def candidates(df: DataFrame, spec: SkylineSpec, seed_rows: int = SEED_ROWS, salt: int = SALT) -> DataFrame:
    """Encoded rows that survive in their partition and in their group."""
    encoded = encode(df, spec)
    local = local_skylines(encoded, spec, seeds(encoded, spec, seed_rows))
    return reduce_by_group(local, spec, salt)


def _finish(out: DataFrame, spec: SkylineSpec) -> DataFrame:
    if not spec.keep_ties:
        out = out.dropDuplicates([*(f"_g{i}" for i in range(len(spec.group_by))), *(f"_t{j}" for j in range(spec.m)), *(f"_o{j}" for j in range(spec.k))])
    return out.select("_row.*")


def two_phase(df: DataFrame, spec: SkylineSpec, seed_rows: int = SEED_ROWS, salt: int = SALT, rows: int = BROADCAST_ROWS) -> DataFrame:
    """Local skylines of partitions, then of groups, then the exact filter among what is left."""
    return exact_filter(candidates(df, spec, seed_rows, salt), spec, rows)


def sorted_scan(df: DataFrame, spec: SkylineSpec, rows: int = BROADCAST_ROWS) -> DataFrame:
    """All rows in ranges of score, each range filtered in order of score and then by the earlier ones."""
    encoded = encode(df, spec)
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = encoded.repartitionByRange(n, *order_columns(spec)).sortWithinPartitions(*order_columns(spec))
    return exact_filter(local_skylines(ranged, spec), spec, rows)


def by_sql(df: DataFrame, spec: SkylineSpec) -> DataFrame:
    """An anti join on dominance, after each group of equal PO values has lost rows that one of its best rows beats; no Python."""
    groups = [f"_g{i}" for i in range(len(spec.group_by))]
    rows = encode(df, spec, masks=True)
    o = [f"_o{j}" for j in range(spec.k)]
    if spec.m:  # the row of least first coordinate in each group, a cheap elimination before the pairs
        best = rows.groupBy(*groups, *o).agg(F.min_by(F.struct(*(f"_t{j}" for j in range(spec.m))), F.struct("_score", *(f"_t{j}" for j in range(spec.m)))).alias("_best"))
        keys = [*groups, *o]
        if keys:
            marked = rows.join(best, keys)
        else:
            marked = rows.crossJoin(best)  # one row
        no_worse, strict = F.lit(True), F.lit(False)
        for j in range(spec.m):
            no_worse, strict = no_worse & (F.col(f"_best._t{j}") <= F.col(f"_t{j}")), strict | (F.col(f"_best._t{j}") < F.col(f"_t{j}"))
        rows = marked.where(~(no_worse & strict)).drop("_best")
    work = [*groups, *(c for c in rows.columns if c[:2] in ("_t", "_o", "_m", "_p", "_i"))]
    better = rows.select(*work).distinct()
    test = dominates_col("a", "b", spec.m, spec.k, masks_of(spec))
    for g in groups:
        test = test & F.col(f"a.{g}").eqNullSafe(F.col(f"b.{g}"))
    return rows.alias("b").join(better.alias("a"), test, "left_anti")


def grouped(df: DataFrame, spec: SkylineSpec) -> DataFrame:
    """A skyline for each value of group_by: local reduction inside partitions, then groups by hash."""
    names = [f"_g{i}" for i in range(len(spec.group_by))]
    # one text for each group, so that groups may be of any type and null is a group
    encoded = encode(df, spec).withColumn("_key", F.to_json(F.struct(*names), {"ignoreNullFields": "false"}))
    reach, m, k = spec.reach, spec.m, spec.k

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            named = pa.Table.from_batches([b]).select(["_key"]).append_column("_at", pa.array(np.arange(b.num_rows)))
            keep = []
            for part in named.group_by("_key").aggregate([("_at", "list")])["_at_list"]:
                rows = np.array(part.as_py())
                keep.append(rows[Order(reach).skyline(block_of(b.take(pa.array(rows)), m, k)).at])
            yield b.take(pa.array(np.sort(np.concatenate(keep))))

    reduced = encoded.mapInArrow(local, encoded.schema)
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    spread = F.pmod(F.xxhash64(*order_columns(spec)), F.lit(SALT))
    reduced = reduced.repartition(n, "_key", spread).mapInArrow(local, encoded.schema)

    # what two reductions left: groups of any size are compared block by block
    left = written(reduced, "grouped")
    return pairwise(left, left.count(), reach, m, k, group="_key")


def window_2d(df: DataFrame, spec: SkylineSpec) -> DataFrame:
    """Encoded rows undominated among equal PO values, for two TO attributes: running minima, built-in functions only."""
    if spec.m != 2:
        raise ValueError("two TO attributes are needed")
    rows = encode(df, spec)
    o = [f"_o{j}" for j in range(spec.k)]
    level = rows.groupBy(*o, "_t0").agg(F.min("_t1").alias("_level"))
    before = Window.partitionBy(*o).orderBy("_t0").rowsBetween(Window.unboundedPreceding, -1)
    level = level.withColumn("_before", F.min("_level").over(before)).where("_before IS NULL OR _level < _before")
    return rows.join(level.drop("_before"), [*o, "_t0"]).where("_t1 = _level").drop("_level")


def brute_force(df: DataFrame, spec: SkylineSpec) -> DataFrame:
    """The definition: no row of the frame dominates it."""
    rows = encode(df, spec, masks=True)
    work = [c for c in rows.columns if c[:2] in ("_t", "_o", "_m", "_p", "_i")]
    return rows.alias("b").join(rows.select(*work).alias("a"), dominates_col("a", "b", spec.m, spec.k, masks_of(spec)), "left_anti")


def static_skyline(df: DataFrame, spec: SkylineSpec, strategy: str = "auto", **switches) -> DataFrame:
    """The skyline's rows, with the columns of the input.

    strategy: auto, two_phase, sorted_scan, sql, brute_force, branch_bound (with
    an index from plans.blockindex, or one made here).  An empty input has an
    empty skyline; policies for null and unknown values are the specification's.
    """
    from partialsky.plans.bnb import branch_bound
    from partialsky.plans.planner import choose_strategy

    spec = completed(df, spec)
    if spec.group_by:
        return _finish(grouped(df, spec), spec)
    if strategy == "auto":
        strategy = choose_strategy(df, spec)
    run = {"two_phase": two_phase, "sorted_scan": sorted_scan, "sql": by_sql, "brute_force": brute_force, "branch_bound": branch_bound}.get(strategy)
    if run is None:
        raise ValueError(f"unknown strategy {strategy!r}")
    return _finish(run(df, spec, **switches), spec)


def progressive_skyline(df: DataFrame, spec: SkylineSpec, waves: int = 16, rows: int = BROADCAST_ROWS, strategy: str = "slices", index=None) -> Iterator[DataFrame]:
    """Disjoint frames of skyline rows, those of least score first; each is final when it is given out.

    slices: all candidates are found first and then confirmed in ranges of score;
    branch_bound: tiles of a block index come up by least score, so the first
    rows are out before most tiles are read.
    """
    spec = completed(df, spec)
    if strategy == "branch_bound":
        from partialsky.plans.bnb import branch_waves

        for part in branch_waves(df, spec, index, rows=rows):
            yield _finish(part, spec)
        return
    found = written(candidates(df, spec), "candidates")
    per_wave = max(1, min(rows, -(-found.count() // waves)))
    for part in final_slices(found, spec, per_wave):
        yield _finish(part, spec)
