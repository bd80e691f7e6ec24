"""The exact filter among candidates of any number.

Up to ``rows`` candidates are compared by a broadcast of their working columns.
More of them are compared block by block: rows are dealt along a Z-order into
blocks of bounded length, a summary of the blocks says which ones can hold a
row that beats one of another block, and a join of those pairs compares them.
Before that, ranges of the first coordinate are tried: later ranges need from
each one only the rows that are best in all other attributes.  Where these are
few enough to be broadcast, no pairs are made.  The driver sees counts, and
never more than ``rows`` rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from partialsky.dominance import Block, Order
from partialsky.operators.kernels import filtered, gathered, local_skylines
from partialsky.plans.encode import order_columns
from partialsky.spec import SkylineSpec
from partialsky.storage import written

BROADCAST_ROWS = 200_000  # rows of working columns, 8 bytes each: some 10 MB
BLOCK_ROWS, FEW_PAIRS = 50_000, 1_000_000
RANGE_ROWS = 100_000  # rows of a range, read into memory by one task


def slices(candidates: DataFrame, n: int, rows: int) -> list[float]:
    """Upper score bounds of slices of about so many rows; equal scores share a slice."""
    parts = max(1, -(-n // rows))
    if parts == 1:
        return []
    at = [i / parts for i in range(1, parts)]
    return sorted(set(candidates.agg(F.percentile_approx("_score", at, 10 * parts)).first()[0]))


def _scattered(columns: list[str], bounds: dict[str, list]) -> Column:
    """A Z-order code from quantiles."""
    out, bits = F.lit(0).cast("long"), max(1, min(6, 60 // max(1, len(columns))))
    for i, c in enumerate(columns):
        cuts = sorted(set(bounds[c] or []))
        rank = F.size(F.filter(F.array(*(F.lit(float(b)) for b in cuts)), lambda b: b < F.col(c))) if cuts else F.lit(0)
        for bit in range(bits):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(rank, bit).bitwiseAND(F.lit(1)).cast("long"), bit * len(columns) + i))
    return out


def in_blocks(frame: DataFrame, columns: list[str], n: int, size: int, group: str | None = None) -> DataFrame:
    """The frame, written, with ``_block`` and a number ``_id`` for each row; rows that tie are split as well."""
    bits = max(1, min(6, 60 // max(1, len(columns))))
    cuts = [i / (1 << bits) for i in range(1, 1 << bits)]
    bounds = frame.agg(*(F.percentile_approx(F.col(c).cast("double"), cuts, 1000).alias(c) for c in columns)).first().asDict() if columns else {}
    numbered = frame.withColumn("_tie", F.xxhash64(*columns, F.monotonically_increasing_id()) if columns else F.monotonically_increasing_id())
    parts = max(1, -(-n // size))
    keys = ([group] if group else []) + ["_z", *columns, "_tie"]
    ranged = numbered.withColumn("_z", _scattered(columns, bounds)).repartitionByRange(parts, *keys)
    # numbers are given once, in a table, so that a repeated task finds the same ones
    return written(ranged.drop("_z", "_tie").withColumn("_block", F.spark_partition_id().cast("long")).withColumn("_id", F.monotonically_increasing_id()), "blocks")


def beaten_pairwise(probes: DataFrame, given: DataFrame, reach: list, m: int, k: int, group: str | None = None, counts: bool = False) -> DataFrame:
    """(_id) of the probes that a row of ``given`` dominates, both in blocks; with ``group`` only rows of one group are compared.

    With ``counts`` instead (_id, n): how many rows of ``given`` dominate it, where there are any.
    """
    work = [f"_t{j}" for j in range(m)] + [f"_o{j}" for j in range(k)]
    box = lambda x, side: x.groupBy("_block").agg(*(f(F.col(c)).alias(f"{side}{name}{i}") for i, c in enumerate([*work, *([group] if group else [])]) for name, f in (("lo", F.min), ("hi", F.max)))).withColumnRenamed("_block", f"_{side}")
    able = F.lit(True)
    for i in range(len(work)):  # ordinals are a linear extension, so that a dominator's is no larger
        able = able & (F.col(f"alo{i}") <= F.col(f"bhi{i}"))
    if group:
        i = len(work)
        able = able & (F.col(f"alo{i}") <= F.col(f"bhi{i}")) & (F.col(f"ahi{i}") >= F.col(f"blo{i}"))
    pairs = written(box(given, "a").join(box(probes, "b"), able).select("_a", "_b"), "pairs")
    near = F.broadcast(pairs) if pairs.count() <= FEW_PAIRS else pairs
    names = [*work, *([group] if group else [])]
    left = probes.select("_id", F.col("_block").alias("_b"), *names).join(near, "_b")
    right = given.select(F.col("_block").alias("_a"), *names)
    right = (right if counts else right.distinct()).join(near, "_a")
    right = right.select(*(F.col(c).alias(c) for c in right.columns))  # new names, where both sides come from one table

    def met(p: pa.Table, g: pa.Table) -> pa.Table:
        order, out, n = Order(reach), [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        if p.num_rows and g.num_rows:
            a, b = _block(g, m, k), _block(p, m, k)
            codes = pa.concat_arrays([g[group].combine_chunks(), p[group].combine_chunks()]).dictionary_encode().indices.to_numpy() if group else np.zeros(len(a) + len(b), np.int64)
            of_a, of_b = codes[: len(a)], codes[len(a) :]
            for x in np.intersect1d(of_a, of_b):
                mine, by = np.flatnonzero(of_b == x), a.take(np.flatnonzero(of_a == x)).sorted()
                times = order.counts(b.take(mine), by) if counts else order.dominated(b.take(mine), by).astype(np.int64)
                out.append(mine[times > 0])
                n.append(times[times > 0])
        found = p.select(["_id"]).take(pa.array(np.concatenate(out)))
        return found.append_column("n", pa.array(np.concatenate(n))) if counts else found

    pairs = left.groupBy("_a", "_b").cogroup(right.groupBy("_a", "_b"))
    if counts:
        return pairs.applyInArrow(met, "_id long, n long").groupBy("_id").agg(F.sum("n").alias("n"))
    return pairs.applyInArrow(met, "_id long").distinct()


def _block(table: pa.Table, m: int, k: int) -> Block:
    column = lambda c: table[c].to_numpy()
    t = np.stack([column(f"_t{j}") for j in range(m)], axis=1).astype(float) if m else np.zeros((table.num_rows, 0))
    o = np.stack([column(f"_o{j}") for j in range(k)], axis=1).astype(np.int64) if k else np.zeros((table.num_rows, 0), np.int64)
    return Block(t, o, t.sum(axis=1) + o.sum(axis=1), np.arange(table.num_rows))


def pairwise(candidates: DataFrame, n: int, reach: list, m: int, k: int, group: str | None = None, size: int = 0) -> DataFrame:
    """The candidates that no candidate (of their group) dominates, by ranges or else by blocks."""
    done = ranged(candidates, n, reach, m, k, BROADCAST_ROWS, group) if n > RANGE_ROWS else None
    if done is not None:
        return done
    columns = [f"_t{j}" for j in range(m)] + [f"_o{j}" for j in range(k)]
    rows = in_blocks(candidates, columns, n, size or BLOCK_ROWS, group)
    beaten = written(beaten_pairwise(rows, rows, reach, m, k, group), "beaten")
    return rows.join(beaten, "_id", "left_anti").drop("_id", "_block")


def ranged(candidates: DataFrame, n: int, reach: list, m: int, k: int, rows: int, group: str | None = None, size: int = RANGE_ROWS, given: DataFrame | None = None) -> DataFrame | None:
    """The candidates that no candidate (of their group), and no row of ``given``, dominates, by ranges of the first coordinate; None where it does not serve.

    Ranges follow the group, the coordinates and the ordinals, so that a
    dominator stands in its row's range or in an earlier one.  To a row of a
    later range a row is as good as its other attributes: each range hands on
    its skyline over these, and all that is handed on, at most ``rows`` rows, is
    broadcast.  Rows that tie are one row here; there must be no range of ties
    alone that no task holds, so ``distinct`` rows are compared.
    """
    if not m:
        return None
    work = [f"_t{j}" for j in range(m)] + [f"_o{j}" for j in range(k)]
    names = [*([group] if group else []), *work]
    schema = f"{candidates.select(*names)._jdf.schema().toDDL()}, _range long, _left boolean, _best boolean"

    def groups(table: pa.Table, other: pa.Table | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Numbers of the groups of both tables."""
        if not group:
            return np.zeros(table.num_rows, np.int64), np.zeros(other.num_rows if other else 0, np.int64)
        both = pa.concat_arrays([x[group].combine_chunks() for x in (table, other) if x is not None]).dictionary_encode().indices.to_numpy()
        return both[: table.num_rows], both[table.num_rows :]

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table, order = pa.Table.from_batches(held), Order(reach)
        block, of = _block(table, m, k), groups(table)[0]
        left, best = np.zeros(len(block), dtype=bool), np.zeros(len(block), dtype=bool)
        for at in _by_value(of):
            mine = order.skyline(Block(block.t[at], block.o[at], block.score[at], at))
            left[mine.at] = True
            best[order.skyline(Block(mine.t[:, 1:], mine.o, mine.t[:, 1:].sum(axis=1) + mine.o.sum(axis=1), mine.at)).at] = True
        task = pa.array(np.full(len(block), TaskContext.get().partitionId(), np.int64))
        yield from table.append_column("_range", task).append_column("_left", pa.array(left)).append_column("_best", pa.array(best)).filter(pa.array(left)).to_batches(max_chunksize=RANGE_ROWS)

    distinct = (candidates.select(*names) if given is None else candidates.select(*names).unionByName(given.select(*names))).distinct()
    parts = max(1, -(-n // size))
    found = written(distinct.repartitionByRange(parts, *names).mapInArrow(own, schema), "ranges")
    passed = found.where("_best").select("_range", *names)
    if passed.count() > rows:
        return None
    given = passed.toArrow().combine_chunks()
    sent = candidates.sparkSession.sparkContext.broadcast(given)

    def beside(whole: pa.Table) -> Iterator[pa.RecordBatch]:
        order, at_range, by_range = Order(reach), whole["_range"].to_numpy(), sent.value["_range"].to_numpy()
        for r in np.unique(at_range):
            table, by = whole.filter(pa.array(at_range == r)), sent.value.filter(pa.array(by_range < r))
            a, b = _block(by, m, k), _block(table, m, k)
            of_b, of_a = groups(table, by)
            keep = np.ones(len(b), dtype=bool)
            for at in _by_value(of_b):
                keep[at] = ~order.dominated(b.take(at), a.take(np.flatnonzero(of_a == of_b[at[0]])).sorted())
            yield from table.filter(pa.array(keep)).select(names).to_batches()

    def earlier(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for b in batches:
            if b.num_rows:
                held.append(b)
                n += b.num_rows
            if n >= RANGE_ROWS:
                yield from beside(pa.Table.from_batches(held))
                held, n = [], 0
        if held:
            yield from beside(pa.Table.from_batches(held))

    kept = written(found.select(*found.columns).mapInArrow(earlier, candidates.select(*names).schema), "kept")
    return candidates.join(kept, names, "left_semi").select(*candidates.columns)


def _by_value(of: np.ndarray) -> list[np.ndarray]:
    """Places of each value."""
    sort = np.argsort(of, kind="stable")
    return np.split(sort, np.flatnonzero(of[sort][1:] != of[sort][:-1]) + 1) if len(of) else []


class Confirmed:
    """Skyline rows found so far, in order of score: frames on disk, their number, and the strongest of them on the driver."""

    def __init__(self, spec: SkylineSpec, rows: int = BROADCAST_ROWS):
        self.spec, self.rows, self.n, self.frames = spec, rows, 0, []
        self.strongest = Block.empty(spec.m, spec.k)

    def _union(self) -> DataFrame:
        out = self.frames[0]
        for f in self.frames[1:]:
            out = out.unionByName(f)
        return out

    def left(self, part: DataFrame, checked: bool = False) -> DataFrame:
        """What no confirmed row dominates; ``checked`` parts have met ``strongest``."""
        if not self.frames:
            return part
        if not checked:
            part = filtered(part, self.spec, self.strongest)
        if self.n <= self.rows:
            return part
        work = [f"_t{j}" for j in range(self.spec.m)] + [f"_o{j}" for j in range(self.spec.k)]
        part = written(part, "left")
        probes = in_blocks(part, work, part.count(), BLOCK_ROWS)
        given = in_blocks(self._union().select(*work), work, self.n, BLOCK_ROWS)
        beaten = written(beaten_pairwise(probes, given, self.spec.reach, self.spec.m, self.spec.k), "beaten")
        return probes.join(beaten, "_id", "left_anti").drop("_id", "_block")

    def _beside(self, part: DataFrame, checked: bool) -> tuple[DataFrame, int]:
        """Where more rows are confirmed than are broadcast, these join the ranges of the part; where ranges do not serve, blocks are compared."""
        held = written(part if checked else filtered(part, self.spec, self.strongest), "candidates")
        n = held.count()
        done = ranged(held, n + self.n, self.spec.reach, self.spec.m, self.spec.k, BROADCAST_ROWS, given=self._union()) if n else held
        return _exact(self.left(held, True), self.spec, self.rows) if done is None else (done, n)

    def add(self, part: DataFrame, checked: bool = False) -> DataFrame | None:
        """The skyline rows of a part, which no later part may beat; None if there are none."""
        found, most = self._beside(part, checked) if self.n > self.rows else _exact(self.left(part, checked), self.spec, self.rows)
        if not most:
            return None
        done = written(found, "confirmed")
        new = gathered(done, self.spec) if most <= self.rows else None
        n = done.count() if new is None else len(new)
        if not n:
            return None
        self.frames.append(done)
        self.n += n
        if self.n <= self.rows and new is not None:
            self.strongest = Block.concat((self.strongest, new)).sorted()
        return done


def final_slices(candidates: DataFrame, spec: SkylineSpec, rows: int = BROADCAST_ROWS) -> Iterator[DataFrame]:
    """Disjoint frames that together are the skyline, in order of score; none is ever revoked.

    A row can only be dominated by rows of its own or earlier slices.
    """
    n = candidates.count()
    bounds, sky = slices(candidates, n, rows), Confirmed(spec)
    for lo, hi in zip([None, *bounds], [*bounds, None]):
        part = candidates
        if lo is not None:
            part = part.where(F.col("_score") > lo)
        if hi is not None:
            part = part.where(F.col("_score") <= hi)
        done = sky.add(part)
        if done is not None:
            yield done


def _exact(candidates: DataFrame, spec: SkylineSpec, rows: int, tree_only: bool = False) -> tuple[DataFrame, int]:
    """The exact filter, and the number of candidates."""
    held = written(candidates, "candidates")
    n = held.count()
    if n <= rows:
        return filtered(held, spec, gathered(held, spec).sorted(), tree_only) if n else held, n
    return pairwise(held, n, spec.tree_reach if tree_only else spec.reach, spec.m, spec.k, size=min(BLOCK_ROWS, rows)), n


def exact_filter(candidates: DataFrame, spec: SkylineSpec, rows: int = BROADCAST_ROWS, tree_only: bool = False) -> DataFrame:
    """The candidates that no candidate dominates; with ``tree_only`` by tree intervals alone."""
    return _exact(candidates, spec, rows, tree_only)[0]


def reduce_by_group(candidates: DataFrame, spec: SkylineSpec, salt: int) -> DataFrame:
    """A second local pass with equal PO values together; each group is spread over ``salt`` parts."""
    if not spec.k:
        return candidates
    n = int(candidates.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    part = F.pmod(F.xxhash64(*order_columns(spec)), F.lit(salt))
    return local_skylines(candidates.repartition(n, *(f"_o{j}" for j in range(spec.k)), part), spec)
