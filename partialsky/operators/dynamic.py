"""Dynamic skylines: the partial orders, and perhaps ideal values, come with the query.

A store groups the rows once by their PO values, which no order changes.  A
query brings orders; only labels are built anew.  Groups are visited level by
level along a linear extension of their values' product order; the skyline so
far is one global index that grows with every level, and a group whose best
corner a row of it beats falls unread.  With precomputed local skylines a query
reads only those.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky.dominance import Block, Order
from partialsky.domains.order import PoDomain, topological
from partialsky.operators.crossfilter import BROADCAST_ROWS, Confirmed, exact_filter, final_slices, pairwise
from partialsky.operators.grid import cell_of, extent, least_below, unbeaten
from partialsky.operators.kernels import block_of, filtered, local_skylines
from partialsky.operators.static import SALT, candidates
from partialsky.plans.encode import as_double, domain_key, encode
from partialsky.spec import SkylineSpec, po, to
from partialsky.storage import new_path, written

LEVELS = 8  # visits of a query at most; neighbouring levels are visited together beyond
FEW_GROUPS = 100_000  # groups whose corners the driver may hold


@dataclass(frozen=True, eq=False)
class DynamicQuery:
    """orders: a domain for each PO attribute; ideal: wanted values of TO attributes, then nearer is better."""

    orders: dict[str, PoDomain]
    ideal: dict[str, float] = field(default_factory=dict)

    def key(self) -> tuple:
        return frozenset((a, d.key()) for a, d in self.orders.items()), frozenset(self.ideal.items())


@dataclass
class GroupStore:
    """Rows by PO values in Parquet: data, corners (best coordinates of each group), cells (the same by cells of a grid), extent (the grid's), local (skyline of each group)."""

    spark: SparkSession
    to_attrs: tuple
    po_names: tuple[str, ...]
    path: str
    _kept: dict[str, DataFrame] = field(default_factory=dict)

    @staticmethod
    def build(df: DataFrame, to_attrs, po_names, path: str | None = None, buckets: int = 64, precompute: bool = True) -> GroupStore:
        """One shuffle by group; a directory for each of ``buckets`` hashes of the group, sorted by group inside.

        Large groups are salted, so that no task writes one alone.
        """
        spark = df.sparkSession
        store = GroupStore(spark, tuple(to_attrs), tuple(po_names), path or new_path(spark, "groups"))
        out = df.select("*", *(store._raw(df, a).alias(f"_t{j}") for j, a in enumerate(store.to_attrs)), *(domain_key(df, c).alias(f"_v{j}") for j, c in enumerate(store.po_names)))
        group = F.xxhash64(*store.values)
        out = out.withColumn("_group", group).withColumn("_bucket", F.pmod(group, F.lit(buckets)))
        salt = F.pmod(F.xxhash64(*out.columns[: len(df.columns)]), F.lit(SALT)) if not any(t.startswith("map") for _, t in df.dtypes) else F.pmod(F.monotonically_increasing_id(), F.lit(SALT))
        n = int(spark.conf.get("spark.sql.shuffle.partitions"))
        out.repartition(n, "_bucket", salt).sortWithinPartitions("_bucket", "_group").write.partitionBy("_bucket").parquet(f"{store.path}/data")
        work = [*(f"_t{j}" for j in range(len(store.to_attrs))), *store.values]
        missing = F.lit(False)  # looked for in what is written: a filter before would repeat the input's own expressions many times over
        for c in work:
            missing = missing | F.col(c).isNull()
        store.data.agg(F.count_if(missing).alias("missing"), *extent(len(store.to_attrs))).write.parquet(f"{store.path}/extent")
        if store.extent["missing"]:
            raise ValueError("a null among the skyline attributes")
        least = [F.min(f"_t{j}").alias(f"_t{j}") for j in range(len(store.to_attrs))]
        by = ["_bucket", "_group", *store.values]
        store.data.groupBy(*by, store.cell.alias("_cell")).agg(*least, F.count(F.lit(1)).alias("rows")).write.parquet(f"{store.path}/cells")
        store.cells.groupBy(*by).agg(*least, F.sum("rows").alias("rows")).write.parquet(f"{store.path}/corners")
        if precompute:
            store.precompute_local()
        return store

    @staticmethod
    def _raw(df: DataFrame, a):
        c = as_double(df, a.name)
        return c + F.lit(0.0) if a.direction == "min" else F.lit(0.0) - c

    @property
    def values(self) -> list[str]:
        return [f"_v{j}" for j in range(len(self.po_names))]

    @property
    def data(self) -> DataFrame:
        return self._table("data")

    @property
    def corners(self) -> DataFrame:
        return self._table("corners")

    @property
    def cells(self) -> DataFrame:
        return self._table("cells")

    @property
    def extent(self) -> dict:
        """The number of rows with a null, and the range of each coordinate but the last."""
        return self._table("extent").first().asDict()

    @property
    def cell(self) -> Column:
        """A row's cell in the store's grid."""
        return cell_of(self.extent, len(self.to_attrs))

    @property
    def local(self) -> DataFrame:
        return self._table("local")

    def has_local(self) -> bool:
        """Whether local skylines were precomputed."""
        at = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/local/_SUCCESS")
        return at.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(at)

    def buffer(self, on: bool = True) -> None:
        """Keeps what queries read in the executors' memory, or lets it go: the switch for measuring with and without buffers."""
        if on and not self._kept:
            self._kept = {name: getattr(self, name).persist(StorageLevel.MEMORY_AND_DISK) for name in ("data", "corners", *(["local"] if self.has_local() else []))}
        elif not on:
            for frame in self._kept.values():
                frame.unpersist()
            self._kept = {}

    def _table(self, name: str) -> DataFrame:
        return self._kept[name] if name in self._kept else self.spark.read.parquet(f"{self.path}/{name}")

    def precompute_local(self) -> None:
        """The skyline of each group on the TO attributes alone, which no query's order changes."""
        local_by_group(self.data, len(self.to_attrs)).write.parquet(f"{self.path}/local")

    def stats(self) -> DataFrame:
        local = (self.local if self.has_local() else self.data.limit(0)).groupBy("_group").agg(F.count(F.lit(1)).alias("local_rows"))
        return self.corners.join(local, "_group", "left").agg(F.count(F.lit(1)).alias("groups"), F.sum("rows").alias("rows"), F.max("rows").alias("largest"), F.sum("local_rows").alias("local_rows"))

    def columns(self) -> list[str]:
        hidden = {"_bucket", "_group", *self.values, *(f"_t{j}" for j in range(len(self.to_attrs)))}
        return [c for c in self.data.columns if c not in hidden]


def local_by_group(rows: DataFrame, m: int, group: str = "_group") -> DataFrame:
    """Rows that no row of their group dominates on _t0..; partitions first, then salted groups, then blocks of what is left."""

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order = Order([])
        for b in batches:
            if not b.num_rows:
                continue
            t = np.stack([b[f"_t{j}"].to_numpy(zero_copy_only=False) for j in range(m)], axis=1) if m else np.zeros((b.num_rows, 0))
            g = b[group].to_numpy(zero_copy_only=False)
            sort = np.argsort(g, kind="stable")
            cuts = np.flatnonzero(np.concatenate(([True], g[sort][1:] != g[sort][:-1])))
            keep = [order.skyline(Block(t[at], np.zeros((len(at), 0), np.int64), t[at].sum(axis=1), at)).at for at in np.split(sort, cuts[1:])]
            yield b.take(pa.array(np.sort(np.concatenate(keep))))

    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    salt = F.pmod(F.xxhash64(*(f"_t{j}" for j in range(m))), F.lit(SALT)) if m else F.lit(0)
    once = rows.mapInArrow(over, rows.schema).repartition(n, group, salt).sortWithinPartitions(group).mapInArrow(over, rows.schema)
    left = written(once, "local")
    return pairwise(left, left.count(), [], m, 0, group=group)


def _specification(store: GroupStore, query: DynamicQuery, **how) -> SkylineSpec:
    """Attributes over the store's working columns, distances for a query with ideal values."""
    missing = set(store.po_names) - set(query.orders)
    if missing:
        raise ValueError(f"the query has no order for {sorted(missing)}")
    return SkylineSpec([*(to(f"_near{j}" if query.ideal else f"_t{j}") for j in range(len(store.to_attrs))), *(po(f"_v{j}", query.orders[c]) for j, c in enumerate(store.po_names))], **how)


def levels_of(domain: PoDomain) -> list[int]:
    """The longest path from a root to each node: whatever is preferred to a value stands on an earlier level."""
    out = [0] * domain.n
    for v in topological(domain.n, domain.children):
        for c in domain.children[v]:
            out[c] = max(out[c], out[v] + 1)
    return out


def _encoded_groups(store: GroupStore, spec: SkylineSpec) -> DataFrame:
    """Corners as encoded rows, with the level of each group: the sum of its values' levels."""
    rows = encode(store.corners, spec)
    level = F.lit(0)
    for j, (a, table) in enumerate(zip(spec.po_attrs, spec.labels)):
        by_ordinal = [0] * (table.n + 2)
        for v, x in enumerate(levels_of(a.domain)):
            by_ordinal[table.ordinals[v]] = x
        level = level + F.element_at(F.array(*map(F.lit, by_ordinal)), F.col(f"_o{j}") + 1)
    return rows.withColumn("_level", level)


@dataclass
class GroupVisit:
    """What a level did: (_group) of the groups that fell by their corner, of those that were read, and the rows it confirmed (None if there are none)."""

    level: int
    fallen: DataFrame
    read: DataFrame
    confirmed: DataFrame | None


def _few_groups(groups: DataFrame, spec: SkylineSpec) -> tuple[Block, np.ndarray, np.ndarray, np.ndarray]:
    """Corners, levels, names and directories of groups whose number was checked."""
    work = [f"_t{j}" for j in range(spec.m)] + [f"_o{j}" for j in range(spec.k)]
    table = groups.select(*work, "_score", "_level", F.col("_row._group").alias("_group"), F.col("_row._bucket").cast("int").alias("_bucket")).toArrow()
    rows = Block.concat([Block.empty(spec.m, spec.k), *(block_of(b, spec.m, spec.k) for b in table.to_batches() if b.num_rows)])
    return Block(rows.t, rows.o, rows.score, np.arange(len(rows))), *(table[c].to_numpy() for c in ("_level", "_group", "_bucket"))


def visit_levels(store: GroupStore, spec: SkylineSpec, source: DataFrame, rows: int = BROADCAST_ROWS, few: int = FEW_GROUPS) -> Iterator[GroupVisit]:
    """Groups level by level; a group whose corner a confirmed row beats falls, the rows of all others are compared and confirmed.

    No group can beat another one of its own level; where levels are visited
    together, the exact filter compares them.  Up to ``few`` corners are tested
    on the driver, more of them as a table.  Of a group that is read, rows fall
    at once that the store's grid, combined under the query's orders, shows to
    be beaten.
    """
    spark, sky = store.spark, Confirmed(spec, rows)
    groups, cell = _encoded_groups(store, spec), store.cell
    beaten = least_below(encode(store.cells, spec).select(F.col("_row._cell").alias("_cell"), *(f"_o{j}" for j in range(spec.k)), f"_t{spec.m - 1}"), spec) if spec.m > 1 else None
    small = store.corners.count() <= few
    if small:
        corners, levels, names, buckets = _few_groups(groups, spec)
        top = int(levels.max()) if len(levels) else None
    else:
        groups = written(groups, "groups")
        top = groups.agg(F.max("_level")).first()[0]
    step = 1 if top is None else -(-(top + 1) // LEVELS)
    for low in range(0, 0 if top is None else top + 1, step):
        if small:
            at = np.flatnonzero((levels >= low) & (levels < low + step))
            alive = ~Order.of(spec).dominated(corners.take(at), sky.strongest)
            named = lambda x: spark.createDataFrame([(int(g),) for g in names[x]], "_group long")
            read, fallen, where = named(at[alive]), named(at[~alive]), sorted(set(buckets[at[alive]].tolist()))
        else:
            here = groups.where((F.col("_level") >= low) & (F.col("_level") < low + step)).drop("_level")
            left = filtered(here, spec, sky.strongest) if len(sky.strongest) else here
            left = written(left.select("_row._group", "_row._bucket"), "visited")
            read = left.select("_group").distinct()
            fallen = here.select("_row._group").distinct().join(read, "_group", "left_anti")
            where = [r[0] for r in left.select("_bucket").distinct().collect()]  # one row for each directory
        done = None
        if where:
            part = source.where(F.col("_bucket").isin(where)).join(F.broadcast(read) if small else read, "_group", "left_semi")
            part = unbeaten(encode(part, spec), cell, beaten, spec)
            done = sky.add(local_skylines(part, spec, sky.strongest if len(sky.strongest) else None), checked=True)
        yield GroupVisit(low, fallen, read, done)


def dynamic_skyline(store: GroupStore, query: DynamicQuery, strategy: str = "auto", cache: QueryCache | None = None, keep_ties: bool = True) -> DataFrame:
    """The skyline under a query's orders.

    grouped: visits groups level by level and reads those whose corner the
    skyline so far does not beat; precomputed: reads local skylines only; auto:
    precomputed where the store has them and the query no ideal values, which
    make them invalid, else grouped.
    """
    if strategy not in ("auto", "grouped", "precomputed"):
        raise ValueError(f"unknown strategy {strategy!r}")
    unknown = set(query.ideal) - {a.name for a in store.to_attrs}
    if unknown:
        raise ValueError(f"ideal values for unknown attributes {sorted(unknown)}")
    _specification(store, query)
    return _shown(found_rows(store, query, strategy) if cache is None else cache.find(query, strategy), store, query, keep_ties)


def found_rows(store: GroupStore, query: DynamicQuery, strategy: str = "auto") -> DataFrame:
    """The skyline's rows with all columns of the store, ties included."""
    spec = _specification(store, query)
    if query.ideal:
        return exact_filter(candidates(nearness(store, query, store.data), spec), spec).select("_row.*").drop(*_near_columns(store))
    if strategy == "grouped" or strategy == "auto" and not store.has_local():
        out = None
        for visit in visit_levels(store, spec, store.data):
            if visit.confirmed is not None:
                part = visit.confirmed.select("_row.*")
                out = part if out is None else out.unionByName(part)
        return store.data.limit(0) if out is None else out
    if not store.has_local():
        raise ValueError("the store has no local skylines; build it with precompute=True")
    return exact_filter(local_skylines(encode(store.local, spec), spec), spec).select("_row.*")


def _near_columns(store: GroupStore) -> list[str]:
    return [f"_near{j}" for j in range(len(store.to_attrs))]


def nearness(store: GroupStore, query: DynamicQuery, rows: DataFrame) -> DataFrame:
    """Adds to the store's rows what their attributes are compared by: distances where the query has ideal values."""
    for j, a in enumerate(store.to_attrs):
        t = F.col(f"_t{j}")
        rows = rows.withColumn(f"_near{j}", F.abs(t - F.lit(_wanted(a, query))) if a.name in query.ideal else t)
    return rows


def _wanted(a, query: DynamicQuery) -> float:
    ideal = float(query.ideal[a.name])
    return ideal if a.direction == "min" else -ideal


def _shown(rows: DataFrame, store: GroupStore, query: DynamicQuery, keep_ties: bool) -> DataFrame:
    """The columns the store was built from; without ties one row for each place among the TO attributes and values."""
    if not keep_ties:
        spec = _specification(store, query)
        rows = encode(nearness(store, query, rows) if query.ideal else rows, spec)
        rows = rows.dropDuplicates([*(f"_t{j}" for j in range(spec.m)), *(f"_o{j}" for j in range(spec.k))]).select("_row.*")
    return rows.select(*(F.col(f"`{c}`") for c in store.columns()))


def progressive_dynamic(store: GroupStore, query: DynamicQuery, rows: int = BROADCAST_ROWS, strategy: str = "precomputed") -> Iterator[DataFrame]:
    """Disjoint final frames: level by level (grouped), or in order of score over local skylines (precomputed)."""
    spec = _specification(store, query)
    if query.ideal:
        found = candidates(nearness(store, query, store.data), spec)
    elif strategy == "grouped":
        for visit in visit_levels(store, spec, store.data, rows):
            if visit.confirmed is not None:
                yield visit.confirmed.select(*(F.col(f"_row.`{c}`").alias(c) for c in store.columns()))
        return
    else:
        found = encode(store.local, spec)
    for part in final_slices(written(found, "candidates"), spec, rows):
        yield part.select(*(F.col(f"_row.`{c}`").alias(c) for c in store.columns()))


def query_point_skyline(df: DataFrame, attrs: list[str], point: list[float], keep_ties: bool = True) -> DataFrame:
    """TO attributes only: no farther from the point in all of them, nearer in one."""
    from partialsky.operators.static import static_skyline

    held = df.select(F.struct("*").alias("_input"), *(F.abs(as_double(df, a) - F.lit(float(q))).alias(f"_d{j}") for j, (a, q) in enumerate(zip(attrs, point))))
    spec = SkylineSpec([to(f"_d{j}") for j in range(len(attrs))], keep_ties=keep_ties)
    return static_skyline(held, spec, "two_phase").select("_input.*")


@dataclass
class _Cells:
    """For an ideal: (_group, _side, n) and the skyline of every cell, a cell being a group's rows on one side of the ideal in each attribute."""

    ideal: dict[str, float]
    counts: DataFrame
    local: DataFrame


@dataclass
class QueryCache:
    """Results of past queries on one store, ties included.

    An equal query is answered as kept.  A query whose orders keep every
    preference of an earlier one, for the same ideal values, has its result
    inside the earlier result, which then is its candidate set.  For new ideal
    values the skylines of cells are reused: on one side of the ideal distances
    order rows as raw values do, so a cell that holds the same rows as before
    keeps its skyline, and only the other cells are compared anew.
    """

    store: GroupStore
    held: dict[tuple, tuple[DynamicQuery, DataFrame]] = field(default_factory=dict)
    cells: list[_Cells] = field(default_factory=list)
    hits: int = 0
    refinements: int = 0
    reused_cells: int = 0

    def find(self, query: DynamicQuery, strategy: str = "auto") -> DataFrame:
        """The skyline's rows with all columns of the store."""
        if query.key() in self.held:
            self.hits += 1
            return self.held[query.key()][1]
        spec = _specification(self.store, query)
        for old, rows in self.held.values():
            if old.ideal == query.ideal and set(old.orders) >= set(self.store.po_names) and all(refines(query.orders[a], old.orders[a]) for a in self.store.po_names):
                self.refinements += 1
                near = nearness(self.store, query, rows) if query.ideal else rows
                found = exact_filter(local_skylines(encode(near, spec), spec), spec).select("_row.*").drop(*_near_columns(self.store))
                break
        else:
            found = self._near(query, spec) if query.ideal else found_rows(self.store, query, strategy)
        self.held[query.key()] = query, written(found, "cached")
        return self.held[query.key()][1]

    def _side(self, query_ideal: dict[str, float]) -> Column:
        """A bit for each attribute with an ideal: whether a row lies at or beyond it."""
        out = F.lit(0)
        for j, a in enumerate(self.store.to_attrs):
            if a.name in query_ideal:
                wanted = _wanted(a, DynamicQuery({}, query_ideal))
                out = out + F.when(F.col(f"_t{j}") >= F.lit(wanted), F.lit(1 << j)).otherwise(F.lit(0))
        return out

    def _near(self, query: DynamicQuery, spec: SkylineSpec) -> DataFrame:
        m = len(self.store.to_attrs)
        old = next((c for c in self.cells if set(c.ideal) == set(query.ideal)), None)
        cell = F.xxhash64("_group", "_side").alias("_cell")
        rows = self.store.data.withColumn("_side", self._side(query.ideal))
        before = self._side(old.ideal) if old else F.lit(-1)
        counts = written(rows.groupBy("_group", "_side").agg(F.count(F.lit(1)).alias("n"), F.count(F.when(before == F.col("_side"), 1)).alias("both")), "cells")
        near = nearness(self.store, query, rows)
        away = near.select("*", cell)
        for j in range(m):  # the kernel reads _t: inside a cell, distances
            away = away.withColumn(f"_raw{j}", F.col(f"_t{j}")).withColumn(f"_t{j}", F.col(f"_near{j}"))

        def back(x: DataFrame) -> DataFrame:
            x = x.drop(*(f"_t{j}" for j in range(m))).withColumnsRenamed({f"_raw{j}": f"_t{j}" for j in range(m)})
            return x.select(*self.store.data.columns, "_side")

        if old is None:
            local = written(back(local_by_group(away, m, "_cell")), "cell-skylines")
        else:
            same = counts.alias("x").join(old.counts.alias("y"), ["_group", "_side"]).where("x.n = y.n AND x.both = x.n").select("_group", "_side")
            same = written(same, "same-cells")
            self.reused_cells += same.count()
            changed = away.join(same, ["_group", "_side"], "left_anti").select(*away.columns)
            kept = old.local.join(same, ["_group", "_side"], "left_semi").select(*old.local.columns)
            local = written(back(local_by_group(changed, m, "_cell")).unionByName(kept), "cell-skylines")
        self.cells = [c for c in self.cells if c is not old] + [_Cells(dict(query.ideal), counts, local)]
        found = nearness(self.store, query, local.drop("_side"))
        return exact_filter(local_skylines(encode(found, spec), spec), spec).select("_row.*").drop(*_near_columns(self.store))

    def get_or_compute(self, query: DynamicQuery, strategy: str = "auto", keep_ties: bool = True) -> DataFrame:
        return dynamic_skyline(self.store, query, strategy, self, keep_ties)


def refines(new: PoDomain, old: PoDomain) -> bool:
    """Whether every preference of the old order is one of the new order, over the same values and equivalences."""
    if set(new.values) != set(old.values) or new.n != old.n:
        return False
    below = new.closure()
    return all(new.node_of[old.name_of[b]] in below[new.node_of[old.name_of[a]]] for a, b in old.edges)
