import os
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from partialsky.baselines import scans
from partialsky.baselines.scans import baseline_dynamic, rebuild
from partialsky.dominance import Order
from partialsky.domains.order import PoDomain, random_domain
from partialsky.operators.dynamic import DynamicQuery, GroupStore, QueryCache, _specification, dynamic_skyline, progressive_dynamic, query_point_skyline, refines, visit_levels
from partialsky.operators import crossfilter
from partialsky.operators.grid import cell_of, extent, least_below, unbeaten
from partialsky.operators.kernels import gathered
from partialsky.operators.static import static_skyline
from partialsky.plans.blockindex import z_order
from partialsky.plans.encode import encode
from partialsky.spec import SkylineSpec, po, to

from . import fixtures as fx


def ids(df):
    return sorted((r.id for r in df.collect()), key=lambda x: int(x[1:]))


@pytest.fixture(scope="module")
def store(spark):
    return GroupStore.build(spark.createDataFrame(fx.GROUPS, fx.GROUP_SCHEMA), [to("a1"), to("a2")], ["a3"], buckets=4)


def files(store):
    return {os.path.join(d, f): os.path.getmtime(os.path.join(d, f)) for d, _, fs in os.walk(store.path) for f in fs}


@pytest.mark.parametrize("strategy", ["auto", "grouped", "precomputed"])
def test_two_orders_over_one_store(store, strategy):
    before = files(store)
    assert ids(dynamic_skyline(store, DynamicQuery({"a3": fx.Q1}), strategy)) == ["p1", "p2", "p5", "p6"]
    assert ids(dynamic_skyline(store, DynamicQuery({"a3": fx.Q2}), strategy)) == ["p1", "p2", "p7", "p8", "p10"]
    assert files(store) == before


def test_local_skylines_and_stats(store):
    assert {(r.id, r.a3) for r in store.local.collect()} == {("p1", "a"), ("p2", "a"), ("p5", "b"), ("p6", "b"), ("p7", "c"), ("p8", "c"), ("p10", "c")}
    s = store.stats().first()
    assert (s.groups, s.rows, s.largest, s.local_rows) == (3, 10, 4, 7)


@pytest.mark.parametrize("few", [0, 100])
@pytest.mark.parametrize("query,order,skipped", [(fx.Q1, "abc", "c"), (fx.Q2, "acb", "b")])
def test_whole_groups_fall_by_their_corner(store, query, order, skipped, few):
    spec = _specification(store, DynamicQuery({"a3": query}))
    visits = list(visit_levels(store, spec, store.data, few=few))
    names = {r._group: r._v0 for r in store.corners.collect()}
    met = [sorted([*(names[r._group] for r in v.fallen.collect()), *(names[r._group] for r in v.read.collect())]) for v in visits]
    assert [g for level in met for g in level] in ([*order], sorted(order)) and len(met) > 1
    assert {names[r._group] for v in visits for r in v.fallen.collect()} == set(skipped)


@pytest.mark.parametrize("strategy", ["grouped", "precomputed"])
def test_waves_are_final(store, strategy):
    parts = [ids(p) for p in progressive_dynamic(store, DynamicQuery({"a3": fx.Q1}), rows=2, strategy=strategy)]
    assert sorted(x for p in parts for x in p) == ["p1", "p2", "p5", "p6"] and len(parts) > (strategy == "precomputed")


def test_ideal_values(spark, store):
    got = ids(dynamic_skyline(store, DynamicQuery({"a3": fx.Q1}, {"a1": 4, "a2": 4})))
    rows = [(i, abs(a - 4), abs(b - 4), v) for i, a, b, v in fx.GROUPS]
    near = spark.createDataFrame(rows, fx.GROUP_SCHEMA)
    assert got == ids(static_skyline(near, SkylineSpec([to("a1"), to("a2"), po("a3", fx.Q1)]), "brute_force"))
    with pytest.raises(ValueError):
        dynamic_skyline(store, DynamicQuery({"a3": fx.Q1}, {"zz": 1})).count()
    with pytest.raises(ValueError):
        dynamic_skyline(store, DynamicQuery({}))


def test_cache(store):
    cache = QueryCache(store)
    free = PoDomain.from_edges("abc", [])
    assert cache.get_or_compute(DynamicQuery({"a3": free})).count() == 7
    assert ids(cache.get_or_compute(DynamicQuery({"a3": fx.Q1}))) == ["p1", "p2", "p5", "p6"] and cache.refinements == 1
    assert ids(cache.get_or_compute(DynamicQuery({"a3": PoDomain.from_edges("abc", [("b", "c")])}))) == ["p1", "p2", "p5", "p6"] and cache.hits == 1
    assert refines(fx.Q1, free) and not refines(fx.Q2, fx.Q1)


def test_cache_keeps_ideal_values_and_ties_apart(spark):
    df = spark.createDataFrame([("p2", 4.0, "a"), ("p3", 5.2, "b")], "id string, x double, v string")
    store = GroupStore.build(df, [to("x")], ["v"])
    cache = QueryCache(store)
    free, ordered = PoDomain.from_edges("ab", []), PoDomain.from_edges("ab", [("a", "b")])
    assert ids(cache.get_or_compute(DynamicQuery({"v": free}, {"x": 5.1}))) == ["p2", "p3"]
    assert ids(cache.get_or_compute(DynamicQuery({"v": ordered}, {"x": 5.1}))) == ["p2", "p3"] and cache.refinements == 1
    df = spark.createDataFrame([("p1", 1.0, "a"), ("p2", 1.0, "a"), ("p4", 0.5, "b")], "id string, x double, v string")
    store = GroupStore.build(df, [to("x")], ["v"], precompute=False)
    cache, query = QueryCache(store), DynamicQuery({"v": free})
    assert len(ids(cache.get_or_compute(query, keep_ties=False))) == 2
    assert ids(cache.get_or_compute(query)) == ["p1", "p2", "p4"]
    assert len(ids(dynamic_skyline(store, query, keep_ties=False))) == 2  # auto, without local skylines
    with pytest.raises(ValueError, match="no local skylines"):
        dynamic_skyline(store, query, "precomputed")


def test_cells_are_reused_for_new_ideals(spark):
    rng = random.Random(7)
    rows = [(f"p{i}", rng.randrange(200), rng.randrange(200), rng.randrange(6)) for i in range(400)]
    df = spark.createDataFrame(rows, "id string, a int, b int, v int")
    store = GroupStore.build(df, [to("a"), to("b", "max")], ["v"])
    cache, order = QueryCache(store), random_domain(6, 0.3, 2)
    for ideal in ({"a": 100.0, "b": 90.0}, {"a": 101.0, "b": 90.0}, {"a": 101.5, "b": 91.0}, {"a": 20.0, "b": 30.0}):
        near = spark.createDataFrame([(i, abs(a - ideal["a"]), abs(b - ideal["b"]), v) for i, a, b, v in rows], "id string, a double, b double, v int")
        want = ids(static_skyline(near, SkylineSpec([to("a"), to("b"), po("v", order)]), "brute_force"))
        assert ids(cache.get_or_compute(DynamicQuery({"v": order}, ideal))) == want
        assert ids(dynamic_skyline(store, DynamicQuery({"v": order}, ideal))) == want
    assert cache.reused_cells > 5


def test_buffers(store):
    store.buffer()
    assert ids(dynamic_skyline(store, DynamicQuery({"a3": fx.Q1}))) == ["p1", "p2", "p5", "p6"]
    store.buffer(False)
    assert not store._kept


def test_rebuilt_baseline(store):
    for kind in ("strata_fine", "strata_coarse", "tree_interval"):
        assert ids(baseline_dynamic(store, DynamicQuery({"a3": fx.Q2}), kind)) == ["p1", "p2", "p7", "p8", "p10"]


def test_random_orders(spark):
    rng = random.Random(2)
    rows = [(f"p{i}", rng.randrange(40), rng.randrange(40), rng.randrange(6), rng.randrange(5)) for i in range(500)]
    df = spark.createDataFrame(rows, "id string, a int, b int, v int, w int").repartition(3)
    store = GroupStore.build(df, [to("a"), to("b", "max")], ["v", "w"])
    for seed in range(2):
        orders = {"v": random_domain(6, 0.3, seed), "w": random_domain(5, 0.4, seed + 9)}
        spec = SkylineSpec([to("a"), to("b", "max"), *(po(c, d) for c, d in orders.items())])
        want = ids(static_skyline(df, spec, "brute_force"))
        for strategy in ("grouped", "precomputed"):
            assert ids(dynamic_skyline(store, DynamicQuery(orders), strategy)) == want


def test_query_point(spark):
    df = spark.createDataFrame([("p1", 5, 5), ("p2", 6, 6), ("p3", 4, 9), ("p4", 4, 4)], "id string, x int, y int")
    assert ids(query_point_skyline(df, ["x", "y"], [5, 5])) == ["p1"]
    assert ids(query_point_skyline(df.where(F.col("id") != "p1"), ["x", "y"], [5, 5])) == ["p2", "p4"]
    assert ids(query_point_skyline(df.where(F.col("id") != "p1"), ["x", "y"], [5, 5], keep_ties=False)) in (["p2"], ["p4"])


def test_nulls_are_refused(spark):
    df = spark.createDataFrame([(None, "a")], "x int, v string")
    with pytest.raises(Exception, match="null among"):
        GroupStore.build(df, [to("x")], ["v"])


@pytest.mark.parametrize("m,far", [(2, 40.0), (3, 40.0), (3, float("inf"))])
def test_the_grid_drops_beaten_rows_and_no_others(spark, m, far):
    rng, names = random.Random(m), [f"x{j}" for j in range(m)]
    rows = [(*(float(rng.randrange(40)) for _ in range(m - 1)), rng.choice([float(rng.randrange(40)), far]), rng.randrange(6), rng.randrange(5)) for _ in range(600)]
    spec = SkylineSpec([*map(to, names), po("v", random_domain(6, 0.3, 1)), po("w", random_domain(5, 0.4, 2))])
    held = encode(spark.createDataFrame(rows + rows[:50], [*names, "v", "w"]), spec)
    cell = cell_of(held.agg(*extent(m)).first().asDict(), m)
    left = gathered(unbeaten(held, cell, least_below(held.select("_o0", "_o1", f"_t{m - 1}", cell.alias("_cell")), spec), spec), spec)
    every, order = gathered(held, spec), Order.of(spec)
    named = lambda b, which: sorted(map(tuple, np.hstack([b.t, b.o])[which]))
    assert named(left, ~order.dominated(left, every)) == named(every, ~order.dominated(every, every))
    assert len(left) < len(every) / 2


def test_a_grid_is_made_only_of_finite_ranges(spark):
    rows = spark.createDataFrame([(1.0, 5.0, "a"), (float("inf"), 6.0, "a"), (float("-inf"), 9.0, "b")], "x double, y double, v string")
    store = GroupStore.build(rows, [to("x"), to("y")], ["v"])
    assert dynamic_skyline(store, DynamicQuery({"v": PoDomain.from_edges("ab", [("a", "b")])}), "grouped").count() == 2
    assert store.cells.select("_cell").distinct().count() == 1


def test_more_confirmed_rows_than_are_broadcast_meet_later_levels_by_ranges(spark, monkeypatch):
    rng = random.Random(5)
    rows = [(f"p{i}", a := rng.randrange(300), 300 - a + rng.randrange(8), rng.randrange(6)) for i in range(900)]
    store = GroupStore.build(spark.createDataFrame(rows, "id string, a int, b int, v int").repartition(3), [to("a"), to("b")], ["v"], precompute=False)
    order = random_domain(6, 0.3, 2)
    spec = _specification(store, DynamicQuery({"v": order}))
    monkeypatch.setattr(crossfilter, "in_blocks", None)  # blocks are for what ranges do not serve
    monkeypatch.setattr(crossfilter, "RANGE_ROWS", 20)
    monkeypatch.setattr(crossfilter, "BROADCAST_ROWS", 5000)
    got = [r.id for v in visit_levels(store, spec, store.data, rows=20) if v.confirmed is not None for r in v.confirmed.select("_row.id").collect()]
    want = ids(static_skyline(spark.createDataFrame(rows, "id string, a int, b int, v int"), SkylineSpec([to("a"), to("b"), po("v", order)]), "brute_force"))
    assert sorted(got, key=lambda x: int(x[1:])) == want and len(want) > 60


def test_z_order_interleaves_quantiles_without_a_lambda_for_each_row(spark):
    rows = [(float(i), (i * 7) % 40, "ab"[i % 2]) for i in range(40)]
    spec = SkylineSpec([to("x"), to("y"), po("v", PoDomain.from_edges("ab", [("a", "b")]))])
    held = encode(spark.createDataFrame(rows, "x double, y int, v string"), spec)
    coded = held.select("_t0", "_t1", "_o0", z_order(held, spec).alias("z"))
    assert "lambda" not in coded._jdf.queryExecution().toString()
    found = coded.collect()
    rank = {c: {v: i for i, v in enumerate(sorted({r[c] for r in found}))} for c in ("_t0", "_t1", "_o0")}  # few values: each is a bound
    for r in found:
        assert r.z == sum((rank[c][r[c]] >> bit & 1) << (3 * bit + i) for i, c in enumerate(("_t0", "_t1", "_o0")) for bit in range(8))


def test_a_rebuild_has_a_directory_and_enough_files_for_each_stratum(spark, monkeypatch):
    rng = random.Random(3)
    rows = [(f"p{i}", rng.randrange(60), rng.randrange(60), rng.randrange(6)) for i in range(600)]
    store = GroupStore.build(spark.createDataFrame(rows, "id string, a int, b int, v int"), [to("a"), to("b", "max")], ["v"], precompute=False)
    query = DynamicQuery({"v": random_domain(6, 0.5, 4)})
    monkeypatch.setattr(scans, "FILE_ROWS", 50)
    built = rebuild(store, query)
    assert len(built.strata) > 1 and {f.split("_stratum=")[1][0] for f in built.data.inputFiles()} == set(map(str, built.strata))
    assert len(built.data.inputFiles()) >= 12 and built.data.count() == 600
    want = ids(static_skyline(spark.createDataFrame(rows, "id string, a int, b int, v int"), SkylineSpec([to("a"), to("b", "max"), po("v", query.orders["v"])]), "brute_force"))
    for kind in ("strata_fine", "strata_coarse"):
        assert ids(baseline_dynamic(store, query, kind)) == want
