import random
from decimal import Decimal

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as s
from pyspark.sql import functions as F

from partialsky.baselines.scans import KINDS, baseline_skyline, false_hits
from partialsky.checks import is_skyline, precedence_violations
from partialsky.dominance import Block, DominanceIndex, Order, block_dominated
from partialsky.domains.labels import LabelTable, RangeLabels
from partialsky.domains.order import PoDomain, random_domain
from partialsky.metrics import compare, index_report, measure, measure_waves, partition_counters, progress_points, ratios, report, time_to_fraction
from partialsky.operators import derived
from partialsky.operators.static import progressive_skyline, static_skyline, window_2d
from partialsky.plans.blockindex import build_block_index, level_summary
from partialsky.plans.bnb import Box, branch_bound, branch_waves, traverse
from partialsky.plans.sqltext import sql_skyline
from partialsky.spec import SkylineSpec, po, to

from . import fixtures as fx

STRATEGIES = ["two_phase", "sorted_scan", "sql", "brute_force", "branch_bound"]


def names(df, col="ticket"):
    return sorted((r[col] for r in df.collect()), key=lambda x: int(x[1:]))


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_tickets(spark, strategy):
    df = spark.createDataFrame(fx.TICKETS, fx.TICKET_SCHEMA)
    run = lambda order: names(static_skyline(df, fx.tickets_spec(order), strategy))
    assert run(None) == ["p1", "p3", "p6", "p7", "p9"]
    assert run(fx.FIRST) == ["p1", "p5", "p6", "p9", "p10"]
    assert run(fx.SECOND) == ["p3", "p6", "p7", "p8", "p9", "p10"]
    assert run(fx.EMPTY) == ["p1", "p3", "p5", "p6", "p7", "p8", "p9", "p10"]


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_static_example(spark, strategy):
    df = spark.createDataFrame(fx.TRACE, fx.TRACE_SCHEMA)
    got = names(static_skyline(df, fx.trace_spec(), strategy), "id")
    assert got == ["p1", "p2", "p3", "p4", "p5"]  # taking "not preferred" for "no worse" would lose p2 and p5


def trace_tree():
    rows = {n: (n, [a], (ord(v) - 96,)) for n, a, v in fx.TRACE}
    leaf = lambda name, *ids: Box.over(name, rows=[rows[i] for i in ids])
    return Box.over("R", below=[Box.over("e1", below=[leaf("e2", "p1", "p2", "p5"), leaf("e4", "p9", "p10"), leaf("e5", "p3", "p8")]), Box.over("e3", below=[leaf("e6", "p4", "p6", "p7"), leaf("e7", "p11", "p12", "p13")])])


@pytest.mark.parametrize("memory_index", [True, False])
@pytest.mark.parametrize("labels", ["full", "dyadic", "scan"])
def test_trace(memory_index, labels):
    t = traverse(trace_tree(), fx.trace_spec(), memory_index=memory_index, range_labels=labels)
    assert t.found[:2] == ["p1", "p2"] and sorted(t.found[2:4]) == ["p3", "p4"] and t.found[4] == "p5"
    assert sorted(t.pruned) == ["e4", "e7", "p6", "p7", "p8"]
    heaps = [sorted(h) for h in t.heaps]
    assert heaps[0] == [("e1", 4.0), ("e3", 6.0)]
    assert heaps[1] == sorted([("e2", 5.0), ("e3", 6.0), ("e4", 8.0), ("e5", 9.0)])
    assert heaps[4] == sorted([("p2", 7.0), ("e4", 8.0), ("e6", 8.0), ("e5", 9.0), ("p5", 11.0), ("e7", 11.0)])
    assert heaps[7] == sorted([("e5", 9.0), ("p4", 9.0), ("p6", 10.0), ("p5", 11.0), ("e7", 11.0), ("p7", 11.0)])


def test_boolean_probe_of_the_example():
    spec = fx.trace_spec()
    index = DominanceIndex(spec)
    for a, v in ((2, "c"), (3, "d")):
        index.insert(np.array([float(a)]), np.array([ord(v) - 96]))
    assert len(index) == 2
    assert index.covers(np.array([2.0]), [RangeLabels(spec.labels[0])(6, 7)])
    assert not index.covers(np.array([1.0]), [RangeLabels(spec.labels[0])(6, 7)])


def test_ties_are_not_pruned():
    spec = SkylineSpec([to("a")])
    row = Block(np.array([[1.0]]), np.zeros((1, 0), np.int64), np.array([1.0]), np.array([0]))
    assert not block_dominated(np.array([1.0]), [], [], row, Order.of(spec))
    assert block_dominated(np.array([1.5]), [], [], row, Order.of(spec))


def test_crafted_cases(spark):
    spec = SkylineSpec([to("a"), po("v", fx.NINE)])
    run = lambda rows: sorted(tuple(r) for r in static_skyline(spark.createDataFrame(rows, "a int, v string"), spec, "two_phase").collect())
    assert run([(1, "c"), (2, "g")]) == [(1, "c")]
    assert run([(1, "c"), (1, "c")]) == [(1, "c"), (1, "c")]
    assert run([(2, "g"), (1, "h"), (3, "e")]) == [(1, "h"), (2, "g"), (3, "e")]
    assert run([(2, "g"), (1, "h"), (3, "e"), (2, "b")]) == [(1, "h"), (2, "b")]
    assert run([(7, "f")]) == [(7, "f")]
    assert run([]) == []
    df = spark.createDataFrame([(1, "c"), (2, "g")], "a int, v string")
    assert false_hits(df, SkylineSpec(spec.attrs, forest=fx.TRACE_TREE)).collect() == [(2, "g")]


def test_policies(spark):
    df = spark.createDataFrame([(1, "c"), (None, "a"), (2, None), (0, "zz")], "a int, v string")
    base = [to("a"), po("v", fx.NINE)]
    known = df.where("v <> 'zz' OR v IS NULL")
    with pytest.raises(Exception, match="null among"):
        static_skyline(known, SkylineSpec(base), "sql").collect()
    with pytest.raises(Exception, match="outside its domain"):
        static_skyline(df, SkylineSpec(base, nulls="exclude"), "sql").collect()
    for strategy in STRATEGIES:
        got = static_skyline(df, SkylineSpec(base, nulls="exclude", unknown="isolated"), strategy).collect()
        assert sorted(map(tuple, got)) == [(0, "zz"), (1, "c")]
        got = static_skyline(known, SkylineSpec(base, nulls="worst"), strategy).collect()
        assert {tuple(r) for r in got} == {(1, "c"), (None, "a")}, strategy
    nan = spark.createDataFrame([(float("nan"),), (1.0,)], "x double")
    assert static_skyline(nan, SkylineSpec([to("x")], nulls="exclude")).count() == 1


def test_numbers_beyond_doubles_are_refused(spark):
    spec = SkylineSpec([to("a")])
    big = spark.createDataFrame([(2**53 + 1,), (2**53,)], "a long")
    wide = spark.createDataFrame([(Decimal("12345678901234567890.1"),), (Decimal("1.1"),)], "a decimal(30,1)")
    for df in (big, wide):
        with pytest.raises(Exception, match="no double holds"):
            static_skyline(df, spec, "two_phase").count()
    assert static_skyline(wide.where("a < 2"), spec, "two_phase").count() == 1
    assert static_skyline(big.where(f"a <= {2**53}"), spec, "two_phase").count() == 1


def test_types(spark):
    df = spark.sql("SELECT * FROM VALUES (DATE'2020-01-01', TIMESTAMP'2020-01-01 00:00:00', TIMESTAMP_NTZ'2020-01-01 00:00:00.5', 1.5BD, -3, true), (DATE'2020-01-02', TIMESTAMP'2020-01-02 00:00:00', TIMESTAMP_NTZ'2020-01-01 00:00:00.6', 2.5BD, -2, true) AS t(a, b, c, d, e, f)")
    for c in "abcde":
        assert static_skyline(df, SkylineSpec([to(c)]), "two_phase").first() == df.first()
        assert static_skyline(df, SkylineSpec([to(c, "max")]), "two_phase").first() == df.collect()[1]
    with pytest.raises(TypeError):
        static_skyline(df.select(F.lit("x").alias("s")), SkylineSpec([to("s")]))


def random_rows(rng, n, m, orders, grid):
    return [tuple(rng.randrange(grid) for _ in range(m)) + tuple(rng.choice(d.values) for d in orders) for _ in range(n)]


def block_of_rows(rows, spec):
    t = np.array([r[: spec.m] for r in rows], float).reshape(len(rows), spec.m)
    o = np.array([[lab.ordinals[a.domain.node_of[v]] for a, lab, v in zip(spec.po_attrs, spec.labels, r[spec.m :])] for r in rows], np.int64).reshape(len(rows), spec.k)
    return Block(t, o, t.sum(axis=1) + o.sum(axis=1), np.arange(len(rows)))


def truth(rows, spec):
    below = [d.domain.closure() for d in spec.po_attrs]

    def beats(x, y):
        if x == y or any(a > b for a, b in zip(x[: spec.m], y[: spec.m])):
            return False
        nodes = [(a.domain.node_of[p], a.domain.node_of[q]) for a, p, q in zip(spec.po_attrs, x[spec.m :], y[spec.m :])]
        return all(p == q or q in c[p] for (p, q), c in zip(nodes, below)) and (x[: spec.m] != y[: spec.m] or any(p != q for p, q in nodes))

    return [i for i, y in enumerate(rows) if not any(beats(x, y) for x in rows)]


@settings(max_examples=60, deadline=None)
@given(s.integers(0, 10**6), s.integers(0, 4), s.integers(0, 2), s.integers(1, 120), s.integers(1, 12))
def test_kernels_equal_the_definition(seed, m, k, n, grid):
    if m + k == 0:
        return
    rng = random.Random(seed)
    orders = [random_domain(rng.randrange(1, 12), rng.random() * 0.5, seed + j) for j in range(k)]
    spec = SkylineSpec([*(to(f"t{j}") for j in range(m)), *(po(f"v{j}", d) for j, d in enumerate(orders))], extension=rng.choice(["stable", "depth", "random"]), forest=rng.choice(["first", "deepest", "widest", "random"]))
    rows = random_rows(rng, n, m, orders, grid)
    block = block_of_rows(rows, spec)
    want = truth(rows, spec)
    assert sorted(Order.of(spec).skyline(block).at) == want
    assert is_skyline(block, block.take(np.array(want)), spec)
    for kind, run in KINDS.items():
        got = run(block, spec)
        assert sorted(got.rows.tolist()) == want, kind
        out = [e[1] for e in got.events]
        assert out == sorted(out) and out[-1] == len(want)
    from partialsky.baselines.scans import boxes

    for labels in ("full", "scan"):
        assert sorted(boxes(block, spec, memory_index=True, range_labels=labels).rows.tolist()) == want
    index = DominanceIndex(spec, capacity=4)
    for i in want[::2]:
        index.insert(block.t[i], block.o[i])
    assert index.dominated(block).tolist() == Order.of(spec).dominated(block, block.take(np.array(want[::2]))).tolist()


@pytest.mark.parametrize("seed", range(3))
def test_strategies_equal_brute_force(spark, seed):
    rng = random.Random(seed)
    k = seed % 3
    orders = [random_domain(70 if seed == 1 else 9, 0.15, seed + j) for j in range(k)]
    m = 2
    rows = random_rows(rng, 400, m, orders, 12)
    cols = [f"t{j}" for j in range(m)] + [f"v{j}" for j in range(k)]
    df = spark.createDataFrame(rows, ", ".join(f"{c} int" for c in cols)).repartition(4)
    for norm in ("l1", "l2", "linf"):
        spec = SkylineSpec([*(to(f"t{j}") for j in range(m)), *(po(f"v{j}", d) for j, d in enumerate(orders))], norm=norm)
        want = sorted(rows[i] for i in truth(rows, spec))
        for strategy in STRATEGIES if norm == "l1" else ["two_phase", "sorted_scan"]:
            assert sorted(map(tuple, static_skyline(df, spec, strategy).collect())) == want, (norm, strategy)
    got = static_skyline(df, SkylineSpec(spec.attrs, keep_ties=False), "two_phase").collect()
    assert sorted(map(tuple, got)) == sorted(set(want))
    assert sorted(tuple(r._row) for r in window_2d(df, spec).collect()) == sorted(r for r in rows if not any(q[m:] == r[m:] and q[0] <= r[0] and q[1] <= r[1] and q[:2] != r[:2] for q in rows))
    for kind in ("nested_loop", "strata_fine"):
        assert sorted(map(tuple, baseline_skyline(df, spec, kind).collect())) == want
    two = static_skyline(df, spec, "two_phase", rows=20)
    assert sorted(map(tuple, two.collect())) == want
    band = derived.skyband(df, spec, 3).collect()
    order, block = Order.of(spec), block_of_rows(rows, SkylineSpec(spec.attrs))
    counts = order.counts(block, block)
    assert sorted((*r[:-1], r[-1]) for r in map(tuple, band)) == sorted((*rows[i], int(c)) for i, c in enumerate(counts) if c < 3)


def test_progressive_waves_are_final(spark):
    rng = random.Random(8)
    order = random_domain(10, 0.2, 1)
    rows = random_rows(rng, 600, 2, [order], 200)
    df = spark.createDataFrame(rows, "t0 int, t1 int, v int")
    spec = SkylineSpec([to("t0"), to("t1"), po("v", order)])
    want = sorted(rows[i] for i in truth(rows, spec))
    waves = [sorted(map(tuple, w.collect())) for w in progressive_skyline(df, spec, waves=5)]
    assert len(waves) > 1 and sorted(r for w in waves for r in w) == want
    run = measure_waves(progressive_skyline(df, spec, waves=4), spark, "waves")
    assert run.progress.agg(F.max("fraction")).first()[0] == 1.0


def test_block_index(spark):
    rng = random.Random(3)
    order = random_domain(8, 0.3, 5)
    rows = random_rows(rng, 3000, 2, [order], 1000)
    df = spark.createDataFrame(rows, "t0 int, t1 int, v int")
    spec = SkylineSpec([to("t0"), to("t1"), po("v", order)])
    index = build_block_index(df, spec, target_rows=60, fanout=4)
    levels = level_summary(index).orderBy("level").collect()
    assert levels[0].rows == levels[-1].rows == 3000 and levels[-1].blocks == 1
    counted = Order.of(spec)
    got = branch_bound(df, spec, index=index, wave=4, order=counted)
    assert sorted(tuple(r._row) for r in got.collect()) == sorted(rows[i] for i in truth(rows, spec))
    assert counted.counters.accesses < sum(x.blocks for x in levels) / 2


def test_branch_waves_are_final_and_start_early(spark):
    rng = random.Random(5)
    order = random_domain(8, 0.3, 5)
    rows = random_rows(rng, 4000, 2, [order], 100_000)
    df = spark.createDataFrame(rows, "t0 int, t1 int, v int")
    spec = SkylineSpec([to("t0"), to("t1"), po("v", order)])
    index = build_block_index(df, spec, target_rows=100, fanout=4)
    want = sorted(rows[i] for i in truth(rows, spec))
    tiles = index.blocks.where("level = 0").count()
    for memory_index in (False, True):
        counted, seen, got = Order.of(spec), [], []
        for w in branch_waves(None, spec, index, wave=8, order=counted, memory_index=memory_index, rows=5 if memory_index else 10_000):
            seen.append(counted.counters.accesses)
            got.append(sorted(tuple(r._row) for r in w.collect()))
        assert sorted(r for w in got for r in w) == want and len(got) > 1
        assert seen[0] < tiles / 2


def many_survivors(n, seed):
    """Rows whose skyline is most of them."""
    rng = random.Random(seed)
    return [(a, n - a + rng.randrange(3), rng.randrange(9)) for a in rng.sample(range(4 * n), n)]


def test_baselines_are_exact_beyond_what_a_kernel_holds(spark, monkeypatch):
    from partialsky.baselines.scans import false_hits
    from partialsky.operators import kernels

    monkeypatch.setattr(kernels, "HELD", 60)
    order = random_domain(9, 0.3, 3)
    rows = many_survivors(700, 1)
    df = spark.createDataFrame(rows, "t0 int, t1 int, v int").repartition(3)
    spec = SkylineSpec([to("t0"), to("t1"), po("v", order)])
    want = sorted(rows[i] for i in truth(rows, spec))
    assert len(want) > 200
    for kind in KINDS:
        assert sorted(map(tuple, baseline_skyline(df, spec, kind, rows=200).collect())) == want, kind
    loose = sorted(block_of_rows(rows, spec).take(Order.of(spec, tree_only=True).skyline(block_of_rows(rows, spec)).at).at.tolist())
    assert sorted(map(tuple, false_hits(df, spec).collect())) == sorted(rows[i] for i in loose if rows[i] not in want)


@pytest.mark.parametrize("m,k", [(2, 1), (3, 0), (1, 2)])
def test_pairs_of_blocks_equal_the_definition(spark, m, k):
    from partialsky.operators.crossfilter import pairwise
    from partialsky.plans.encode import encode

    rng = random.Random(m)
    orders = [random_domain(7, 0.3, j) for j in range(k)]
    rows = random_rows(rng, 900, m, orders, 40) + [tuple([1] * m + [0] * k)] * 80
    names = [f"t{j}" for j in range(m)] + [f"v{j}" for j in range(k)]
    df = spark.createDataFrame(rows, ", ".join(f"{c} int" for c in names)).repartition(3)
    spec = SkylineSpec([*(to(f"t{j}") for j in range(m)), *(po(f"v{j}", d) for j, d in enumerate(orders))])
    got = pairwise(encode(df, spec), len(rows), spec.reach, m, k, size=50)
    assert sorted(tuple(r._row) for r in got.collect()) == sorted(rows[i] for i in truth(rows, spec))


def test_large_groups_are_split(spark, monkeypatch):
    from partialsky.operators import crossfilter

    monkeypatch.setattr(crossfilter, "BLOCK_ROWS", 40)
    rows = [(g, a, b) for g, n in (("x", 500), (None, 90), ("y", 3)) for a, b, _ in many_survivors(n, n)]
    df = spark.createDataFrame(rows, "g string, a int, b int")
    got = sorted(map(repr, (tuple(r) for r in static_skyline(df, SkylineSpec([to("a"), to("b")], group_by=("g",))).collect())))
    want = [r for r in rows if not any(q[0] == r[0] and q[1] <= r[1] and q[2] <= r[2] and q != r for q in rows)]
    assert got == sorted(map(repr, want))


def test_precedence(spark):
    rng = random.Random(6)
    found = 0
    for seed in range(6):
        order = random_domain(10, 0.3, seed)
        df = spark.createDataFrame(random_rows(rng, 60, 1, [order], 6), "t int, v int")
        spec = SkylineSpec([to("t"), po("v", order)])
        assert precedence_violations(df, spec).first().n == 0
        found += precedence_violations(df, spec, "tree").first().n
    assert found > 0


def test_groups_and_derived(spark):
    df = spark.createDataFrame([(g, a, b) for g, a, b in [("x", 1, 2), ("x", 2, 1), ("x", 2, 2), ("y", 5, 5), ("y", 6, 5), (None, 9, 9)]], "g string, a int, b int")
    spec = SkylineSpec([to("a"), to("b")], group_by=("g",))
    assert sorted(map(str, (tuple(r) for r in static_skyline(df, spec).collect()))) == sorted(map(str, [("x", 1, 2), ("x", 2, 1), ("y", 5, 5), (None, 9, 9)]))
    plain = SkylineSpec([to("a"), to("b")])
    assert derived.top1(df, {"a": 1, "b": 1}).first()[1:] in ((1, 2), (2, 1))
    assert [tuple(r) for r in derived.skyline_top_k(df, plain, 1, F.col("a") + F.col("b") * 2).collect()] == [("x", 2, 1)]
    assert derived.subspace_skyline(df, plain, ["a"]).count() == 1
    assert derived.constrained_skyline(df, plain, F.col("g") == "y").count() == 1
    assert {(r.g, r.n) for r in derived.skyline_sizes(df, plain, ["g"]).collect()} == {("x", 2), (None, 2)}
    got = sql_skyline(spark, "SELECT * FROM {t} WHERE g = 'x' SKYLINE OF a MIN, b MAX", t=df)
    assert sorted(tuple(r) for r in got.collect()) == [("x", 1, 2)]
    orders = {"o": fx.FIRST}
    got = sql_skyline(spark, "SELECT * FROM {t} SKYLINE OF price MIN, stops MIN, airline PARTIAL :o", orders, t=spark.createDataFrame(fx.TICKETS, fx.TICKET_SCHEMA))
    assert names(got) == ["p1", "p5", "p6", "p9", "p10"]
    with pytest.raises(ValueError):
        sql_skyline(spark, "SELECT 1")


def test_top1_of_any_weights_is_in_the_skyline(spark):
    rng = random.Random(1)
    rows = random_rows(rng, 200, 3, [], 30)
    df = spark.createDataFrame(rows, "a int, b int, c int")
    sky = set(map(tuple, static_skyline(df, SkylineSpec([to("a"), to("b"), to("c")]), "sql").collect()))
    for _ in range(3):
        best = derived.top1(df, {c: rng.uniform(0.1, 5) for c in "abc"}).first()
        assert tuple(best) in sky


def test_measures(spark):
    df = spark.createDataFrame(fx.TRACE, fx.TRACE_SCHEMA)
    runs = compare(df, fx.trace_spec(), KINDS)
    assert {len(r.rows) for r in runs.values()} == {5}
    assert all(r.counters.checks > 0 for r in runs.values())
    metrics, progress = report(spark, runs)
    assert metrics.count() == len(KINDS) and progress.count() >= len(KINDS)
    assert time_to_fraction(runs["branch_bound"], 0.5) <= runs["branch_bound"].seconds
    assert runs["strata_fine"].strata >= runs["strata_coarse"].strata >= 1
    total = partition_counters(df.repartition(3), fx.trace_spec(), "sorted_scan").first()
    assert total.emitted >= 5 and total.checks > 0
    spec, opened = fx.trace_spec(), Order.of(fx.trace_spec())
    index = build_block_index(df, spec, target_rows=4)
    row = measure(lambda: branch_bound(None, spec, index, order=opened), "x", lambda: opened.counters.accesses).metrics.first()
    assert row.emitted == 5 and row.accesses == opened.counters.accesses > 0 and 0 < row.cpu_seconds <= row.modelled_seconds
    told = {(r.what, r.attribute): r.value for r in index_report(spark, spec, index).collect()}
    name = spec.po_attrs[0].name
    assert told["values", name] == 9 and told["boxes of level 0", None] >= 1 and told["ranges held, full", name] == 45 > told["ranges held, dyadic", name]
    assert ratios({"a": 2.0, "b": 4.0}, "a") == {"b": 2.0} and len(progress_points(runs)) == 5 * len(runs)


def test_plans(spark):
    df = spark.createDataFrame(fx.TRACE, fx.TRACE_SCHEMA)
    text = static_skyline(df, fx.trace_spec(), "sql")._jdf.queryExecution().toString()
    assert "Python" not in text and "MapInArrow" not in text


def test_experiment_data_has_the_known_skylines(spark, sf):
    from partialsky import workloads as wl

    lines = spark.read.parquet(f"{sf}/lineitem.parquet")
    for dist, n in (("independent", 1533), ("anti", 3526)):
        assert static_skyline(wl.synthetic(lines, 2, 2, dist, 8), wl.synthetic_spec(2, 2, 8), "two_phase").count() == n


@pytest.mark.parametrize("m, h, worst", [(1, 4, False), (2, 4, False), (3, 4, False), (3, 0, False), (2, 0, True), (3, 3, True)])
def test_sweeps_equal_pairs_with_ties_and_infinite_coordinates(monkeypatch, m, h, worst):
    """Equal rows fall into different steps of a sweep; none of them may beat another one."""
    from partialsky import dominance
    from partialsky.workloads import synthetic_spec

    spec = synthetic_spec(m, 1, h, 0.8) if h else SkylineSpec([to(f"t{i}") for i in range(m)])
    rng = np.random.default_rng(m + h)
    t = rng.integers(0, 12, (900, m)).astype(float)
    t[:, -1] = 11 - t[:, 0] + t[:, -1] // 4
    if worst:
        t[rng.random(t.shape) < 0.2] = np.inf
    o = rng.integers(1, spec.labels[0].n + 1, (900, 1)) if h else np.zeros((900, 0), np.int64)
    rows = Block(np.repeat(t, 3, axis=0), np.repeat(o, 3, axis=0), np.repeat(t.sum(axis=1) + o.sum(axis=1), 3), np.arange(2700))
    order = Order.of(spec)
    beaten = order.matrix(rows, rows).any(axis=0)
    some = rows.take(slice(0, 2700, 4))
    by_some = order.matrix(some, rows).any(axis=0)
    monkeypatch.setattr(dominance, "SWEPT", 50)
    monkeypatch.setattr(dominance, "ROWS", 3)
    monkeypatch.setattr(dominance.Sweep, "pays", lambda *_: True)
    assert np.array_equal(np.sort(order.skyline(rows).at), np.flatnonzero(~beaten))
    assert np.array_equal(order.dominated(rows, rows), beaten)
    assert np.array_equal(order.dominated(rows, some), by_some)


@pytest.mark.parametrize("m, k, group", [(1, 1, None), (2, 2, None), (3, 1, None), (3, 0, "_group"), (2, 0, "_group")])
def test_ranges_equal_pairs_of_blocks(spark, m, k, group):
    from partialsky.operators.crossfilter import ranged

    rng = np.random.default_rng(10 * m + k)
    spec = SkylineSpec([*(to(f"t{i}") for i in range(m)), *(po(f"p{j}", random_domain(9, 0.3, j)) for j in range(k))])
    rows = [(*map(float, rng.integers(0, 9, m)), *map(int, rng.integers(1, 10, k)), *([int(rng.integers(0, 3))] if group else [])) for _ in range(400)]
    names = [f"_t{j}" for j in range(m)] + [f"_o{j}" for j in range(k)]
    kinds = [f"_t{j} double" for j in range(m)] + [f"_o{j} int" for j in range(k)] + (["_group long"] if group else [])
    df = spark.createDataFrame(rows, ", ".join(kinds))
    block = Block(np.array([r[:m] for r in rows]), np.array([r[m : m + k] for r in rows], np.int64).reshape(len(rows), k), np.zeros(len(rows)), np.arange(len(rows)))
    beats = Order.of(spec).matrix(block, block)
    if group:
        of = np.array([r[-1] for r in rows])
        beats &= of[:, None] == of[None, :]
    want = sorted(r for r, gone in zip(rows, beats.any(axis=0)) if not gone)
    found = ranged(df, 400, spec.reach, m, k, 400, group, size=60)
    assert sorted(tuple(r) for r in found.select(*names, *([group] if group else [])).collect()) == want
    assert ranged(df, 400, spec.reach, m, k, 0, group, size=60) is None  # too many rows to hand on: pairs of blocks instead


@pytest.mark.parametrize("m, k, null", [(1, 1, "error"), (1, 2, "worst"), (2, 1, "error")])
def test_violating_pairs_equal_the_definition(spark, m, k, null):
    """Blocks of a few rows, with repeated rows and visits that tie."""
    from partialsky.checks import violating_pairs

    rng = np.random.default_rng(m + 3 * k)
    spec = SkylineSpec([*(to(f"t{i}") for i in range(m)), *(po(f"p{j}", random_domain(9, 0.3, j)) for j in range(k))], nulls=null)
    rows = [(*map(float, rng.integers(0, 9, m)), *map(int, rng.integers(1, 11 if null == "worst" else 10, k))) for _ in range(150)]
    rows = rows + rows[:50]
    weight = rng.integers(-3, 4, 12)
    rows = [(*r, float(sum(r[:m]) + sum(weight[x] for x in r[m:]))) for r in rows]
    df = spark.createDataFrame(rows, ", ".join([*(f"_t{j} double" for j in range(m)), *(f"_o{j} int" for j in range(k)), "_visit double"]))
    block = Block(np.array([r[:m] for r in rows]), np.array([r[m : m + k] for r in rows], np.int64), np.zeros(len(rows)), np.arange(len(rows)))
    visit = np.array([r[-1] for r in rows])
    want = int((Order.of(spec).matrix(block, block) & (visit[:, None] >= visit[None, :])).sum())
    assert want and violating_pairs(df, spec, size=40).first()[0] == want
    assert violating_pairs(df.limit(0), spec, size=40).first()[0] == 0


def test_later_rows_meet_those_handed_on(spark):
    from partialsky.operators.kernels import local_skylines
    from partialsky.plans.encode import encode

    n = 60_000  # more than a kernel holds, and none beats another one; two thirds of the rows come later and are beaten
    at = F.col("id") % n
    later = (F.col("id") >= n).cast("long")
    rows = spark.range(3 * n, numPartitions=1).select((at + later).alias("t0"), (n - at + later).alias("t1"))
    spec = SkylineSpec([to("t0"), to("t1")])
    assert local_skylines(encode(rows, spec), spec).count() == n


def test_tree_candidates_by_matrices_equal_the_transformed_space():
    from partialsky.baselines.scans import as_intervals, tree_candidates
    from partialsky.dominance import Counters
    from partialsky.plans.bnb import PackedTree, packed_scan

    order = random_domain(40, 0.2, 5)
    spec = SkylineSpec([to("t0"), to("t1"), po("v0", order), po("v1", order)], nulls="worst")
    rng = np.random.default_rng(2)
    n = 20_000
    t0 = rng.integers(0, 4000, n)
    t = np.column_stack((t0, 4000 - t0 + rng.integers(0, 400, n))).astype(float)
    o = rng.integers(1, order.n + 2, (n, 2))  # the last number is null's
    rows = Block(t, o, t.sum(axis=1) + o.sum(axis=1), np.arange(n))
    plain, found, counters = Order([]), [], Counters()
    packed_scan(PackedTree.over(as_intervals(rows, spec)), spec, plain, lambda new: found.append(new.at))
    assert np.array_equal(np.sort(tree_candidates(rows, spec, counters)), np.sort(np.concatenate(found)))
    assert len(np.concatenate(found)) > 4096
    assert counters.checks < plain.counters.checks / 2
