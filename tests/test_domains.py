import pytest
from hypothesis import given, settings
from hypothesis import strategies as s
from pyspark.sql import functions as F

from partialsky.checks import check_exactness
from partialsky.domains import labels as lb
from partialsky.domains import order as od
from partialsky.functions.columns import intervals_literal, merge_intervals_col, prefers_col, reaches_col
from partialsky.functions.udtf import register
from partialsky.sources.domains import preference_pairs, read_domain, write_domain

from .fixtures import NINE, Q1, TRACE_TREE


def nine_labels():
    """The fixture's own spanning tree."""
    ordinals = lb.linear_extension(NINE)
    forest = [None] * 9
    for a, b in TRACE_TREE:
        forest[NINE.node_of[b]] = NINE.node_of[a]
    tree = lb.tree_labels(forest, ordinals)
    return ordinals, tree, lb.propagate_labels(NINE, tree, ordinals)


def test_labels_of_the_static_example():
    ordinals, tree, merged = nine_labels()
    assert ordinals == list(range(1, 10))
    assert dict(zip("abcdefghi", tree)) == {"a": (1, 9), "b": (1, 8), "c": (1, 2), "d": (3, 6), "e": (7, 7), "f": (1, 1), "g": (3, 5), "h": (3, 3), "i": (4, 4)}
    assert dict(zip("abcdefghi", merged)) == {"a": [(1, 9)], "b": [(1, 8)], "c": [(1, 5)], "d": [(3, 6)], "e": [(3, 5), (7, 7)], "f": [(1, 1), (3, 3)], "g": [(3, 5)], "h": [(3, 3)], "i": [(4, 4)]}


def test_missed_pairs_of_tree_intervals():
    t = lb.LabelTable.build(NINE, forest=TRACE_TREE)
    assert t.intervals == nine_labels()[2]
    assert t.missed_pairs() == [("c", "g"), ("c", "h"), ("c", "i"), ("e", "g"), ("e", "h"), ("e", "i"), ("f", "h")]


def test_labels_of_the_dynamic_example():
    t = lb.LabelTable.build(Q1)
    assert t.intervals == [[(1, 1)], [(2, 3)], [(2, 2)]] and t.ordinals == [1, 2, 3]


def test_a_cycle_is_refused():
    for edges in ([("a", "b"), ("b", "a")], [("a", "a")]):
        with pytest.raises(ValueError):
            od.PoDomain.from_edges("ab", edges)
    with pytest.raises(ValueError):
        od.PoDomain.from_edges("ab", [("a", "z")])


def test_equivalent_values_share_a_node():
    d = od.PoDomain.from_edges("abc", [("a", "c")], [("a", "b")])
    assert d.n == 2 and d.node_of["a"] == d.node_of["b"]
    assert lb.LabelTable.build(d).reach[1, 2]


def test_redundant_edges_go():
    d = od.PoDomain.from_edges("abc", [("a", "b"), ("b", "c"), ("a", "c")])
    assert len(d.edges) == 2


def test_thinned_lattice_loses_relations():
    d = od.PoDomain.from_edges([7, 1, 2, 4, 0], [(1, 0), (2, 0), (4, 0)])
    assert d.node_of[1] not in d.closure()[d.node_of[7]]
    for h, density, nodes in ((3, 1.0, 8), (6, 1.0, 64)):
        st = od.domain_stats(od.subset_lattice(h, density), h)
        assert (st.nodes, st.height, st.edges, st.density) == (nodes, h, h * 2 ** (h - 1), 1.0)
    thin = od.subset_lattice(8, 0.8)
    assert 150 < thin.n < 240 and od.domain_stats(thin, 8).tree_share < od.domain_stats(od.subset_lattice(8, 0.2), 8).tree_share
    assert od.subset_lattice(3, prefer="subset").children != od.subset_lattice(3).children


domains = s.builds(od.random_domain, s.integers(1, 24), s.floats(0, 0.5), s.integers(0, 10**6))


@settings(max_examples=80, deadline=None)
@given(domains, s.sampled_from(["stable", "depth", "random"]), s.sampled_from(["first", "deepest", "widest", "random"]), s.integers(0, 99))
def test_labels_are_exact(domain, extension, forest, seed):
    t = lb.LabelTable.build(domain, extension, forest, seed)
    assert sorted(t.ordinals) == list(range(1, domain.n + 1))
    assert all(t.ordinals[a] < t.ordinals[b] for a, b in domain.edges)
    for check in ("stab", "intervals"):
        e = check_exactness(t, check)
        assert e.missed == e.invented == 0
    assert check_exactness(t, "tree").invented == 0
    below = domain.closure()
    for x in range(domain.n):
        for y in range(domain.n):
            assert lb.reaches(t.intervals[x], t.tree[y][1]) == (x == y or y in below[x])


@settings(max_examples=40, deadline=None)
@given(domains, s.data())
def test_range_labels_agree(domain, data):
    t = lb.LabelTable.build(domain)
    modes = [lb.RangeLabels(t, m) for m in ("full", "dyadic", "scan")]
    for _ in range(10):
        a = data.draw(s.integers(1, domain.n))
        b = data.draw(s.integers(a, domain.n))
        assert modes[0](a, b) == modes[1](a, b) == modes[2](a, b)
        pieces = modes[1].pieces(a, b)
        covered = [x for h, k in pieces for x in range(k << h, (k + 1) << h)]
        assert covered == list(range(a - 1, b))
        assert len(pieces) <= max(1, 2 * (b - a + 1).bit_length())
    assert modes[1].stored == max(0, modes[1].size - 1)


def test_range_labels_of_the_example():
    t = lb.LabelTable.build(NINE, forest=TRACE_TREE)
    for mode in ("full", "dyadic", "scan"):
        assert lb.RangeLabels(t, mode)(6, 7) == [(1, 1), (3, 5)]


@given(s.lists(s.tuples(s.integers(0, 40), s.integers(0, 8)), max_size=12))
def test_merging(raw):
    intervals = [(a, a + n) for a, n in raw]
    out = lb.merge_intervals(intervals)
    assert {x for a, b in intervals for x in range(a, b + 1)} == {x for a, b in out for x in range(a, b + 1)}
    assert all(b + 1 < c for (_, b), (c, _) in zip(out, out[1:]))


def test_column_forms(spark):
    rows = [([(3, 5), (1, 2)],), ([(1, 9), (2, 3)],), ([],), ([(7, 7), (1, 1), (3, 5), (4, 6)],)]
    df = spark.createDataFrame(rows, "i array<struct<lo:int,hi:int>>")
    got = [[tuple(x) for x in r[0]] for r in df.select(merge_intervals_col(F.col("i"))).collect()]
    assert got == [lb.merge_intervals(r[0]) for r in rows]
    t = lb.LabelTable.build(NINE)
    pairs = [(x, y) for x in range(9) for y in range(9)]
    one = spark.range(1).select(*(F.array(prefers_col(intervals_literal(t, x), intervals_literal(t, y)), reaches_col(intervals_literal(t, x), F.lit(t.tree[y][1]))).alias(f"c{x}{y}") for x, y in pairs)).first()
    for x, y in pairs:
        a, b = one[f"c{x}{y}"]
        assert a == lb.prefers(t.intervals[x], t.intervals[y]) and b == lb.reaches(t.intervals[x], t.tree[y][1])
    register(spark)
    assert spark.sql("SELECT * FROM virtual_points(array(named_struct('lo', 1, 'hi', 2), named_struct('lo', 4, 'hi', 4)))").count() == 2


def test_builders_and_tables(spark, tmp_path):
    rows = spark.createDataFrame([("r", None), ("x", "r"), ("y", "x")], "c string, p string")
    d = od.hierarchy_domain(rows, "c", "p")
    assert d.node_of["y"] in d.closure()[d.node_of["r"]]
    sets = spark.createDataFrame([(["b", "a"],), (["a"],), (["a", "a"],), (None,)], "s array<string>")
    d = od.set_domain(sets, "s")
    assert d.values == (("a",), ("a", "b")) and len(od.set_domain(sets, "s", complete=True).values) == 4
    spans = spark.createDataFrame([(1, 5), (2, 3), (4, 6)], "lo int, hi int")
    d = od.interval_domain(spans, "lo", "hi")
    assert len(d.edges) == 1
    write_domain(spark, NINE, str(tmp_path / "nine"))
    assert read_domain(spark, str(tmp_path / "nine")).key() == NINE.key()
    pairs = spark.createDataFrame([("a", "b"), ("b", "c")], "x string, y string")
    assert preference_pairs(pairs, "x", "y").key() == od.preference_domain(chains=["abc"]).key()
    edges = spark.createDataFrame([(NINE.name_of[a], NINE.name_of[b]) for a, b in NINE.edges], "better string, worse string")
    got = {(r.better, r.worse) for r in od.closure_frame(edges).collect()}
    assert got == {(NINE.name_of[a], NINE.name_of[b]) for a, below in enumerate(NINE.closure()) for b in below}


@settings(max_examples=40, deadline=None)
@given(domains)
def test_reach_without_a_matrix(domain):
    import numpy as np

    from partialsky.spec import _with_null

    t = lb.LabelTable.build(domain)
    dense, sparse = _with_null(t.reach), lb.LabelReach(t)
    o = np.arange(domain.n + 2)
    assert (sparse[o[:, None], o[None, :]] == dense).all()
    assert (sparse.top == dense[:, 1 : domain.n + 1].all(axis=1))[1 : domain.n + 1].all()


def test_a_large_domain_has_labels(spark):
    import numpy as np

    d = od.subset_lattice(13)
    spec = od_spec(d)
    assert not isinstance(spec.reach[0], np.ndarray)
    lab = spec.labels[0]
    at = lambda s: lab.ordinals[d.node_of[s]]
    rng = np.random.default_rng(0)
    for a, b in rng.integers(0, 1 << 13, (200, 2)):
        assert bool(spec.reach[0][at(int(a)), at(int(b))]) == (a & b == b)


def od_spec(domain):
    from partialsky.spec import SkylineSpec, po

    return SkylineSpec([po("v", domain)])


def test_pairs_beyond_the_limit_are_not_lost(spark, monkeypatch):
    from partialsky.domains import order

    monkeypatch.setattr(order, "MAX_NODES", 20)
    pairs = [(f"c{c}", f"p{p}") for c in range(8) for p in range(8)]
    got = order.hierarchy_domain(spark.createDataFrame(pairs, "child string, parent string"), "child", "parent")
    assert len(got.edges) == 64
    monkeypatch.setattr(order, "MAX_NODES", 0)
    for read in (lambda: order.hierarchy_domain(spark.createDataFrame(pairs, "child string, parent string"), "child", "parent"), lambda: order.PoDomain.from_frame(spark.createDataFrame([], "value string"), spark.createDataFrame(pairs, "better string, worse string"))):
        try:
            read()
        except ValueError as e:
            assert "more than" in str(e)
        else:
            raise AssertionError("no error")
