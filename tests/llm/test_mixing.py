from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from partialsky.llm import mixing as m

from tests.oracle import assert_same


def test_query_matches_sql(spark):
    for sf in ("/root/testdata/sf0.001", "/root/testdata/sf0.01"):
        assert_same(m.op5_mixing(spark, sf), sf, m.SQL)


def test_taken_words_come_near_the_targets(spark):
    got = m.op5_mixing(spark, "/root/testdata/sf0.01").collect()
    by = defaultdict(list)
    for r in got:
        by[r.source_size, r.target].append(r)
        assert r.taken <= 2 * r.size
    total = sum(r.size for r in got)
    assert sum(t for _, t in by) == pytest.approx(1.5 * total)
    for (size, target), rows in by.items():
        assert target <= 2 * size
        assert abs(sum(r.taken for r in rows) - target) <= max(r.size for r in rows)


def targets(sizes, weights=m.WEIGHTS):
    """Shares of the excess again and again until none is above its cap."""
    left, open_, out = 1.5 * sum(sizes), dict(enumerate(sizes)), {}
    while True:
        total = sum(weights[i % 3] for i in open_)
        share = {i: left * weights[i % 3] / total for i in open_}
        over = [i for i in open_ if share[i] > 2 * sizes[i]]
        if not over:
            return out | share
        for i in over:
            out[i] = 2 * sizes[i]
            left -= out[i]
            del open_[i]


@pytest.mark.parametrize("sizes", [(10, 10, 10), (1, 100, 100, 5), (1000, 1, 1, 1), (7,), (0, 5, 5), (3, 3, 300, 2, 9, 50, 60)])
def test_targets(spark, sizes):
    df = spark.createDataFrame([(chr(97 + i), n) for i, n in enumerate(sizes)], "source string, size long")
    got = {r.rank: r.target for r in m.sources(df).collect()}
    assert got == pytest.approx(targets(sizes))


def test_edge_rows(spark):
    rows = [(1, "a b", "x"), (1, "a b", "x"), (None, "c", None), (3, None, "y"), (4, "", None), (5, "w " * 500, "é")]
    df = spark.createDataFrame([(*r, 1, "z") for r in rows], "doc_id long, text string, source string, size int, place string")
    got = m.curriculum(df)
    assert got.columns == df.columns
    sizes = m.sized(df.select("doc_id", "text", "source")).drop("text")
    kept = m.decided(sizes, m.planned(sizes)).agg(F.sum("copies")).first()[0]
    assert got.count() == kept and {r.place for r in got.collect()} == {"z"}
    assert m.curriculum(df.limit(0)).count() == 0


def test_positions_follow_the_schedule(spark):
    """Up to any time each source has had about the words that its integrated weight asks for."""
    df = spark.createDataFrame([(i, "w " * (1 + i % 7), f"s{i % 3}") for i in range(3000)], "doc_id long, text string, source string")
    sizes = m.sized(df).drop("text")
    got = m.decided(sizes, m.planned(sizes)).select("source", "slope", "target", "size", F.explode("positions").alias("t")).collect()
    for s in {r.source for r in got}:
        rows = [r for r in got if r.source == s]
        a, target = rows[0].slope, rows[0].target
        for t in (0.25, 0.5, 0.75, 1.01):
            want = target * min(1, (1 - a) * t + a * t * t)
            assert sum(r.size for r in rows if r.t < t) == pytest.approx(want, abs=0.02 * target)
