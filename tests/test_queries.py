import pytest

import __spark_entry__ as e
from partialsky.queries import QUERIES, SQL

from .oracle import assert_same


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, name):
    for sf in ("/root/testdata/sf0.001",):
        df = QUERIES[name](spark, sf)
        if name in SQL:
            assert_same(df, sf, SQL[name])
        else:
            assert df.count() > 0 and len(df.columns) > 1


def test_entry(spark):
    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())


def test_groups_fall(spark):
    rows = QUERIES["group_skips"](spark, "/root/testdata/sf0.01").collect()
    assert {(r.flag, r.status) for r in rows if r.skipped} >= {("A", "F")} and not all(r.skipped for r in rows)


def test_core_queries_need_no_library_of_the_operators():
    """With the tokenizers' library blocked, all other queries are still there."""
    import subprocess
    import sys

    code = "import sys; sys.modules['tiktoken'] = None; import __spark_entry__ as e; q = e.queries(); assert 'skyline_static_orders' in q and set(e.oracle_sql()) <= set(q); assert not any(n.startswith('op') for n in q)"
    subprocess.run([sys.executable, "-c", code], cwd=e._ROOT, check=True, timeout=120)


def test_tree_intervals_let_false_hits_pass(spark):
    assert QUERIES["false_hits_part"](spark, "/root/testdata/sf0.01").count() > 0


@pytest.mark.parametrize("name", ["po_closure", "po_height_stats", "po_labels_prefer_pairs", "po_tree_missed_pairs", "range_labels_dyadic"])
def test_queries_of_orders_follow_their_table(spark, tmp_path, name):
    """Fewer rows in the table give another result, which is that of the SQL over the same rows."""
    import os

    for t in ("nation", "customer", "lineitem"):
        os.makedirs(tmp_path / f"{t}.parquet")
        spark.read.parquet(f"/root/testdata/sf0.001/{t}.parquet").limit(25 if t == "nation" else 12).coalesce(1).write.mode("overwrite").parquet(str(tmp_path / f"{t}.parquet"))
    import duckdb

    con = duckdb.connect()
    for t in ("nation", "customer", "lineitem"):
        con.execute(f"create view {t} as select * from read_parquet('{tmp_path}/{t}.parquet/*.parquet')")
    small = QUERIES[name](spark, str(tmp_path))
    got = sorted(tuple(r) for r in small.select(*[d[0] for d in con.execute(SQL[name]).description]).collect())
    assert got == sorted(con.execute(SQL[name]).fetchall())
    assert got != sorted(tuple(r) for r in QUERIES[name](spark, "/root/testdata/sf0.001").select(*small.columns).collect())
