import random

import pytest
from pyspark.sql import functions as F

from partialsky.llm import revisits as rv

from tests.oracle import assert_same

SCHEMA = "record_id long, url string, kind string, ts long, headers array<struct<name:string,value:string>>, digest string, extra int"


def test_query_matches_sql(spark):
    for sf in ("/root/testdata/sf0.001", "/root/testdata/sf0.01"):
        assert_same(rv.op3_revisits(spark, sf), sf, rv.SQL)


def test_canonical_urls(spark):
    same = ["http://www.a.example/x/", "HTTPS://A.example:443/x?utm_source=q#top", " http://www2.a.example/x?&fbclid=1"]
    other = ["http://a.example/X", "http://a.example/x?b=1", "http://a.example:8080/x"]
    df = spark.createDataFrame([(u,) for u in [*same, *other, "http://a.example/x?b=2&a=1", "a.example/x?a=1&b=2", None, ""]], "u string")
    got = [r[0] for r in df.select(rv.canonical_url(F.col("u"))).collect()]
    assert set(got[:3]) == {"a.example/x"} and "a.example/x" not in got[3:6] and got[6] == got[7] == "a.example/x?a=1&b=2"
    assert got[8:] == [None, ""]


def brute(rows):
    out = {}
    for i, u, k, t, h, d, _ in rows:
        if k == "revisit":
            before = [r for r in rows if r[2] == "response" and None not in (r[1], r[3], u, t) and r[1] == u and (r[3], r[0], r[2]) < (t, i, k)]
            out[i] = max(before, key=lambda r: (r[3], r[0]))[0] if before else None
    return out


@pytest.mark.parametrize("buckets", [1, 3, 64])
def test_latest_earlier_response(spark, monkeypatch, buckets):
    monkeypatch.setattr(rv, "BUCKETS", buckets)
    rng = random.Random(buckets)
    rows = [(i, rng.choice(["h/hot"] * 5 + ["h/a", "h/b", None]), rng.choice(["response", "revisit"]), rng.choice([None, *range(60)]), None if rng.random() < 0.2 else [], None, 1) for i in range(500)]
    got = rv.resolve(spark.createDataFrame(rows, SCHEMA)).collect()
    assert {r.record_id: r.target_id for r in got} == brute(rows)


def test_validators_and_headers(spark):
    h = lambda **kw: [(k.replace("_", "-"), v) for k, v in kw.items()]
    rows = [
        (1, "h/a", "response", 1, h(etag='"x"', content_length="9", date="1", vary="a"), "d1", 0),
        (2, "h/a", "revisit", 2, h(etag='W/"x"', content_length="0", date="2", age="5"), None, 0),
        (3, "h/a", "revisit", 3, h(etag='"y"'), None, 0),
        (4, "h/a", "revisit", 4, h(last_modified="m"), None, 0),
        (5, "h/a", "revisit", 5, None, "d1", 0),
        (6, "h/a", "revisit", 6, None, None, 0),
        (7, "h/z", "revisit", 6, None, None, 0),
        (2, "h/a", "revisit", 2, h(etag='W/"x"', content_length="0", date="2", age="5"), None, 0),
    ]
    got = rv.resolve(spark.createDataFrame(rows, SCHEMA)).orderBy("record_id").collect()
    assert [(r.record_id, r.status, r.target_id) for r in got] == [(2, "resolved", 1), (2, "resolved", 1), (3, "validator_mismatch", 1), (4, "validator_mismatch", 1), (5, "resolved", 1), (6, "unverified", 1), (7, "no_response", None)]
    assert [tuple(x) for x in got[0].headers] == [("age", "5"), ("content-length", "9"), ("date", "2"), ("etag", 'W/"x"'), ("vary", "a")]
    assert rv.resolve(spark.createDataFrame([], SCHEMA)).count() == 0
    stamped = spark.createDataFrame(rows, SCHEMA).withColumn("ts", F.timestamp_seconds("ts"))
    assert {r.record_id: r.target_id for r in rv.resolve(stamped).collect()} == {r.record_id: r.target_id for r in got}
