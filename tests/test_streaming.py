import datetime as dt

from partialsky.operators.static import static_skyline
from partialsky.spec import SkylineSpec, to
from partialsky.streaming.incremental import closed_windows, stream_skyline, stream_windows, watermark, windowed


def test_state_after_all_batches_is_the_batch_result(spark, tmp_path, sf):
    orders = spark.read.parquet(f"{sf}/orders.parquet").select("o_orderkey", "o_totalprice", "o_custkey")
    src = str(tmp_path / "in")
    orders.repartition(5).write.parquet(src)
    spec = SkylineSpec([to("o_totalprice"), to("o_custkey", "max")])
    stream = spark.readStream.schema(orders.schema).option("maxFilesPerTrigger", 2).parquet(src)
    query, state = stream_skyline(stream, spec, str(tmp_path / "state"), str(tmp_path / "ck"))
    query.awaitTermination(120)
    want = sorted(map(tuple, static_skyline(orders, spec, "sql").collect()))
    assert sorted(map(tuple, state.current().collect())) == want and len(state._versions()) > 1
    state.update(orders.limit(0), state._versions()[-1])  # a batch that is repeated changes nothing it should not
    assert state.current().count() <= len(want)


def test_windows(spark, tmp_path):
    t0 = dt.datetime(2024, 1, 1)
    rows = [(i, t0 + dt.timedelta(hours=7 * i), float(i * 37 % 11), float(i * 53 % 13)) for i in range(60)]
    df = spark.createDataFrame(rows, "id int, ts timestamp, a double, b double")
    spec = SkylineSpec([to("a"), to("b")])
    src = str(tmp_path / "in")
    df.repartition(4).write.parquet(src)
    stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(src)
    stream_windows(stream, spec, "ts", "3 days", "30 days", str(tmp_path / "out"), str(tmp_path / "ck")).awaitTermination(120)
    got = closed_windows(spark, spec, str(tmp_path / "out"), dt.datetime(2100, 1, 1))
    want = windowed(df, spec, "ts", "3 days")
    assert sorted(r.id for r in got.collect()) == sorted(r.id for r in want.collect())
    assert windowed(df, spec, "ts", "3 days", "1 day").count() > want.count()


def test_rows_of_closed_windows_are_dropped(spark, tmp_path):
    spec, day = SkylineSpec([to("a")]), lambda d, h=0: dt.datetime(2024, 1, d, h)
    src, out = str(tmp_path / "in"), str(tmp_path / "out")
    schema = "id int, ts timestamp, a double"

    def send(rows):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(src)
        stream = spark.readStream.schema(schema).parquet(src)
        stream_windows(stream, spec, "ts", "1 day", "1 day", out, str(tmp_path / "ck"), "12 hours").awaitTermination(120)

    send([(1, day(1, 3), 5.0), (2, day(4, 1), 5.0)])
    assert watermark(spark, out, "1 day") == day(3, 1)
    final = sorted(tuple(r) for r in closed_windows(spark, spec, out, day(3, 1)).select("id", "window.start").collect())
    send([(3, day(1, 4), 1.0), (4, day(4, 2), 1.0), (5, day(3, 2), 7.0)])  # the first is late for its windows
    assert sorted(tuple(r) for r in closed_windows(spark, spec, out, day(3, 1)).select("id", "window.start").collect()) == final
    later = {r.id for r in closed_windows(spark, spec, out, day(9)).collect()}
    assert later == {1, 4, 5}
