import hashlib
import zlib

import pytest
from hypothesis import given
from hypothesis import strategies as s
from pyspark.sql import functions as F

from partialsky.llm import media as m


@given(s.binary(max_size=400))
def test_round_trip(data):
    payload, size = m.decode_png(m.encode_png(data))
    assert size == len(data) and payload[:size] == data and not any(payload[size:])
    assert len(payload) % 64 == 0 and 0 < len(payload) < len(data) + 65
    assert m.feature(payload).startswith(f"rows={len(payload) // 64};")


def test_damage_is_seen():
    png = bytearray(m.encode_png(b"abc"))
    png[60] ^= 1
    with pytest.raises((ValueError, zlib.error)):
        m.decode_png(bytes(png))


def brute(text):
    raw = (text or "").encode()
    payload = raw + bytes(-len(raw) % 64 if raw else 64)
    return len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:])


def test_query(spark, sf):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = m.op8_media(spark, sf).collect()
    assert sorted(r.doc_id for r in got) == sorted(texts)
    by_text = {}
    for r in got:
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == brute(texts[r.doc_id])
        assert by_text.setdefault(texts[r.doc_id], tuple(r)[1:]) == tuple(r)[1:]


def test_edge_rows(spark, tmp_path):
    rows = [(1, None, "<b>&", "en"), (1, "", None, None), (None, "x" * 64, "a", "b"), (None, "x" * 64, "a", "b"), (5, "é" * 200_000, "a", "b")]
    spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, source string, lang string, digest string").write.parquet(f"{tmp_path}/documents.parquet")
    got = sorted((repr(r.doc_id), r.n_bytes, r.payload_sha256) for r in m.op8_media(spark, str(tmp_path)).collect())
    assert got == sorted((repr(i), brute(t)[0], brute(t)[2]) for i, t, *_ in rows)
    spark.createDataFrame([], "doc_id long, text string, source string, lang string").write.parquet(f"{tmp_path}/none/documents.parquet")
    assert m.op8_media(spark, f"{tmp_path}/none").count() == 0


PAGE = """<html><head><title>T</title></head><body><h1>One &amp; two</h1><p>first <b>bold</b> text</p>
<figure><img src="sha256:{a}" alt="alt a"><figcaption>Caption <i>A</i></figcaption></figure><script>no</script>
tail <img src=' x.png ' alt="other"> end<figure><p>inside</p><video src="sha256:{b}"></video></figure><figcaption>loose</figcaption><p>last"""


def test_positions_and_captions_stay_aligned(spark):
    a, b = hashlib.sha256(b"a").hexdigest(), hashlib.sha256(b"b").hexdigest()
    got = m.parse(PAGE.format(a=a, b=b))
    assert [(e["position"], e["kind"], e["text"] or e["ref"], e["caption"]) for e in got] == [
        (0, "text", "One & two", None), (1, "text", "first bold text", None), (2, "media", f"sha256:{a}", "Caption A"), (3, "text", "tail", None),
        (4, "media", "x.png", "other"), (5, "text", "end", None), (6, "text", "inside", None), (7, "media", f"sha256:{b}", None), (8, "text", "loose", None), (9, "text", "last", None),
    ]
    pages = spark.createDataFrame([(1, PAGE.format(a=a, b=b), "k"), (1, None, "k"), (2, "no <b> end", None)], "page_id long, html string, payload string")
    table = spark.createDataFrame([(a, "PA")], "digest string, payload string")
    found = m.resolved(pages.withColumn("element", F.lit(7)).withColumn("_key", F.lit(8)), table)
    assert found.columns == ["page_id", "_key", "element", "payload"]
    rows = found.orderBy("page_id", "element.position").collect()
    assert len(rows) == 11
    assert [r.payload for r in rows] == [None, None, "PA"] + [None] * 8
    assert [r.element.position for r in rows] == [*range(10), 0]


def test_real_pages_parse_in_order(spark, sf):
    df = spark.read.parquet(f"{sf}/pages.parquet").select("page_id", m.elements(F.col("html")).alias("e"))
    for r in df.collect():
        assert [x.position for x in r.e] == list(range(len(r.e))) and r.e


def test_hot_references_meet_their_payload(spark, monkeypatch):
    from partialsky.llm import support

    monkeypatch.setattr(support, "HOT_ROWS", 5)
    a, b, c = (hashlib.sha256(x).hexdigest() for x in (b"a", b"b", b"c"))
    pages = spark.createDataFrame([(i, f'<p>x</p><img src="sha256:{a if i % 3 else (b, c)[i % 2]}">') for i in range(60)], "page_id long, html string")
    table = spark.createDataFrame([(a, 1), (b, 2)], "digest string, payload int")
    got = {(r.page_id, r.element.kind): r.payload for r in m.resolved(pages, table).collect()}
    assert got == {(i, k): (None if k == "text" else 1 if i % 3 else None if i % 2 else 2) for i in range(60) for k in ("text", "media")}


def test_features_once_for_each_payload(spark, monkeypatch):
    kept = spark.createDataFrame([(i, "same" if i % 4 else f"t{i}") for i in range(200)], "doc_id long, text string").select("doc_id", m.stored(F.col("text")).alias("m")).select("doc_id", "m.*")
    got = m.distinct_features(kept).collect()
    assert len(got) == 51 and {r.payload.n_bytes for r in got} == {2, 3, 4}
