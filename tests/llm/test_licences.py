import pytest

from partialsky.llm import licences as li

from partialsky.llm import support

from tests.oracle import assert_same


def test_query_matches_sql(spark, sf):
    assert_same(li.op1_licences(spark, sf), sf, li.SQL)


@pytest.mark.parametrize("many", [False, True])
def test_variants_of_a_text_match(spark, monkeypatch, many):
    if many:
        monkeypatch.setattr(li, "CATALOGUE", 3)
        monkeypatch.setattr(support, "HOT_ROWS", 1)
    body = li.KNOWN[0][1]
    texts = [body, "The MIT License (MIT)\n\n# Copyright (c) 1999 Some One\nAll rights reserved.\n\n" + body.upper().replace("SUBLICENSE", "sub-licence").replace("\n", "\n * "), body + " more", None, "", " *** \n", "prose\nReleased under the MIT Licence\nprose\n// licensed under the Apache License - version 2.0\nreleased under the mit license!", "© 2020 A\nLicensed under CC BY-NC 4.0."]
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)] + [(None, body, None)] * 2, "doc_id long, text string, digest string")
    got = li.scan(df, li.catalogue(spark))
    assert got.columns == ["doc_id", "text", "digest", "text_digest", "license_id", "n_notices", "notice_ids"]
    rows = got.collect()
    by = {r.doc_id: r for r in rows if r.doc_id is not None}
    assert [by[i].license_id for i in range(8)] == ["MIT", "MIT", None, None, None, None, None, "CC-BY-NC-4.0"]
    assert (by[6].n_notices, by[6].notice_ids) == (3, "Apache-2.0,MIT") and by[7].n_notices == 1
    assert [r.license_id for r in rows if r.doc_id is None] == ["MIT", "MIT"]
    assert li.scan(df.limit(0), li.catalogue(spark)).count() == 0


@pytest.mark.parametrize("many", [False, True])
def test_every_known_text_is_found_whole(spark, monkeypatch, many):
    if many:
        monkeypatch.setattr(li, "CATALOGUE", 3)
    df = spark.createDataFrame([(i, f"Copyright (c) 2001 Holder {i}\n\n" + t.upper().replace("LICENSE", "LICENCE") + "\n") for i, (_, t) in enumerate(li.KNOWN)], "doc_id long, text string")
    got = {r.doc_id: r.license_id for r in li.scan(df, li.catalogue(spark)).collect()}
    assert got == {i: known for i, (known, _) in enumerate(li.KNOWN)}


def test_clashing_names_and_long_texts(spark):
    body = li.KNOWN[0][1]
    rows = [(1, body, "old", 5, "k"), (2, "word " * 400_000 + "\n" + li.KNOWN[-1][1], "old", 5, "k")]
    df = spark.createDataFrame(rows, "doc_id long, text string, text_digest string, n_notices int, _lines string")
    got = li.scan(df, li.catalogue(spark))
    assert got.columns == ["doc_id", "text", "_lines", "text_digest", "license_id", "n_notices", "notice_ids"]
    a, b = got.orderBy("doc_id").collect()
    assert (a.license_id, b.license_id, b.n_notices) == ("MIT", None, 1) and a.text_digest != "old" and a._lines == "k"
