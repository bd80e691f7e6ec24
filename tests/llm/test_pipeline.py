import random
from collections import Counter

import pytest

import corpus_pipeline as cp
from partialsky.llm import near_dedup, quality_rules
from partialsky.llm.tokens import Encoder

from .test_near_dedup import brute


@pytest.fixture(scope="module")
def stages(spark):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = {"documents": docs}
    for name, f in cp.STAGES:
        docs = cp.written(f(spark, docs, sf), name)
        out[name] = docs
    return out


def test_columns_stay(stages):
    assert [n for n, _ in cp.STAGES] == list(stages)[1:]
    for name in list(stages)[1:-1]:
        assert stages[name].columns == stages["documents"].columns


def test_each_stage_takes_effect(spark, stages):
    ids = lambda name: [r.doc_id for r in stages[name].select("doc_id").collect()]
    labels = {r.doc_id: r.quality for r in spark.read.parquet("/root/testdata/sf0.01/labels.parquet").collect()}
    first = set(ids("quality_classifier"))
    good = [i for i, q in labels.items() if q == 1]
    bad = [i for i, q in labels.items() if q == 0]
    assert sum(i in first for i in good) >= 0.99 * len(good) and sum(i in first for i in bad) <= 0.1 * len(bad)

    held = quality_rules.ledger(stages["quality_classifier"]).collect()
    want = {r.doc_id for r in held if r.failed_bits & (quality_rules.POLICIES["production-1"] | quality_rules.BASE) == 0}
    assert set(ids("quality_rules")) == want

    rows = [(r.doc_id, r.text) for r in stages["quality_rules"].collect()]
    groups = brute(rows, 5)
    assert sorted(ids("near_dedup")) == sorted(i for i, (_, g) in groups.items() if g == i)

    mixed = Counter(ids("mixing"))
    assert set(mixed) <= set(ids("near_dedup")) and max(mixed.values()) == 2

    encoder = Encoder()
    tokens = sum(encoder.count(r.text) + 1 for r in stages["mixing"].collect())
    assert sum(r.length for r in stages["packing"].collect()) == tokens


def test_run_equals_the_stages(spark, stages):
    got = cp.run(spark, "/root/testdata/sf0.01")
    assert got.columns == stages["packing"].columns
    assert Counter(r.doc_id for r in got.collect()).keys() == Counter(r.doc_id for r in stages["packing"].collect()).keys()


def test_null_and_repeated_rows(spark, tmp_path):
    rng = random.Random(3)
    text = " ".join(f"w{rng.randrange(900)}" for _ in range(120))
    rows = [(1, text), (1, text), (None, text), (None, text + " x"), (None, "q " * 3 + text[::-1]), (None, "q " * 3 + text[::-1]), (2, None), (3, ""), (4, "e")]
    df = spark.createDataFrame([(i, t, None, None, None, "extra", 7) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, _row string, kept int")
    got = near_dedup.deduplicated(df)
    assert got.columns == df.columns
    assert sorted((repr(r.doc_id), (r.text or "")[:1]) for r in got.collect()) == [("1", "w"), ("2", ""), ("3", ""), ("4", "e"), ("None", "q")]
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    for docs in (df, df.limit(0)):
        for name, f in cp.STAGES[:-1]:
            docs = cp.written(f(spark, docs, str(tmp_path)), name)
            assert docs.columns == df.columns
        cp.pack(spark, docs, str(tmp_path)).collect()
