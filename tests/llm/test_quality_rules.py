import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

from partialsky.llm import quality_rules as q

from tests.oracle import assert_same

WORD = re.compile(r"[^\x20\x09-\x0D]+")
TEXTS = [None, "", " \n\t ", "one", "a b c a b c", "x x x x", "a\nb\na\n a\n\n\na", "Ünï#cödé <b>&|% $", "a\n", "\n\na b\x0bc\x0cd\re", "no" * 40000, "k " * 3000, "é è x", "a b c d a b c", "<|endoftext|>"]


def brute(text):
    text = text or ""
    w = WORD.findall(text)
    wins = Counter(zip(w, w[1:], w[2:]))
    cov = {i + k for i in range(len(w) - 2) if wins[tuple(w[i : i + 3])] > 1 for k in range(3)}
    lines = [x for x in text.split("\n") if WORD.search(x)]
    return (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(cov), len(lines), sum("A" <= c <= "Z" for c in text), len(set(w)))


def test_measures_match_brute_force(spark):
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(TEXTS)] + [(None, "a b", None)] * 2, "doc_id long, text string, n_words string")
    got = q.ledger(df).select("doc_id", "text", *q.MEASURES).collect()
    assert len(got) == len(TEXTS) + 2
    for r in got:
        assert tuple(r[2:]) == brute(r.text), r


def test_empty_table(spark):
    assert q.ledger(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_query_matches_sql(spark, sf):
    assert_same(q.op9_quality_rules(spark, sf), sf, q.SQL)


def test_ablation_counts_follow_the_ledger(spark, sf):
    held = q.ledger(spark.read.parquet(f"{sf}/documents.parquet"))
    bits = [r[0] for r in held.select("failed_bits").collect()]
    mask = q.POLICIES["production-1"]
    for r in q.ablation(held).collect():
        own = 1 << r.bit
        assert r.failed == sum(b & own != 0 for b in bits)
        assert r.failed_alone == sum(b & own != 0 and b & mask & ~own == 0 for b in bits)
        assert r.kept_without == sum(b & mask & ~own == 0 for b in bits)
        assert r.kept_with == sum(b & (mask | own) == 0 for b in bits)


@pytest.mark.parametrize("policy", q.POLICIES)
def test_verdict(spark, policy):
    df = spark.range(128).select(q.verdict(F.col("id"), policy).alias("ok"), "id")
    assert all(r.ok == (r.id & q.POLICIES[policy] == 0) for r in df.collect())
