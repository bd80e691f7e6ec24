import random

import pytest
from pyspark.sql import functions as F

from partialsky.llm import token_trees as tt
from partialsky.llm.tokens import Encoder

PIECES = ["|", "<|", "|>", "endoftext", ";", "a=b", "word", " word", "  ", " ", "\n", "\n\n", "!", "'s", "'", "12", " 34", "é", "漢字", "_", " _x", "\t", "<|endoftext|>", "a b c d e f", " ", " ", "😀", "²", "\x1c"]


def plain(text, edits):
    for a, b, new in edits:
        a = min(max(a, 0), len(text))
        b = min(max(b, a), len(text))
        text = text[:a] + new + text[b:]
    return text


@pytest.mark.parametrize("leaf", [1, 6, 40])
def test_counts_after_edits_equal_a_full_encoding(monkeypatch, leaf):
    monkeypatch.setattr(tt, "LEAF", leaf)
    encoder, rng = Encoder(), random.Random(leaf)
    for _ in range(400):
        text = "".join(rng.choice(PIECES) for _ in range(rng.randrange(0, 60)))
        leaves = [{"chars": len(x), "tokens": encoder.count(x)} for x in tt.cut(text)]
        assert sum(x["tokens"] for x in leaves) == encoder.count(text)
        edits = [(rng.randrange(-2, len(text) + 9), rng.randrange(-2, len(text) + 9), "".join(rng.choice(PIECES) for _ in range(rng.randrange(0, 5)))) for _ in range(rng.randrange(0, 6))]
        edits = [(a, b if rng.random() < 0.3 else a + rng.randrange(0, 4), t) for a, b, t in edits]
        new, got = tt.edited_row(text, leaves, [{"start": a, "end": b, "text": t} for a, b, t in edits], encoder)
        want = plain(text, edits)
        assert new == want and got["n_chars"] == len(want)
        assert got["n_tokens"] == encoder.count(want) == sum(x["tokens"] for x in got["leaves"]), (text, edits)
        assert sum(x["chars"] for x in got["leaves"]) == len(want)


def test_only_regions_near_edits_are_encoded():
    encoder = Encoder()
    text = "some words in a row " * 20_000
    leaves = [{"chars": len(x), "tokens": encoder.count(x)} for x in tt.cut(text)]
    _, got = tt.edited_row(text, leaves, [{"start": 200_000, "end": 200_004, "text": "other"}], encoder)
    assert got["encoded_chars"] < 4 * tt.LEAF and got["n_tokens"] == encoder.count(text[:200_000] + "other" + text[200_004:])


@pytest.mark.parametrize("unit", ["\u6f22\u5b57\u304b\u306a\u6587\u7ae0\u3002", "a=b;c(d);", "x\n\ny\t", "don't|stop"])
def test_texts_without_blanks_have_leaves(unit):
    encoder = Encoder()
    text = unit * (300_000 // len(unit))
    leaves = [{"chars": len(x), "tokens": encoder.count(x)} for x in tt.cut(text)]
    assert max(x["chars"] for x in leaves) < 2 * tt.LEAF and sum(x["tokens"] for x in leaves) == encoder.count(text)
    _, got = tt.edited_row(text, leaves, [{"start": 150_000, "end": 150_003, "text": "\u65b0 new"}], encoder)
    assert got["encoded_chars"] < 4 * tt.LEAF and got["n_tokens"] == encoder.count(text[:150_000] + "\u65b0 new" + text[150_003:])


def test_query(spark, sf):
    encoder = Encoder()
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", tt.sample_edits(F.col("text")).alias("e")).collect()
    got = {r.doc_id: r for r in tt.op4_token_counts(spark, sf).collect()}
    assert len(got) == len(docs)
    for d in docs:
        new = plain(d.text, [tuple(x) for x in d.e])
        r = got[d.doc_id]
        assert (r.n_tokens, r.edited_tokens, r.edited_chars) == (encoder.count(d.text), encoder.count(new), len(new))


def test_edge_rows(spark):
    df = spark.createDataFrame([(1, None, None, 0), (1, "", None, 0), (None, "x", [(None, None, None)], 0), (4, None, [(5, 2, "abc")], 0), (5, "a b " * 100_000, [(0, 10**6, "")], 0)], "doc_id long, text string, e array<struct<start:int,end:int,text:string>>, leaves int")
    held = df.withColumn("leaves", tt.trees(F.col("text")))
    got = held.select(tt.edited(F.col("text"), F.col("leaves"), F.col("e")).alias("r")).select("r.n_tokens", "r.n_chars").collect()
    assert [tuple(r) for r in got] == [(0, 0), (0, 0), (1, 1), (1, 3), (0, 0)]
    assert held.limit(0).count() == 0
