import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from partialsky import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from partialsky.llm import packing as p
from partialsky.llm.tokens import Encoder

TEXTS = ["a <|endoftext|> b", "", " \n\n x", "é ẛ̣ 😀👨‍👩‍👧", "x" * 30000, " " * 5000, "漢字かな" * 900, "it's IT'S we'll", "ab " * 3000, "\x00\x1c \x1d"]


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def test_ids_equal_the_library(library, spark):
    encoder = Encoder()
    texts = TEXTS + [r.text for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("text").collect()]
    for t in texts:
        assert encoder.ids(t).tolist() == library.encode(t, add_special_tokens=False).ids


def check(rows, pieces, library):
    """Every id lies in one piece, offsets are gapless, lengths are full or powers of two."""
    whole = {i: np.array(library.encode(t or "", add_special_tokens=False).ids + [1], "<u4") for i, t in rows}
    of, sequences = defaultdict(list), defaultdict(list)
    for r in pieces:
        ids = whole[r.doc_id]
        assert r.doc_tokens == len(ids) and r.length > 0
        assert zlib.crc32(ids[r.start : r.start + r.length].tobytes()) == r.ids_crc32
        of[r.doc_id].append((r.start, r.length))
        sequences[r.sequence_id].append((r.offset, r.length))
    for i, ids in whole.items():
        at = 0
        for start, length in sorted(of[i]):
            assert start == at
            at += length
        assert at == len(ids)
    for s in sequences.values():
        at = 0
        for offset, length in sorted(s):
            assert offset == at
            at += length
        assert at <= p.WINDOW and at & (at - 1) == 0
    return sequences


def test_pieces(spark, library):
    rows = list(enumerate(TEXTS * 3)) + [(1000, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    check(rows, p.pack(df).collect(), library)
    rows = [(r.doc_id, r.text) for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()]
    got = p.op7_packing(spark, "/root/testdata/sf0.001").collect()
    lengths = [sum(n for _, n in s) for s in check(rows, got, library).values()]
    assert sum(x < p.WINDOW for x in lengths) <= 12 * 4


def test_empty_table(spark):
    assert p.pack(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_small_shards_carry_windows_on(spark, library, monkeypatch):
    monkeypatch.setattr(p, "SHARD", 3000)
    rows = [(r.doc_id, r.text) for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").limit(60).collect()]
    batch = pa.RecordBatch.from_arrays([pa.array([i for i, _ in rows]), pa.array([t for _, t in rows])], names=["doc_id", "text"])

    class Context:
        @staticmethod
        def get():
            return Context

        @staticmethod
        def partitionId():
            return 0

    monkeypatch.setattr(p, "TaskContext", Context)

    class Piece:
        def __init__(self, r):
            self.__dict__ = r

    got = [Piece(r) for out in p.pack_partition(iter([batch.slice(0, 25), batch.slice(25)]), None) for r in out.to_pylist()]
    check(rows, got, library)


def test_scores_are_bm25():
    texts = ["a b c", "a b d", "c c e", "zz", None, "q r a"]
    index = p.Bm25(pa.array(texts))
    words = [(t or "").split() for t in texts]
    n, mean = len(words), sum(map(len, words)) / len(words)
    for d, own in enumerate(words):
        want = np.zeros(n)
        for w in set(own):
            df = sum(w in x for x in words)
            if df > 1:
                for e, x in enumerate(words):
                    tf = x.count(w)
                    want[e] += np.log1p((n - df + 0.5) / (df + 0.5)) * tf * (p.K1 + 1) / (tf + p.K1 * (1 - p.B + p.B * len(x) / mean)) if tf else 0
        assert np.allclose(index.scores(d), want, rtol=1e-5)


def test_ranking_takes_all_words():
    """Long texts share common topical words; each has many rarer words that only unrelated texts share."""
    from random import Random

    rng = Random(4)
    texts = []
    for i in range(240):
        topic = [f"t{i % 6}w{k}" for k in range(40)]
        odd = [f"odd{i // 6 % 20}x{i % 6}y{k}" for k in range(20)]  # shared by two documents each
        texts.append(" ".join(topic + odd + [f"c{rng.randrange(30)}" for _ in range(rng.randrange(20, 200))]))
    index, words = p.Bm25(pa.array(texts)), [t.split() for t in texts]
    n, mean = len(words), sum(map(len, words)) / len(words)
    df = {w: sum(w in x for x in map(set, words)) for w in {w for x in words for w in x}}
    tf = [{w: x.count(w) for w in set(x)} for x in words]
    unused = np.ones(n, dtype=bool)
    unused[::7] = False
    for d in range(0, n, 29):
        want = np.array([sum(np.log1p((n - df[w] + 0.5) / (df[w] + 0.5)) * tf[e][w] * (p.K1 + 1) / (tf[e][w] + p.K1 * (1 - p.B + p.B * len(words[e]) / mean)) for w in tf[d] if w in tf[e]) for e in range(n)])
        assert np.allclose(index.scores(d), want, rtol=1e-4)
        got = index.ranked(d, unused, 16)
        assert got == index.ranked(d, unused)[:16]
        assert np.allclose(index.estimated(d), want[index.live], rtol=1e-3, atol=1e-3)
        assert np.allclose(want[got], np.sort(want[unused])[::-1][:16], rtol=1e-4)


def greedy(rows, library):
    """Documents in packing order and the windows, by dictionaries."""
    words = [t.split() for _, t in rows]
    n, mean = len(rows), sum(map(len, words)) / len(rows)
    df = {w: sum(w in x for x in map(set, words)) for x in words for w in x}
    tf = [{w: x.count(w) for w in set(x)} for x in words]
    score = lambda a, b: sum(np.log1p((n - df[w] + 0.5) / (df[w] + 0.5)) * tf[b][w] * (p.K1 + 1) / (tf[b][w] + p.K1 * (1 - p.B + p.B * len(words[b]) / mean)) for w in tf[a] if w in tf[b])
    left, order, room, near = list(range(n)), [], p.WINDOW, []
    while left:
        asked = not near
        d = left[0] if asked else near.pop(0)
        left.remove(d)
        order.append(d)
        size = len(library.encode(rows[d][1], add_special_tokens=False).ids) + 1
        fills, cut = size >= room, size > room
        room = p.WINDOW - (size - room) % p.WINDOW if fills else room - size
        if fills and room == p.WINDOW:
            near = []
        elif asked or cut or fills:
            near = sorted((e for e in left if score(d, e) > 0), key=lambda e: (-round(score(d, e), 3), e))
        else:
            near = [e for e in near if e in left]
    return order


def test_greedy_order_equals_brute_force(spark, library, monkeypatch):
    """Whole packing, in the order of a plain search of all unused documents for each seed."""
    from random import Random

    monkeypatch.setattr(p, "WINDOW", 256)
    monkeypatch.setattr(p, "NEAREST", 3)
    rng = Random(8)
    rows = [(i, " ".join(f"t{rng.randrange(6)}w{rng.randrange(12)}" if i % 9 else f"lone{i}" for _ in range(rng.randrange(1, 90)))) for i in range(150)]
    packer = p.Packer(0)
    p.pack_shard(packer, [i for i, _ in rows], pa.array([t for _, t in rows]), Encoder())
    packer.finish()
    got = packer.taken()
    assert list(dict.fromkeys(r[0] for r in got)) == greedy(rows, library)


def test_many_empty_texts_take_linear_time(library):
    import time

    began = time.perf_counter()
    packer = p.Packer(0)
    p.pack_shard(packer, list(range(60_000)), pa.array([None, ""] * 30_000), Encoder())
    packer.finish()
    assert sum(r[2] for r in packer.taken()) == 60_000
    assert time.perf_counter() - began < 10


def test_shards_are_bounded_by_rows(spark, library, monkeypatch):
    monkeypatch.setattr(p, "SHARD_ROWS", 7)
    rows = list(enumerate(TEXTS * 3))
    check(rows, p.pack(spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)).collect(), library)


def test_neighbours_share_a_window(spark):
    """Copies of a text retrieve each other before others do."""
    from random import Random

    rng = Random(2)
    topics = [[f"t{k}w{i}" for i in range(40)] for k in range(8)]
    rows = [(k * 100 + i, " ".join(rng.choice(topics[k]) for _ in range(60))) for i in range(6) for k in range(8)]
    pieces = p.pack(spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)).collect()
    in_window = defaultdict(set)
    for r in pieces:
        in_window[r.sequence_id].add(r.doc_id // 100)
    assert np.mean([len(x) for x in in_window.values()]) < 3


def test_postings_hold_only_words_that_find_others():
    index = p.Bm25(pa.array(["a b c", "a d", "e"]))
    assert index.doc.tolist() == [0, 1] and index.doc.itemsize == 2
    assert index.ranked(0, np.array([False, True, True])) == [1]
