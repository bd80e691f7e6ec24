import math
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from partialsky.llm import suffix_tree as st

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def tokens(text):
    return WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def out(rows):
    return zlib.crc32(("" if rows is None else str(rows)).encode()) % 7 == 2


class Naive:
    """The whole model with dictionaries."""

    def __init__(self, texts):
        docs = [tokens(t) for t in texts]
        self.count = Counter(w for d in docs for w in d)
        self.n, self.texts = sum(self.count.values()) + len(docs), len(docs)
        others = {w: c for w, c in self.count.items() if c < st.least(self.n, st.MASS)}
        ends, self.words = Counter(), set(self.count) - set(others)
        for w, c in others.items():
            ends[w.encode()[-2:]] += c
        self.pairs = {e for e, c in ends.items() if len(e) == 2 and e[0] and c >= st.least(self.n, st.MASS)}
        self.mass, self.kinds = Counter(), Counter()
        for w, c in others.items():
            self.mass[self.symbol(w)] += c
            self.kinds[self.symbol(w)] += 1
        tokens_of = Counter({("w", w): self.count[w] for w in self.words}) + self.mass
        tokens_of["end"] = len(docs)
        alphabet = {"end"} | {("c", bytes([x])) for x in range(256)} | {("c", p) for p in self.pairs} | {("w", w) for w in self.words}
        z = sum(tokens_of[x] + 0.5 for x in alphabet)
        self.root = {x: (tokens_of[x] + 0.5) / z for x in alphabet}
        seqs = [["start"] * st.DEPTH + [self.symbol(w) for w in d] + ["end"] for d in docs]
        self.levels = []
        for depth in range(1, st.DEPTH + 1):
            seen = {}
            for q in seqs:
                for i in range(st.DEPTH, len(q)):
                    seen.setdefault(tuple(q[i - depth : i]), Counter())[q[i]] += 1
            level = {}
            for c, v in seen.items():
                m = sum(v.values())
                if set(c) != {"start"} and self.frequency(seqs, c) < st.least(self.n, st.MASS):
                    continue
                big = {x: k for x, k in v.items() if k >= st.least(self.n, st.NEXT)}
                gain = sum(k * math.log(k / m / self.next(c[1:], x)) for x, k in big.items())
                rest = m - sum(big.values())
                if rest:
                    gain += rest * math.log(rest / m / (1 - sum(self.next(c[1:], x) for x in big)))
                if gain > st.GAIN + len(v):
                    share = {x: (k - st.DISCOUNT) / m for x, k in big.items()}
                    level[c] = share, 1 - sum(share.values())
            self.levels.append(level)

    def frequency(self, seqs, c):
        if not hasattr(self, "_f") or len(c) not in self._f:
            f = Counter(tuple(q[i - len(c) + 1 : i + 1]) for q in seqs for i in range(st.DEPTH, len(q)))
            self._f = getattr(self, "_f", {}) | {len(c): f}
        return self._f[len(c)][c]

    def symbol(self, w):
        if w in self.words:
            return "w", w
        e = w.encode()[-2:]
        return "c", e if e in self.pairs else e[-1:]

    def next(self, context, x):
        p = self.root[x]
        for d in range(1, len(context) + 1):
            share = self.levels[d - 1].get(tuple(context[len(context) - d :])) if d <= len(self.levels) else None
            if share:
                p = share[0].get(x, 0.0) + share[1] * p
        return p

    def score(self, text):
        w = tokens(text)
        q = ["start"] * st.DEPTH + [self.symbol(x) for x in w] + ["end"]
        total = sum(math.log10(self.next(q[i - st.DEPTH : i], q[i])) for i in range(st.DEPTH, len(q)))
        for x in w:
            kind, e = self.symbol(x)
            if kind == "c":
                m, c = self.mass[kind, e], self.count[x]
                total += math.log10((c - st.DISCOUNT if c else st.DISCOUNT * self.kinds[kind, e]) / m) if m else 0
        return total


def test_scores_match_the_definition(spark, monkeypatch):
    monkeypatch.setattr(st, "MASS", 0.02)
    monkeypatch.setattr(st, "COMMON", 2e-4)
    monkeypatch.setattr(st, "NEXT", 2e-3)
    monkeypatch.setattr(st, "GAIN", 5.0)
    df = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text").limit(120)
    extra = [(10**6, None), (10**6 + 1, ""), (10**6 + 2, "Zß\x00 漢字 q"), (10**6 + 3, "a" * 5000), (None, "the the"), (None, "the the")]
    rows = [(r.doc_id, r.text) for r in df.collect()] + extra
    df = spark.createDataFrame(rows, "doc_id long, text string")
    train = [t for i, t in rows if not out(i)]
    naive = Naive(train)
    assert all(len(x) > 3 for x in naive.levels) and naive.pairs and naive.words
    for c in list(naive.levels[1])[:5] + [()]:
        assert sum(naive.next(c, x) for x in naive.root) == pytest.approx(1)
    words = naive.count + Counter({"": naive.texts})
    v = len(words)
    held = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 7 == 2
    got = st.score(df, held).collect()
    assert len(got) == len(rows)
    want = {}
    for i, t in rows:
        w = tokens(t) + [""]
        want[i] = (out(i), len(w), sum(x in words for x in w), naive.n, sum(math.log10((words[x] + 1) / (naive.n + v + 1)) for x in w), naive.score(t))
    for r in got:
        x = want[r.doc_id]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == x[:4], r
        assert r.base_score == pytest.approx(x[4], rel=1e-9)
        assert r.score == pytest.approx(x[5], rel=1e-6)


def test_held_out_score_beats_the_base(spark):
    got = st.op6_suffix_tree(spark, "/root/testdata/sf0.01").where("held_out").agg(F.sum("score"), F.sum("base_score"), F.avg((F.col("score") > F.col("base_score")).cast("double"))).first()
    print(got)
    assert got[0] > got[1] and got[2] > 0.8


def test_no_training_rows(spark):
    df = spark.createDataFrame([(1, "ab")], "doc_id long, text string")
    r = st.score(df, F.lit(True)).first()
    assert (r.n_tokens, r.n_known, r.train_tokens, r.base_score) == (2, 0, 0, 0.0)
    assert r.score < 0
    assert st.score(df.limit(0), F.lit(True)).count() == 0


def test_tally_sums_by_key():
    t = st.Tally(10)
    rng = np.random.default_rng(0)
    want = Counter()
    got = Counter()
    for _ in range(20):
        k, c = rng.integers(0, 30, 7).astype(np.uint64), rng.integers(1, 5, 7)
        for a, b in zip(k, c):
            want[int(a)] += int(b)
        t.add(k, c, pa.array([str(x) for x in k]))
        if t.held > t.limit and t.full():
            keys, counts, words = t.taken()
            assert [str(x) for x in keys] == words.to_pylist()
            got.update(dict(zip(map(int, keys), map(int, counts))))
    if t.held:
        keys, counts, _ = t.taken()
        got.update(dict(zip(map(int, keys), map(int, counts))))
    assert got == want
