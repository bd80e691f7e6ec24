import math
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from partialsky.llm import classifier as c


def brute(rows):
    """Posteriors of (host, path, p, e) rows from the definition."""
    hosts, paths = defaultdict(list), defaultdict(list)
    for h, q, p, _ in rows:
        hosts[h].append(p)
        paths[h, q].append(p)
    n, mean = len(rows), np.mean([r[2] for r in rows])
    within = max(sum(sum((x - np.mean(v)) ** 2 for x in v) for v in paths.values()) / max(n - len(paths), 1), 1e-9)
    bh = (sum(len(v) * (np.mean(v) - mean) ** 2 for v in hosts.values()) - (len(hosts) - 1) * within) / max(n - sum(len(v) ** 2 for v in hosts.values()) / n, 1)
    bp = (sum(len(v) * (np.mean(v) - np.mean(hosts[k[0]])) ** 2 for k, v in paths.items()) - (len(paths) - len(hosts)) * within) / max(n - sum(len(v) ** 2 / len(hosts[k[0]]) for k, v in paths.items()), 1)
    kh, kp = (float(np.clip(within / max(b, 1e-12), 1, 1e6)) for b in (bh, bp))
    out = []
    for h, q, p, e in rows:
        host = (kh * mean + sum(hosts[h]) - p) / (kh + len(hosts[h]) - 1)
        path = (kp * host + sum(paths[h, q]) - p) / (kp + len(paths[h, q]) - 1)
        path = min(max(path, 1e-6), 1 - 1e-6)
        out.append(1 / (1 + math.exp(-(e + math.log(path / (1 - path))))))
    return out


def test_posteriors_match_the_definition(spark):
    rng = np.random.default_rng(4)
    rows = [(h, q, float(rng.beta(2 + 3 * k, 3)), float(rng.normal())) for k, h in enumerate(["a", "b", None, "c"]) for q in ("x", None, "z") for _ in range(rng.integers(1, 30))]
    df = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "i int, _host string, _path string, _p double, _e double")
    got = {r.i: r._good for r in c.posterior(df, c.sums(df)).collect()}
    assert [got[i] for i in range(len(rows))] == pytest.approx(brute(rows), rel=1e-6)


def test_sparse_paths_lean_on_their_host(spark):
    rows = [("good", f"p{i % 9}", 0.95, 0.0) for i in range(300)] + [("bad", f"p{i % 9}", 0.05, 0.0) for i in range(300)] + [("bad", "new", 0.5, 0.0), ("good", "new", 0.5, 0.0)]
    df = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "i int, _host string, _path string, _p double, _e double")
    got = {r.i: r._good for r in c.posterior(df, c.sums(df)).collect()}
    assert got[600] < 0.2 < 0.8 < got[601]


def test_held_out_accuracy(spark):
    """Fitted on labels of even ids, measured on the others."""
    sf = "/root/testdata/sf0.1"
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "source", "lang")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    model = c.fit(docs, labels.where("doc_id % 2 = 0"))
    rows = c.judged(docs, model, "text", "source", "lang").drop("text")
    got = c.posterior(rows, c.sums(rows)).join(labels.where("doc_id % 2 = 1"), "doc_id").groupBy("quality").agg(F.avg((F.col("_good") >= c.THRESHOLD).cast("double")).alias("kept")).collect()
    kept = {r.quality: r.kept for r in got}
    print(kept)
    assert kept[1] > 0.99 and kept[0] < 0.25


def test_edges(spark):
    docs = spark.createDataFrame([(1, None, None, None, 1), (None, "a", "s", "en", 2), (None, "a", "s", "en", 2)], "doc_id long, text string, source string, lang string, n int")
    labels = spark.createDataFrame([(1, 1), (1, None), (None, 0)], "doc_id long, quality int")
    model = c.fit(docs, labels)
    assert model.base is None
    rows = c.judged(docs, model, "text", "source", "lang")
    assert [r._good >= c.THRESHOLD for r in c.posterior(rows, c.sums(rows)).collect()] == [True] * 3
    empty = c.judged(docs.limit(0), model, "text", "source", "lang")
    assert c.posterior(empty, c.sums(empty)).count() == 0


def test_clashing_names_and_long_texts(spark):
    docs = spark.createDataFrame([(1, "word " * 300_000, "s", "en", 1, 2, "h"), (2, "a b c", "s", "en", 3, 4, "h")], "doc_id long, text string, source string, lang string, _e int, _good int, _host string")
    labels = spark.createDataFrame([(1, 1)], "doc_id long, quality int")
    model = c.fit(docs, labels)
    rows = c.judged(docs, model, "text", "source", "lang")
    got = c.posterior(rows, c.sums(rows)).collect()
    assert len(got) == 2 and all(r._host == "s" and r._e == 0.0 and r._good > 0.9 for r in got)
    kept = c.good(docs, labels)
    assert kept.columns == docs.columns and sorted(r._host for r in kept.collect()) == ["h", "h"]


def test_query_equals_a_plain_computation(spark, sf):
    """Measures, features, the optimum of the fit, evidence and posterior, each from its definition."""
    from tests.llm.test_quality_rules import brute as measured

    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    labels = {}
    for r in spark.read.parquet(f"{sf}/labels.parquet").collect():
        if r.doc_id is not None and r.quality is not None:
            labels[r.doc_id] = min(r.quality, labels.get(r.doc_id, 1))

    def features(text):
        words, chars, symbols, dup, repeat, lines, upper, distinct = measured(text)
        n, c = max(words, 1), max(chars, 1)
        return [math.log1p(words), min(symbols / n, 2), min(upper / c, 1), repeat / n, dup / max(lines, 1), distinct / n, min(chars / n, 30), math.log1p(words / max(distinct, 1)), float(10 * symbols > words), float(4 * upper > chars)]

    x = np.array([features(r.text) for r in docs])
    fitted = np.array([r.doc_id in labels for r in docs])
    y = np.array([labels.get(r.doc_id, 0) for r in docs], float)
    model = c.fit(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    w, b = np.array([model.weights[f] for f in c.FEATURES]), model.intercept
    p = 1 / (1 + np.exp(-(x @ w + b)))
    scale = x[fitted].std(axis=0)
    z = (x[fitted] - x[fitted].mean(axis=0)) / np.where(scale > 0, scale, 1)
    slope = z.T @ (y[fitted] - p[fitted]) - 1e-3 * fitted.sum() * w * scale  # zero where the penalised likelihood is largest
    assert np.abs(slope).max() < 1e-3 and abs((y[fitted] - p[fitted]).sum()) < 1e-3
    base = y[fitted].mean()
    evidence = x @ w + b - math.log(base / (1 - base))
    want = brute([(r.source, r.lang, p[i], evidence[i]) for i, r in enumerate(docs)])
    got = {r.doc_id: r for r in c.op2_quality(spark, sf).collect()}
    for i, r in enumerate(docs):
        g = got[r.doc_id]
        assert (g.probability, g.evidence, g.posterior) == pytest.approx((p[i], evidence[i], want[i]), rel=1e-6, abs=1e-9)
        assert g.kept == (g.posterior >= c.THRESHOLD)
