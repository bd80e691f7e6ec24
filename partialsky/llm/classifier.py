"""Quality by hierarchical empirical Bayes.

A logistic model over text measures, fitted on labelled rows, gives every
document a probability and, less the share of good rows it was fitted on, its
evidence.  Documents are grouped by host, and inside a host by path.  The
expected share of good documents of a host is shrunk towards the global share,
and that of a path towards its host's; how strongly follows from the variances
between and within the groups (analysis of variance over grouped sums), so that
sparse sites lean on their prior and rich ones on themselves.  A document's own
probability is taken out of its groups' sums.  The posterior adds its evidence
to its path's prior odds.

The fit uses at most ``labels`` labelled documents, those least by a hash of
their id; everything else covers all rows.  The groups' sums have one row for
each path and are broadcast up to ``GROUPS`` rows; beyond that the join
shuffles.

Null text counts as empty.  Null hosts and paths are groups of their own.
Repeated rows are judged one by one.  Labels: a repeated id counts as its
lowest label, null labels are left out; where both kinds of label are not
present, there is no evidence and all rows are kept.  An empty table gives an
empty result.  ``judged`` and ``posterior`` replace columns of the input that
are named _e, _p, _host, _path or _good; ``good`` returns all columns it was given.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky.llm.quality_rules import measures
from partialsky.llm.support import small, table, written

LABELS, GROUPS, THRESHOLD = 20_000, 200_000, 0.5
#: Features over the measures of ``quality_rules``; words and characters as divisors count one at least.
FEATURES = {
    "length": "ln(1 + _m.n_words)",
    "symbols": "least(_m.n_symbols / greatest(_m.n_words, 1), 2)",
    "capitals": "least(_m.n_upper / greatest(_m.word_chars, 1), 1)",
    "repeats": "_m.n_repeat_words / greatest(_m.n_words, 1)",
    "lines": "_m.n_dup_lines / greatest(_m.n_lines, 1)",
    "variety": "_m.n_distinct_words / greatest(_m.n_words, 1)",
    "width": "least(_m.word_chars / greatest(_m.n_words, 1), 30)",
    "sparse": "ln(1 + _m.n_words / greatest(_m.n_distinct_words, 1))",
    "some_symbols": "CAST(10 * _m.n_symbols > _m.n_words AS int)",
    "many_capitals": "CAST(4 * _m.n_upper > _m.word_chars AS int)",
}


@dataclass(frozen=True)
class Model:
    """weights: by feature; base: share of good rows in the fit, None if there is no model."""

    weights: dict[str, float]
    intercept: float
    base: float | None

    def evidence(self) -> Column:
        """Log odds less those of the fit's share, over a struct ``_m`` of measures."""
        if self.base is None:
            return F.lit(0.0)
        terms = [f"({w!r}D) * ({FEATURES[f]})" for f, w in self.weights.items()]
        return F.expr(" + ".join([f"({self.intercept - float(np.log(self.base / (1 - self.base)))!r}D)", *terms]))


def logistic(x: np.ndarray, y: np.ndarray, penalty: float = 1e-3, steps: int = 50) -> tuple[np.ndarray, float]:
    """Ridge logistic regression by Newton steps over standardised columns; weights and intercept for the columns as given."""
    mean, scale = x.mean(axis=0), x.std(axis=0)
    scale[scale == 0] = 1
    z = np.column_stack(((x - mean) / scale, np.ones(len(x))))
    w, ridge = np.zeros(z.shape[1]), np.full(z.shape[1], penalty * len(x))
    ridge[-1] = 0
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + np.diag(ridge + 1e-9), z.T @ (y - p) - ridge * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w[:-1] / scale, float(w[-1] - (w[:-1] * mean / scale).sum())


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text: str = "text", target: str = "quality", most: int = LABELS) -> Model:
    """Fits the model on the labelled rows of a frame."""
    known = labels.where(F.col(id_col).isNotNull() & F.col(target).isNotNull()).groupBy(F.col(id_col).alias("_id")).agg(F.min(target).cast("int").alias("_y"))
    sample = known.orderBy(F.xxhash64("_id"), "_id").limit(most)  # at most `most` rows, hence the broadcast
    rows = docs.select(F.col(id_col).alias("_id"), F.col(text).alias("_text")).join(F.broadcast(sample), "_id")
    rows = rows.withColumn("_m", measures(F.col("_text"))).select("_id", "_y", *(F.expr(sql).cast("double").alias(f) for f, sql in FEATURES.items()))
    got = rows.groupBy("_id").agg(F.min("_y").alias("_y"), *(F.avg(f).alias(f) for f in FEATURES)).orderBy("_id").toArrow()
    y = got["_y"].to_numpy().astype(float)
    if len(np.unique(y)) < 2:
        return Model({}, 0.0, None)
    weights, intercept = logistic(np.column_stack([got[f].to_numpy() for f in FEATURES]), y)
    return Model(dict(zip(FEATURES, map(float, weights))), intercept, float(y.mean()))


def judged(docs: DataFrame, model: Model, text: str, host: str, path: str) -> DataFrame:
    """Adds ``_e`` (evidence), ``_p`` (probability), ``_host`` and ``_path``; a narrow pass over the texts."""
    prior = F.lit(0.0 if model.base is None else float(np.log(model.base / (1 - model.base))))
    rest = [c for c in docs.columns if c not in ("_m", "_e", "_p", "_host", "_path")]
    out = docs.select(*(F.col(f"`{c}`") for c in rest), F.expr(host).alias("_host"), F.expr(path).alias("_path"), measures(F.col(text)).alias("_m")).withColumn("_e", model.evidence()).drop("_m")
    p = F.lit(1.0) if model.base is None else 1 / (1 + F.exp(-(F.col("_e") + prior)))
    return out.withColumn("_p", p)


def sums(rows: DataFrame) -> DataFrame:
    """For each path: its rows, their probabilities' sum and sum of squares, and the same for its host, beside the shrinkage weights.

    Columns _host, _path, n, s, host_n, host_s, mean, host_weight, path_weight.
    """
    paths = written(rows.groupBy("_host", "_path").agg(F.count(F.lit(1)).alias("n"), F.sum("_p").alias("s"), F.sum(F.col("_p") * F.col("_p")).alias("q")), "paths")
    hosts = paths.groupBy("_host").agg(F.sum("n").alias("host_n"), F.sum("s").alias("host_s"), F.sum(F.col("s") * F.col("s") / F.col("n")).alias("ss"), F.sum(F.col("n") * F.col("n")).alias("nn"), F.count(F.lit(1)).alias("k"), F.sum("q").alias("q"))
    hosts = written(hosts, "hosts")
    square = F.col("host_s") * F.col("host_s") / F.col("host_n")
    t = hosts.agg(F.sum("host_n"), F.sum("host_s"), F.sum("q"), F.count(F.lit(1)), F.sum("k"), F.sum(square), F.sum("ss"), F.sum(F.col("host_n") * F.col("host_n")), F.sum(F.col("nn") / F.col("host_n"))).first()
    n, s, q, n_hosts, n_paths, ss_host, ss_path, nn_host, nn_path = (float(x or 0) for x in t)
    mean = s / n if n else 1.0
    within = max((q - ss_path) / max(n - n_paths, 1.0), 1e-9)
    between_hosts = (ss_host - n * mean * mean - (n_hosts - 1) * within) / max(n - nn_host / max(n, 1.0), 1.0)
    between_paths = (ss_path - ss_host - (n_paths - n_hosts) * within) / max(n - nn_path, 1.0)
    weight = lambda between: float(np.clip(within / max(between, 1e-12), 1.0, 1e6))
    out = paths.withColumnRenamed("_host", "_h").join(small(hosts.select("_host", "host_n", "host_s"), GROUPS), F.col("_h").eqNullSafe(F.col("_host"))).drop("_h")
    return out.select("_host", "_path", "n", "s", "host_n", "host_s", F.lit(mean).alias("mean"), F.lit(weight(between_hosts)).alias("host_weight"), F.lit(weight(between_paths)).alias("path_weight"))


def posterior(rows: DataFrame, groups: DataFrame) -> DataFrame:
    """Adds ``_good``, the posterior probability, to judged rows."""
    g = small(groups.select(F.struct("*").alias("_g")), GROUPS)
    out = rows.drop("_good", "_g").join(g, F.col("_host").eqNullSafe(F.col("_g._host")) & F.col("_path").eqNullSafe(F.col("_g._path")), "left")
    host = F.expr("(_g.host_weight * _g.mean + _g.host_s - _p) / (_g.host_weight + _g.host_n - 1)")
    path = (F.col("_g.path_weight") * host + F.col("_g.s") - F.col("_p")) / (F.col("_g.path_weight") + F.col("_g.n") - 1)
    share = F.least(F.greatest(path, F.lit(1e-6)), F.lit(1 - 1e-6))
    return out.withColumn("_good", 1 / (1 + F.exp(-(F.col("_e") + F.log(share / (1 - share)))))).drop("_g")


def good(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text: str = "text", host: str = "source", path: str = "lang") -> DataFrame:
    """The rows that the posterior keeps, with the columns they came with, whatever their names.

    Texts are measured twice, once for the groups' sums and once for the verdict, so that they are never shuffled.
    """
    used = docs.select(F.col(id_col).alias("id"), F.col(text).alias("text"), F.expr(host).alias("host"), F.expr(path).alias("path"))
    model = fit(used, labels.withColumnRenamed(id_col, "id"), id_col="id")
    groups = written(sums(judged(used, model, "text", "host", "path").drop("text")), "groups")
    held = docs.select(F.struct("*").alias("_row"), F.expr(host).alias("host"), F.expr(path).alias("path"))
    return posterior(judged(held, model, f"_row.{text}", "host", "path"), groups).where(F.col("_good") >= THRESHOLD).select("_row.*")


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts are sources, paths are languages within them."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang")
    model = fit(docs, table(spark, sf_dir, "labels"))
    rows = written(judged(docs, model, "text", "source", "lang").select("doc_id", "_e", "_p", "_host", "_path"), "judged")
    out = posterior(rows, sums(rows))
    return out.select("doc_id", F.col("_p").alias("probability"), F.col("_e").alias("evidence"), F.col("_good").alias("posterior"), (F.col("_good") >= THRESHOLD).alias("kept"))
