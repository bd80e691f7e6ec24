"""Run reports: time, checks, accesses, progress."""

from __future__ import annotations

import glob
import os
import time
from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky.baselines.scans import KINDS, Run
from partialsky.dominance import Block
from partialsky.domains.labels import RangeLabels
from partialsky.domains.order import domain_stats
from partialsky.operators.dynamic import GroupStore
from partialsky.operators.kernels import COUNTS, counted, gathered
from partialsky.plans.blockindex import BlockIndex
from partialsky.plans.encode import completed, encode
from partialsky.spec import SkylineSpec

IO_MS = 5.0
METRICS = "label string, seconds double, cpu_seconds double, checks long, accesses long, peak long, emitted long, modelled_seconds double"
PROGRESS = "label string, elapsed_s double, emitted long, fraction double, checks long, accesses long"


@dataclass
class SkylineRun:
    result: DataFrame
    metrics: DataFrame
    progress: DataFrame


def task_times(spark: SparkSession, after: int = -1) -> tuple[float, float, int]:
    """(CPU seconds, run seconds, last stage) over the tasks of stages after one.

    The CPU seconds are those of the JVM and, where the tasks ran on this machine, of the Python workers that ended or
    still live; run seconds count what a task waited for.
    """
    store = spark.sparkContext._jsc.sc().statusStore()
    stages = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
    cpu = run = 0.0
    last = after
    for i in range(stages.size()):
        s = stages.apply(i)
        if s.stageId() > after:
            cpu, run, last = cpu + s.executorCpuTime() / 1e9, run + s.executorRunTime() / 1e3, max(last, s.stageId())
    return cpu, run, last


def worker_cpu() -> float:
    """CPU seconds of this machine's Python workers, from /proc; 0 where there is none."""
    total, tick = 0.0, os.sysconf("SC_CLK_TCK")
    for p in glob.glob("/proc/[0-9]*/stat"):
        try:
            with open(p) as stat, open(p.replace("stat", "cmdline")) as command:
                if "pyspark" in (line := command.read()) and ("daemon" in line or "worker" in line):
                    f = stat.read().rsplit(")", 1)[1].split()
                    total += sum(map(int, f[11:15])) / tick  # own and waited-for children, user and system
        except OSError:
            continue
    return total


def measure(fn: Callable[[], DataFrame], label: str, accesses: Callable[[], int] | None = None) -> SkylineRun:
    """Runs a frame to its end: wall time, CPU of its tasks, blocks opened if the caller counts them, modelled time, and its rows as the only progress point."""
    began, workers = time.perf_counter(), worker_cpu()
    result = fn()
    spark = result.sparkSession
    _, _, last = task_times(spark)
    n = result.count()
    seconds = time.perf_counter() - began
    used, _, _ = task_times(spark, -1 if last < 0 else last)
    used += max(0.0, worker_cpu() - workers)
    opened = accesses() if accesses else None
    modelled = None if opened is None else used + IO_MS / 1000 * opened
    metrics = spark.createDataFrame([(label, seconds, used, None, opened, None, n, modelled)], METRICS)
    return SkylineRun(result, metrics, spark.createDataFrame([(label, seconds, n, 1.0, None, opened)], PROGRESS))


def measure_waves(waves: Iterable[DataFrame], spark: SparkSession, label: str) -> SkylineRun:
    """Runs a progressive skyline; a progress point for each wave."""
    began, events, out, total = time.perf_counter(), [], None, 0
    for w in waves:
        n = w.count()
        total += n
        events.append((time.perf_counter() - began, total))
        out = w if out is None else out.unionByName(w)
    metrics = spark.createDataFrame([(label, events[-1][0] if events else 0.0, None, None, None, None, total, None)], METRICS)
    rows = [(label, s, n, n / max(1, total), None, None) for s, n in events]
    return SkylineRun(out, metrics, spark.createDataFrame(rows, PROGRESS))


def encoded_block(df: DataFrame, spec: SkylineSpec, most: int = 5_000_000) -> tuple[Block, SkylineSpec]:
    """All rows of a frame for a single-machine comparison of kernels, as the published ones are."""
    spec = completed(df, spec)
    rows = encode(df, spec)
    if rows.count() > most:
        raise ValueError(f"more than {most} rows for one machine")
    return gathered(rows, spec), spec


def compare(df: DataFrame, spec: SkylineSpec, kinds: Iterable[str]) -> dict[str, Run]:
    """Runs of several kernels over the same rows."""
    block, spec = encoded_block(df, spec)
    return {kind: KINDS[kind](block, spec) for kind in kinds}


def report(spark: SparkSession, runs: dict[str, Run], io_ms: float = IO_MS) -> tuple[DataFrame, DataFrame]:
    """(metrics, progress) of kernel runs; modelled time adds a charge for each access."""
    rows = [(k, r.seconds, r.seconds, *r.counters.row(), r.seconds + io_ms / 1000 * r.counters.accesses) for k, r in runs.items()]
    steps = [(k, s, n, n / max(1, len(r.rows)), c, a) for k, r in runs.items() for s, n, c, a in r.events]
    return spark.createDataFrame(rows, METRICS), spark.createDataFrame(steps, PROGRESS)


def time_to_fraction(run: Run, fraction: float) -> float:
    """Seconds until so much of the result was out."""
    need = fraction * len(run.rows)
    return next((s for s, n, *_ in run.events if n >= need), run.seconds)


def partition_counters(df: DataFrame, spec: SkylineSpec, kind: str) -> DataFrame:
    """Counters of a kernel over each partition, a repeated task counted once."""
    spec = completed(df, spec)

    def kernel(block, order):
        run = KINDS[kind](block, spec)
        order.counters.__dict__.update(run.counters.__dict__)
        return run.rows

    rows = counted(encode(df, spec), spec, kernel)
    return rows.dropDuplicates(["partition"]).select(*COUNTS.names).agg(F.sum("checks").alias("checks"), F.sum("accesses").alias("accesses"), F.max("peak").alias("peak"), F.sum("emitted").alias("emitted"))


def index_report(spark: SparkSession, spec: SkylineSpec, index: BlockIndex | None = None, store: GroupStore | None = None) -> DataFrame:
    """(what, attribute, value): label intervals, ranges that full and dyadic labels hold, boxes by level, groups and their local rows."""
    rows = []
    for a, t in zip(spec.po_attrs, spec.labels):
        stats = domain_stats(a.domain)
        rows += [("values", a.name, t.n), ("edges", a.name, stats.edges), ("height", a.name, stats.height), ("roots", a.name, stats.roots), ("label intervals", a.name, t.label_count()), ("missed by the tree", a.name, len(t.missed_pairs()))]
        rows += [(f"ranges held, {mode}", a.name, RangeLabels(t, mode).stored) for mode in (("full", "dyadic") if t.n <= 1024 else ("dyadic",))]
    out = spark.createDataFrame([(w, n, int(v)) for w, n, v in rows], "what string, attribute string, value long") if rows else spark.createDataFrame([], "what string, attribute string, value long")
    if index is not None:
        out = out.unionByName(index.blocks.groupBy("level").count().select(F.concat(F.lit("boxes of level "), F.col("level").cast("string")).alias("what"), F.lit(None).cast("string").alias("attribute"), F.col("count").alias("value")))
    if store is not None:
        s = store.stats()
        out = out.unionByName(s.select(F.expr("stack(4, 'groups', groups, 'rows', rows, 'largest group', largest, 'local rows', coalesce(local_rows, 0))").alias("what", "value")).select("what", F.lit(None).cast("string").alias("attribute"), "value"))
    return out


def ratios(seconds: dict[str, float], ours: str) -> dict[str, float]:
    """How many times as long each method took as ours."""
    return {k: v / max(seconds[ours], 1e-9) for k, v in seconds.items() if k != ours}


def progress_points(runs: dict[str, Run], shares: Iterable[float] = (0.1, 0.25, 0.5, 0.75, 1.0)) -> list[tuple[str, float, float]]:
    """(method, share of the result, seconds until it was out)."""
    return [(k, share, time_to_fraction(r, share)) for k, r in runs.items() for share in shares]
