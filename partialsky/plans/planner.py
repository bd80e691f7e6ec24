"""Choice of a strategy from sizes."""

from __future__ import annotations

from pyspark.sql import DataFrame

from partialsky.spec import SkylineSpec

PAIRS_ROWS = 3_000  # rows up to which a join of all pairs costs less than starting Python workers


def choose_strategy(df: DataFrame, spec: SkylineSpec) -> str:
    """sql for inputs known to be tiny, else two_phase; a plan with limits known to the optimizer needs no job."""
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    width = max(1, 8 * (spec.m + spec.k))
    return "sql" if size <= PAIRS_ROWS * width else "two_phase"
