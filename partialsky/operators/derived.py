"""What users build around skylines: skybands, top-k, subspaces, constraints, membership."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from partialsky.dominance import Order
from partialsky.operators.crossfilter import BLOCK_ROWS, beaten_pairwise, in_blocks
from partialsky.operators.kernels import block_of
from partialsky.operators.static import static_skyline
from partialsky.plans.encode import completed, encode
from partialsky.spec import SkylineSpec
from partialsky.storage import written


def _local_band(encoded: DataFrame, spec: SkylineSpec, k: int) -> DataFrame:
    """Rows beaten by fewer than k rows of their batch."""
    reach, m, n_po = spec.reach, spec.m, spec.k

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                block = block_of(b, m, n_po)
                yield b.filter(pa.array(Order(reach).counts(block, block) < k))

    return encoded.mapInArrow(over, encoded.schema)


def skyband(df: DataFrame, spec: SkylineSpec, k: int) -> DataFrame:
    """Rows that fewer than k rows dominate, with ``n_dominators``.

    A row beaten by k rows of its batch is out for good; and whoever beats a row
    of the band is in the band, or is itself beaten by k rows that beat it too.
    So counts among what is left are right wherever they stay below k.
    """
    spec = completed(df, spec)
    left = written(_local_band(encode(df, spec), spec, k), "band")
    work = [f"_t{j}" for j in range(spec.m)] + [f"_o{j}" for j in range(spec.k)]
    rows = in_blocks(left, work, left.count(), BLOCK_ROWS)
    counts = written(beaten_pairwise(rows, rows, spec.reach, spec.m, spec.k, counts=True), "counts")
    n = F.coalesce("n", F.lit(0).cast("long"))
    return rows.join(counts, "_id", "left").where(n < k).select("_row.*", n.alias("n_dominators"))


def top1(df: DataFrame, weights: dict[str, float]) -> DataFrame:
    """The first row of a weighted sum; ties by all columns."""
    total = sum((F.col(f"`{c}`").cast("double") * F.lit(float(w)) for c, w in weights.items()), F.lit(0.0))
    return df.orderBy(total, *df.columns).limit(1)


def skyline_top_k(df: DataFrame, spec: SkylineSpec, k: int, score: Column) -> DataFrame:
    """The k skyline rows of least score; ties by all columns."""
    sky = static_skyline(df, spec)
    return sky.orderBy(score, *sky.columns).limit(k)


def subspace_skyline(df: DataFrame, spec: SkylineSpec, names: list[str]) -> DataFrame:
    """The skyline over some of the attributes."""
    from dataclasses import replace

    return static_skyline(df, replace(spec, attrs=tuple(a for a in spec.attrs if a.name in names)))


def constrained_skyline(df: DataFrame, spec: SkylineSpec, condition: Column) -> DataFrame:
    """The skyline of the rows that meet a condition, which comes first."""
    return static_skyline(df.where(condition), spec)


def skyline_sizes(df: DataFrame, spec: SkylineSpec, by: list[str]) -> DataFrame:
    """Skyline rows by all groupings of some columns."""
    return static_skyline(df, spec).rollup(*by).agg(F.count(F.lit(1)).alias("n"))
