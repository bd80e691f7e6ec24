"""What the operators share: reading tables, bounded broadcasts, written intermediate tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky import storage


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def written(df: DataFrame, what: str) -> DataFrame:
    """The frame written as a table in the shared folder and read again: lineage ends there and its rows are computed once."""
    return storage.written(df, what, compression="zstd")


def counted(df: DataFrame, what: str, rows: int = 200_000) -> tuple[DataFrame, int]:
    """A written table of short rows, read by as many tasks as its row count asks for instead of one for each small file; and that count."""
    out = written(df, what)
    n = out.count()
    return out.coalesce(n // rows + 1), n


def narrow(df: DataFrame, what: str) -> DataFrame:
    return counted(df, what)[0]


def small(df: DataFrame, max_rows: int) -> DataFrame:
    """Marks the frame for broadcast if it has at most max_rows rows; beyond that joins shuffle."""
    return F.broadcast(df) if df.limit(max_rows + 1).count() <= max_rows else df


#: A key counts as hot from HOT_ROWS rows on, and only if it has more than one in HOT_KEYS of all rows, so that there are HOT_KEYS hot keys at most.
HOT_ROWS, HOT_KEYS = 1_000, 20_000


def split_join(left: DataFrame, side: DataFrame, keys: list[str], total: int, how: str = "left") -> DataFrame:
    """left joined (left or inner) with a side of unique keys, which has in ``_n`` how many rows of left a key has at most.

    Rows of hot keys meet a broadcast table of HOT_KEYS rows at most; all others are shuffled.  ``total`` is the number of rows of left, or more.
    """
    hot = F.col("_n") > max(HOT_ROWS, total // HOT_KEYS)
    rest = [c for c in side.columns if c not in (*keys, "_n")]
    first = side.where(hot).select(*keys, F.struct(*rest).alias("_hot"))
    marked = left.join(F.broadcast(first), keys, "left")
    names = [c for c in left.columns if c not in keys]
    done = marked.where("_hot IS NOT NULL").select(*keys, *names, *(F.col(f"_hot.{c}").alias(c) for c in rest))
    others = marked.where("_hot IS NULL").drop("_hot").join(side.where(~hot).drop("_n"), keys, how)
    return done.unionByName(others.select(*keys, *names, *rest))
