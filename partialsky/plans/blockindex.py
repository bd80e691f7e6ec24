"""A spatial index over encoded rows: sorted tiles in Parquet with least and greatest corners.

Rows are dealt into tiles along a Z-order of their coordinates' ranks, range-
sorted and written once, a file for each tile; a block table holds each tile's
box and file, so that a search opens the files it needs.  There are at most
MAX_TILES tiles, which grow with the table, so the block table fits the driver
whatever the rows.  Upper levels group ``fanout`` neighbouring boxes.  A new
partial order needs a new index.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from partialsky.plans.encode import completed, encode
from partialsky.spec import SkylineSpec
from partialsky.storage import new_path

BITS, MAX_TILES = 8, 20_000


@dataclass
class BlockIndex:
    """data: encoded rows with _block; blocks: block_id, level, parent, lo, hi, rows, file (level 0 are tiles)."""

    spec: SkylineSpec
    data: DataFrame
    blocks: DataFrame
    path: str

    def tiles(self, files: list[str], blocks: list[int]) -> DataFrame:
        """The rows of some tiles, from their files alone."""
        return self.data.sparkSession.read.schema(self.data.schema).parquet(*dict.fromkeys(files)).where(F.col("_block").isin(blocks))


def z_order(encoded: DataFrame, spec: SkylineSpec) -> Column:
    """Interleaved bits of each coordinate's quantile."""
    names = [f"_t{j}" for j in range(spec.m)] + [f"_o{j}" for j in range(spec.k)]
    cuts = [i / (1 << BITS) for i in range(1, 1 << BITS)]
    found = encoded.agg(*(F.percentile_approx(F.col(c).cast("double"), cuts, 1000).alias(c) for c in names)).first()
    known = [(i, np.array(sorted(set(found[c])), float)) for i, c in enumerate(names) if found[c] is not None]
    if not known:
        return F.lit(0).cast("long")

    def over(*columns: pa.Array) -> pa.Array:
        out = np.zeros(len(columns[0]), np.int64)
        for (i, bounds), column in zip(known, columns):
            rank = np.searchsorted(bounds, column.to_numpy(zero_copy_only=False))  # how many bounds lie below
            for bit in range(BITS):
                out |= (rank >> bit & 1) << (bit * len(names) + i)
        return pa.array(out)

    return F.arrow_udf(over, "long")(*(F.col(names[i]).cast("double") for i, _ in known))


def build_block_index(df: DataFrame, spec: SkylineSpec, target_rows: int = 4096, fanout: int = 32, path: str | None = None) -> BlockIndex:
    """Bulk load: one range sort and one pass for the boxes."""
    spark: SparkSession = df.sparkSession
    spec = completed(df, spec)
    path = path or new_path(spark, "index")
    encoded = encode(df, spec)
    names = [f"_t{j}" for j in range(spec.m)] + [f"_o{j}" for j in range(spec.k)]
    n = max(1, encoded.count())
    tiles = max(1, min(MAX_TILES, -(-n // target_rows)))
    ranged = encoded.withColumn("_z", z_order(encoded, spec)).repartitionByRange(tiles, "_z", *names)
    ranged.withColumn("_block", F.spark_partition_id()).sortWithinPartitions("_score").write.parquet(f"{path}/data")
    data = spark.read.parquet(f"{path}/data")
    corner = lambda f: F.array(*(f(F.col(c).cast("double")) for c in names))
    leaves = data.withColumn("_file", F.input_file_name()).groupBy(F.col("_block").cast("long").alias("block_id")).agg(corner(F.min).alias("lo"), corner(F.max).alias("hi"), F.count(F.lit(1)).alias("rows"), F.min("_file").alias("file"))
    level, count = leaves.withColumn("level", F.lit(0)), tiles
    out = []
    height = 0
    while count > 1:
        ups = level.withColumn("parent", F.floor(F.col("block_id") / fanout).cast("long"))
        out.append(ups)
        d = len(names)
        level = ups.groupBy(F.col("parent").alias("block_id")).agg(F.array(*(F.min(F.col("lo")[i]) for i in range(d))).alias("lo"), F.array(*(F.max(F.col("hi")[i]) for i in range(d))).alias("hi"), F.sum("rows").alias("rows"), F.lit(None).cast("string").alias("file"))
        height += 1
        level = level.withColumn("level", F.lit(height))
        count = -(-count // fanout)
    out.append(level.withColumn("parent", F.lit(None).cast("long")))
    blocks = out[0]
    for more in out[1:]:
        blocks = blocks.unionByName(more)
    blocks.select("block_id", "level", "parent", "lo", "hi", "rows", "file").coalesce(1).write.parquet(f"{path}/blocks")
    return BlockIndex(spec, data, spark.read.parquet(f"{path}/blocks"), path)


def open_block_index(spark: SparkSession, spec: SkylineSpec, path: str) -> BlockIndex:
    return BlockIndex(spec, spark.read.parquet(f"{path}/data"), spark.read.parquet(f"{path}/blocks"), path)


def level_summary(index: BlockIndex) -> DataFrame:
    """Blocks and rows by level."""
    return index.blocks.groupBy("level").agg(F.count(F.lit(1)).alias("blocks"), F.sum("rows").alias("rows")).withColumn("rank", F.row_number().over(Window.orderBy("level")))
