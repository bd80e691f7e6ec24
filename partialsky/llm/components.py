"""Connected components of a distributed edge table.

Each round hooks every node's larger neighbours to its smallest neighbour and
then lets each node point to the smallest node it knows, until all edges end
in their component's smallest node.  The number of rounds grows with the
logarithm of the longest path.  Nothing but counts reaches the driver.  The
edges of hubs, which stand at one node, are not shuffled by it: the smallest
neighbours of hubs are broadcast, since hubs are few by definition.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from partialsky.llm.support import counted, split_join

ROUNDS = 60


def _both(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))


def _hook(edges: DataFrame, total: int) -> DataFrame:
    """Every node's larger neighbours become neighbours of its smallest one (itself included)."""
    both = _both(edges)
    least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"), F.count(F.lit(1)).alias("_n"))
    return split_join(both.where("v > u"), least, ["u"], 2 * total, "inner").select(F.col("m").alias("a"), F.col("v").alias("b")).where("a < b").distinct()


def _shortcut(edges: DataFrame, total: int) -> DataFrame:
    """Every node and its smaller neighbours become neighbours of the smallest of them."""
    down = edges.select(F.col("b").alias("u"), F.col("a").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("_n"))
    near = split_join(down, least, ["u"], total, "inner").select(F.col("m").alias("a"), F.col("v").alias("b"))
    return near.unionByName(least.select(F.col("m").alias("a"), F.col("u").alias("b"))).where("a < b").distinct()


def connected_components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of edges (a, b); the component is its smallest node.

    Self-loops and repeated edges do no harm; rows with a null end are no edges.
    """
    pairs, total = counted(edges.where("a IS NOT NULL AND b IS NOT NULL AND a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    before = None
    for _ in range(ROUNDS if total else 0):
        hooked, most = counted(_hook(pairs, total), "hooked")
        pairs, total = counted(_shortcut(hooked, most), "components")
        state = total, pairs.agg(F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()[0]
        if state == before:
            break
        before = state
    else:
        if total:
            raise RuntimeError("the components did not settle")
    return pairs.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("component")).unionByName(pairs.select(F.col("a").alias("node"), F.col("a").alias("component")).distinct())
