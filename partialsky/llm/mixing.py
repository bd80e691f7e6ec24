"""Mixing sources to target weights along a curriculum.

Sources are ranked by name (code points, null last) and get the weights of a
cycle.  They share ``budget`` times all words by weight; no source goes beyond
``cap`` times its own words, and what it cannot take is shared among the others
by weight.  Inside a source the documents stand in an order by a hash of their
id.  A source takes whole passes over its documents and then the first ones
once more, up to the document at which its words come nearest to the target, so
a document is taken as often as cap rounded up at most.

The weight of a source varies over training time t in [0, 1]: it is
target * (1 + a * (2t - 1)), with a slope a from a cycle.  Its integral is the
source's cumulative demand, which starts at 0 and ends at the target; a copy of
a document that begins after c words of its source has the position t at which
the demand is c.  Copies are range-sorted by position.

The running sums of a source go through hash buckets: each bucket's total is
summed first, so that no task holds more than one bucket of a hot source.

Sizes count words; a null text has none.  Rows without id hash their text, null as ''.  Repeated rows
are taken one by one, and rows equal in id and size are interchangeable.  A
source without words takes nothing.  An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from partialsky.llm import textkernel as tk
from partialsky.llm.support import small, table, written

WEIGHTS, SLOPES, BUDGET, CAP = (5, 2, 1), (0.5, 0.0, -0.5), 1.5, 2
BUCKET_ROWS, SOURCE_ROWS = 250_000, 100_000
_BITS = 60


def count_words(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
    for texts in batches:
        counts = [np.zeros(0, np.int64)] + [np.bincount(s.words()[2], minlength=s.n) for s in tk.slices(texts)]
        yield pa.array(np.concatenate(counts))


def n_words(text: Column) -> Column:
    """Number of words of a text column."""

    def over(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        yield from count_words(batches)
        tk.released()

    return F.arrow_udf(over, "long")(text)


def place(id_col: Column, text: Column) -> Column:
    """A 60-bit number from the id, or without one from the text."""
    return F.conv(F.substring(F.md5(F.coalesce(id_col.cast("string"), text, F.lit("")).cast("binary")), 1, 15), 16, 10).cast("long")


@dataclass
class Plan:
    """sources: source, rank, source_size, target, slope; buckets: rank, bucket, before; shift: from a place to its bucket."""

    sources: DataFrame
    buckets: DataFrame
    shift: int


def sources(sizes: DataFrame, weights=WEIGHTS, slopes=SLOPES, budget: float = BUDGET, cap: int = CAP) -> DataFrame:
    """The targets of all sources of a frame (source, size); the windows run over one row for each source."""
    cycle = lambda values: F.element_at(F.array(*(F.lit(float(x)) for x in values)), (F.col("rank") % len(values) + 1).cast("int"))
    by = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("rows"))
    by = by.withColumn("rank", F.row_number().over(Window.orderBy(F.col("source").isNull(), "source")) - 1)
    by = by.withColumn("weight", cycle(weights)).withColumn("slope", cycle(slopes)).withColumn("most", F.col("source_size") * cap)
    # sources reach their caps in the order of cap / weight; the level is where those that are left stay below theirs
    order = Window.orderBy(F.col("most") / F.col("weight"), "rank")
    before, every = order.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    by = by.withColumn("k", F.row_number().over(order)).withColumn("full", F.coalesce(F.sum("most").over(before), F.lit(0))).withColumn("open", F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
    by = by.withColumn("level", (F.sum("source_size").over(every) * F.lit(float(budget)) - F.col("full")) / F.col("open"))
    by = by.withColumn("level", F.min_by("level", F.when(F.col("level") <= F.col("most") / F.col("weight"), F.col("k"))).over(every))
    return by.select("source", "rank", "rows", "slope", "source_size", F.least(F.col("level") * F.col("weight"), F.col("most").cast("double")).alias("target"))


def planned(sizes: DataFrame, **how) -> Plan:
    """The plan for a frame (source, place, size)."""
    spark = sizes.sparkSession
    known = written(sources(sizes, **how), "sources")
    rows = known.agg(F.coalesce(F.sum("rows"), F.lit(0))).first()[0]
    shift = _BITS - max(8, int(np.ceil(np.log2(max(1, rows / BUCKET_ROWS)))))
    bucket = F.shiftright("place", shift).alias("bucket")
    sums = ranked(sizes, known).groupBy("rank", bucket).agg(F.sum("size").alias("words"))
    order = Window.partitionBy("rank").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    buckets = written(sums.select("rank", "bucket", F.coalesce(F.sum("words").over(order), F.lit(0)).alias("before")), "buckets")
    return Plan(known, buckets, shift)


def ranked(rows: DataFrame, known: DataFrame) -> DataFrame:
    named = small(known.select(F.col("source").alias("_source"), "rank", "slope", "source_size", "target"), SOURCE_ROWS)
    return rows.join(named, F.col("source").eqNullSafe(F.col("_source"))).drop("_source")


def decided(rows: DataFrame, plan: Plan) -> DataFrame:
    """Adds ``copies``, ``taken`` and ``positions`` to a frame with source, place, size and doc_id."""
    inside = Window.partitionBy("rank", "bucket").orderBy("place", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    out = ranked(rows, plan.sources).withColumn("bucket", F.shiftright("place", plan.shift))
    out = out.withColumn("run", F.coalesce(F.sum("size").over(inside), F.lit(0))).join(small(plan.buckets, 4 * SOURCE_ROWS), ["rank", "bucket"])
    begin = F.col("before") + F.col("run")
    size = F.col("source_size")
    passes = F.when(size > 0, F.floor(F.col("target") / size)).otherwise(F.lit(0))
    once_more = (2 * begin + F.col("size")).cast("double") <= 2 * (F.col("target") - passes * size)
    out = out.withColumn("copies", F.when(F.col("size") == 0, F.lit(0)).otherwise(passes + F.when(once_more, F.lit(1)).otherwise(F.lit(0))).cast("long"))
    share = lambda k: F.least((k * size + begin) / F.col("target"), F.lit(1.0))
    a = F.col("slope")
    at = lambda k: F.when(a == 0, share(k)).otherwise((F.sqrt((1 - a) * (1 - a) + 4 * a * share(k)) - (1 - a)) / (2 * a))
    positions = F.transform(F.when(F.col("copies") > 0, F.sequence(F.lit(0).cast("long"), F.col("copies") - 1)).otherwise(F.array().cast("array<bigint>")), at)
    return out.withColumn("taken", F.col("copies") * F.col("size")).withColumn("positions", positions)


def sized(docs: DataFrame) -> DataFrame:
    return docs.withColumn("size", n_words(F.col("text"))).withColumn("place", place(F.col("doc_id"), F.col("text")))


def curriculum(docs: DataFrame, **how) -> DataFrame:
    """The documents as often as they are taken, range-sorted by training position; columns as given.

    ``docs`` has doc_id, text and source.  Other columns ride along whatever their names.
    """
    names = docs.columns
    plan = planned(written(sized(docs.select("doc_id", "text", "source")).drop("text", "doc_id"), "sizes"), **how)
    held = docs.select("doc_id", "source", F.struct(*(F.col(f"`{c}`") for c in names)).alias("_row"))
    rows = held.withColumn("size", n_words(F.col("_row.text"))).withColumn("place", place(F.col("doc_id"), F.col("_row.text")))
    copies = decided(rows, plan).select("_row", F.explode("positions").alias("position"), "place")
    return copies.orderBy("position", "place").select(*(F.col(f"_row.`{c}`").alias(c) for c in names))


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    sizes = written(sized(docs).drop("text"), "sizes")
    mixed = decided(sizes, planned(sizes))
    first, second = F.get("positions", F.lit(0)), F.get("positions", F.lit(1))
    return mixed.select("doc_id", "size", "source_size", "target", "taken", "copies", first.alias("first_position"), second.alias("second_position")).orderBy("first_position", "doc_id")


SQL = r"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
    ('0x' || substr(md5(coalesce(doc_id::VARCHAR, text, '')), 1, 15))::BIGINT AS place
  FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source IS NULL, source) - 1 AS rank FROM d GROUP BY source
), w AS (
  SELECT *, CASE rank % 3 WHEN 0 THEN 5.0 WHEN 1 THEN 2.0 ELSE 1.0 END::DOUBLE AS weight,
    CASE rank % 3 WHEN 0 THEN 0.5 WHEN 1 THEN 0.0 ELSE -0.5 END::DOUBLE AS slope, 2 * source_size AS most FROM s
), l AS (
  SELECT *, most / weight AS ratio, (1.5::DOUBLE * sum(source_size) OVER () - coalesce(sum(most) OVER before, 0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER before, 0)) AS level,
    row_number() OVER (ORDER BY most / weight, rank) AS k
  FROM w WINDOW before AS (ORDER BY most / weight, rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), t AS (
  SELECT source, source_size, slope, least((SELECT level FROM l WHERE level <= ratio ORDER BY k LIMIT 1) * weight, most::DOUBLE) AS target FROM l
), r AS (
  SELECT d.*, source_size, slope, target, floor(target / source_size) AS passes,
    coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY place, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS beg
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
), c AS (
  SELECT *, CASE WHEN size = 0 THEN 0 ELSE passes + ((2 * beg + size)::DOUBLE <= 2 * (target - passes * source_size))::INT END::BIGINT AS copies FROM r
), p AS (
  SELECT *, least(beg / target, 1.0::DOUBLE) AS s1, least((source_size + beg) / target, 1.0::DOUBLE) AS s2 FROM c
)
SELECT doc_id, size, source_size, target, copies * size AS taken, copies,
  CASE WHEN copies < 1 THEN NULL WHEN slope = 0 THEN s1 ELSE (sqrt((1 - slope) * (1 - slope) + 4 * slope * s1) - (1 - slope)) / (2 * slope) END AS first_position,
  CASE WHEN copies < 2 THEN NULL WHEN slope = 0 THEN s2 ELSE (sqrt((1 - slope) * (1 - slope) + 4 * slope * s2) - (1 - slope)) / (2 * slope) END AS second_position
FROM p
"""
