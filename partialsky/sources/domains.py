"""Partial orders kept as tables or files: values(value) and edges(better, worse)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky.domains.order import PoDomain


def read_domain(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> PoDomain:
    """Reads ``<path>/values`` and ``<path>/edges`` in any format of spark.read."""
    read = lambda name: spark.read.format(fmt).options(**options).load(f"{path}/{name}")
    return PoDomain.from_frame(read("values"), read("edges"))


def write_domain(spark: SparkSession, domain: PoDomain, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    values, edges = domain_frames(spark, domain)
    values.write.mode(mode).format(fmt).save(f"{path}/values")
    edges.write.mode(mode).format(fmt).save(f"{path}/edges")


def domain_frames(spark: SparkSession, domain: PoDomain) -> tuple[DataFrame, DataFrame]:
    """Both tables; values must be of one type."""
    values = spark.createDataFrame([(v,) for v in domain.values], ["value"]) if domain.values else spark.createDataFrame([], "value string")
    kind = values.schema["value"].dataType.simpleString()
    edges = spark.createDataFrame([(domain.name_of[a], domain.name_of[b]) for a, b in domain.edges], f"better {kind}, worse {kind}")
    return values, edges


def preference_pairs(df: DataFrame, better: str, worse: str) -> PoDomain:
    """From a table of stated preferences."""
    values = df.select(F.explode(F.array(better, worse)).alias("value"))
    return PoDomain.from_frame(values, df.select(F.col(better).alias("better"), F.col(worse).alias("worse")))
