"""Table functions for SQL text."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="lo: int, hi: int")
class VirtualPoints:
    """The intervals of a label, a row for each."""

    def eval(self, intervals: list):
        for i in intervals or ():
            yield i["lo"], i["hi"]


def register(spark: SparkSession) -> None:
    spark.udtf.register("virtual_points", VirtualPoints)
