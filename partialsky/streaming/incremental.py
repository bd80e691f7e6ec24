"""Skylines of streams.

Rows only arrive: the skyline of old and new rows is the skyline of the old
skyline and the new rows, so the state is the skyline.  Windows, tumbling or
sliding, keep the panes that batches add until the watermark passes them; rows
of closed windows are late and dropped.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from partialsky.operators.static import static_skyline
from partialsky.spec import SkylineSpec


def merge(state: DataFrame | None, new: DataFrame, spec: SkylineSpec, strategy: str = "two_phase") -> DataFrame:
    """The skyline after new rows."""
    return static_skyline(new if state is None else state.unionByName(new), spec, strategy)


@dataclass
class SkylineState:
    """A versioned table in a shared folder; a batch that is repeated writes the same version again."""

    spark: SparkSession
    path: str
    spec: SkylineSpec

    def _versions(self) -> list[int]:
        jvm = self.spark._jvm
        where = jvm.org.apache.hadoop.fs.Path(self.path)
        fs = where.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not fs.exists(where):
            return []
        names = [s.getPath() for s in fs.listStatus(where)]
        done = [p.getName() for p in names if fs.exists(jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS"))]
        return sorted(int(n.removeprefix("v")) for n in done if n.startswith("v"))

    def before(self, batch: int) -> DataFrame | None:
        old = [v for v in self._versions() if v < batch]
        return self.spark.read.parquet(f"{self.path}/v{old[-1]}") if old else None

    def current(self) -> DataFrame | None:
        versions = self._versions()
        return self.spark.read.parquet(f"{self.path}/v{versions[-1]}") if versions else None

    def update(self, rows: DataFrame, batch: int) -> None:
        """For foreachBatch."""
        merge(self.before(batch), rows, self.spec).write.mode("overwrite").parquet(f"{self.path}/v{batch}")


def stream_skyline(stream: DataFrame, spec: SkylineSpec, path: str, checkpoint: str, **trigger) -> tuple[StreamingQuery, SkylineState]:
    """Keeps the skyline of a stream of rows; the state is read with ``current()``."""
    state = SkylineState(stream.sparkSession, path, spec)
    query = stream.writeStream.foreachBatch(state.update).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()
    return query, state


def windowed(rows: DataFrame, spec: SkylineSpec, ts: str, length: str, slide: str | None = None) -> DataFrame:
    """A skyline for each window, batch form: with a column ``window`` (struct of start and end)."""
    from dataclasses import replace

    held = rows.withColumn("window", F.window(ts, length, slide) if slide else F.window(ts, length))
    return static_skyline(held, replace(spec, group_by=("window",)))


def stream_windows(stream: DataFrame, spec: SkylineSpec, ts: str, length: str, delay: str, path: str, checkpoint: str, slide: str | None = None) -> StreamingQuery:
    """Windows that are final once the watermark has passed them; rows of such windows are late and dropped.

    The watermark of a batch is the greatest time of all earlier batches less
    ``delay``, from a mark that each batch leaves beside its panes, so a batch
    that is repeated drops the same rows.  Each batch reduces its rows and adds
    them by window; ``closed_windows`` takes the skyline of a window's panes.
    """

    def pane(rows: DataFrame, batch: int) -> None:
        spark = rows.sparkSession
        before = watermark(spark, path, delay, batch)
        held = rows.persist()
        found = windowed(held, spec, ts, length, slide)
        if before is not None:
            found = found.where(F.col("window.end") > F.lit(before))
        found.withColumn("day", F.to_date("window.start")).write.mode("overwrite").partitionBy("day").parquet(f"{path}/panes/b{batch}")
        held.agg(F.max(ts).alias("most")).withColumn("batch", F.lit(batch).cast("long")).write.mode("overwrite").parquet(f"{path}/marks/b{batch}")
        held.unpersist()

    return stream.writeStream.foreachBatch(pane).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def watermark(spark: SparkSession, path: str, delay: str, batch: int | None = None):
    """The time up to which windows are closed before a batch, or after all; None if nothing was seen."""
    where = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/marks")
    if not where.getFileSystem(spark._jsc.hadoopConfiguration()).exists(where):
        return None
    marks = spark.read.option("recursiveFileLookup", "true").parquet(f"{path}/marks")
    if batch is not None:
        marks = marks.where(F.col("batch") < batch)
    return marks.agg((F.max("most") - F.expr(f"INTERVAL {delay}")).alias("w")).first().w


def closed_windows(spark: SparkSession, spec: SkylineSpec, path: str, before) -> DataFrame:
    """The skylines of windows that end by a time, say ``watermark``, from all panes."""
    from dataclasses import replace

    panes = spark.read.option("recursiveFileLookup", "true").parquet(f"{path}/panes")
    return static_skyline(panes.where(F.col("window.end") <= F.lit(before)), replace(spec, group_by=("window",)))
