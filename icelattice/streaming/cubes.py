"""Streaming cubes over events.

Windowed cubes aggregate inside the engine's state, with a watermark. The incremental cube keeps the
counts of the base cuboid only, as files of increments, and applies min_sup when it is read: a cell that
is rare now may be frequent later, so nothing may be pruned from the state.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..plans.spec import CubeSpec


def stamped(events: DataFrame, at: str = "ts") -> DataFrame:
    """Watermarks need a timestamp with time zone; the session's zone is taken."""
    return events.withColumn(at, F.col(at).cast("timestamp"))


def windowed_cube(events: DataFrame, dims: Sequence[str], window: str, slide: str | None = None, late: str | None = None, at: str = "ts") -> DataFrame:
    """Cells of each window: window_start, dims, gid, cnt. For batches and streams alike."""
    e = stamped(events, at)
    if late is not None:
        e = e.withWatermark(at, late)
    slots = F.window(at, window, slide) if slide else F.window(at, window)
    cells = e.withColumn("w", slots)
    masks = cells.withColumn("gid", F.explode(F.sequence(F.lit(0).cast("long"), F.lit((1 << len(dims)) - 1).cast("long"))))
    n = len(dims)
    starred = masks.select("w", *([at] if late is not None else []), *[F.when(F.col("gid").bitwiseAND(F.lit(1 << (n - 1 - i))) == 0, F.col(d)).alias(d) for i, d in enumerate(dims)], "gid")
    return starred.groupBy("w", *dims, "gid").agg(F.count(F.lit(1)).alias("cnt")).select(F.col("w.start").alias("window_start"), *dims, "gid", "cnt")


def session_counts(events: DataFrame, key: str, gap: str, late: str | None = None, at: str = "ts") -> DataFrame:
    """Events of each session of a key: key, session_start, cnt."""
    e = stamped(events, at)
    if late is not None:
        e = e.withWatermark(at, late)
    return e.groupBy(key, F.session_window(at, gap).alias("s")).agg(F.count(F.lit(1)).alias("cnt")).select(key, F.col("s.start").alias("session_start"), "cnt")


def incremental(events: DataFrame, dims: Sequence[str], state: str, checkpoint: str) -> StreamingQuery:
    """Run until the input is used up; each batch adds one file of base counts. A batch that is run again replaces its own."""

    def add(batch: DataFrame, number: int) -> None:
        counts = batch.groupBy(*dims).agg(F.count(F.lit(1)).alias("w"))
        counts.write.mode("overwrite").parquet(f"{state}/batch={number}")

    return events.select(*dims).writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def read_incremental(spark: SparkSession, state: str, spec: CubeSpec) -> DataFrame:
    """The iceberg cube of all that has come in."""
    base = spark.read.parquet(state).groupBy(*spec.dims).agg(F.sum("w").alias("w"))
    cells = base.cube(*spec.dims).agg(F.grouping_id().alias("gid"), F.sum("w").cast("long").alias("cnt"))
    return cells.filter(F.col("cnt") >= spec.min_sup).select(*spec.dims, "gid", "cnt")


def compact(spark: SparkSession, state: str, target: str, dims: Sequence[str]) -> None:
    """Merge all increments into one table."""
    spark.read.parquet(state).groupBy(*dims).agg(F.sum("w").alias("w")).write.parquet(target)


def running_counts(events: DataFrame, key: str) -> DataFrame:
    """Stateful counts with a custom operator: key and cnt so far, an update for each batch that holds the key."""
    import pandas as pd

    def update(k, frames, state):
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"key": [k[0]], "cnt": [n]})

    kind = events.schema[key].dataType.simpleString()
    return events.groupBy(key).applyInPandasWithState(update, f"key {kind}, cnt long", "n long", "update", "NoTimeout")
