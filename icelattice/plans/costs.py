"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .majors import table_size, work_done

__all__ = ["Gauges", "actual_dense_work", "cells_per_cuboid", "density", "diff", "memory_model", "naive_work", "residual_work", "selection_steps", "table_size", "table_stats", "timed", "work_done"]


def naive_work(tuples: int, d: int) -> int:
    return tuples * (1 << d)


def residual_work(tuples: int, sums: Sequence[int]) -> float:
    """What is left to recursion by the estimate."""
    return naive_work(tuples, len(sums)) - work_done(tuples, sums)


def actual_dense_work(rows: DataFrame, mc: Sequence[int]) -> int:
    """Cells of the dense subspace that tuples are in, counted: 2 ** (a tuple's majors), summed. Above the estimate where majors occur together. rows: c0.., w."""
    held = sum(((F.col(f"c{i}") >= 1) & (F.col(f"c{i}") <= m)).cast("int") for i, m in enumerate(mc))
    return int(rows.agg(F.coalesce(F.sum(F.col("w") * F.pow(F.lit(2.0), held)), F.lit(0.0)).cast("long")).first()[0])


def table_stats(allocated: int, emitted: int) -> dict[str, float]:
    return {"allocated": allocated, "emitted": emitted, "pruned": allocated - emitted, "pruned_share": (allocated - emitted) / allocated if allocated else 0.0}


def selection_steps(mc: Sequence[int], heap: bool = True) -> float:
    """Steps of the greedy choice: promotions times dimensions looked at (their logarithm with a heap)."""
    import math

    d = len(mc)
    return sum(mc) * (math.log2(d) if heap and d > 1 else d)


def memory_model(tuples: int, d: int, fractions: Sequence[float] | None = None, depth: int | None = None) -> dict[str, float]:
    """Entries kept: lists of tuple ids down the recursion (by default each call has half its parent's tuples), and the base table of d entries for each tuple.

    relative: lists and table over the base table, if each level's lists are as large as its tuples.
    on_disk: with one list for each level in memory and the base table elsewhere.
    """
    parts = list(fractions) if fractions is not None else [0.5**k for k in range(depth if depth is not None else d)]
    lists = sum(parts)
    return {"lists": lists * tuples * d, "table": float(tuples * d), "relative": lists + 1, "on_disk": (2 + d) * tuples, "base": float(d * tuples)}


def density(df: DataFrame, dims: Sequence[str]) -> dict[str, float]:
    """Tuples over cells of the base cuboid's space."""
    row = df.agg(F.count(F.lit(1)).alias("t"), *[(F.count_distinct(F.col(f"`{d}`")) + F.max(F.col(f"`{d}`").isNull().cast("int"))).alias(f"c{i}") for i, d in enumerate(dims)]).first()
    space = 1.0
    for i in range(len(dims)):
        space *= row[f"c{i}"] or 1
    return {"tuples": row["t"], "space": space, "density": row["t"] / space}


def cells_per_cuboid(cells: DataFrame) -> DataFrame:
    return cells.groupBy("gid").agg(F.count(F.lit(1)).alias("cells"), F.sum("cnt").cast("long").alias("covered"))


def diff(cells: DataFrame, oracle: DataFrame, dims: Sequence[str]) -> dict[str, int]:
    """Accuracy of an exact method: cells missing, extra, and with another count; all 0."""
    key = [*[F.coalesce(F.col(f"`{d}`").cast("string"), F.lit("\x00")).alias(f"k{i}") for i, d in enumerate(dims)], "gid"]
    names = [*[f"k{i}" for i in range(len(dims))], "gid"]
    a, b = cells.select(*key, F.col("cnt").alias("a")), oracle.select(*key, F.col("cnt").alias("b"))
    row = a.join(b, names, "full").agg(F.sum(F.col("a").isNull().cast("int")).alias("missing"), F.sum(F.col("b").isNull().cast("int")).alias("extra"), F.sum((F.col("a") != F.col("b")).cast("int")).alias("wrong")).first()
    return {k: int(row[k] or 0) for k in ("missing", "extra", "wrong")}


class Gauges:
    """What Spark did inside a with block: jobs, stages, tasks, bytes shuffled and spilled, rows read, by its own counters."""

    def __init__(self, spark: SparkSession):
        self.store = spark.sparkContext._jsc.sc().statusStore()
        self.jvm = spark._jvm
        self.quantiles = spark.sparkContext._gateway.new_array(spark._jvm.double, 0)
        self.found: dict[str, int] = {}

    def _stages(self) -> list:
        none = self.jvm.java.util.ArrayList()
        every = self.store.stageList(none, False, False, self.quantiles, none)
        return [every.apply(i) for i in range(every.size())]

    def __enter__(self) -> Gauges:
        self.before = {(s.stageId(), s.attemptId()) for s in self._stages()}
        self.jobs = self.store.jobsList(None).size()
        self.began = time.perf_counter()
        return self

    def __exit__(self, *_) -> None:
        mine = [s for s in self._stages() if (s.stageId(), s.attemptId()) not in self.before]
        self.found = {
            "seconds": round(time.perf_counter() - self.began, 3),
            "jobs": self.store.jobsList(None).size() - self.jobs,
            "stages": len(mine),
            "tasks": sum(s.numCompleteTasks() for s in mine),
            "shuffle_bytes": sum(s.shuffleWriteBytes() for s in mine),
            "shuffle_records": sum(s.shuffleWriteRecords() for s in mine),
            "spilled_bytes": sum(s.diskBytesSpilled() for s in mine),
            "input_records": sum(s.inputRecords() for s in mine),
        }


def timed(df: DataFrame) -> float:
    """Seconds to compute all rows."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began
