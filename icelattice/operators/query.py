"""Using cubes: looking up, slicing, rolling up and drilling down, comparing, and cubes with more measures.

Cells are (dims..., gid, cnt): a set bit of gid marks a star, the first dimension's the highest, so a
null in a dimension without its bit is a null of the data.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from functools import reduce
from typing import Any

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.spec import CubeSpec


def bit(dims: Sequence[str], d: str) -> int:
    return 1 << (len(dims) - 1 - list(dims).index(d))


def gid_of(dims: Sequence[str], kept: Sequence[str]) -> int:
    """The gid of the cuboid that keeps these dimensions."""
    return sum(bit(dims, d) for d in dims if d not in kept)


def lookup(cells: DataFrame, dims: Sequence[str], values: Mapping[str, Any]) -> DataFrame:
    """The cell that has these values, and stars elsewhere."""
    found = cells.filter(F.col("gid") == gid_of(dims, list(values)))
    return reduce(lambda df, kv: df.filter(F.col(f"`{kv[0]}`").eqNullSafe(F.lit(kv[1]))), values.items(), found)


def slice_(cells: DataFrame, dims: Sequence[str], d: str, value: Any) -> DataFrame:
    """All cells with one value in a dimension."""
    return cells.filter(F.col("gid").bitwiseAND(F.lit(bit(dims, d))) == 0).filter(F.col(f"`{d}`").eqNullSafe(F.lit(value)))


def dice(cells: DataFrame, dims: Sequence[str], allowed: Mapping[str, Sequence[Any]]) -> DataFrame:
    """Cells whose values in these dimensions are among those allowed, or stars."""
    out = cells
    for d, values in allowed.items():
        out = out.filter((F.col("gid").bitwiseAND(F.lit(bit(dims, d))) != 0) | F.col(f"`{d}`").isin(*values))
    return out


def cuboid(cells: DataFrame, dims: Sequence[str], kept: Sequence[str]) -> DataFrame:
    return cells.filter(F.col("gid") == gid_of(dims, kept))


def rollup_path(cells: DataFrame, dims: Sequence[str], path: Sequence[str]) -> DataFrame:
    """The cuboids met when the dimensions of path are given up from the last on."""
    return cells.filter(F.col("gid").isin(*[gid_of(dims, path[:k]) for k in range(len(path), -1, -1)]))


def drilldown(cells: DataFrame, dims: Sequence[str], values: Mapping[str, Any], d: str) -> DataFrame:
    """The children of a cell along one more dimension."""
    found = cells.filter(F.col("gid") == gid_of(dims, [*values, d]))
    return reduce(lambda df, kv: df.filter(F.col(f"`{kv[0]}`").eqNullSafe(F.lit(kv[1]))), values.items(), found)


def top_k_per_cuboid(cells: DataFrame, dims: Sequence[str], k: int) -> DataFrame:
    """The k largest cells of each cuboid; ties by the cells' values."""
    order = Window.partitionBy("gid").orderBy(F.desc("cnt"), *[F.asc_nulls_first(F.col(f"`{d}`")) for d in dims])
    return cells.withColumn("place", F.row_number().over(order).cast("long")).filter(F.col("place") <= k)


def _parents(cells: DataFrame, dims: Sequence[str]) -> DataFrame:
    """Each cell once for each of its values, with that value as a star: dims and gid of the parent, cnt of the child, and the dimension given up."""
    ups = []
    for d in dims:
        up = F.struct(*[(F.lit(None).cast(cells.schema[e].dataType) if e == d else F.col(f"`{e}`")).alias(e) for e in dims], (F.col("gid") + F.lit(bit(dims, d))).alias("gid"), F.lit(d).alias("along"))
        ups.append(F.when(F.col("gid").bitwiseAND(F.lit(bit(dims, d))) == 0, up))
    each = F.explode(F.filter(F.array(*ups), lambda x: x.isNotNull())).alias("p")
    return cells.select(each, F.col("cnt").alias("child_cnt")).select("p.*", "child_cnt")


def closed_cells(cells: DataFrame, dims: Sequence[str]) -> DataFrame:
    """Cells without a child of the same count. Exact for an iceberg cube: a child of that count is frequent too."""
    most = _parents(cells, dims).groupBy(*dims, "gid").agg(F.max("child_cnt").alias("most"))
    on = [cells[d].eqNullSafe(most[d]) for d in [*dims, "gid"]]
    return cells.join(most, [*on, cells["cnt"] == most["most"]], "left_anti")


def gradient_pairs(cells: DataFrame, dims: Sequence[str], ratio: float) -> DataFrame:
    """Parent cells with a child along one dimension that has at least `ratio` of their count: dims, gid, cnt, along, child_cnt."""
    up = _parents(cells, dims)
    on = [cells[d].eqNullSafe(up[d]) for d in [*dims, "gid"]]
    return cells.join(up, on).filter(F.col("child_cnt") >= F.lit(ratio) * F.col("cnt")).select(*[cells[d] for d in dims], cells["gid"], "cnt", "along", "child_cnt")


def cube_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Cells of a that b does not have with the same count."""
    return a.exceptAll(b)


def cube_common(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersect(b)


def share_of_total(cells: DataFrame) -> DataFrame:
    """Each cell's share of its cuboid, and its rank in it."""
    by = Window.partitionBy("gid")
    return cells.withColumn("share", F.col("cnt") / F.sum("cnt").over(by)).withColumn("place", F.rank().over(by.orderBy(F.desc("cnt"))).cast("long"))


def measures_cube(df: DataFrame, spec: CubeSpec, measures: Mapping[str, Column]) -> DataFrame:
    """Cells with more measures beside the count; only frequent cells are kept, by count."""
    return df.cube(*[F.col(f"`{d}`") for d in spec.dims]).agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("cnt"), *[m.alias(k) for k, m in measures.items()]).filter(F.col("cnt") >= spec.min_sup).select(*[F.col(f"`{d}`") for d in spec.dims], "gid", "cnt", *measures)


def sum_cube(df: DataFrame, spec: CubeSpec, measure: str, name: str = "total") -> DataFrame:
    """Cells whose sum of a measure (whole numbers, none negative) reaches spec.min_sup: dims, gid and the sum, by the factorized method."""
    from .factorized import iceberg_cube

    return iceberg_cube(df, spec, weight=measure).withColumnRenamed("cnt", name)


def surviving(df: DataFrame, d: str, min_sup: int) -> DataFrame:
    """Rows whose value in a dimension reaches min_sup: none of the others is in an iceberg cell with a value there."""
    return df.join(df.groupBy(d).agg(F.count(F.lit(1)).alias("_n")).filter(F.col("_n") >= min_sup).select(d), d, "left_semi")


def pruned_values(df: DataFrame, d: str, min_sup: int) -> DataFrame:
    """The values of a dimension that do not reach min_sup."""
    return df.groupBy(d).agg(F.count(F.lit(1)).alias("_n")).filter(F.col("_n") < min_sup).select(d)


def partial_cube(df: DataFrame, spec: CubeSpec, sets: Sequence[Sequence[str]]) -> DataFrame:
    """Chosen cuboids only, from one scan."""
    groups = [[F.col(f"`{d}`") for d in s] for s in sets]
    return df.groupingSets(groups, *[F.col(f"`{d}`") for d in spec.dims]).agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("cnt")).filter(F.col("cnt") >= spec.min_sup).select(*[F.col(f"`{d}`") for d in spec.dims], "gid", "cnt")


def approximate_cube(df: DataFrame, spec: CubeSpec, percent: int, key: Column) -> DataFrame:
    """Counts scaled up from the rows whose key hashes below a percentage: a sampling operator."""
    number = F.conv(F.substring(F.md5(key.cast("string").cast("binary")), 1, 8), 16, 10).cast("long")
    sample = df.filter(number % 100 < percent)
    cells = sample.cube(*[F.col(f"`{d}`") for d in spec.dims]).agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("n"))
    return cells.select(*[F.col(f"`{d}`") for d in spec.dims], "gid", F.round(F.col("n") * 100 / percent).cast("long").alias("cnt")).filter(F.col("cnt") >= spec.min_sup)


def events_as_of(points: DataFrame, events: DataFrame, key: str, at: str) -> DataFrame:
    """As-of join: each point with the latest earlier (or equal) event of its key, by one sort of both; columns of events get the prefix e_."""
    names = [c for c in events.columns if c != key]
    left = points.select(key, F.col(at), F.lit(1).alias("_kind"), F.struct(*[F.col(c) for c in points.columns]).alias("_row"), F.lit(None).cast(events.select(F.struct(*names).alias("x")).schema["x"].dataType).alias("_event"))
    right = events.select(key, F.col(at), F.lit(0).alias("_kind"), F.lit(None).cast(points.select(F.struct(*points.columns).alias("x")).schema["x"].dataType).alias("_row"), F.struct(*[F.col(c) for c in names]).alias("_event"))
    both = left.unionByName(right)
    order = Window.partitionBy(key).orderBy(at, "_kind").rowsBetween(Window.unboundedPreceding, 0)
    seen = both.withColumn("_last", F.last("_event", ignorenulls=True).over(order)).filter("_kind = 1")
    return seen.select("_row.*", *[F.col(f"_last.{c}").alias(f"e_{c}") for c in names])


def in_intervals(points: DataFrame, value: str, intervals: DataFrame, width: int) -> DataFrame:
    """Range join of integers with intervals (lo, hi, label; hi excluded): intervals are cut into cells of `width`, and points meet them by cell, so it is a hash join."""
    cells = intervals.withColumn("_cell", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))))
    at = points.withColumn("_cell", F.floor(F.col(value) / width))
    return at.join(cells, "_cell").filter((F.col(value) >= F.col("lo")) & (F.col(value) < F.col("hi"))).drop("_cell", "lo", "hi")
