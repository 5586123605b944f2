"""Prefix-tree baseline: simultaneous aggregation from the top, with pruning on shared prefixes.

Values below min_sup become one star code and equal tuples merge. A tree with a level for each
dimension is the set of distinct prefixes with counts. From the tree of all dimensions, one
dimension after the other is collapsed, always one behind the last: each set of dimensions is
reached once. What lies before the collapsed dimension is shared by everything derived from it, so
rows whose shared prefix has fewer than min_sup tuples, or holds a star code, are dropped.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import CubeSpec
from ..sources.work import WorkTables
from . import encode
from .factorized import Coded


def star_reduce(coded: Coded) -> DataFrame:
    """Tuples in codes with 0 for every infrequent value; equal ones merged."""
    n = coded.spec.n
    return coded.rows.groupBy(*[f"c{i}" for i in range(n)]).agg(F.sum("w").alias("w"))


def plan(n: int) -> list[tuple[int, int]]:
    """(dimensions removed as bits, number of leading dimensions shared), each set of dimensions once, by level."""
    out, level = [(0, 0)], [(0, -1)]
    while level:
        level = [(mask | 1 << d, d) for mask, last in level for d in range(last + 1, n)]
        out += [(mask, sum(1 for e in range(last) if not mask >> e & 1)) for mask, last in level]
    return out


def tree(df: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """The nodes of the tree: every prefix with its count, and how many dimensions it has."""
    n = len(dims)
    nodes = df.rollup(*[F.col(f"`{d}`") for d in dims]).agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("cnt"))
    depth = F.lit(n) - F.bit_count("gid")
    return nodes.select(*[F.col(f"`{d}`") for d in dims], depth.cast("int").alias("depth"), "cnt")


def cube(df: DataFrame, spec: CubeSpec, star: bool = True, prune: bool = True) -> DataFrame:
    """dims, gid, cnt. star: merge infrequent values first; prune: drop rows by their shared prefix."""
    tables = WorkTables(df.sparkSession)
    coded = Coded(df, CubeSpec(spec.dims, spec.min_sup if star else 1), tables)
    n, m = spec.n, spec.min_sup
    names = [f"c{i}" for i in range(n)]
    level = tables.keep(star_reduce(coded).select(F.lit(-1).alias("last"), *names, "w"))
    out = None
    for depth in range(n + 1):
        whole = F.lit(True)
        for c in names:
            whole = whole & (F.col(c) != 0)
        cells = level.filter(whole & (F.col("w") >= m)).select(*[F.when(F.col(c) < 0, F.lit(0)).otherwise(F.col(c)).alias(c) for c in names], F.col("w").alias("cnt"))
        out = cells if out is None else out.unionByName(cells)
        if depth == n:
            break
        children = [F.when(F.col("last") < d, F.struct(F.lit(d).alias("last"), *[(F.lit(-1) if e == d else F.col(c)).alias(c) for e, c in enumerate(names)])) for d in range(n)]
        each = F.explode(F.filter(F.array(*children), lambda x: x.isNotNull())).alias("p")
        rows = level.select(each, "w").select("p.*", "w")
        if prune:
            for e, c in enumerate(names):
                rows = rows.filter((F.col("last") <= e) | (F.col(c) != 0))
        rows = rows.groupBy("last", *names).agg(F.sum("w").alias("w"))
        if prune and depth + 1 < n:
            rows = tables.keep(rows)
            shared = [F.when(F.col("last") > e, F.col(c)).otherwise(F.lit(-2)).alias(f"s{e}") for e, c in enumerate(names)]
            keys = ["last", *[f"s{e}" for e in range(n)]]
            frequent = rows.select("last", *shared, "w").groupBy(*keys).agg(F.sum("w").alias("n")).filter(F.col("n") >= m).select(*keys)
            rows = rows.select("last", *names, "w", *shared).join(frequent, keys, "left_semi").select("last", *names, "w")
        level = tables.keep(rows)
    return encode.decode(out, spec.dims, coded.dictionaries)
