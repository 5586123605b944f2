"""Baselines that treat all cells alike: one hash entry for each cell, Spark's CUBE, and a group-by for each cuboid."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import CubeSpec
from ..sources.work import WorkTables
from . import encode
from .factorized import Coded

#: Combinations of values up to which one CUBE counts all dimensions, and dimensions that the last CUBE counts together.
ONE_CUBE, LAST_DIMS = 20_000, 3


def hash_cube(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Each tuple adds to the 2 ** D cells it is in; T * 2 ** D steps."""
    if spec.n > 20:
        raise ValueError("a tuple has 2 ** D cells; more than 20 dimensions are refused")
    n = spec.n
    masks = df.select(*[F.col(f"`{d}`") for d in spec.dims]).withColumn("gid", F.explode(F.sequence(F.lit(0).cast("long"), F.lit((1 << n) - 1).cast("long"))))
    cells = masks.select(*[F.when(F.col("gid").bitwiseAND(F.lit(1 << (n - 1 - i))) == 0, F.col(f"`{d}`")).alias(d) for i, d in enumerate(spec.dims)], "gid")
    return cells.groupBy(*[F.col(f"`{d}`") for d in spec.dims], "gid").agg(F.count(F.lit(1)).alias("cnt")).filter(F.col("cnt") >= spec.min_sup)


def native_cube(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Spark's own CUBE, with the threshold after the exchange."""
    return df.cube(*[F.col(f"`{d}`") for d in spec.dims]).agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("cnt")).filter(F.col("cnt") >= spec.min_sup).select(*[F.col(f"`{d}`") for d in spec.dims], "gid", "cnt")


def native_cube_by_steps(df: DataFrame, spec: CubeSpec, one_cube: int = ONE_CUBE, last_dims: int = LAST_DIMS) -> DataFrame:
    """Spark's own CUBE, the dimensions of most values first and one at a time, the last few together.

    CUBE over some dimensions of what CUBE over the others gave is CUBE over all. Rows between the
    steps are (codes of values or stars, codes still to come, weight): equal ones are merged, and
    those whose values so far are in fewer than min_sup tuples leave, as no cell below them has more.
    """
    tables, n = WorkTables(df.sparkSession), spec.n
    coded = Coded(df, spec, tables)
    cards = [found for found, _ in coded.survivors()]
    space = reduce(lambda a, b: a * b, [c + 1 for c in cards])
    order = sorted(range(n), key=lambda d: -cards[d])
    steps = [] if space <= one_cube else order[: max(0, n - last_dims)]
    names = [f"c{i}" for i in range(n)]

    def counted(rows: DataFrame, cubed: list[int]) -> DataFrame:
        """CUBE over these dimensions, with the others as they are; stars are 0, and what has no code is in no cell."""
        kept = [c for c in names if c not in {f"c{d}" for d in cubed}]
        sets = [[*kept, *[f"c{d}" for d in some]] for size in range(len(cubed), -1, -1) for some in combinations(cubed, size)]
        out = rows.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(c) for c in names]).agg(F.sum("w").alias("w"))
        # codes are never null: a null is a star
        for d in cubed:
            out = out.filter(F.col(f"c{d}").isNull() | (F.col(f"c{d}") > 0))
        return out.select(*[F.coalesce(c, F.lit(0)).alias(c) for c in names], "w")

    rows = coded.rows
    for k, d in enumerate(steps):
        rows = tables.keep(counted(rows, [d]))
        done = [f"c{e}" for e in steps[: k + 1]]
        enough = rows.groupBy(*done).agg(F.sum("w").alias("n")).filter(F.col("n") >= spec.min_sup).select(*done)
        rows = rows.join(enough, done, "left_semi")
    cells = counted(rows, [d for d in order if d not in steps]).filter(F.col("w") >= spec.min_sup)
    return encode.decode(cells.withColumnRenamed("w", "cnt"), spec.dims, coded.dictionaries)


def cuboid(df: DataFrame, spec: CubeSpec, kept: tuple[str, ...]) -> DataFrame:
    """One cuboid: the cells that have values in exactly the dimensions kept."""
    star = sum(1 << (spec.n - 1 - i) for i, d in enumerate(spec.dims) if d not in kept)
    counted = df.groupBy(*[F.col(f"`{d}`") for d in kept]).agg(F.count(F.lit(1)).alias("cnt")).filter(F.col("cnt") >= spec.min_sup)
    kinds = dict(df.select(*[F.col(f"`{d}`") for d in spec.dims]).dtypes)
    return counted.select(*[(F.col(f"`{d}`") if d in kept else F.lit(None).cast(kinds[d])).alias(d) for d in spec.dims], F.lit(star).cast("long").alias("gid"), "cnt")


def cuboid_union(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """All cuboids, each by a group-by of its own over the relation; only for few dimensions."""
    if spec.n > 8:
        raise ValueError("2 ** D group-bys; more than 8 dimensions are refused")
    sets = [k for size in range(spec.n, -1, -1) for k in combinations(spec.dims, size)]
    return reduce(DataFrame.unionByName, [cuboid(df, spec, k) for k in sets])
