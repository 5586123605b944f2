"""Functions over cells, for DataFrames and SQL: labels, gid bits, bucketing, entropy, and table functions."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType
from pyspark.sql.udtf import UserDefinedTableFunction


def cell_text(dims: Sequence[str], gid: str = "gid") -> Column:
    """A cell as text, such as (A,*,null): built-in functions only."""
    n = len(dims)
    parts = [F.when(F.shiftright(gid, n - 1 - i).bitwiseAND(F.lit(1)) == 1, F.lit("*")).otherwise(F.coalesce(F.col(f"`{d}`").cast("string"), F.lit("null"))) for i, d in enumerate(dims)]
    return F.concat(F.lit("("), F.concat_ws(",", *parts), F.lit(")"))


def stars(gid: Column) -> Column:
    return F.bit_count(gid)


def log2_work(sums: Sequence[Column], tuples: Column) -> Column:
    """Binary logarithm of the work that majors covering `sums` take over, for each row of a plan."""
    total = F.log2(tuples)
    for s in sums:
        total = total + F.log2(1 + s / tuples)
    return total


def edges_bucket(value: Column, edges: Sequence[float]) -> Column:
    """Number of edges at or below a value."""
    return F.size(F.filter(F.array(*[F.lit(float(e)) for e in edges]), lambda e: e <= value))


def width_bucket(value: Column, low: float, high: float, n: int) -> Column:
    """1 to n inside [low, high), 0 below and n + 1 above, as in SQL."""
    return F.when(value < low, 0).when(value >= high, n + 1).otherwise(F.floor((value - low) * n / (high - low)) + 1).cast("int")


def url_host(url: Column) -> Column:
    return F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#:@]+)", 1)


def sign_bucket(vector: Column, places: Sequence[int]) -> Column:
    """Signs of chosen coordinates of an embedding as bits: a dimension for cubes over vectors."""
    total = F.lit(0)
    for k, p in enumerate(places):
        total = total + F.when(F.element_at(vector, p + 1) >= 0, F.lit(1 << k)).otherwise(0)
    return total.cast("int")


@F.pandas_udf(DoubleType())
def entropy(codes: pd.Series) -> float:
    """Entropy in bits of a group's values (a grouped aggregate)."""
    p = codes.value_counts(dropna=False).to_numpy(dtype=float)
    p = p / p.sum()
    return float(-(p * np.log2(p)).sum())


class LatticeMasks:
    """Table function: the 2 ** d cuboids as (gid, kept)."""

    def eval(self, d: int) -> Iterator[tuple[int, int]]:
        for gid in range(1 << d):
            yield gid, d - bin(gid).count("1")


class ContributingCells:
    """Table function: the cells that a tuple of text values is in, as (gid, cell)."""

    def eval(self, values: list) -> Iterator[tuple[int, str]]:
        n = len(values)
        for gid in range(1 << n):
            yield gid, "(" + ",".join("*" if gid >> (n - 1 - i) & 1 else str(v) for i, v in enumerate(values)) + ")"


def lattice_masks() -> UserDefinedTableFunction:
    return F.udtf(LatticeMasks, returnType="gid long, kept int")


def contributing_cells() -> UserDefinedTableFunction:
    return F.udtf(ContributingCells, returnType="gid long, cell string")


def register(spark: SparkSession) -> None:
    """The table functions and entropy, by name, for SQL."""
    spark.udtf.register("lattice_masks", lattice_masks())
    spark.udtf.register("contributing_cells", contributing_cells())
    spark.udf.register("entropy", entropy)
