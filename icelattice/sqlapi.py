"""SQL surface: cubes as views, by name."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession

from .functions import cells as functions
from .operators.factorized import iceberg_cube as _factorized
from .plans.spec import CubeSpec
from .plans.sqltext import spark_cube_sql


def register(spark: SparkSession) -> None:
    """Functions and table functions for use in SQL text."""
    functions.register(spark)


def iceberg_cube(spark: SparkSession, view: str, dims: Sequence[str], min_sup: int, name: str | None = None, version: str = "v1.3") -> DataFrame:
    """The iceberg cube of a view or table; with a name, also a temporary view."""
    cube = _factorized(spark.table(view), CubeSpec(tuple(dims), min_sup), version)
    if name:
        cube.createOrReplaceTempView(name)
    return cube


def native_cube(spark: SparkSession, view: str, dims: Sequence[str], min_sup: int) -> DataFrame:
    """The same by GROUP BY CUBE ... HAVING."""
    return spark.sql(spark_cube_sql(view, dims, min_sup))
