"""The dense subspace: one count for each base cell, then star collapse of at most a table's cells."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.majors import table_size
from . import kernel


def strides(mc: Sequence[int]) -> list[int]:
    out, size = [], 1
    for m in reversed(mc):
        out.append(size)
        size *= 1 + m
    return out[::-1]


def cell_code(codes: Sequence[Column], mc: Sequence[int]) -> Column:
    """The base cell of a tuple as one number: codes up to mc are major, others share slot 0 with the star."""
    total = F.lit(0).cast("long")
    for c, m, s in zip(codes, mc, strides(mc)):
        if m:
            total = total + F.when((c >= 1) & (c <= m), c.cast("long") * s).otherwise(F.lit(0).cast("long"))
    return total


def base_cells(rows: DataFrame, mc: Sequence[int]) -> DataFrame:
    """(cell, n): at most a table's cells from each task, before the exchange."""
    code = cell_code([F.col(f"c{i}") for i in range(len(mc))], mc)
    return rows.groupBy(code.alias("cell")).agg(F.sum("w").alias("n"))


def collapse(cells: DataFrame, mc: Sequence[int], min_sup: int) -> DataFrame:
    """c0, c1, ..., cnt of the dense subspace's iceberg cells.

    The base cells are counted to the end by all tasks; only then do they, at most a table's limit of
    them, meet in one task, which keeps them in one array of the table's size.
    """
    n, size, shape = len(mc), table_size(mc), [1 + m for m in mc]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(size, np.int64)
        seen = False
        for b in batches:
            if b.num_rows:
                np.add.at(table, b.column("cell").to_numpy(), b.column("n").to_numpy())
                seen = True
        if not seen:
            return
        one = np.zeros(1, np.int64)
        table = kernel.collapse(table, one, np.array([strides(mc)]), np.array([shape]), np.zeros(size, np.int64))
        full = np.flatnonzero(table >= min_sup)
        digits = np.unravel_index(full, shape)
        yield pa.RecordBatch.from_arrays([*[pa.array(x.astype(np.int32)) for x in digits], pa.array(table[full])], names=[*[f"c{i}" for i in range(n)], "cnt"])

    schema = ", ".join(f"c{i} int" for i in range(n)) + ", cnt long"
    return cells.repartition(1).mapInArrow(run, schema)


def collapse_relational(cells: DataFrame, keys: list[str], n_dims: int, min_sup: int) -> DataFrame:
    """The same without an array, for many calls: each base cell gives the cells under it.

    cells: keys, m0, m1, ... (a major's code, or 0) and n. One dimension after the other, a cell with
    a major there is counted with a star too; equal cells meet after each, so rows stay within the
    table's size and never become 2 ** dims for each base cell at once.
    """
    out = cells
    names = [f"m{i}" for i in range(n_dims)]
    for i in range(n_dims):
        starred = F.when(F.col(f"m{i}") > 0, F.array(F.col(f"m{i}"), F.lit(0))).otherwise(F.array(F.lit(0)))
        out = out.withColumn(f"m{i}", F.explode(starred)).groupBy(*keys, *names).agg(F.sum("n").alias("n"))
    return out.filter(F.col("n") >= min_sup)
