"""Bottom-up baseline: dimensions are added from left to right, partitions below min_sup are dropped.

Level by level: the rows of all partitions that still have min_sup tuples or more are split by each
later dimension; one count for the new partitions gives their cells, and rows of those that survive
go on. Partitions that fit in a task are finished there by a recursion of their own, depth first:
sort by one dimension, keep what reaches min_sup, split that by the dimensions after it.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import CubeSpec
from ..sources.work import WorkTables
from . import encode
from .factorized import Coded, buckets

#: Tuples that a partition may have to be finished inside a task, and rows packed into one bucket.
LOCAL_ROWS, BUCKET_ROWS = 200_000, 400_000


def partitions(part: np.ndarray, codes: np.ndarray, w: np.ndarray, fixed: np.ndarray, min_sup: int) -> tuple[np.ndarray, np.ndarray]:
    """Cells (one row of codes for each, 0 for a star) and counts of many partitions: theirs, and those that later dimensions make of them.

    part: number of each tuple's partition; codes: tuples by dimensions (0 and less: no value); fixed: by partition, the codes fixed.
    """
    n = codes.shape[1]
    cells: list[np.ndarray] = []
    counts: list[np.ndarray] = []

    def below(rows: np.ndarray, part: np.ndarray, fixed: np.ndarray, start: int) -> None:
        for d in range(start, n):
            code = codes[rows, d]
            some = np.flatnonzero(code > 0)
            if not len(some):
                continue
            key = part[some] * (int(code[some].max()) + 1) + code[some]
            order = np.argsort(key, kind="stable")
            at, key = some[order], key[order]
            heads = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            count = np.add.reduceat(w[rows[at]], heads)
            keep = count >= min_sup
            if not keep.any():
                continue
            number = np.cumsum(keep) - 1
            mine = fixed[part[at[heads[keep]]]].copy()
            mine[:, d] = code[at[heads[keep]]]
            cells.append(mine)
            counts.append(count[keep])
            if d + 1 < n:
                group = np.repeat(np.arange(len(heads)), np.diff(np.concatenate([heads, [len(key)]])))
                inside = keep[group]
                below(rows[at[inside]], number[group[inside]], mine, d + 1)

    whole = np.bincount(part, weights=w, minlength=len(fixed)).astype(np.int64)
    enough = np.flatnonzero(whole >= min_sup)
    cells.append(fixed[enough])
    counts.append(whole[enough])
    rows = np.flatnonzero(whole[part] >= min_sup)
    below(rows, part[rows], fixed, 0)
    return np.concatenate(cells), np.concatenate(counts)


def finish(rows: DataFrame, n: int, min_sup: int, n_buckets: int) -> DataFrame:
    """Cells of partitions (key, c0.., w) that fit in a task, bucket by bucket."""
    names = [f"c{i}" for i in range(n)]

    def run(table: pa.Table) -> pa.Table:
        key = table.column("key").combine_chunks().flatten().to_numpy().reshape(-1, n).astype(np.int64)
        codes = np.stack([table.column(c).to_numpy() for c in names], 1).astype(np.int64)
        fixed, part = np.unique(key, axis=0, return_inverse=True)
        cells, counts = partitions(part.ravel(), codes, table.column("w").to_numpy(), fixed, min_sup)
        return pa.table([*[pa.array(cells[:, i].astype(np.int32)) for i in range(n)], pa.array(counts)], names=[*names, "cnt"])

    bucketed = rows.withColumn("bucket", F.pmod(F.xxhash64("key"), F.lit(max(1, n_buckets))))
    return bucketed.groupBy("bucket").applyInArrow(run, ", ".join(f"{c} int" for c in names) + ", cnt long")


def split(rows: DataFrame, n: int) -> DataFrame:
    """Rows (key, last, c0.., w) to one row for each later dimension with a value: that code goes to the key, and dimensions up to it are done."""
    parts = []
    for d in range(n):
        key = F.array(*[F.col(f"c{e}") if e == d else F.element_at("key", e + 1) for e in range(n)])
        inside = [F.lit(-1) if e <= d else F.col(f"c{e}") for e in range(n)]
        parts.append(F.when((F.col("last") < d) & (F.col(f"c{d}") > 0), F.struct(key.alias("key"), F.lit(d).alias("last"), *[x.alias(f"c{e}") for e, x in enumerate(inside)])))
    each = F.explode(F.filter(F.array(*parts), lambda x: x.isNotNull())).alias("p")
    return rows.select(each, "w").select("p.key", "p.last", *[f"p.c{i}" for i in range(n)], "w")


def cube(df: DataFrame, spec: CubeSpec, dim_order: tuple[str, ...] | None = None, local_rows: int = LOCAL_ROWS, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """dims, gid, cnt; dim_order is the order of expansion (the spec's if not given)."""
    order = CubeSpec(dim_order or spec.dims, spec.min_sup)
    if set(order.dims) != set(spec.dims):
        raise ValueError("dim_order has other dimensions")
    tables = WorkTables(df.sparkSession)
    coded = Coded(df, order, tables)
    n, m = order.n, order.min_sup
    names = [f"c{i}" for i in range(n)]
    rows = coded.rows.select(F.array(*[F.lit(0)] * n).alias("key"), F.lit(-1).alias("last"), *names, "w")
    all_ = coded.rows.agg(F.sum("w").alias("cnt")).filter(F.col("cnt") >= m)
    out = all_.select(*[F.lit(0).alias(c) for c in names], "cnt")
    for _ in range(n):
        below = tables.keep(split(rows, n))
        counts = tables.keep(below.groupBy("key").agg(F.sum("w").alias("cnt"), F.count(F.lit(1)).alias("rows")).filter(F.col("cnt") >= m))
        small = below.join(counts.filter(F.col("rows") <= local_rows).select("key"), "key", "left_semi").drop("last")
        total = counts.filter(F.col("rows") <= local_rows).agg(F.sum("rows").alias("n")).first()["n"] or 0
        if total:
            out = out.unionByName(finish(small, n, m, buckets(df.sparkSession, total, bucket_rows)))
        large = counts.filter(F.col("rows") > local_rows)
        if large.isEmpty():
            break
        out = out.unionByName(large.select(*[F.element_at("key", i + 1).alias(c) for i, c in enumerate(names)], "cnt"))
        rows = below.join(large.select("key"), "key", "left_semi")
    cells = encode.decode(out, order.dims, coded.dictionaries)
    if order.dims == spec.dims:
        return cells
    back = {d: k for k, d in enumerate(order.dims)}
    bit = sum((F.shiftright("gid", n - 1 - back[d]).bitwiseAND(F.lit(1)) * F.lit(1 << (n - 1 - i)) for i, d in enumerate(spec.dims)), F.lit(0).cast("long"))
    return cells.select(*[F.col(f"`{d}`") for d in spec.dims], bit.cast("long").alias("gid"), "cnt")
