"""Counting and sorting values, and coding tuples by frequency rank.

A dimension's codes are its values' ranks by count (most frequent first, then by value), so
whether a value is major is one comparison of its code, with no join. Values below min_sup have no
code: tuples hold 0 there.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def count_values(df: DataFrame, dims: tuple[str, ...], min_sup: int = 1) -> DataFrame:
    """(dim, value, cnt): counts of each dimension's values in one pass; value is text (null stays null)."""
    pairs = F.explode(F.array(*[F.struct(F.lit(d).alias("dim"), F.col(f"`{d}`").cast("string").alias("value")) for d in dims])).alias("p")
    return df.select(pairs).groupBy("p.dim", "p.value").agg(F.count(F.lit(1)).alias("cnt")).filter(F.col("cnt") >= min_sup)


def count_and_sort(df: DataFrame, dims: tuple[str, ...], min_sup: int = 1) -> DataFrame:
    """(dim, value, cnt, rank): values with min_sup or more, most frequent first."""
    order = Window.partitionBy("dim").orderBy(F.desc("cnt"), F.asc_nulls_first("value"))
    return count_values(df, dims, min_sup).withColumn("rank", F.row_number().over(order).cast("long"))


def dictionary(df: DataFrame, dim: str, min_sup: int) -> DataFrame:
    """(code, value, cnt) of one dimension, value in its own type. Survivors number at most T / min_sup."""
    counts = df.groupBy(F.col(f"`{dim}`").alias("value")).agg(F.count(F.lit(1)).alias("cnt")).filter(F.col("cnt") >= min_sup)
    return ranked(counts)


def ranked(counts: DataFrame, range_partitions: int | None = None) -> DataFrame:
    """Codes for (value, cnt). The counts are sorted by range, each partition numbers its own, and offsets of partitions are added: no single task sees all values."""
    ordered = counts.repartitionByRange(range_partitions or counts.sparkSession.sparkContext.defaultParallelism, F.desc("cnt"), F.asc_nulls_first("value")).sortWithinPartitions(F.desc("cnt"), F.asc_nulls_first("value"))
    # ids are consecutive inside a partition, with the partition's number in the high bits
    return ordered.withColumn("at", F.monotonically_increasing_id()).select((F.shiftright("at", 33)).alias("part"), (F.col("at").bitwiseAND(F.lit((1 << 33) - 1))).alias("place"), "value", "cnt")


def with_codes(placed: DataFrame) -> DataFrame:
    """(code, value, cnt) from ranked() after it has been stored: parts' sizes are few and are summed up."""
    sizes = placed.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    before = sizes.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    return placed.join(F.broadcast(before), "part").select((F.col("before") + F.col("place") + 1).cast("int").alias("code"), "value", "cnt")


#: Entries of an array that a plan holds for one dimension.
MOST_ENTRIES = 4096
_WHOLE = ("tinyint", "smallint", "int", "bigint")


def _numbers(values: Sequence[int], kind: str) -> Column:
    """An array of whole numbers, folded into a literal."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast(f"array<{kind}>")


def code_of(value: Column, values: Sequence[int | None], kind: str) -> Column | None:
    """The code (place, from 1) of a value, 0 where it has none, by an array; nothing where the values are not whole numbers close to each other."""
    whole = [x for x in values if x is not None]
    if kind not in _WHOLE or not whole or max(whole) - min(whole) >= MOST_ENTRIES:
        return None
    lo, hi = min(whole), max(whole)
    codes = [0] * (hi - lo + 1)
    for k, x in enumerate(values):
        if x is not None:
            codes[x - lo] = k + 1
    none = values.index(None) + 1 if len(whole) < len(values) else 0
    return F.when(value.isNull(), none).when(value.between(lo, hi), F.get(_numbers(codes, "int"), (value - lo).cast("int"))).otherwise(0)


def value_of(code: Column, values: Sequence[int | None], kind: str) -> Column | None:
    """The value of a code, null for a star, by an array; nothing where the values are many, or no whole numbers."""
    if kind not in _WHOLE or not 0 < len(values) <= MOST_ENTRIES:
        return None
    found = F.get(_numbers([0 if x is None else x for x in values], kind), code - 1)
    return found if None not in values else F.when(code != values.index(None) + 1, found)


#: What is known of a dimension's dictionary on the driver: its values by code, and their type.
Known = tuple[list, str]


def encode(df: DataFrame, dims: Sequence[str], dictionaries: list[DataFrame], more: Sequence[str] = (), known: Sequence[Known] | None = None) -> DataFrame:
    """more columns as they are, and c0, c1, ...: codes of each tuple, 0 for a value without one. Known whole numbers are looked up in an array; else one left join for each dimension, and adaptive execution broadcasts small dictionaries by their measured size."""
    out = df.select(*[F.col(f"`{d}`").alias(f"v{i}") for i, d in enumerate(dims)], *more)
    ready = [code_of(F.col(f"v{i}"), *k) for i, k in enumerate(known)] if known else [None] * len(dims)
    out = out.select(*[F.col(f"v{i}") if c is None else c.alias(f"c{i}") for i, c in enumerate(ready)], *more)
    for i, d in enumerate(dictionaries):
        if ready[i] is not None:
            continue
        right = d.select(F.col("value").alias(f"k{i}"), F.col("code").alias(f"c{i}"))
        out = out.join(right, out[f"v{i}"].eqNullSafe(right[f"k{i}"]), "left").drop(f"v{i}", f"k{i}")
    return out.select(*[F.coalesce(f"c{i}", F.lit(0)).alias(f"c{i}") for i in range(len(dims))], *more)


def compress(codes: DataFrame, names: Sequence[str] | None = None, weight: Column | None = None) -> DataFrame:
    """Equal coded tuples become one, with their number (or the sum of their weights) as w."""
    return codes.groupBy(*(names or codes.columns)).agg(F.sum(F.lit(1).cast("long") if weight is None else weight).alias("w"))


def shared_array(df: DataFrame, id_col: str, value_col: str, min_sup: int) -> DataFrame:
    """(cnt, value, offset, tuples): values by count with their tuple ids, and where these begin in the list of all ids by value. For inputs that fit in a task."""
    kept = df.groupBy(F.col(value_col).alias("value")).agg(F.count(F.lit(1)).alias("cnt"), F.sort_array(F.collect_list(id_col)).alias("tuples")).filter(F.col("cnt") >= min_sup)
    return kept.select("cnt", "value", (F.sum("cnt").over(Window.orderBy("value")) - F.col("cnt")).alias("offset"), "tuples")


def gid(codes: list[Column]) -> Column:
    """The bits of a cell's stars, the first dimension's the highest."""
    n = len(codes)
    return reduce(lambda a, b: a + b, [F.when(c == 0, F.lit(1 << (n - 1 - i))).otherwise(F.lit(0)).cast("long") for i, c in enumerate(codes)])


def decode(cells: DataFrame, dims: tuple[str, ...], dictionaries: list[DataFrame], known: Sequence[Known] | None = None) -> DataFrame:
    """dims, gid, cnt from cells of codes (c0, c1, ..., cnt)."""
    ready = [value_of(F.col(f"c{i}"), *k) for i, k in enumerate(known)] if known else [None] * len(dims)
    out = cells.withColumn("gid", gid([F.col(f"c{i}") for i in range(len(dims))]))
    for i, d in enumerate(dictionaries):
        if ready[i] is None:
            out = out.join(d.select(F.col("code").alias(f"c{i}"), F.col("value").alias(f"v{i}")), f"c{i}", "left")
    return out.select(*[(F.col(f"v{i}") if ready[i] is None else ready[i]).alias(d) for i, d in enumerate(dims)], "gid", "cnt")
