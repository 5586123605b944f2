"""Lattice algebra: the grid of majors (M), minors (I) and stars, its partitions, and the lattice tree.

A node is a string with one symbol for each dimension. A pattern has a set of symbols for each
dimension and stands for all nodes it matches.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

Pattern = tuple[str, ...]


def lattice_nodes(spark: SparkSession, d: int, symbols: str = "MI*") -> DataFrame:
    """All nodes: 3 ** d (or 2 ** d for symbols of two)."""
    base = len(symbols)
    digits = [F.element_at(F.array(*[F.lit(x) for x in symbols]), (F.floor(F.col("id") / base ** (d - 1 - k)) % base).cast("int") + 1) for k in range(d)]
    return spark.range(base**d).select(F.concat(*digits).alias("node"))


def ordered_partition(d: int) -> list[Pattern]:
    """The dense subspace, then one sparse subspace for each dimension: a minor there, none before."""
    return [("M*",) * d] + [("M*",) * i + ("I",) + ("MI*",) * (d - 1 - i) for i in range(d)]


def reordered_partition(d: int, order: Sequence[int], without_majors: Sequence[int] = ()) -> list[Pattern]:
    """The same with the subspaces in another order of dimensions, where some dimensions have no majors."""
    def held(k: int, symbols: str) -> str:
        return symbols.replace("M", "") if k in without_majors else symbols

    out = [tuple(held(k, "M*") for k in range(d))]
    for place, i in enumerate(order):
        earlier = set(order[:place])
        out.append(tuple("I" if k == i else held(k, "M*") if k in earlier else held(k, "MI*") for k in range(d)))
    return out


def cyclic3() -> list[Pattern]:
    """Another partition, for three dimensions only: a minor's next dimension has none. With more dimensions nodes would be covered twice."""
    return [("M*", "M*", "M*"), ("I", "M*", "MI*"), ("MI*", "I", "M*"), ("M*", "MI*", "I"), ("I", "I", "I")]


def pattern_size(p: Pattern) -> int:
    size = 1
    for s in p:
        size *= len(s)
    return size


def subspace_dims(p: Pattern) -> int:
    """Dimensions of a subspace that are not a constant star."""
    return sum(s != "*" for s in p)


def matches(node: Column, p: Pattern) -> Column:
    ok = F.lit(True)
    for k, s in enumerate(p):
        ok = ok & F.substring(node, k + 1, 1).isin(*s)
    return ok


def covered(nodes: DataFrame, patterns: Sequence[Pattern]) -> DataFrame:
    """node, times (patterns that match it), subspace (the first that does, from 0)."""
    times, first = F.lit(0), F.lit(None).cast("int")
    for k, p in reversed(list(enumerate(patterns))):
        ok = matches(F.col("node"), p)
        times = times + ok.cast("int")
        first = F.when(ok, F.lit(k)).otherwise(first)
    return nodes.select("node", times.alias("times"), first.alias("subspace"))


def node_tuples(rows: DataFrame, mc: Sequence[int]) -> DataFrame:
    """(node, tuples): how many tuples each node holds that any tuple is in. rows: ranks c0, c1, ... and w, where ranks up to mc are majors."""
    out = rows.select(*[F.when(F.col(f"c{i}") <= m, "M").otherwise("I").alias(f"s{i}") for i, m in enumerate(mc)], "w")
    names = [f"s{i}" for i in range(len(mc))]
    out = out.groupBy(*names).agg(F.sum("w").alias("w"))
    for name in names:
        out = out.withColumn(name, F.explode(F.array(F.col(name), F.lit("*"))))
    return out.groupBy(F.concat(*names).alias("node")).agg(F.sum("w").alias("tuples"))


def with_tuples(nodes: DataFrame, counted: DataFrame) -> DataFrame:
    """nodes and the tuples of each, 0 where there are none."""
    return nodes.join(counted, "node", "left").withColumn("tuples", F.coalesce("tuples", F.lit(0).cast("long")))


def verify_partition(spark: SparkSession, patterns: Sequence[Pattern], symbols: str = "MI*") -> bool:
    """Whether every node is matched once."""
    return covered(lattice_nodes(spark, len(patterns[0]), symbols), patterns).filter("times <> 1").isEmpty()


def classify(node: Column) -> Column:
    """Subspace of a node in the ordered partition: 0 is dense, i the one of dimension i."""
    return F.locate("I", node)


def tree_edges(d: int, kind: str) -> list[tuple[int, int]]:
    """(parent, child) of each cuboid but the root, as bits of dimensions kept (the first the highest).

    bottom_up: from no dimension, later ones are added. top_down: from all, each drops a dimension not
    before the last dropped. integrated: as top_down, in the order in which prefixes are shared.
    """
    full = (1 << d) - 1
    edges = []
    for s in range(1 << d):
        if kind == "bottom_up" and s:
            edges.append((s & (s - 1), s))  # without its last dimension
        elif kind in ("top_down", "integrated") and s != full:
            gone = full & ~s
            last = gone & -gone if kind == "integrated" else 1 << (gone.bit_length() - 1)
            edges.append((s | last, s))
    if kind not in ("bottom_up", "top_down", "integrated"):
        raise ValueError(f"no tree {kind}")
    return edges


def lattice_tree(spark: SparkSession, d: int, kind: str) -> DataFrame:
    return spark.createDataFrame(tree_edges(d, kind), "parent long, child long")


def cuboid_cells(df: DataFrame, dims: Sequence[str]) -> DataFrame:
    """(gid, cells): cells of each cuboid of a relation, from its distinct tuples; for relations of few."""
    distinct = df.select(*[F.col(f"`{d}`") for d in dims]).distinct()
    return distinct.cube(*[F.col(f"`{d}`") for d in dims]).agg(F.grouping_id().alias("gid")).groupBy("gid").agg(F.count(F.lit(1)).alias("cells"))


def sized_tree(df: DataFrame, dims: Sequence[str], kind: str) -> DataFrame:
    """The edges of a lattice tree with the cells that both cuboids have in a relation."""
    d = len(dims)
    cells = cuboid_cells(df, dims).select((F.lit((1 << d) - 1) - F.col("gid")).cast("long").alias("kept"), "cells")
    edges = lattice_tree(df.sparkSession, d, kind)
    for end in ("parent", "child"):
        edges = edges.join(cells.select(F.col("kept").alias(end), F.col("cells").alias(f"{end}_cells")), end)
    return edges.select("parent", "child", "parent_cells", "child_cells")


def contributing_cells(d: int) -> int:
    return 1 << d


def lattice_size(cardinalities: Sequence[int]) -> int:
    size = 1
    for c in cardinalities:
        size *= c + 1
    return size


def naive_matrix(df: DataFrame, dims: Sequence[str], min_sup: int) -> DataFrame:
    """Sums of the matrix of tuples by cells: tuples, ones in each row, ones altogether, columns that hold any, and those among them whose sum is below min_sup."""
    columns = df.cube(*[F.col(f"`{d}`") for d in dims]).agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("n"))
    ones = F.lit(contributing_cells(len(dims))).cast("long")
    return columns.agg((F.sum("n") / ones).cast("long").alias("tuples"), ones.alias("row_sum"), F.sum("n").alias("ones"), F.count(F.lit(1)).alias("columns"), F.sum((F.col("n") < min_sup).cast("long")).alias("useless"))


def cell_subspace(cells: DataFrame, dims: Sequence[str], classes: DataFrame) -> DataFrame:
    """Each cell with the root subspace it belongs to. classes: (dim, value as text, cls M or I)."""
    out, n = cells, len(dims)
    node = []
    for i, d in enumerate(dims):
        mine = classes.filter(F.col("dim") == d).select(F.col("value").alias(f"_v{i}"), F.col("cls").alias(f"_s{i}"))
        out = out.join(mine, F.col(f"`{d}`").cast("string").eqNullSafe(F.col(f"_v{i}")), "left").drop(f"_v{i}")
        star = F.shiftright("gid", n - 1 - i).bitwiseAND(F.lit(1)) == 1
        node.append(F.when(star, F.lit("*")).otherwise(F.col(f"_s{i}")))
    return out.withColumn("node", F.concat(*node)).withColumn("subspace", classify(F.col("node"))).drop(*[f"_s{i}" for i in range(n)])
