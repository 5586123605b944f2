"""Array aggregation baseline: the base cuboid in chunks of a dense array, all cuboids in one pass over each.

A tuple's codes give its chunk and its place in the chunk. Chunks are numbered in the order of
`plan_order`, the last dimension of which changes slowest. A task holds one chunk as an array with a
slot for the star on each axis, and sums along one axis after the other, the largest first: every
cuboid's part of the chunk then comes from its smallest parent (`parent_tree`). Parts of cells from
different chunks are added in the end; a cell that has a value on every divided axis has one part only,
so its threshold is known in its chunk. A chunk with few tuples is summed as a list of its places
rather than as an array, with the same result. Where there would be more chunks than tuples, the
method is refused, as it does not suit sparse data.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import CubeSpec
from ..sources.work import WorkTables
from . import encode
from .factorized import Coded

#: Cells of one chunk; and cells of the whole array that are never too many. Beyond, a chunk's cells for each tuple are the limit.
CHUNK_CELLS = 1 << 20
MOST_CELLS = 10**9


def plan_order(cards: Sequence[int]) -> list[int]:
    """Dimensions by ascending cardinality: scanned so, the planes that have to stay in memory are smallest."""
    return sorted(range(len(cards)), key=lambda d: (cards[d], d))


def planes(cards: Sequence[int], lens: Sequence[int], order: Sequence[int]) -> list[int]:
    """Cells kept while chunks are scanned in an order (first dimension fastest), for each cuboid that drops one dimension of it."""
    out = []
    for k in range(len(order)):
        plane = 1
        for j, d in enumerate(order):
            if j != k:
                plane *= cards[d] if j < k else min(lens[d], cards[d])
        out.append(plane)
    return out


def memory_cells(cards: Sequence[int], lens: Sequence[int], order: Sequence[int]) -> int:
    return sum(planes(cards, lens, order))


def parent_tree(cards: Sequence[int]) -> dict[int, int]:
    """For each set of kept dimensions (bits) but the full one, the smallest parent: the one that adds the dimension of least cardinality."""
    n = len(cards)
    full = (1 << n) - 1
    return {s: s | 1 << min((d for d in range(n) if not s >> d & 1), key=lambda d: (cards[d], d)) for s in range(full)}


def chunk_lengths(cards: Sequence[int], cells: int = CHUNK_CELLS) -> list[int]:
    """Axis lengths of a chunk: the largest axes are halved until a chunk with its stars fits."""
    lens = [max(c, 1) for c in cards]
    while np.prod([length + 1.0 for length in lens]) > cells and max(lens) > 1:
        k = int(np.argmax(lens))
        lens[k] = -(-lens[k] // 2)
    return lens


def scan_plan(df: DataFrame, dims: Sequence[str], chunk_cells: int = CHUNK_CELLS) -> DataFrame:
    """The order in which axes are scanned: place, dimension, cardinality, a chunk's length, and the cells kept for the cuboid that drops it."""
    cards = list(df.agg(*[F.count_distinct(F.col(f"`{d}`")) for d in dims]).first())
    lens, order = chunk_lengths(cards, chunk_cells), plan_order(cards)
    rows = [(k, dims[i], cards[i], lens[i], kept) for k, (i, kept) in enumerate(zip(order, planes(cards, lens, order)))]
    return df.sparkSession.createDataFrame(rows, "place int, dim string, cardinality long, length long, kept long")


def sum_axes(array: np.ndarray, cards: Sequence[int]) -> None:
    """Fill slot 0 of each axis, the star's, in place. The axis of least cardinality comes last, so what has a star there is summed from the smallest parent."""
    for axis in reversed(plan_order(cards)):
        index: list = [slice(None)] * array.ndim
        index[axis] = 0
        array[tuple(index)] = array.sum(axis=axis)


def sum_places(at: Sequence[np.ndarray], n: np.ndarray, lens: Sequence[int], cards: Sequence[int]) -> tuple[tuple[np.ndarray, ...], np.ndarray]:
    """What sum_axes gives, as the places that are not zero and their counts, without the array."""
    shape = [length + 1 for length in lens]
    stride = np.cumprod([1, *shape[:0:-1]])[::-1]
    place = np.ravel_multi_index(tuple(at), shape)
    for axis in reversed(plan_order(cards)):
        star = place - place // stride[axis] % shape[axis] * stride[axis]
        place, back = np.unique(np.concatenate([place, star]), return_inverse=True)
        n = np.bincount(back, weights=np.concatenate([n, n])).astype(np.int64)
    return np.unravel_index(place, shape), n


def chunk(rows: DataFrame, cards: Sequence[int], lens: Sequence[int]) -> DataFrame:
    """(chunk, offset, n): tuples as places in chunks; only places with tuples are kept."""
    number, place = F.lit(0).cast("long"), F.lit(0).cast("long")
    for i, length in enumerate(lens):
        place = place * F.lit(length) + (F.col(f"c{i}").cast("long") - 1) % length
    for i in reversed(plan_order(cards)):
        number = number * F.lit(-(-max(cards[i], 1) // lens[i])) + F.floor((F.col(f"c{i}").cast("long") - 1) / lens[i])
    return rows.select(number.cast("long").alias("chunk"), place.cast("long").alias("offset"), "w").groupBy("chunk", "offset").agg(F.sum("w").alias("n"))


def cube(df: DataFrame, spec: CubeSpec, chunk_cells: int = CHUNK_CELLS) -> DataFrame:
    """dims, gid, cnt. Every value is on an axis: pruning has no place in this method before the end."""
    tables = WorkTables(df.sparkSession)
    coded = Coded(df, CubeSpec(spec.dims, 1), tables)
    n = spec.n
    cards = [found for found, _ in coded.survivors()]
    cells = np.prod([float(max(c, 1)) for c in cards])
    if cells > max(MOST_CELLS, CHUNK_CELLS * coded.tuples):
        raise ValueError(f"array aggregation is infeasible: {cards} values make too large an array for {coded.tuples} tuples")
    lens = chunk_lengths(cards, chunk_cells)
    counts = [-(-max(c, 1) // length) for c, length in zip(cards, lens)]

    def run(table: pa.Table) -> pa.Table:
        number = table.column("chunk")[0].as_py()
        base = [0] * n
        for i in plan_order(cards):
            base[i] = number % counts[i] * lens[i]
            number //= counts[i]
        at = [x + 1 for x in np.unravel_index(table.column("offset").to_numpy(), lens)]
        shape, found = [length + 1 for length in lens], table.column("n").to_numpy()
        if len(found) << n + 3 < np.prod(shape):
            some, sums = sum_places(at, found, lens, cards)
        else:
            array = np.zeros(shape, np.int64)
            array[tuple(at)] = found
            sum_axes(array, cards)
            some = np.nonzero(array)
            sums = array[some]
        whole = np.ones(len(sums), bool)  # no other chunk has a part of the cell
        for x, parts_of_axis in zip(some, counts):
            if parts_of_axis > 1:
                whole &= x > 0
        kept = ~whole | (sums >= spec.min_sup)
        codes = [np.where(x > 0, x + base[i], 0)[kept].astype(np.int32) for i, x in enumerate(some)]
        return pa.table([*[pa.array(c) for c in codes], pa.array(sums[kept])], names=[*[f"c{i}" for i in range(n)], "n"])

    names = [f"c{i}" for i in range(n)]
    parts = chunk(coded.rows, cards, lens).groupBy("chunk").applyInArrow(run, ", ".join(f"{c} int" for c in names) + ", n long")
    cells = parts.groupBy(*names).agg(F.sum("n").alias("cnt")).filter(F.col("cnt") >= spec.min_sup)
    return encode.decode(cells, spec.dims, coded.dictionaries)
