"""The sparse subspaces: each minor value of each dimension becomes a call on its tuples."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import kernel

#: Rows of a task that are expanded together.
EXPANDED_ROWS = 1 << 19


def root_order(mc: Sequence[int], reorder: str, minor_mass: Sequence[int] | None = None) -> list[int]:
    """Dimensions in the order of their subspaces: those without majors first, unless the order given is kept."""
    if reorder == "none":
        return list(range(len(mc)))
    if reorder == "minor_mass" and minor_mass is not None:
        return sorted(range(len(mc)), key=lambda d: (mc[d] > 0, -minor_mass[d], d))
    return sorted(range(len(mc)), key=lambda d: (mc[d] > 0, d))


def expand_ids(rows: DataFrame, mc: Sequence[int]) -> DataFrame:
    """(dim, code, id): the same rows as expand_root, without the tuple's codes: two numbers and a dimension for each minor value of a tuple."""
    children = [F.when(F.col(f"c{d}") > m, F.struct(F.lit(d).alias("dim"), F.col(f"c{d}").alias("code"))) for d, m in enumerate(mc)]
    return rows.select(F.explode(F.filter(F.array(*children), lambda x: x.isNotNull())).alias("call"), "id").select("call.dim", "call.code", "id")


def fetch(children: DataFrame, rows: DataFrame, mc: Sequence[int], order: Sequence[int]) -> DataFrame:
    """The codes of expand_ids' rows from the table that holds them, masked as in expand_root."""
    n = len(mc)
    place = F.array(*[F.lit(order.index(d)) for d in range(n)])
    mine = F.element_at(place, F.col("dim") + 1)
    inside = [F.when((F.col("dim") == d) | ((F.col(f"c{d}") > m) & (F.lit(order.index(d)) < mine)), F.lit(-1)).otherwise(F.col(f"c{d}")).alias(f"c{d}") for d, m in enumerate(mc)]
    return children.join(rows, "id").select("dim", "code", *inside, "w")


def expand_root(rows: DataFrame, mc: Sequence[int], order: Sequence[int], masking: bool = True) -> DataFrame:
    """(dim, code, c0.., w): a row for each minor value of a tuple.

    In the subspace of a dimension, the minors of dimensions earlier in the order are masked (-1), so
    that no cell is made twice; the dimension itself is fixed. Frames are immutable, so nothing has
    to be restored.
    """
    n = len(mc)
    place = {d: k for k, d in enumerate(order)}
    codes = [F.col(f"c{i}") for i in range(n)]
    minor = [c > m for c, m in zip(codes, mc)]
    children = []
    for d in range(n):
        inside = [F.lit(-1) if e == d else F.when(minor[e], F.lit(-1)).otherwise(codes[e]) if masking and place[e] < place[d] else codes[e] for e in range(n)]
        children.append(F.when(minor[d], F.struct(F.lit(d).alias("dim"), codes[d].alias("code"), *[x.alias(f"c{e}") for e, x in enumerate(inside)])))
    each = F.explode(F.filter(F.array(*children), lambda x: x.isNotNull())).alias("call")
    return rows.select(each, "w").select("call.dim", "call.code", *[f"call.c{i}" for i in range(n)], "w")


def _words(layout: kernel.Layout, codes: Sequence[Column], prefix: str) -> list[Column]:
    """Codes as words (kernel.Layout); what is not above 0 leaves its place empty."""
    out = []
    for k in range(layout.words):
        mine = [F.shiftleft(F.greatest(c, F.lit(0)).cast("long"), s) for c, at, s in zip(codes, layout.word, layout.shift) if at == k]
        out.append(reduce(lambda a, b: a + b, mine).alias(f"{prefix}{k}"))
    return out


def names(layout: kernel.Layout) -> list[str]:
    return [f"{x}{k}" for x in "fp" for k in range(layout.words)]


def pack(calls: DataFrame, fixed: Sequence[Column], layout: kernel.Layout) -> DataFrame:
    """(f0.., p0.., w) of calls in columns: the codes fixed, and a tuple's, as words."""
    return calls.select(*_words(layout, fixed, "f"), *_words(layout, [F.col(f"c{i}") for i in range(len(fixed))], "p"), "w")


#: Parcels: the rows that a task has for calls of one dimension and one bucket.
PARCELS = "bucket int, rows binary"


def bucket_of(counts: Sequence[Sequence[int]], least: Sequence[int], order: Sequence[int], n_buckets: int) -> list[np.ndarray]:
    """Buckets of each dimension's codes, given the tuples of all: calls follow each other in the order of their subspaces, so those with the fewest masks, which take longest, begin first. A bucket's calls begin within one n_buckets-th of all tuples."""
    total = sum(sum(counts[d][least[d] :]) for d in order)
    share, done, out = max(1, -(-total // n_buckets)), 0, [np.zeros(0, np.int32)] * len(counts)
    for d in order:
        mine = np.asarray(counts[d][least[d] :], np.int64)
        out[d] = np.zeros(len(counts[d]) + 1, np.int32)
        out[d][least[d] + 1 :] = (done + np.cumsum(mine) - mine) // share
        done += int(mine.sum())
    return out


def mixed(call: np.ndarray, d: int, n_buckets: int) -> np.ndarray:
    """Buckets of a dimension's codes where their tuples are not known here."""
    h = (call.astype(np.uint64) + np.uint64(1 + (d << 40))) * np.uint64(0x9E3779B97F4A7C15)
    return ((h >> np.uint64(33)) % np.uint64(n_buckets)).astype(np.int64)


def _parcels(d: int, call: np.ndarray, words: list[np.ndarray], w: np.ndarray, bucket: np.ndarray, n_buckets: int) -> Iterator[tuple[int, bytes]]:
    """Rows of one dimension's calls by bucket: the dimension, calls, rows, whether there are weights; calls and their rows' numbers; words; weights."""
    order = np.argsort(bucket * (int(call.max()) + 1) + call, kind="stable")
    call, bucket = call[order], bucket[order]
    head = np.flatnonzero(np.concatenate([[True], call[1:] != call[:-1]]))
    cut = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]]))
    words, w = [x[order] for x in words], w[order]
    for lo, hi in zip(cut.tolist(), [*cut[1:].tolist(), len(call)]):
        heads = head[np.searchsorted(head, lo) : np.searchsorted(head, hi)]
        ws = w[lo:hi]
        plain = bool((ws == 1).all())
        numbers = np.array([d, len(heads), hi - lo, not plain], np.int64)
        yield int(bucket[lo]), np.concatenate([numbers, call[heads], np.diff(np.append(heads, hi)), *[x[lo:hi] for x in words], *([] if plain else [ws])]).tobytes()


def opened(parcels: Sequence[pa.Buffer], layout: kernel.Layout) -> tuple[np.ndarray, list[np.ndarray], np.ndarray | None, list[np.ndarray]]:
    """Rows of all parcels: the number of each row's call, words, weights (None: all 1), and each call's fixed codes as words."""
    read = [np.frombuffer(x, np.int64) for x in parcels]
    at = [4 + 2 * int(x[1]) for x in read]
    rows = [int(x[2]) for x in read]
    dim = np.repeat([int(x[0]) for x in read], [int(x[1]) for x in read])
    code = np.concatenate([x[4 : 4 + x[1]] for x in read])
    calls, back = np.unique((dim << 40) | code, return_inverse=True)
    call = np.repeat(back, np.concatenate([x[4 + x[1] : a] for x, a in zip(read, at)]))
    words = [np.concatenate([x[a + k * n : a + (k + 1) * n] for x, a, n in zip(read, at, rows)]) for k in range(layout.words)]
    w = None
    if any(x[3] for x in read):
        w = np.concatenate([x[a + layout.words * n :] if x[3] else np.ones(n, np.int64) for x, a, n in zip(read, at, rows)])
    fixed = [np.zeros(len(calls), np.int64) for _ in range(layout.words)]
    for d in np.unique(calls >> 40).tolist():
        mine = calls >> 40 == d
        fixed[layout.word[d]][mine] = (calls[mine] & ((1 << 40) - 1)) << layout.shift[d]
    return call, words, w, fixed


def expand_packed(rows: DataFrame, mc: Sequence[int], order: Sequence[int], layout: kernel.Layout, masking: bool = True, larger: Sequence[int] | None = None, n_buckets: int = 0, counts: Sequence[Sequence[int]] | None = None) -> DataFrame:
    """The calls of expand_root as words (f0.., p0.., w). Equal tuples of a call that meet in a task are merged where that pays.

    larger: codes up to these make no call here. n_buckets: rows go out in PARCELS for so many
    buckets, one row of Spark's for many of ours; counts: tuples of each dimension's codes, if known.
    """
    n = len(mc)
    least = [max(m, x) for m, x in zip(mc, larger or mc)]
    out_names = [*names(layout), "w"]
    dealt = bucket_of(counts, least, order, n_buckets) if n_buckets and counts is not None else None

    def children(words: list[np.ndarray], w: np.ndarray, merging: dict[int, bool]) -> Iterator[pa.RecordBatch]:
        rest = [x.copy() for x in words]
        for d in order:
            k = layout.word[d]
            code = layout.code(words, d)
            at = np.flatnonzero(code > mc[d])
            if not len(at):
                continue
            if masking:
                rest[k][at] &= ~layout.field(d)
            at = at[code[at] > least[d]] if least[d] > mc[d] else at
            call, mine, ws = code[at], [x[at] for x in rest], w[at]
            mine[k] &= ~layout.field(d)
            if merging.get(d, True) and len(at):
                call, mine, ws = kernel.ordered(call, mine, None if (ws == 1).all() else ws, int(call.max()) + 1, True)
                ws = np.ones(len(call), np.int64) if ws is None else ws
                merging[d] = 2 * len(call) <= len(at)
            if n_buckets:
                if len(call):
                    bucket = mixed(call, d, n_buckets) if dealt is None else dealt[d][call].astype(np.int64)
                    found = list(_parcels(d, call, mine, ws, bucket, n_buckets))
                    yield pa.RecordBatch.from_arrays([pa.array([b for b, _ in found], pa.int32()), pa.array([x for _, x in found], pa.binary())], names=["bucket", "rows"])
                continue
            none = np.zeros(len(call), np.int64)
            fixed = [call << layout.shift[d] if j == k else none for j in range(layout.words)]
            for lo in range(0, len(call), 1 << 16):
                yield pa.RecordBatch.from_arrays([pa.array(x[lo : lo + (1 << 16)]) for x in (*fixed, *mine, ws)], names=out_names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, count, merging = [], 0, {}
        for b in batches:
            held.append(b)
            count += b.num_rows
            if count >= EXPANDED_ROWS:
                yield from children(*_taken(held, layout, "p"), merging)
                held, count = [], 0
        if count:
            yield from children(*_taken(held, layout, "p"), merging)

    packed = rows.select(*_words(layout, [F.col(f"c{i}") for i in range(n)], "p"), "w")
    return packed.mapInArrow(run, PARCELS if n_buckets else ", ".join(f"{c} long" for c in out_names))


def _taken(held: list[pa.RecordBatch], layout: kernel.Layout, prefix: str) -> tuple[list[np.ndarray], np.ndarray]:
    def column(c: str) -> np.ndarray:
        return np.concatenate([b.column(c).to_numpy() for b in held])

    return [column(f"{prefix}{k}") for k in range(layout.words)], column("w")


def expand(rows: DataFrame, n: int, before: list[list[Column]]) -> DataFrame:
    """The same for rows of many calls: key array<int> holds the codes fixed, g0.. say which codes are minor.

    before[e][d] says whether dimension e comes before d in the order of the row's call.
    """
    children = []
    for d in range(n):
        fixed = F.array(*[F.col(f"c{e}") if e == d else F.element_at("key", e + 1) for e in range(n)])
        inside = [F.lit(-1) if e == d else F.when(F.col(f"g{e}") & before[e][d], F.lit(-1)).otherwise(F.col(f"c{e}")) for e in range(n)]
        children.append(F.when(F.col(f"g{d}"), F.struct(fixed.alias("key"), *[x.alias(f"c{e}") for e, x in enumerate(inside)])))
    each = F.explode(F.filter(F.array(*children), lambda x: x.isNotNull())).alias("call")
    return rows.select(each, "w").select("call.key", *[f"call.c{i}" for i in range(n)], "w")
