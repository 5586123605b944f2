"""Choosing major values: greedily by heap for one call, and as one sort for many calls at once.

Both forms take a dimension's values most frequent first, so majors are always a prefix of that
order, and promote by weight: the relative gain of work that the table does, over the relative
growth of the table. Any choice gives a correct cube; only the speed differs.
"""

from __future__ import annotations

import heapq
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .spec import Variant, variant


def weight(count, before, tuples, majors, v: Variant):
    """Weight of promoting the next value of a dimension that has so many majors, which cover `before` tuples."""
    w = v.weight(count, before, tuples, majors) if v.weight else count / (1 + before / tuples) * (majors + 1)
    return w * np.where(np.asarray(majors) == 0, v.first_factor, 1.0)


def work_done(tuples: int, sums: Sequence[int]) -> float:
    """Steps that simultaneous aggregation takes over, if majors occur independently."""
    return float(tuples * np.prod([1 + s / tuples for s in sums])) if tuples else 0.0


def table_size(majors: Sequence[int]) -> int:
    size = 1
    for m in majors:
        size *= 1 + m
    return size


def allowed_dims(cardinalities: Sequence[int], limit: int) -> set[int]:
    """Dimensions from the lowest cardinality up, until the product reaches the limit; the one that reaches it is taken."""
    product, out = 1, set()
    for c, d in sorted((c, d) for d, c in enumerate(cardinalities)):
        out.add(d)
        product *= max(c, 1)
        if product >= limit:
            break
    return out


def select(counts: Sequence[Sequence[int]], tuples: int, v: str | Variant = "v1.3", cardinalities: Sequence[int] | None = None) -> list[int]:
    """Number of majors of each dimension, given each dimension's counts in descending order."""
    v = variant(v)
    limit = v.limit(tuples)
    majors, sums, size = [0] * len(counts), [0] * len(counts), 1
    dims = allowed_dims(cardinalities or [len(c) for c in counts], limit) if v.low_cardinality else set(range(len(counts)))
    work = float(tuples)
    heap: list[tuple[float, int]] = []

    def offer(d: int) -> None:
        if majors[d] < len(counts[d]):
            heapq.heappush(heap, (-float(weight(counts[d][majors[d]], sums[d], tuples, majors[d], v)), d))

    for d in sorted(dims):
        offer(d)
    while heap:
        _, d = heapq.heappop(heap)
        grown = size // (majors[d] + 1) * (majors[d] + 2)
        if grown > limit:
            if v.skip:
                continue
            break
        count = counts[d][majors[d]]
        gain = work * count / (tuples + sums[d])
        if v.marginal is not None and gain < v.marginal * (grown - size):
            break
        size, work = grown, work + gain
        majors[d] += 1
        sums[d] += count
        offer(d)
    return majors


def select_arrays(call: np.ndarray, dim: np.ndarray, rank: np.ndarray, count: np.ndarray, tuples: np.ndarray, v: Variant, cardinality: np.ndarray | None = None) -> np.ndarray:
    """Which values are major, for many calls at once.

    Rows are the values of all calls, ordered by call, dimension and rank (from 0); tuples and the
    limit are by call. A value is promoted when every value before it in its dimension is, so the
    greedy order of a call is the order of the running minimum of the weight along each dimension.
    """
    n = len(call)
    if n == 0:
        return np.zeros(0, bool)
    if v.skip:
        return _in_turn(call, dim, count, tuples, v, cardinality)
    head = np.ones(n, bool)
    head[1:] = (call[1:] != call[:-1]) | (dim[1:] != dim[:-1])
    start = np.maximum.accumulate(np.where(head, np.arange(n), 0))
    running = np.cumsum(count)
    before = running - count - (running[start] - count[start])
    t = tuples[call]
    w = weight(count, before, t, rank, v)
    # running minimum inside each (call, dimension): doubling over the rank
    low, reach = w.copy(), 1
    longest = int(rank.max()) + 1
    while reach < longest:
        ok = np.flatnonzero(rank >= reach)
        shifted = low.copy()
        shifted[ok] = np.minimum(low[ok], low[ok - reach])
        low, reach = shifted, reach * 2
    usable = np.ones(n, bool)
    limit = np.minimum(np.maximum(t, v.low), v.high).astype(float)
    if v.low_cardinality and cardinality is not None:
        usable = _low_cardinality(call, dim, head, cardinality, limit)
    order = np.lexsort((rank, dim, -low, ~usable, call))
    c = call[order]
    growth = np.log((rank + 2.0) / (rank + 1.0))[order]
    growth[~usable[order]] = np.inf
    first = np.ones(n, bool)
    first[1:] = c[1:] != c[:-1]
    at = np.maximum.accumulate(np.where(first, np.arange(n), 0))
    finite = np.where(np.isfinite(growth), growth, 0.0)
    total = np.cumsum(finite)
    size = np.rint(np.exp(np.minimum(total - total[at] + finite[at], 60)))
    take = (size <= limit[order]) & np.isfinite(growth)
    if v.marginal is not None:
        gain = np.log1p(count / (t + before))[order]
        work = np.cumsum(gain)
        work = np.exp(np.minimum(work - work[at] + gain[at], 60)) * t[order]
        added = size - size * (rank[order] + 1) / (rank[order] + 2)
        take &= work * (1 - np.exp(-gain)) >= v.marginal * added
    # the first that fails ends its call
    failed = np.cumsum(~take)
    take &= failed - np.where(at > 0, failed[np.maximum(at - 1, 0)], 0) == 0
    out = np.zeros(n, bool)
    out[order] = take
    return out


def _low_cardinality(call: np.ndarray, dim: np.ndarray, head: np.ndarray, cardinality: np.ndarray, limit: np.ndarray) -> np.ndarray:
    """The rule of allowed_dims, by call; cardinality is given for each row."""
    rows = np.flatnonzero(head)
    c, card = call[rows], np.maximum(cardinality[rows], 1)
    order = np.lexsort((dim[rows], card, c))
    logs = np.log(card[order])
    first = np.ones(len(order), bool)
    first[1:] = c[order][1:] != c[order][:-1]
    at = np.maximum.accumulate(np.where(first, np.arange(len(order)), 0))
    total = np.cumsum(logs)
    before = total - logs - (total[at] - logs[at])
    ok = np.zeros(len(rows), bool)
    ok[order] = before < np.log(limit[rows][order]) - 1e-9
    return np.repeat(ok, np.diff(np.concatenate([rows, [len(call)]])))


def _in_turn(call: np.ndarray, dim: np.ndarray, count: np.ndarray, tuples: np.ndarray, v: Variant, cardinality: np.ndarray | None) -> np.ndarray:
    """select() for one call after the other: where candidates are passed over, what fits depends on every choice before it."""
    out = np.zeros(len(call), bool)
    cuts = np.concatenate([[0], np.flatnonzero(call[1:] != call[:-1]) + 1, [len(call)]])
    for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
        dims, first = np.unique(dim[lo:hi], return_index=True)
        ends = [*first[1:].tolist(), hi - lo]
        counts = [count[lo + a : lo + b].tolist() for a, b in zip(first.tolist(), ends)]
        cards = [int(cardinality[lo + a]) for a in first] if cardinality is not None else None
        for a, m in zip(first.tolist(), select(counts, int(tuples[call[lo]]), v, cards)):
            out[lo + a : lo + a + m] = True
    return out


def _skipping(stats: DataFrame, tuples: DataFrame, v: Variant) -> DataFrame:
    """select_all() where candidates are passed over: each call's ranks up to the table's limit, all that could be major, are chosen from in a task."""
    names = ["call", "dim", "code", "cnt", "rank"]
    joined = stats.join(tuples, "call")
    able = joined.filter(F.col("rank") <= v.high)

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by([("dim", "ascending"), ("rank", "ascending")])
        one = np.zeros(len(t), np.int64)
        dims = t.column("dim").to_numpy(zero_copy_only=False)
        number = np.unique(dims, return_inverse=True)[1]
        major = _in_turn(one, number, t.column("cnt").to_numpy(), t.column("tuples").to_numpy()[:1], v, t.column("card").to_numpy() if "card" in t.column_names else None)
        return t.select(names).append_column("major", pa.array(major))

    kinds = ", ".join(f"`{c}` {joined.schema[c].dataType.simpleString()}" for c in names)
    chosen = able.groupBy("call").applyInArrow(run, f"{kinds}, major boolean")
    return chosen.unionByName(joined.filter(F.col("rank") > v.high).select(*names, F.lit(False).alias("major")))


def select_all(stats: DataFrame, tuples: DataFrame, v: str | Variant = "v1.3", cards: DataFrame | None = None) -> DataFrame:
    """stats (call, dim, code, cnt, rank from 1) with a column major, for all calls in one job.

    tuples: (call, tuples); cards: (call, dim, card), the values of each dimension before the threshold,
    for versions that look at low cardinalities only. The same order as select(), by windows that
    spill: running sums and minima inside (call, dim), then a running sum of the table's growth inside
    call. Every value up to the first that fails is major. Another weight is applied to columns.
    """
    v = variant(v)
    limit = F.greatest(F.lit(1), F.least(F.greatest(F.col("tuples"), F.lit(v.low)), F.lit(v.high)))
    if v.low_cardinality:
        if cards is None:
            raise ValueError("this version wants the cardinalities")
        if not v.skip:
            ordered = Window.partitionBy("call").orderBy("card", "dim").rowsBetween(Window.unboundedPreceding, -1)
            reached = F.coalesce(F.sum(F.log("card")).over(ordered), F.lit(0.0))
            cards = cards.join(tuples, "call").select("call", "dim", (reached < F.log(limit) - 1e-9).alias("usable"))
        stats = stats.join(cards, ["call", "dim"])
    else:
        stats = stats.withColumn("usable", F.lit(True))
    if v.skip:
        return _skipping(stats, tuples, v)
    by = Window.partitionBy("call", "dim").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    s = stats.join(tuples, "call").withColumn("before", F.sum("cnt").over(by) - F.col("cnt"))
    r = F.col("rank") - 1
    factor = F.when(r == 0, F.lit(float(v.first_factor))).otherwise(F.lit(1.0))
    gain_of = v.weight(F.col("cnt"), F.col("before"), F.col("tuples"), r) if v.weight else F.col("cnt") / (1 + F.col("before") / F.col("tuples")) * (r + 1)
    s = s.withColumn("weight", gain_of * factor).withColumn("low", F.min("weight").over(by))
    order = Window.partitionBy("call").orderBy(F.desc("usable"), F.desc("low"), "dim", "rank").rowsBetween(Window.unboundedPreceding, 0)
    s = s.withColumn("size", F.round(F.exp(F.sum(F.log((r + 2.0) / (r + 1.0))).over(order))))
    ok = (F.col("size") <= limit) & F.col("usable")
    if v.marginal is not None:
        gain = F.log(1 + F.col("cnt") / (F.col("tuples") + F.col("before")))
        work = F.exp(F.sum(gain).over(order)) * F.col("tuples")
        ok = ok & (work * (1 - F.exp(-gain)) >= v.marginal * (F.col("size") - F.col("size") * (r + 1) / (r + 2)))
    s = s.withColumn("fails", F.sum((~ok).cast("int")).over(order))
    return s.select("call", "dim", "code", "cnt", "rank", (F.col("fails") == 0).alias("major"))
