"""Factorized cubing on Spark: the driver of all steps.

1. Values are counted and ranked, tuples coded and compressed (encode).
2. The root's majors are chosen on the driver from the heads of the count lists: only ranks that a
   table of the limit could hold are read.
3. The dense subspace is one map-side-combined count (dense).
4. All calls of the next level are made in one pass (sparse). Calls whose tuples fit in a task are
   packed into buckets of about `bucket_rows` rows and finished there (kernel); the rest, which the
   root's counts name in advance, go through the same steps level by level, all calls of a level in
   the same jobs. There are at most as many levels as dimensions.
5. Cells are decoded by dictionary joins.

Which values are major never changes the result, so every threshold here is about speed only.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans import costs, majors
from ..plans.spec import CubeSpec, Variant, variant
from ..sources.work import WorkTables
from . import dense, encode, kernel, sparse

#: Tuples that a call may have to be finished inside a task.
LOCAL_ROWS = 4_000_000
#: Calls too large for a task, of all levels together, that are cubes of their own over the tuples that hold their values; more go level by level.
MOST_SPLIT = 64
#: Rows of calls packed into one bucket.
BUCKET_ROWS = 1_000_000


#: Dictionary entries of all dimensions that are ranked on the driver and broadcast; more are ranked by range partitions and joined as Spark chooses.
SMALL_DICTIONARIES = 100_000


#: Combinations of codes that are merged without a look at how many occur: each task sends so many rows at most.
FEW_COMBINATIONS = 100_000


def _computed(df: DataFrame) -> bool:
    """Whether a relation is more than columns of a table: joins, aggregates or expressions."""
    plan = df._jdf.queryExecution().optimizedPlan().toString().strip()
    return " AS " in plan or plan.count("\n") > 1


class Coded:
    """A relation in codes: dictionaries (code, value, cnt), tuples with weights, and what is known of the counts."""

    def __init__(self, df: DataFrame, spec: CubeSpec, tables: WorkTables, compress: bool = True, small: int = SMALL_DICTIONARIES, weight: str | None = None):
        self.spec, self.tables = spec, tables
        #: what a tuple counts for: one, or a measure of it (nothing where that is null)
        self.weight = F.lit(1).cast("long") if weight is None else F.coalesce(F.col("_w"), F.lit(0).cast("long"))
        given = [F.col(f"`{weight}`").cast("long").alias("_w")] if weight is not None else []
        names = [f"d{i}" for i in range(spec.n)]
        base = df.select(*[F.col(f"`{d}`").alias(c) for d, c in zip(spec.dims, names)], *given)
        if _computed(df.select(*[F.col(f"`{d}`") for d in spec.dims], *given)):  # read twice, so computed once
            base = tables.keep(base)
        #: values by code of each dimension, where the driver has them
        self.known: list[encode.Known] | None = None
        self.small = self._rank_here(base, small)
        if not self.small:
            full = (1 << spec.n) - 1
            each = [self.counted.filter(F.col("gid") == (full ^ (1 << (spec.n - 1 - i)))).select(F.col(f"d{i}").alias("value"), "cnt") for i in range(spec.n)]
            self.dictionaries = [tables.keep(encode.with_codes(tables.keep(encode.ranked(counts)))) for counts in each]
        coded = encode.encode(base, names, self.dictionaries, ("_w",) if given else (), self.known)
        codes = [f"c{i}" for i in range(spec.n)]
        rows = coded.select(*codes, self.weight.alias("w"))
        few = self._few()
        if compress and not few:
            rows = tables.keep(rows)  # looked at for repeats and then read again, so coded once
        self.compressed = compress and (few or self._repeats(rows))
        if self.compressed:
            rows = tables.keep(encode.compress(rows, codes, F.col("w")))
        elif not compress:
            rows = tables.keep(rows)
        self.rows = rows
        seen = self.rows.agg(F.coalesce(F.sum("w"), F.lit(0)).alias("t"), F.count(F.lit(1)).alias("n")).first()
        self.tuples, self.distinct = int(seen["t"]), int(seen["n"])

    def _few(self) -> bool:
        """Whether codes have so few combinations that merging equal tuples pays for its exchange without a look."""
        space = 1.0
        for found, _ in self.survivors():
            space *= found + 1
        return self.small and space <= FEW_COMBINATIONS

    def _repeats(self, rows: DataFrame) -> bool:
        """Whether merging equal tuples pays for its exchange: half of them repeat, by a sketch of one pass."""
        row = rows.agg(F.approx_count_distinct(F.xxhash64(*[f"c{i}" for i in range(self.spec.n)])).alias("n"), F.count(F.lit(1)).alias("t")).first()
        return 2 * row["n"] <= row["t"]

    def _rank_here(self, base: DataFrame, small: int) -> bool:
        """One pass counts all dimensions; where the survivors are few (by their measured number) they are ranked on the driver."""
        n, spark = self.spec.n, base.sparkSession
        names = [f"d{i}" for i in range(n)]
        each = base
        counts = each.groupingSets([[F.col(c)] for c in names], *names).agg(F.grouping_id().alias("gid"), F.sum(self.weight).alias("cnt")).filter(F.col("cnt") >= self.spec.min_sup)
        order = [F.desc("cnt"), *[F.asc_nulls_first(c) for c in names]]
        found = counts.limit(small + 1).sortWithinPartitions(*order).collect()  # a limit has one partition
        if len(found) > small:
            self.counted = self.tables.keep(counts)  # ranked from here by range partitions
            return False
        self.counts: list[list[int]] = []
        self.dictionaries, self.known = [], []
        full = (1 << n) - 1
        for i, name in enumerate(names):
            rows = [(r["cnt"], r[name]) for r in found if r["gid"] == full ^ (1 << (n - 1 - i))]
            kind = each.schema[name].dataType.simpleString()
            self.counts.append([r[0] for r in rows])
            self.known.append(([r[1] for r in rows], kind))
            self.dictionaries.append(F.broadcast(spark.createDataFrame([(k + 1, value, cnt) for k, (cnt, value) in enumerate(rows)], f"code int, value {kind}, cnt long")))
        return True

    def heads(self, limit: int) -> list[list[int]]:
        """Counts of each dimension, most frequent first, as far as a table of the limit could have majors."""
        if self.small:
            return [c[:limit] for c in self.counts]
        return [[r["cnt"] for r in d.filter(F.col("code") <= limit).orderBy("code").select("cnt").collect()] for d in self.dictionaries]

    def survivors(self) -> list[tuple[int, int]]:
        """Values with a code and their tuples, by dimension."""
        if self.small:
            return [(len(c), sum(c)) for c in self.counts]
        found = [d.agg(F.count(F.lit(1)).alias("n"), F.sum("cnt").alias("t")).first() for d in self.dictionaries]
        return [(int(r["n"]), int(r["t"] or 0)) for r in found]

    def cards(self) -> list[int]:
        """Values of each dimension, for versions that look at low cardinalities only."""
        return [found for found, _ in self.survivors()]

    def above(self, tuples: int) -> list[int]:
        """How many values of each dimension have more tuples than that."""
        if self.small:
            return [sum(x > tuples for x in c) for c in self.counts]
        return [int(d.filter(F.col("cnt") > tuples).count()) for d in self.dictionaries]


def buckets(spark, rows: int, bucket_rows: int) -> int:
    """Buckets of at most about bucket_rows rows, and enough of them to keep all cores busy where there is work for them."""
    return max(-(-rows // bucket_rows), min(spark.sparkContext.defaultParallelism, -(-rows // 10_000)))


#: What a bucket's run of the kernel did.
REPORT = "depth int, calls long, tuples long, touches long, table_cells long, cells long"


def _numbered(batches: Iterator[pa.RecordBatch], columns: list[str], k_n: int) -> tuple[np.ndarray, list[np.ndarray], np.ndarray, list[np.ndarray]] | None:
    """Rows (f0.., p0.., w) as kernel.stream wants them: the number of each row's call, words, weights, and each call's fixed codes."""
    held = [[b.column(c).to_numpy().copy() for c in columns] for b in batches if b.num_rows]
    if not held:
        return None
    parts = []
    for i in range(len(columns)):  # one column after the other, so that no more than one is there twice
        parts.append(np.concatenate([x[i] for x in held]))
        for x in held:
            x[i] = None
    fixed, words, w = parts[:k_n], parts[k_n:-1], parts[-1]
    if k_n == 1:
        calls_, call = np.unique(fixed[0], return_inverse=True)
        return call, words, w, [calls_]
    order = np.lexsort(fixed)
    head = np.ones(len(order), bool)
    head[1:] = np.bitwise_or.reduce([x[order][1:] ^ x[order][:-1] for x in fixed]) != 0
    call = np.empty(len(order), np.int64)
    call[order] = np.cumsum(head) - 1
    return call, words, w, [x[order[head]] for x in fixed]


def _finish(calls: DataFrame, layout: kernel.Layout, min_sup: int, v: Variant, n_buckets: int, report: bool = False) -> DataFrame:
    """Cells of calls (f0.., p0.., w: sparse.pack; or sparse.PARCELS) that fit in a task, bucket by bucket; or (report) what it took to find them, a row for each level."""
    n, k_n, columns = len(layout.word), layout.words, [*sparse.names(layout), "w"]
    parcels = "bucket" in calls.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if parcels:
            held = [x.as_buffer() for b in batches for x in b.column("rows")]
            found = sparse.opened(held, layout) if held else None
            del held
        else:
            found = _numbered(batches, columns, k_n)
        if found is None:
            return
        did = kernel.Report() if report else None
        call, words, w, fixed = found
        del found
        cells = kernel.stream(call, words, w, fixed, layout, min_sup, v, did)
        del call, words, w, fixed
        if did is not None:
            for _ in cells:
                pass
            first = [1] + [0] * (len(did.calls) - 1)
            sums = [range(1, len(did.calls) + 1), did.calls, did.tuples, [did.touches * x for x in first], [did.table_cells * x for x in first], [did.emitted * x for x in first]]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(sums, [pa.int32(), *[pa.int64()] * 5])], names=["depth", "calls", "tuples", "touches", "table_cells", "cells"])
            return
        for made, counts in cells:
            for lo in range(0, len(counts), 1 << 16):
                yield pa.RecordBatch.from_arrays([pa.array(x[lo : lo + (1 << 16)]) for x in (*made, counts)], names=[*columns[:k_n], "cnt"])

    # parcels have their bucket's number, so buckets begin in that order
    spread = calls.repartitionById(max(1, n_buckets), F.col("bucket")) if parcels else calls.repartition(max(1, n_buckets), *columns[:k_n])
    if report:
        return spread.mapInArrow(run, REPORT)
    found = spread.mapInArrow(run, ", ".join(f"{c} long" for c in [*columns[:k_n], "cnt"]))
    return found.select(*[F.shiftright(f"f{layout.word[i]}", layout.shift[i]).bitwiseAND(F.lit((1 << layout.bits[i]) - 1)).cast("int").alias(f"c{i}") for i in range(n)], "cnt")


def _level(calls: DataFrame, n: int, min_sup: int, v: Variant, tables: WorkTables) -> tuple[DataFrame, DataFrame, DataFrame]:
    """One level of calls too large for a task: their dense cells, and the rows of the next level with the tuples of each call.

    Ranks and majors are found anew inside each call, by windows over the counts of its values; every
    option of the version holds here too.
    """
    calls = tables.keep(calls)
    tuples = calls.groupBy(F.col("key").alias("call")).agg(F.sum("w").alias("tuples"))
    pairs = F.explode(F.array(*[F.struct(F.lit(d).alias("dim"), F.col(f"c{d}").alias("code")) for d in range(n)])).alias("p")
    counts = calls.select(F.col("key").alias("call"), pairs, "w").filter("p.code > 0").groupBy("call", "p.dim", "p.code").agg(F.sum("w").alias("cnt"))
    cards = None
    if v.low_cardinality:
        counts = tables.keep(counts)
        cards = counts.groupBy("call", "dim").agg(F.count(F.lit(1)).alias("card"))
    counts = counts.filter(F.col("cnt") >= min_sup)
    ranked = counts.withColumn("rank", F.row_number().over(Window.partitionBy("call", "dim").orderBy(F.desc("cnt"), "code")))
    classes = tables.keep(majors.select_all(ranked, tuples, v, cards))
    by_dim = classes.groupBy(F.col("call").alias("key"), "dim").agg(F.max("major").alias("has"), F.sum(F.when(F.col("major"), 0).otherwise(F.col("cnt"))).alias("mass"))
    # one small row for each call: which dimensions have majors, and the tuples under minors of each
    held = by_dim.groupBy("key").agg(F.collect_list(F.when(F.col("has"), F.col("dim"))).alias("with_majors"), F.map_from_entries(F.collect_list(F.struct("dim", "mass"))).alias("mass"))
    rows = calls.join(held, "key", "left").withColumn("with_majors", F.coalesce("with_majors", F.array().cast("array<int>")))
    spread = F.xxhash64(*[F.col(f"c{e}") for e in range(n)])
    for d in range(n):
        # codes that are pruned, masked or fixed meet no class: they are dealt out, not gathered under one key
        rows = rows.withColumn("at", F.when(F.col(f"c{d}") > 0, F.col(f"c{d}").cast("long")).otherwise(-1 - F.pmod(spread, F.lit(1 << 20))))
        mine = classes.filter(F.col("dim") == d).select(F.col("call").alias("key"), F.col("code").cast("long").alias("at"), F.col("major").alias(f"k{d}"))
        rows = rows.join(mine, ["key", "at"], "left")
    rows = rows.drop("at")
    for d in range(n):
        code, known = F.col(f"c{d}"), F.col(f"k{d}")
        rows = rows.withColumn(f"m{d}", F.when(known, code).otherwise(F.lit(0))).withColumn(f"g{d}", F.coalesce(~known, F.lit(False)))
        rows = rows.withColumn(f"c{d}", F.when((code > 0) & known.isNull(), F.lit(0)).otherwise(code))
    rows = tables.keep(rows.drop(*[f"k{d}" for d in range(n)]))
    base = rows.groupBy("key", *[f"m{d}" for d in range(n)]).agg(F.sum("w").alias("n"))
    cells = dense.collapse_relational(base, ["key"], n, min_sup)
    cells = cells.select(*[F.when(F.col(f"m{d}") > 0, F.col(f"m{d}")).otherwise(F.element_at("key", d + 1)).alias(f"c{d}") for d in range(n)], F.col("n").alias("cnt"))
    plain = v.reorder == "none"
    has = [F.array_contains("with_majors", d) for d in range(n)]
    # e before d: without majors first, then (if wanted) by the tuples under minors, then by number
    mass = [F.coalesce(F.element_at("mass", F.lit(d)), F.lit(0).cast("long")) for d in range(n)]

    def ahead(e: int, d: int) -> Column:
        if plain:
            return F.lit(e < d)
        tie = (mass[e] > mass[d]) | ((mass[e] == mass[d]) & F.lit(e < d)) if v.reorder == "minor_mass" else F.lit(e < d)
        return (~has[e] & has[d]) | ((has[e] == has[d]) & tie)

    before = [[ahead(e, d) for d in range(n)] for e in range(n)]
    below = tables.keep(sparse.expand(rows, n, before))
    sizes = below.groupBy("key").agg(F.sum("w").alias("tuples"))
    return tables.keep(cells), below, sizes


class _Call(Coded):
    """A call too large for a task as a relation in codes: the tuples that hold a minor value, coded by their ranks among themselves."""

    def __init__(self, parent: Coded, d: int, code: int, found: list[dict[int, int]], tuples: int, distinct: int):
        """found: tuples of each dimension's codes in the call, without those that are masked there."""
        m = parent.spec.min_sup
        self.spec, self.tables, self.small, self.tuples, self.distinct = parent.spec, parent.tables, True, tuples, distinct
        self.fixed, self._cards = (d, code), [len(f) for f in found]
        #: the parent's codes by ours, from 1
        self.back = [sorted((c for c, cnt in f.items() if cnt >= m), key=lambda c, f=f: (-f[c], c)) for f in found]
        self.counts = [[f[c] for c in b] for f, b in zip(found, self.back)]
        codes = []
        for e, b in enumerate(self.back):
            mine = [0] * (max(b, default=0) + 1)
            for k, c in enumerate(b):
                mine[c] = k + 1
            codes.append(F.coalesce(F.get(encode._numbers(mine, "int"), F.col(f"c{e}")), F.lit(0)) if b else F.lit(0))
        self.rows = parent.rows.filter(F.col(f"c{d}") == code).select(*[c.alias(f"c{e}") for e, c in enumerate(codes)], "w")

    def cards(self) -> list[int]:
        return self._cards

    def in_parent(self, cells: DataFrame) -> DataFrame:
        """Cells of the call in the parent's codes."""
        out = [F.lit(self.fixed[1]) if e == self.fixed[0] else F.get(encode._numbers([0, *b], "int"), F.col(f"c{e}")) for e, b in enumerate(self.back)]
        return cells.select(*[c.alias(f"c{e}") for e, c in enumerate(out)], "cnt")


def _split(coded: Coded, calls: list[tuple[int, int]], mc: list[int], order: list[int], masking: bool) -> list[_Call]:
    """The calls given (dimension, code), after one pass that counts the codes of each dimension in all of them."""
    n = coded.spec.n
    place = {d: k for k, d in enumerate(order)}
    kept = [[None if e != d and not (masking and place[e] < place[d]) else 0 if e == d else mc[e] for e in range(n)] for d, _ in calls]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[tuple[int, int], np.ndarray] = {}
        for b in batches:
            codes, w = [b.column(e).to_numpy() for e in range(n)], b.column(n).to_numpy()
            for k, (d, code) in enumerate(calls):
                at = np.flatnonzero(codes[d] == code)
                if not len(at):
                    continue
                ws = w[at]
                found = [np.bincount(codes[e][at], weights=ws).astype(np.int64) for e in range(n)]
                for e, cnt in [*enumerate(found), (n, np.array([ws.sum(), len(at)], np.int64))]:
                    known = total.get((k, e))
                    if known is not None:
                        cnt, known = (cnt, known) if len(cnt) >= len(known) else (known, cnt)
                        cnt[: len(known)] += known
                    total[k, e] = cnt
        for (k, e), cnt in total.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(cnt), k, np.int32)), pa.array(np.full(len(cnt), e, np.int32)), pa.array(np.arange(len(cnt), dtype=np.int32)), pa.array(cnt)], names=["k", "dim", "code", "cnt"])

    rows = coded.rows.select(*[f"c{e}" for e in range(n)], "w").mapInArrow(run, "k int, dim int, code int, cnt long")
    found = [[{} for _ in range(n + 1)] for _ in calls]
    for r in rows.groupBy("k", "dim", "code").agg(F.sum("cnt").alias("cnt")).filter("cnt > 0").collect():
        e, code = r["dim"], r["code"]
        if e == n or (code > 0 and (kept[r["k"]][e] is None or code <= kept[r["k"]][e])):
            found[r["k"]][e][code] = r["cnt"]
    return [_Call(coded, d, code, f[:n], f[n].get(0, 0), f[n].get(1, 0)) for (d, code), f in zip(calls, found)]


def iceberg_codes(coded: Coded, v: Variant, tables: WorkTables, local_rows: int = LOCAL_ROWS, bucket_rows: int = BUCKET_ROWS, mc: list[int] | None = None, parts: str = "all", carry: str = "rows", masking: bool = True, left: list[int] | None = None) -> DataFrame:
    """c0, c1, ..., cnt. left: large calls that may still be cubes of their own. parts: all, dense or sparse. carry, masking: see sparse.expand_root; without masks a cell is found once for each minor it has, and equal cells are merged in the end."""
    spec, n = coded.spec, coded.spec.n
    limit = v.limit(coded.tuples)
    heads = coded.heads(limit)
    if mc is None:
        mc = majors.select(heads, coded.tuples, v, coded.cards() if v.low_cardinality else None)
    left = [MOST_SPLIT] if left is None else left
    out: list[DataFrame] = []
    if parts != "sparse":
        out.append(dense.collapse(dense.base_cells(coded.rows, mc), mc, spec.min_sup))
    if parts != "dense":
        survivors = coded.survivors()
        mass = [t - sum(h[:m]) for (_, t), h, m in zip(survivors, heads, mc)]
        if any(found > m for (found, _), m in zip(survivors, mc)):
            order = sparse.root_order(mc, v.reorder, mass)
            layout = kernel.Layout.of([found for found, _ in survivors])
            # codes are ranks: minors with more than local_rows tuples are those up to a rank
            big = coded.above(local_rows)
            some_big = any(b > m for b, m in zip(big, mc))
            calls = [(d, code) for d in order for code in range(mc[d] + 1, big[d] + 1)] if coded.small else []
            if 0 < len(calls) <= left[0]:
                left[0] -= len(calls)
                some_big = False
                for call in _split(coded, calls, mc, order, masking):
                    out.append(call.in_parent(iceberg_codes(call, v, tables, local_rows, bucket_rows, None, "all", carry, masking, left)))
            one = [F.when(F.col("dim") == i, F.col("code")).otherwise(F.lit(0)) for i in range(n)]
            is_big = F.lit(False)
            for i in range(n):
                if big[i] > mc[i]:
                    is_big = is_big | ((F.col("dim") == i) & (F.col("code") <= big[i]))
            n_buckets = max(1, buckets(coded.rows.sparkSession, sum(min(m, coded.distinct) for m in mass), bucket_rows))
            if carry == "ids":
                numbered = tables.keep(coded.rows.withColumn("id", F.monotonically_increasing_id()))
                children = sparse.fetch(sparse.expand_ids(numbered, mc), numbered, mc, order)
                small = sparse.pack(children.filter(~is_big), one, layout)
            else:
                children = sparse.expand_root(coded.rows, mc, order, masking) if some_big else None
                small = sparse.expand_packed(coded.rows, mc, order, layout, masking, big, n_buckets, coded.counts if coded.small else None)
            out.append(_finish(small, layout, spec.min_sup, v, n_buckets))
            level = children.filter(is_big).select(F.array(*one).alias("key"), *[f"c{i}" for i in range(n)], "w") if some_big else None
            while level is not None and not level.isEmpty():
                cells, below, sizes = _level(level, n, spec.min_sup, v, tables)
                out.append(cells)
                large = tables.keep(sizes.filter(F.col("tuples") > local_rows).select("key"))
                rest = below.join(large, "key", "left_anti")
                total = rest.agg(F.count(F.lit(1)).alias("n")).first()["n"]
                if total:
                    fixed = [F.element_at("key", i + 1) for i in range(n)]
                    out.append(_finish(sparse.pack(rest, fixed, layout), layout, spec.min_sup, v, buckets(coded.rows.sparkSession, total, bucket_rows)))
                level = below.join(large, "key", "left_semi")
    cells = out[0]
    for more in out[1:]:
        cells = cells.unionByName(more)
    return cells if masking else cells.distinct()


def work_report(df: DataFrame, spec: CubeSpec, version: str | Variant = "v1.3", bucket_rows: int = BUCKET_ROWS, coded: Coded | None = None) -> DataFrame:
    """What a cube takes, by depth of the recursion (0: the root): calls, their tuples, values looked at, table cells allocated, cells emitted.

    Calls are finished in tasks, whatever their size; sums over a bucket's levels are on its first.
    coded: df in codes, where several versions share them.
    """
    v = variant(version)
    coded = coded or Coded(df, spec, WorkTables(df.sparkSession))
    n = spec.n
    heads, survivors = coded.heads(v.limit(coded.tuples)), coded.survivors()
    mc = majors.select(heads, coded.tuples, v, [found for found, _ in survivors] if v.low_cardinality else None)
    mass = [t - sum(h[:m]) for (_, t), h, m in zip(survivors, heads, mc)]
    touched = sum(((F.col(f"c{i}") > 0).cast("long") for i in range(n)), F.lit(0).cast("long"))
    dense_cells = dense.collapse(dense.base_cells(coded.rows, mc), mc, spec.min_sup).agg(F.count(F.lit(1)).alias("cells"))
    root = coded.rows.agg(F.lit(0).alias("depth"), F.lit(1).cast("long").alias("calls"), F.sum("w").alias("tuples"), F.sum(touched).alias("touches"), F.lit(majors.table_size(mc)).cast("long").alias("table_cells")).crossJoin(dense_cells)  # one row each
    layout = kernel.Layout.of([found for found, _ in survivors])
    n_buckets = max(1, buckets(df.sparkSession, sum(min(m, coded.distinct) for m in mass), bucket_rows))
    calls = sparse.expand_packed(coded.rows, mc, sparse.root_order(mc, v.reorder, mass), layout, n_buckets=n_buckets, counts=coded.counts if coded.small else None)
    below = _finish(calls, layout, spec.min_sup, v, n_buckets, report=True)
    sums = [F.sum(c).alias(c) for c in ("calls", "tuples", "touches", "table_cells", "cells")]
    return root.unionByName(below).groupBy("depth").agg(*sums)


def explain(df: DataFrame, spec: CubeSpec, version: str | Variant = "v1.3", local_rows: int = LOCAL_ROWS) -> dict:
    """What a cube will do: counts, majors of each dimension, table size, work of the dense pass by the estimate and as counted, work left, rows handed to the next level, calls too large for a task, and Spark's plan."""
    v, tables = variant(version), WorkTables(df.sparkSession)
    coded = Coded(df, spec, tables)
    heads, survivors = coded.heads(v.limit(coded.tuples)), coded.survivors()
    mc = majors.select(heads, coded.tuples, v, [found for found, _ in survivors] if v.low_cardinality else None)
    sums = [sum(h[:m]) for h, m in zip(heads, mc)]
    large = sum(max(0, above - m) for above, m in zip(coded.above(local_rows), mc))
    plan = iceberg_codes(coded, v, tables, local_rows)._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    return {
        "version": v.name,
        "tuples": coded.tuples,
        "rows": coded.distinct,
        "compressed": coded.compressed,
        "values": {d: found for d, (found, _) in zip(spec.dims, survivors)},
        "majors": dict(zip(spec.dims, mc)),
        "table_size": majors.table_size(mc),
        "work_done": costs.work_done(coded.tuples, sums),
        "work_counted": costs.actual_dense_work(coded.rows, mc),
        "residual": costs.residual_work(coded.tuples, sums),
        "next_level_tuples": sum(t for _, t in survivors) - sum(sums),
        "large_calls": large,
        "path": "tasks" if not large else "levels",
        "plan": plan,
    }


def iceberg_cube(df: DataFrame, spec: CubeSpec, version: str | Variant = "v1.3", table_limit: int | None = None, local_rows: int = LOCAL_ROWS, bucket_rows: int = BUCKET_ROWS, compress: bool = True, majors_of_root: list[int] | None = None, parts: str = "all", carry: str = "rows", masking: bool = True, weight: str | None = None) -> DataFrame:
    """The cells of spec with at least min_sup tuples: dims, gid, cnt.

    weight: a column of whole numbers, none negative; cnt is then its sum and min_sup the least sum. As
    no cell has a larger sum than the cells it lies in, all pruning holds.

    Edges: an empty relation and a min_sup above the number of tuples have no cells; null is a value;
    NaN equals NaN and -0.0 equals 0.0; equal tuples count each.
    """
    v = variant(version)
    if table_limit is not None:
        v = v.with_limit(table_limit)
    tables = WorkTables(df.sparkSession)
    if weight is not None and df.filter(F.col(f"`{weight}`").cast("long") < 0).limit(1).count():
        raise ValueError(f"{weight} has negative values: sums of a part may exceed the whole's")
    coded = Coded(df, spec, tables, compress, weight=weight)
    empty = coded.tuples < spec.min_sup
    cells = iceberg_codes(coded, v, tables, local_rows, bucket_rows, majors_of_root, parts, carry, masking)
    decoded = encode.decode(cells, spec.dims, coded.dictionaries, coded.known)
    return decoded.limit(0) if empty else decoded
