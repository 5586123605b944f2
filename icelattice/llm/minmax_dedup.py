"""Near-duplicate documents by min-max hashing (operator 5).

A document is the set of its distinct k-word shingles. Each of half as many hash functions as the
signature has entries is evaluated once, and both its minimum and its maximum over the set are
kept; both are unbiased, and together they vary less than two minima. Bands of the signature
find candidates; full sets confirm them.

How it scales.

* Documents with equal sets are one class, found by a 128-bit digest of the set; only the member
  with the smallest doc_id goes on, so groups of exact copies cost one row each.
* A band value that several classes share is never expanded into pairs. Each member is compared
  with the class of smallest doc_id (the centre) only. When these links have been followed to
  components, members outside the component that holds most of a band value are compared with a
  few members of that component, drawn at random. In the end every member still outside is compared
  with all members at the same component, in blocks: a task holds a block of outside members and a
  part of all members as sets, takes all overlaps from one inverted index, and gives back links only.
  No pair of documents is a row before it links, and no link between components is lost.
* Counts per band value are combined before the exchange. The joins that bring texts to candidates
  are plain joins, which adaptive execution splits where one centre has many members.
* Components come from min-hooking and pointer jumping over tables in the shared folder. Nothing
  but row counts reaches the driver.

Signatures of 96 values in 24 bands of 4 miss a pair of similarity 0.8 with probability 3e-6.

Edges: null and empty texts have no shingles and link with nothing, not even each other; a text
of fewer than k words is one shingle; rows with a null doc_id are left out; rows that repeat a
doc_id are judged by one of them (the text that sorts first); other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LOWER, U64, freed, mix, plain, remove_path, release, shingle_hashes, slices, span_hashes, text_buffer, trimmed, word_spans, work_path


@dataclass(frozen=True)
class MinMax:
    """k: words of a shingle; at_least: percent of similarity from which documents are linked."""

    k: int = 5
    at_least: int = 80
    bands: int = 24
    rows: int = 4
    seed: int = 20240229
    turns: int = 1
    draws: int = 2
    block: int = 512
    slice_bytes: int = 1 << 19


def shingles(column: pa.Array | pa.ChunkedArray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text, sorted, text after text, and n + 1 offsets."""
    data, offsets = text_buffer(column)
    low = LOWER[data]
    starts, ends, owner = word_spans(low, offsets)
    h, of = shingle_hashes(span_hashes(low, starts, ends), owner, len(offsets) - 1, k)
    cuts = np.searchsorted(of, np.arange(len(offsets)))
    parts = [np.unique(h[a:b]) for a, b in zip(cuts[:-1], cuts[1:])]
    sizes = np.concatenate([[0], np.cumsum([len(x) for x in parts])]).astype(np.int64)
    return (np.concatenate(parts) if parts else np.zeros(0, np.uint64)), sizes


def signatures(h: np.ndarray, offsets: np.ndarray, p: MinMax) -> np.ndarray:
    """Minimum and maximum of each set under bands * rows / 2 hash functions; one row for each set that isn't empty."""
    n = p.bands * p.rows // 2
    salt = mix(np.arange(p.seed, p.seed + 2 * n, dtype=np.uint64))
    out = np.empty((len(offsets) - 1, 2 * n), np.uint32)
    base = h ^ (h >> U64(32))
    for j in range(n):
        v = (((base ^ salt[2 * j]) * (salt[2 * j + 1] | U64(1))) >> U64(32)).astype(np.uint32)
        out[:, 2 * j] = np.minimum.reduceat(v, offsets[:-1])
        out[:, 2 * j + 1] = np.maximum.reduceat(v, offsets[:-1])
    return out


def _band_values(sig: np.ndarray, p: MinMax) -> np.ndarray:
    """One 64-bit value for each band; the band's number is part of it. Columns are dealt so that a band has minima and maxima of different functions."""
    n = p.bands * p.rows
    order = np.concatenate([np.arange(0, n, 2), np.arange(1, n, 2)]).reshape(p.rows, p.bands).T
    out = np.empty((len(sig), p.bands), np.uint64)
    for b in range(p.bands):
        h = np.full(len(sig), (b + 1) * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF, np.uint64)
        for c in order[b]:
            h = mix(h ^ sig[:, c].astype(np.uint64))
        out[:, b] = h
    return out.view(np.int64)


_SKETCH = "doc_id long, n_shingles long, set_id binary, bands array<long>"


def _sketcher(p: MinMax):
    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", p.slice_bytes):
                h, offsets = shingles(part.column("text"), p.k)
                sizes = np.diff(offsets)
                has = np.flatnonzero(sizes > 0)
                starts = np.concatenate([offsets[:-1][has], offsets[-1:]])
                bands: list = [None] * len(sizes)
                digest: list = [None] * len(sizes)
                if len(has):
                    values = _band_values(signatures(h, starts, p), p)
                    for i, row in zip(has.tolist(), values.tolist()):
                        bands[i] = row
                        digest[i] = hashlib.blake2b(h[offsets[i] : offsets[i + 1]].tobytes(), digest_size=16).digest()
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(digest, pa.binary()), pa.array(bands, pa.list_(pa.int64()))], names=["doc_id", "n_shingles", "set_id", "bands"])
            release()

    return sketch


def _confirmer(p: MinMax):
    """Keep the pairs whose full sets reach the similarity."""

    def confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "left_text", p.slice_bytes):
                a, at = shingles(part.column("left_text"), p.k)
                b, bt = shingles(part.column("right_text"), p.k)
                keep = []
                for i in range(len(part)):
                    x, y = a[at[i] : at[i + 1]], b[bt[i] : bt[i + 1]]
                    both = len(np.intersect1d(x, y, assume_unique=True))
                    keep.append(100 * both >= p.at_least * (len(x) + len(y) - both))
                yield part.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))
            release()

    return confirm


def _set_maker(p: MinMax):
    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", p.slice_bytes):
                h, at = shingles(part.column("text"), p.k)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([h[a:b].tobytes() for a, b in zip(at[:-1], at[1:])], pa.binary())], names=["doc", "set"])

    return make


def _linked(table: pa.Table, p: MinMax) -> pa.Table:
    """Links of a block of outside members (asks) with a part of all members at their place: one for each outside member and component.

    Overlaps of all sets come from one inverted index of the block: no pair is made before it links.
    """
    asks = np.array(table.column("asks").to_pylist(), bool)
    docs, comps = table.column("doc").to_numpy(), table.column("component").to_numpy()
    sets = [np.frombuffer(x, np.uint64) for x in table.column("set").to_pylist()]
    mine, others = np.flatnonzero(asks), np.flatnonzero(~asks)
    rows: list[tuple[int, int]] = []
    if len(mine) and len(others):
        posted = np.concatenate([sets[i] for i in mine])
        owner = np.repeat(np.arange(len(mine)), [len(sets[i]) for i in mine])
        order = np.argsort(posted, kind="stable")
        posted, owner = posted[order], owner[order]
        sizes = np.array([len(sets[i]) for i in mine])
        for j in others.tolist():
            lo, hi = np.searchsorted(posted, sets[j], "left"), np.searchsorted(posted, sets[j], "right")
            times = hi - lo
            at = np.arange(int(times.sum())) + np.repeat(lo - (np.cumsum(times) - times), times)
            both = np.bincount(owner[at], minlength=len(mine))
            hit = np.flatnonzero((100 * both >= p.at_least * (sizes + len(sets[j]) - both)) & (comps[mine] != comps[j]))
            rows += [(int(docs[mine[i]]), int(docs[j]), int(comps[j])) for i in hit.tolist()]
    first = {(a, c): b for a, b, c in reversed(rows)}
    return pa.table({"a": pa.array([min(a, b) for (a, _), b in first.items()], pa.int64()), "b": pa.array([max(a, b) for (a, _), b in first.items()], pa.int64())})


def _met(outside: DataFrame, everyone: DataFrame, texts: DataFrame, p: MinMax, keep) -> DataFrame:
    """Links between the members outside a component and all members at the same place, in blocks of bounded size."""
    counts = keep(everyone.groupBy("at").agg(F.count(F.lit(1)).alias("n")).join(outside.groupBy("at").agg(F.count(F.lit(1)).alias("n_out")), "at"))
    grid = counts.select("at", F.ceil(F.col("n_out") / p.block).alias("blocks"), F.ceil(F.col("n") / (4 * p.block)).alias("parts"))
    of = F.pmod(F.xxhash64("doc"), F.lit(1 << 40))
    asks = outside.join(grid, "at").select("at", "doc", "component", F.lit(True).alias("asks"), (of % F.col("blocks")).alias("block"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"))
    answers = everyone.join(grid, "at").select("at", "doc", "component", F.lit(False).alias("asks"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("block"), (of % F.col("parts")).alias("part"))
    used = everyone.select(F.col("doc").alias("doc_id")).distinct()
    sets = keep(texts.join(used, "doc_id", "left_semi").mapInArrow(trimmed(_set_maker(p)), "doc long, set binary"))
    rows = asks.unionByName(answers).join(sets, "doc")
    return rows.groupBy("at", "block", "part").applyInArrow(lambda t: freed(_linked(t, p)), "a long, b long")


class _Tables:
    """Work tables in the shared folder."""

    def __init__(self, spark: SparkSession):
        self.spark, self.root, self.n = spark, work_path(spark, "tables"), 0

    def keep(self, df: DataFrame) -> DataFrame:
        self.n += 1
        path = f"{self.root}/{self.n}"
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def last(self, df: DataFrame) -> DataFrame:
        """Keep a result; all tables before it go, as nothing reads them any more."""
        before = self.n
        out = self.keep(df)
        for k in range(1, before + 1):
            remove_path(self.spark, f"{self.root}/{k}")
        return out


def components(edges: DataFrame, keep) -> DataFrame:
    """(node, component) for every node of the edges (a, b); a component is its smallest node.

    Each round hooks nodes to their smallest neighbour, jumps pointers until they are flat, and
    contracts the edges; it ends when no edge is left.
    """
    edges = keep(edges.filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    nodes = keep(edges.select(F.col("a").alias("node")).union(edges.select("b")).distinct().withColumn("component", F.col("node")))
    while not edges.isEmpty():
        both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        hook = keep(both.groupBy("a").agg(F.min("b").alias("b")).select("a", F.least("a", "b").alias("up")))
        while True:
            over = hook.select(F.col("a").alias("_a"), F.col("up").alias("_up"))
            hook = keep(hook.join(over, hook["up"] == over["_a"]).select("a", F.col("_up").alias("up"), (F.col("_up") != F.col("up")).alias("moved")))
            if hook.filter("moved").isEmpty():
                break
            hook = hook.drop("moved")
        hook = hook.select("a", "up")
        nodes = keep(nodes.join(hook, nodes["component"] == hook["a"], "left").select("node", F.coalesce("up", "component").alias("component")))
        ha, hb = hook.select("a", F.col("up").alias("x")), hook.select(F.col("a").alias("b"), F.col("up").alias("y"))
        edges = keep(edges.join(ha, "a").join(hb, "b").filter("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct())
    return nodes


def near_duplicates(docs: DataFrame, params: MinMax = MinMax()) -> DataFrame:
    """doc_id, n_shingles, component_id (the smallest doc_id reachable over links) and kept of each document."""
    p, spark = params, docs.sparkSession
    docs = plain(docs, doc_id="long", text="string").filter(F.col("doc_id").isNotNull())
    tables = _Tables(spark)
    keep = tables.keep
    sketches = keep(docs.mapInArrow(trimmed(_sketcher(p)), _SKETCH))
    repeated = sketches.groupBy("doc_id").count().filter("count > 1")
    if not repeated.isEmpty():
        docs = keep(docs.groupBy("doc_id").agg(F.min(F.coalesce("text", F.lit(""))).alias("text")))
        sketches = keep(docs.mapInArrow(trimmed(_sketcher(p)), _SKETCH))
    classes = keep(sketches.filter("set_id is not null").groupBy("set_id").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies"), F.min("n_shingles").alias("size")))
    reps = sketches.join(classes.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi")
    banded = reps.select(F.explode("bands").alias("band"), F.col("doc_id").alias("doc"), F.col("n_shingles").alias("size"))
    centres = banded.groupBy("band").agg(F.min("doc").alias("centre"), F.min_by("size", "doc").alias("centre_size"), F.count(F.lit(1)).alias("n")).filter("n > 1")
    shared = keep(banded.join(centres, "band").select("band", "doc", "size", "centre", "centre_size"))
    fits = f"100L * least(size, centre_size) >= {p.at_least}L * greatest(size, centre_size)"
    tried = keep(shared.filter("doc <> centre").filter(fits).select(F.col("centre").alias("a"), F.col("doc").alias("b")).distinct())
    members = keep(shared.select("band", "doc", "size"))
    wanted = keep(members.select(F.col("doc").alias("doc_id")).distinct())
    texts = keep(docs.join(wanted, "doc_id", "left_semi"))
    def confirmed(pairs: DataFrame) -> DataFrame:
        left = texts.select(F.col("doc_id").alias("a"), F.col("text").alias("left_text"))
        right = texts.select(F.col("doc_id").alias("b"), F.col("text").alias("right_text"))
        return keep(pairs.join(left, "a").join(right, "b").mapInArrow(trimmed(_confirmer(p)), "a long, b long"))

    links = confirmed(tried)
    reached = components(links, keep)

    def open_bands() -> DataFrame:
        """Members of the band values that still have several components, with the component that holds most of them."""
        placed = members.join(reached.select(F.col("node").alias("doc"), "component"), "doc", "left").withColumn("component", F.coalesce("component", "doc"))
        placed = keep(placed)
        parts = placed.groupBy("band", "component").agg(F.count(F.lit(1)).alias("n"))
        split = parts.groupBy("band").agg(F.max_by("component", F.struct("n", "component")).alias("most"), F.count(F.lit(1)).alias("parts")).filter("parts > 1").select("band", "most")
        return keep(placed.join(split, "band"))

    def untried(met: DataFrame) -> DataFrame:
        fitting = met.filter("a <> b").filter(f"100L * least(a_size, b_size) >= {p.at_least}L * greatest(a_size, b_size)")
        return keep(fitting.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct().join(tried, ["a", "b"], "left_anti"))

    def follow(pairs: DataFrame) -> bool:
        """Confirm more candidates; whether any linked."""
        nonlocal links, reached, tried
        if pairs.isEmpty():
            return False
        found = confirmed(pairs)
        tried = tried.union(pairs)
        if found.isEmpty():
            return False
        links = keep(links.union(found))
        reached = components(links, keep)
        return True

    for turn in range(p.turns):
        # those outside meet a few members of the largest component, others in each turn and band
        open_ = open_bands()
        inside = open_.filter("component = most")
        drawn = [F.min_by(F.struct("doc", "size"), F.xxhash64("doc", "band", F.lit(turn * p.draws + k))).alias(f"c{k}") for k in range(p.draws)]
        centres = inside.groupBy("band").agg(F.array(*[c for c in drawn]).alias("centres"))
        outside = open_.filter("component <> most").select("band", F.col("doc").alias("a"), F.col("size").alias("a_size"))
        met = outside.join(centres, "band").select("a", "a_size", F.explode("centres").alias("c")).select("a", "a_size", F.col("c.doc").alias("b"), F.col("c.size").alias("b_size"))
        if not follow(untried(met)):
            break
    open_ = open_bands()
    outside = keep(open_.filter("component <> most").groupBy(F.col("most").alias("at"), "doc", "component").agg(F.min("size").alias("size")))
    if not outside.isEmpty():
        inside = open_.filter("component = most").groupBy(F.col("most").alias("at"), "doc", "component").agg(F.min("size").alias("size"))
        found = keep(_met(outside, keep(inside.unionByName(outside)), texts, p, keep))
        if not found.isEmpty():
            reached = components(links.union(found), keep)
    grouped = classes.join(reached.select(F.col("node").alias("rep"), "component"), "rep", "left").select("set_id", F.coalesce("component", "rep").alias("component"))
    # stored, so that texts, sketches and pairs do not lie in the shared folder while later steps run
    return tables.last(sketches.join(grouped, "set_id", "left").select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"), (F.coalesce("component", "doc_id") == F.col("doc_id")).alias("kept")))


def without_near_duplicates(docs: DataFrame, params: MinMax = MinMax()) -> DataFrame:
    """One document of each group, all columns as they were; documents with a null doc_id stay."""
    gone = near_duplicates(docs, params).filter(~F.col("kept")).select(F.col("doc_id").alias("_id")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["_id"], "left_anti")
