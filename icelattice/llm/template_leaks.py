"""Benchmark passages in documents by template canonicalisation (operator 6).

Texts become sequences of tokens in which numbers, units after numbers and names (capitalised words
inside a sentence) are typed placeholders; other words are compared in lower case. Windows of five
tokens are hashed and joined by hash with the windows of the benchmark's items, so that a question
with other numbers or names still meets its item. A document then holds an item when windows that
match cover at least 80 percent of the item's tokens, counting only windows whose slots agree: one
value of the item stands for one value in the document throughout.

How it scales. Windows of documents are rows (hash, place, hashes of the slots' values) and meet the
windows of the benchmark by a hash join; Spark broadcasts the benchmark's side where its measured size
is within the session's threshold, and exchanges both sides otherwise. Before the join, windows whose
hash is in no window of the benchmark are left out by a bitmap of the benchmark's hashes, which is made
only where the benchmark has at most `bitmap_windows` windows (it is then at most 16 MB); without it the
join does the same. What matched is dealt by document and item into parts of about `part_hits` matches,
in which slots are checked. Documents are read once (a second time where they are filtered), whatever
the size of the benchmark, and their texts are not moved.

Edges: null and empty texts hold nothing; items of fewer than five tokens are one window of their
own length; windows of placeholders alone, and of one word alone, are not used, so an item made of
them only is never found; repeated items are each reported; rows with a null doc_id are searched
like others in a filter and left out of reports; rows that repeat are each reported; an empty table, or
an empty benchmark, gives no reports and filters nothing; other columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, U64, _STEPS, freed, mix, plain, slices, span_hashes, staged, text_buffer, trimmed

# Words taken as units where they follow a number.
UNITS = tuple("mm cm m km in ft yd mi mile miles meter meters metre metres inch inches foot feet mg g kg lb lbs oz gram grams kilogram kilograms pound pounds ton tons tonne tonnes ml l liter liters litre litres gallon gallons s sec second seconds min minute minutes h hr hour hours day days week weeks month months year years percent cent cents dollar dollars euro euros usd eur gbp k c f degree degrees hz khz mhz ghz w kw kwh v a mph kmh kph".split())

WORD, NUMBER, UNIT, NAME = 0, 1, 2, 3
_PLACE = mix(np.array([11, 22, 33, 44], np.uint64))


@dataclass(frozen=True)
class Leaks:
    window: int = 5
    at_least: float = 0.8
    bitmap_windows: int = 4_000_000
    part_hits: int = 500_000
    slice_bytes: int = 1 << 20


@dataclass
class Tokens:
    """Tokens of some texts in a row: spans in data, kind, hash as compared, and text number."""

    data: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    kind: np.ndarray
    value: np.ndarray
    owner: np.ndarray
    own: np.ndarray  # hash of the token as it stands, in lower case


_DIGIT = np.zeros(256, bool)
_DIGIT[48:58] = True
_LETTER = np.zeros(256, bool)
_LETTER[65:91] = _LETTER[97:123] = _LETTER[128:] = True
_STOP = np.zeros(256, bool)
_STOP[[ord(c) for c in ".!?:;\"\n(|"]] = True
_GAP = np.zeros(256, bool)
_GAP[[32, 9, 13, 39]] = True


def _unit_hashes() -> np.ndarray:
    data = np.frombuffer(" ".join(UNITS).encode(), np.uint8)
    ends = np.cumsum([len(u) + 1 for u in UNITS]) - 1
    return np.sort(span_hashes(data, ends - [len(u) for u in UNITS], ends))


_UNIT_HASHES = _unit_hashes()


def tokens(column: pa.Array | pa.ChunkedArray) -> Tokens:
    raw, offsets = text_buffer(column)
    n = len(raw)
    none = np.zeros(0, np.int64)
    if n == 0:
        return Tokens(raw, none, none, none, np.zeros(0, np.uint64), none, np.zeros(0, np.uint64))
    data = LOWER[raw]
    capital = (raw >= 65) & (raw < 91)
    second = np.flatnonzero((raw[1:] >= 0x80) & (raw[1:] <= 0x9E) & (raw[1:] != 0x97) & (raw[:-1] == 0xC3)) + 1
    data[second] += 0x20  # capitals of Latin-1
    capital[second - 1] = True
    digit, letter = _DIGIT[raw], _LETTER[raw]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    joint = np.zeros(n, bool)  # a point or comma between digits belongs to the number
    joint[1:-1] = ((raw[1:-1] == 46) | (raw[1:-1] == 44)) & digit[:-2] & digit[2:] & ~edge[1:-2] & ~edge[2:-1]
    kind = np.where(digit | joint, 2, np.where(letter, 1, 0))
    change = np.ones(n + 1, bool)
    change[1:-1] = (kind[1:] != kind[:-1]) | edge[1:-1]
    cuts = np.flatnonzero(change)
    starts, ends = cuts[:-1], cuts[1:]
    live = kind[starts] > 0
    starts, ends = starts[live], ends[live]
    if not len(starts):
        return Tokens(raw, none, none, none, np.zeros(0, np.uint64), none, np.zeros(0, np.uint64))
    owner = np.searchsorted(offsets, starts, "right") - 1
    value = span_hashes(data, starts, ends)
    number = kind[starts] == 2
    unit = np.zeros(len(starts), bool)
    at = np.minimum(np.searchsorted(_UNIT_HASHES, value), len(_UNIT_HASHES) - 1)
    unit[1:] = number[:-1] & (owner[1:] == owner[:-1]) & (_UNIT_HASHES[at] == value)[1:]
    # names: capitalised, and what comes before in the sentence is a word
    gap = _GAP[raw] & ~edge[:-1]
    solid = np.where(gap, -1, np.arange(n))
    before = np.maximum.accumulate(solid)
    name = ~number & capital[starts]
    inside = starts > offsets[owner]
    prior = np.where(inside, before[np.maximum(starts - 1, 0)], -1)
    name &= inside & (prior >= offsets[owner]) & ~_STOP[raw[np.maximum(prior, 0)]]
    sort = np.where(number, NUMBER, np.where(unit, UNIT, np.where(name, NAME, WORD)))
    return Tokens(raw, starts, ends, sort, np.where(sort == WORD, value, _PLACE[sort]), owner, value)


def windows(t: Tokens, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of the window from each token on, and whether it is used."""
    n = len(t.starts) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, bool)
    h = np.full(n, U64(size))
    words = np.zeros(n, np.int64)
    for j in range(size):
        h += mix(t.value[j : j + n] * _STEPS[j % 8] + U64(j))
        words += t.kind[j : j + n] == WORD
    return mix(h), (t.owner[:n] == t.owner[size - 1 :]) & (words >= min(2, size))


@dataclass
class Items:
    """Some items in memory: their tokens, and their windows sorted by hash with their first tokens."""

    ids: list[int]
    tokens: Tokens
    first: np.ndarray  # first token of each item
    count: np.ndarray
    sizes: dict[int, tuple[np.ndarray, np.ndarray]]


def index_items(ids: list[int], texts: list[str | None], p: Leaks) -> Items:
    t = tokens(pa.array(texts, pa.string()))
    count = np.bincount(t.owner, minlength=len(ids)) if len(t.owner) else np.zeros(len(ids), np.int64)
    sizes = {}
    for size in sorted({min(p.window, int(c)) for c in count if c}):
        h, used = windows(t, size)
        at = np.flatnonzero(used & (np.minimum(count[t.owner[: len(h)]], p.window) == size))
        order = np.argsort(h[at], kind="stable")
        if len(at):
            sizes[size] = (h[at][order], at[order])
    return Items(ids, t, np.cumsum(count) - count, count, sizes)


def _hits(t: Tokens, items: Items) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Matching windows: token of the text, token of the item, length."""
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for size, (known, first) in items.sizes.items():
        h, used = windows(t, size)
        if not len(h):
            continue
        small = np.zeros(1 << 16, bool)
        small[(known >> U64(48)).astype(np.int64)] = True
        near = np.flatnonzero(used & small[(h >> U64(48)).astype(np.int64)])
        lo, hi = np.searchsorted(known, h[near], "left"), np.searchsorted(known, h[near], "right")
        times = hi - lo
        step = np.arange(int(times.sum())) - np.repeat(np.cumsum(times) - times, times)
        out.append((np.repeat(near, times), first[np.repeat(lo, times) + step], np.full(len(step), size)))
    none = np.zeros(0, np.int64)
    return tuple(np.concatenate([x[i] for x in out]) if out else none for i in range(3))


def _slots(t: Tokens, at: np.ndarray, size: int) -> np.ndarray:
    """For windows of one size, a row of hashes of their slots' values; 0 for words."""
    places = at[:, None] + np.arange(size)
    return np.where(t.kind[places] == WORD, U64(0), t.own[places])


def find(column: pa.Array | pa.ChunkedArray, items: Items, p: Leaks) -> list[tuple[int, int, int, int, bool]]:
    """(text number, item number, tokens of the item, tokens covered, whether slots differ) for each item held: the same for a few items in memory, without Spark."""
    t = tokens(column)
    if not len(t.starts) or not items.sizes:
        return []
    here, there, size = _hits(t, items)
    if not len(here):
        return []
    parts = []
    for k in np.unique(size).tolist():
        mine = size == k
        parts.append((np.flatnonzero(mine), list(zip(_slots(t, here[mine], k).tolist(), _slots(items.tokens, there[mine], k).tolist()))))
    pairs: list = [None] * len(here)
    for at, found in parts:
        for i, pair in zip(at.tolist(), found):
            pairs[i] = pair
    item = items.tokens.owner[there]
    return judge(t.owner[here], item, here, there - items.first[item], size, items.count[item], pairs, p)


def judge(doc: np.ndarray, item: np.ndarray, here: np.ndarray, there: np.ndarray, size: np.ndarray, count: np.ndarray, pairs: list, p: Leaks) -> list[tuple[int, int, int, int, bool]]:
    """What matches amount to, for each document and item: the item's tokens, those covered by windows whose slots agree, and whether these slots differ from the item's; only where they are enough."""
    order = np.lexsort((there, item, doc))
    here, there, size, doc, item, count = (x[order] for x in (here, there, size, doc, item, count))
    head = np.flatnonzero(np.concatenate([[True], (doc[1:] != doc[:-1]) | (item[1:] != item[:-1])]))
    enough = np.add.reduceat(size, head) >= p.at_least * count[head] - 1e-9
    ends = np.concatenate([head[1:], [len(here)]])
    out = []
    for a, b in zip(head[enough].tolist(), ends[enough].tolist()):
        n = int(count[a])
        need = p.at_least * n - 1e-9
        covered = _cover(there[a:b], size[a:b], n)
        if covered < need:
            continue
        slots = [[(x, y) for y, x in zip(*pairs[k]) if y or x] for k in order[a:b].tolist()]
        best, differs = _fullest(here[a:b] - there[a:b], there[a:b], size[a:b], slots, n, covered, need)
        if best >= need:
            out.append((int(doc[a]), int(item[a]), n, best, differs))
    return out


#: Hashes of an item's value and of the document's value in its place.
Slots = list[tuple[int, int]]


def _stands(slots: Iterable[Slots]) -> dict[int, int]:
    """The value that each value of the item stands for most often."""
    votes: dict[int, Counter] = {}
    for mine in slots:
        for x, y in mine:
            votes.setdefault(x, Counter())[y] += 1
    return {x: min(c.items(), key=lambda v: (-v[1], v[0]))[0] for x, c in votes.items()}


def _fullest(lag: np.ndarray, at: np.ndarray, size: np.ndarray, slots: list[Slots], n: int, most: int, need: float) -> tuple[int, bool]:
    """Tokens covered by the fullest set of windows whose slots agree, and whether its slots differ from the item's; lag is a window's place in the text less that in the item."""

    def judge(taken: list[int]) -> tuple[int, bool]:
        return _cover(at[taken], size[taken], n), any(x != y for i in taken for x, y in slots[i])

    stands = _stands(slots)
    best = judge([i for i, mine in enumerate(slots) if all(stands[x] == y for x, y in mine)])
    order = np.argsort(lag, kind="stable")
    sorted_lag = lag[order]
    for start in np.unique(lag).tolist():
        if best == (most, False):  # no occurrence can be fuller
            break
        lo, hi = np.searchsorted(sorted_lag, [start - n + 1, start + n])
        near = order[lo:hi]
        if _cover(at[near], size[near], n) < max(need, best[0]):
            continue
        near = near[np.argsort(np.abs(lag[near] - start), kind="stable")].tolist()
        stands = _stands(slots[i] for i in near if lag[i] == start)
        taken = []
        for i in near:  # nearest first: a window that contradicts none before it belongs here
            mine = dict(slots[i])
            if all(mine[x] == y for x, y in slots[i]) and all(stands.get(x, y) == y for x, y in slots[i]):
                stands.update(mine)
                taken.append(i)
        best = max(best, judge(taken), key=lambda v: (v[0], not v[1]))
    return best


def _cover(at: np.ndarray, size: np.ndarray, n: int) -> int:
    marks = np.zeros(n + 1, np.int64)
    np.add.at(marks, at, 1)
    np.add.at(marks, at + size, -1)
    return int(np.count_nonzero(np.cumsum(marks[:-1])))


_ITEM_WINDOWS = "size int, hash long, item long, item_id long, there int, n_tokens int, item_slots binary"
_WINDOWS = "row long, doc_id {kind}, size int, hash long, here int, slots binary"


def _item_windows(benchmark: DataFrame, p: Leaks) -> DataFrame:
    """The used windows of all items, each with the item's number and its place in the item."""
    items = plain(benchmark, item_id="long", text="string").withColumn("item", F.monotonically_increasing_id())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", p.slice_bytes):
                t = tokens(part.column("text"))
                count = np.bincount(t.owner, minlength=len(part))
                first = np.cumsum(count) - count
                for size in sorted({min(p.window, int(c)) for c in count if c}):
                    h, used = windows(t, size)
                    at = np.flatnonzero(used & (np.minimum(count[t.owner[: len(h)]], p.window) == size))
                    if len(at):
                        own = t.owner[at]
                        slots = _slots(t, at, size)
                        columns = [pa.array(np.full(len(at), size, np.int32)), pa.array(h[at].view(np.int64)), part.column("item").take(pa.array(own)), part.column("item_id").take(pa.array(own)), pa.array((at - first[own]).astype(np.int32)), pa.array(count[own].astype(np.int32)), _binary(slots)]
                        yield pa.RecordBatch.from_arrays(columns, names=[x.split()[0] for x in _ITEM_WINDOWS.split(", ")])

    return items.mapInArrow(trimmed(run), _ITEM_WINDOWS)


def _binary(rows: np.ndarray) -> pa.Array:
    """A row of 64-bit numbers as bytes, for each row."""
    n, width = rows.shape
    offsets = pa.py_buffer((np.arange(n + 1) * (8 * width)).astype(np.int32))
    return pa.Array.from_buffers(pa.binary(), n, [None, offsets, pa.py_buffer(np.ascontiguousarray(rows, np.uint64).tobytes())])


def _doc_windows(docs: DataFrame, sizes: list[int], bits: np.ndarray | None, p: Leaks, kind: str) -> DataFrame:
    """Windows of docs (row, doc_id, text) of the sizes given; bits: the hashes' first bits that a window may have."""
    shift = U64(64 - int(np.log2(8 * len(bits)))) if bits is not None else U64(0)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", p.slice_bytes):
                t = tokens(part.column("text"))
                for size in sizes:
                    h, used = windows(t, size)
                    if bits is not None and len(h):
                        place = h >> shift
                        used &= (bits[(place >> U64(3)).astype(np.int64)] >> (place & U64(7)).astype(np.uint8) & 1).astype(bool)
                    at = np.flatnonzero(used)
                    if len(at):
                        own = pa.array(t.owner[at])
                        columns = [part.column("row").take(own), part.column("doc_id").take(own), pa.array(np.full(len(at), size, np.int32)), pa.array(h[at].view(np.int64)), pa.array(at.astype(np.int32)), _binary(_slots(t, at, size))]
                        yield pa.RecordBatch.from_arrays(columns, names=[x.split()[0] for x in _WINDOWS.split(", ")])

    return docs.mapInArrow(trimmed(run), _WINDOWS.format(kind=kind))


def _bitmap(items: DataFrame, n: int) -> np.ndarray:
    """32 bits for each of the n windows, at least 1 KB and at most 16 MB."""
    size = min(max(10, (4 * n).bit_length()), 24)
    marks = np.zeros(8 << size, bool)
    rows = items.select((F.shiftrightunsigned("hash", 64 - 3 - size)).alias("at")).distinct().toArrow()
    marks[rows.column("at").to_numpy()] = True
    return np.packbits(marks, bitorder="little")


_FOUND = "row long, doc_id {kind}, item_id long, n_tokens long, covered long, coverage double, reparameterised boolean"


def _found(docs: DataFrame, benchmark: DataFrame, p: Leaks, kind: str = "long") -> DataFrame:
    """Reports for docs (row, doc_id of the kind given, text)."""
    items = staged(_item_windows(benchmark, p), "item_windows")
    sizes = {r["size"]: r["n"] for r in items.groupBy("size").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not sizes:
        return docs.sparkSession.createDataFrame([], _FOUND.format(kind=kind))
    n = sum(sizes.values())
    bits = _bitmap(items, n) if n <= p.bitmap_windows else None
    hits = staged(_doc_windows(docs, sorted(sizes), bits, p, kind).join(items, ["size", "hash"]).drop("hash"), "hits")
    parts = max(1, -(-hits.count() // p.part_hits), int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))

    def run(t: pa.Table) -> pa.Table:
        rows, items_ = t.column("row").to_numpy(), t.column("item").to_numpy()
        size = t.column("size").to_numpy().astype(np.int64)
        pairs = list(zip((np.frombuffer(x, np.uint64).tolist() for x in t.column("slots").to_pylist()), (np.frombuffer(x, np.uint64).tolist() for x in t.column("item_slots").to_pylist())))
        kept = judge(rows, items_, t.column("here").to_numpy().astype(np.int64), t.column("there").to_numpy().astype(np.int64), size, t.column("n_tokens").to_numpy().astype(np.int64), pairs, p)
        docs_, ids = dict(zip(rows.tolist(), t.column("doc_id").to_pylist())), dict(zip(items_.tolist(), t.column("item_id").to_pylist()))
        out = [(r, docs_[r], ids[i], n, c, c / n, d) for r, i, n, c, d in kept]
        kinds = (pa.int64(), pa.int64() if kind == "long" else pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.bool_())
        return pa.table([pa.array([x[k] for x in out], own) for k, own in enumerate(kinds)], names=[x.split()[0] for x in _FOUND.split(", ")])

    part = F.pmod(F.xxhash64("row", "item"), F.lit(parts))
    return hits.withColumn("part", part).groupBy("part").applyInArrow(lambda t: freed(run(t.drop_columns(["part"]))), _FOUND.format(kind=kind))


def leaks(docs: DataFrame, benchmark: DataFrame, params: Leaks = Leaks()) -> DataFrame:
    """doc_id, item_id, n_tokens of the item, covered, coverage and reparameterised for each item a document holds."""
    given = plain(docs, doc_id="long", text="string").filter(F.col("doc_id").isNotNull()).withColumn("row", F.monotonically_increasing_id())
    return _found(given, benchmark, params).drop("row")


def without_leaks(docs: DataFrame, benchmark: DataFrame, params: Leaks = Leaks()) -> DataFrame:
    """The documents that hold no item, all columns as they were. Whether a document holds one depends on its text alone, so those that do are known by their texts' digests."""
    digest = F.sha2(F.col("text").cast("string"), 256)
    given = plain(docs, text="string").withColumn("doc_id", F.sha2("text", 256)).withColumn("row", F.monotonically_increasing_id())
    held = _found(given, benchmark, params, "string").select(F.col("doc_id").alias("_held")).distinct()
    return docs.join(held, digest == F.col("_held"), "left_anti")
