"""Removal of long passages that an earlier document also has, by suffix arrays (operator 1).

A byte goes when a string of `length` bytes that covers it also starts in a document with a
smaller doc_id. Strings are judged on the input: what is removed elsewhere does not matter.

How it scales. Sorting all suffixes of a corpus would move every position several times. Instead
each string of `length` bytes names one anchor inside itself: the `gram` bytes with the smallest
hash. Equal strings name equal anchors, so only anchors met in two documents matter.

1. Documents are dealt into batches of about `batch_bytes` by a hash of their text, so that exact
   copies meet and are treated once; texts whose copies fill more than a batch are spread over
   several (there are fewer such texts than batches). Each batch sends the sorted distinct
   46-bit hashes of its anchors, 6 bytes each, to buckets by hash range.
2. A bucket answers two bits for each hash: met in one document, met in several, met in very many.
3. Batches cut the stretch of text around each anchor met in several documents that holds all the
   strings naming it, and send each distinct stretch once, with its smallest doc_id, as one
   compressed row for each bucket. Where an anchor
   is met in very many documents (a common line), the strings themselves are sent, under keys of
   their own: no key then holds more than `crowd` stretches of one anchor.
4. Buckets concatenate the stretches of an anchor and sort their suffixes (`lyndon.suffix_arrays`).
   Neighbours in the array that agree in `length` bytes are the same string; the smallest doc_id of
   each run goes back to the batches.
5. Batches mark what is covered and cut it out. Where each stretch was found comes back with the
   answers, so that anchors are not computed a third time.

Hashes only choose what is compared, so a collision costs time and changes nothing; the strings
themselves are compared byte by byte. Every exchange is keyed by batch or by hash range, and the
batches of step 1, 3 and 5 are one exchange of the texts, reused. A batch sends a row to each bucket,
so batches and buckets both grow with the square root of the input: rows keep their size (about
`row_bytes` before compression) and the number of rows grows with the input, not with its square.
Batches stop growing at `most_bytes` (reached at some 400 GB of text); beyond, rows shrink, and texts
of many TB want a larger `most_bytes` and tasks with memory of about 30 times that.

Edges: a null or empty text has 0 bytes and nothing removed; texts under `length` bytes keep
everything; rows with a null doc_id are not part of the table; documents that repeat a doc_id are
one document's parts and never remove each other's bytes; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .common import U64, _powers, freed, mix, plain, staged, text_buffer
from .lyndon import suffix_arrays

_HASH_BITS = 46
#: Cases of where a string has its anchor, when stretches that cannot share one are told.
_THIRDS = 3
_ROLL = U64(0x2545F4914F6CDD1D)
_TABLE = mix(np.arange(1000, 1256, dtype=np.uint64))


@dataclass(frozen=True)
class Repeats:
    """length: bytes of a string that counts as repeated; gram: bytes of an anchor; crowd: documents from which on an anchor's strings travel alone."""

    length: int = 50
    gram: int = 20
    crowd: int = 512
    batch_bytes: int = 1 << 20
    most_bytes: int = 32 << 20
    row_bytes: int = 2500
    slice_bytes: int = 1 << 17
    sort_bytes: int = 1 << 20
    part_bytes: int = 16 << 20

    def sizes(self, total: int) -> tuple[int, int]:
        """Bytes of text of a batch, and those whose anchors a bucket holds."""
        batch = min(max(self.batch_bytes, math.isqrt(total * self.row_bytes)), max(self.batch_bytes, self.most_bytes))
        return batch, 8 * batch


def _rolling(data: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all k-byte strings, by doubling."""
    n = len(data)
    have, width = _TABLE[data], 1
    total, done = None, 0
    while True:
        if k & width:
            if total is None:
                total, done = have, width
            else:
                m = n - done - width + 1
                total = total[:m] * _powers(_ROLL, width + 1)[width] + have[done : done + m]
                done += width
        if 2 * width > k:
            return mix(total[: n - k + 1])
        m = n - 2 * width + 1
        have = have[:m] * _powers(_ROLL, width + 1)[width] + have[width : width + m]
        width *= 2


def _anchors(data: np.ndarray, offsets: np.ndarray, p: Repeats) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of strings that name one anchor: hash of the anchor, first and last start in data, text number, where the anchor is."""
    none = np.zeros(0, np.int64)
    if len(data) < p.length:
        return np.zeros(0, np.uint64), none, none, none, none
    window = p.length - p.gram + 1
    h = _rolling(data, p.gram)
    best, at, width = h, np.arange(len(h), dtype=np.int32), 1
    while width < window:
        step = min(width, window - width)
        left, right = best[:-step], best[step:]
        take = right < left  # of equal hashes, the leftmost
        best = np.where(take, right, left)
        at = np.where(take, at[step:], at[:-step])
        width += step
    sizes = np.diff(offsets)
    owner = np.repeat(np.arange(len(sizes), dtype=np.int32), sizes)[: len(at)]
    valid = np.arange(len(at)) + p.length <= offsets[1:][owner]
    head = np.ones(len(at), bool)
    head[1:] = (at[1:] != at[:-1]) | (owner[1:] != owner[:-1]) | ~valid[:-1]
    head &= valid
    starts = np.flatnonzero(head)
    if not len(starts):
        return np.zeros(0, np.uint64), none, none, none, none
    tail = np.ones(len(at), bool)
    tail[:-1] = head[1:] | ~valid[1:]
    lasts = np.flatnonzero(tail & valid)
    return h[at[starts]], starts, lasts, owner[starts].astype(np.int64), at[starts].astype(np.int64)


def _ordered(table: pa.Table) -> tuple[pa.Table, np.ndarray]:
    """Rows in ascending doc_id, then text, so that each pass over a batch sees the same order; and for each row the first with its text."""
    table = table.sort_by([("doc_id", "ascending"), ("text", "ascending")])
    seen: dict[bytes, int] = {}
    data, offsets = text_buffer(table.column("text"))
    raw = data.tobytes()
    first = [seen.setdefault(raw[a:b], i) for i, (a, b) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist()))]
    return table, np.array(first, np.int64)


@dataclass
class _Batch:
    """All anchors of a batch's documents."""

    docs: np.ndarray
    data: np.ndarray
    offsets: np.ndarray
    anchor: np.ndarray
    first: np.ndarray
    last: np.ndarray
    row: np.ndarray
    at: np.ndarray


def _load(table: pa.Table, p: Repeats) -> _Batch:
    table, same = _ordered(table)
    table = table.take(pa.array(np.unique(same)))
    docs = table.column("doc_id").to_numpy()
    data, offsets = text_buffer(table.column("text"))
    parts = []
    # a window of strings at a time, whatever the texts' lengths; a run that is cut in two names its anchor twice
    for begin in range(0, len(data), p.slice_bytes):
        end = min(len(data), begin + p.slice_bytes + p.length - 1)
        low, high = int(np.searchsorted(offsets, begin, "right")) - 1, int(np.searchsorted(offsets, end, "left"))
        h, s, e, r, at = _anchors(data[begin:end], np.clip(offsets[low : high + 1], begin, end) - begin, p)
        # anchors have the smallest hashes of their strings: mixed again, so that ranges hold like numbers of them
        parts.append((mix(h ^ _ROLL) >> U64(64 - _HASH_BITS), s + begin, e + begin, r + low, at + begin))
    joined = [np.concatenate([x[i] for x in parts]) if parts else np.zeros(0, np.int64) for i in range(5)]
    return _Batch(docs, data, offsets, joined[0].astype(np.uint64), *joined[1:])


def _ranges(keys: np.ndarray, n: int, bits: int) -> np.ndarray:
    """Bucket of each hash of so many bits, by range."""
    return ((keys >> U64(bits - 30)) * U64(n) >> U64(30)).astype(np.int64)


def _spans(bucket: np.ndarray) -> list[tuple[int, int, int]]:
    """Bucket, first and last + 1 of each run of a sorted array of buckets."""
    cuts = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]])) if len(bucket) else np.zeros(0, np.int64)
    return list(zip(bucket[cuts].tolist(), cuts.tolist(), [*cuts[1:].tolist(), len(bucket)]))


def _pack6(values: np.ndarray) -> bytes:
    return values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].tobytes()


def _unpack6(data: bytes) -> np.ndarray:
    wide = np.zeros((len(data) // 6, 8), np.uint8)
    wide[:, :6] = np.frombuffer(data, np.uint8).reshape(-1, 6)
    return wide.view("<u8").ravel()


def _packed(*parts: np.ndarray | bytes) -> bytes:
    """Arrays of integers and a run of bytes in one compressed blob; of integers the first bytes lie together, then the second ones, and so on."""
    out = []
    for x in parts:
        if isinstance(x, np.ndarray):
            x = x.view(np.uint8).reshape(-1, x.itemsize).T.tobytes()
        out += [len(x).to_bytes(8, "little"), x]
    return zstandard.compress(b"".join(out), 1)


def _unpacked(blob: bytes, *kinds: type | None) -> list:
    blob, at, out = zstandard.decompress(blob), 0, []
    for kind in kinds:
        size = int.from_bytes(blob[at : at + 8], "little")
        x = blob[at + 8 : at + 8 + size]
        at += 8 + size
        out.append(x if kind is None else np.ascontiguousarray(np.frombuffer(x, np.uint8).reshape(np.dtype(kind).itemsize, -1).T).view(kind).ravel())
    return out


#: Documents that the two bits of a batch's count stand for.
_CLASSES = np.array([1, 8, 64, 1 << 20])


def _distinct(batch: _Batch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct anchors, the number of documents with each, and each run's index among them."""
    values, inverse = np.unique(batch.anchor, return_inverse=True)
    doc = np.unique(batch.docs, return_inverse=True)[1] if len(batch.docs) else np.zeros(0, np.int64)
    pairs = np.unique(inverse.astype(np.int64) * max(len(batch.docs), 1) + doc[batch.row]) if len(inverse) else np.zeros(0, np.int64)
    return values, np.bincount(pairs // max(len(batch.docs), 1), minlength=len(values)), inverse


def _tell_anchors(table: pa.Table, p: Repeats, n_buckets: int) -> pa.Table:
    batch = _load(table, p)
    values, n_docs, _ = _distinct(batch)
    level = np.searchsorted(_CLASSES, n_docs).astype(np.uint64)
    packed = values << U64(2) | level
    rows = [(b, _pack6(packed[lo:hi])) for b, lo, hi in _spans(_ranges(values, n_buckets, _HASH_BITS))]
    number = table.column("batch")[0].as_py()
    return pa.table({"batch": pa.array([number] * len(rows), pa.int64()), "bucket": pa.array([x[0] for x in rows], pa.int64()), "anchors": pa.array([x[1] for x in rows], pa.binary())})


def _judge_anchors(table: pa.Table, p: Repeats) -> pa.Table:
    """Two bits for each hash sent: 0 one document, 1 several, 2 more than p.crowd."""
    batches = table.column("batch").to_pylist()
    parts = [_unpack6(x) for x in table.column("anchors").to_pylist()]
    sizes = np.array([len(x) for x in parts])
    every = np.concatenate(parts)
    values, inverse = np.unique(every >> U64(2), return_inverse=True)
    total = np.bincount(inverse, weights=_CLASSES[(every & U64(3)).astype(np.int64)], minlength=len(values))
    answer = np.where(total > p.crowd, 2, np.where(total > 1, 1, 0)).astype(np.uint8)[inverse]
    at, replies = 0, []
    for size in sizes:
        mine = answer[at : at + size]
        replies.append(np.packbits(np.stack([mine >> 1, mine & 1], 1).ravel()).tobytes())
        at += size
    return pa.table({"batch": pa.array(batches, pa.int64()), "kind": pa.array([0] * len(batches), pa.int32()), "bucket": table.column("bucket").cast(pa.int64()), "reply": pa.array(replies, pa.binary())})


@dataclass
class _Stretches:
    """Distinct stretches of a batch in the order of their buckets, with where in each its anchor is; for each use of one, in the order of documents, its number by first use and where it starts; and the places of these numbers in the order of buckets."""

    keys: np.ndarray
    texts: list[bytes]
    at: np.ndarray
    docs: np.ndarray
    bucket: np.ndarray
    use: np.ndarray
    use_start: np.ndarray
    place: np.ndarray


def _stretches(batch: _Batch, replies: list[tuple[int, bytes]], p: Repeats, n_buckets: int) -> _Stretches:
    values, _, inverse = _distinct(batch)
    flag = np.zeros(len(values), np.uint8)
    for (_, lo, hi), (_, reply) in zip(_spans(_ranges(values, n_buckets, _HASH_BITS)), replies, strict=True):
        bits = np.unpackbits(np.frombuffer(reply, np.uint8))[: 2 * (hi - lo)].reshape(-1, 2)
        flag[lo:hi] = bits[:, 0] * 2 + bits[:, 1]
    kind = flag[inverse] if len(inverse) else np.zeros(0, np.uint8)
    some = np.flatnonzero(kind == 1)
    many = np.flatnonzero(kind == 2)
    # an anchor in a crowd: each of its strings alone, keyed by its own bytes
    counts = batch.last[many] - batch.first[many] + 1
    alone = np.arange(int(counts.sum())) + np.repeat(batch.first[many] - (np.cumsum(counts) - counts), counts)
    starts = np.concatenate([batch.first[some], alone])
    ends = np.concatenate([batch.last[some], alone]) + p.length
    rows = np.concatenate([batch.row[some], np.repeat(batch.row[many], counts)])
    keys = np.concatenate([batch.anchor[some] << U64(1), np.zeros(len(alone), np.uint64)])
    inner = np.concatenate([batch.at[some] - batch.first[some], np.zeros(len(alone), np.int64)]).astype(np.uint16)
    order = np.argsort(rows, kind="stable")  # ascending doc_id: the first use of a stretch has its smallest
    starts, ends, rows, keys, inner = starts[order], ends[order], rows[order], keys[order], inner[order]
    raw = batch.data.tobytes()
    seen: dict[bytes, int] = {}
    use = np.empty(len(starts), np.int64)
    fresh: list[int] = []
    texts: list[bytes] = []
    for i, (s, e, single) in enumerate(zip(starts.tolist(), ends.tolist(), (keys == 0).tolist())):
        piece = raw[s:e]
        name = piece + b"\xff" if single else piece  # 255 is in no UTF-8 text
        j = seen.get(name)
        if j is None:
            j = seen[name] = len(texts)
            texts.append(piece)
            fresh.append(i)
        use[i] = j
    fresh = np.array(fresh, np.int64)
    keys, inner = keys[fresh], inner[fresh]
    lone = np.flatnonzero(keys == 0)
    if len(lone):
        block = np.frombuffer(b"".join(texts[i] for i in lone), np.uint8).reshape(len(lone), p.length)
        h = np.zeros(len(lone), np.uint64)
        for j in range(p.length):
            h = h * _ROLL + _TABLE[block[:, j]]
        keys[lone] = mix(h) >> U64(64 - _HASH_BITS) << U64(1) | U64(1)
    docs = batch.docs[rows[fresh]] if len(fresh) else np.zeros(0, np.int64)
    bucket = _ranges(keys >> U64(1), n_buckets, _HASH_BITS)
    order = np.argsort(bucket, kind="stable")
    back = np.empty(len(order), np.int64)
    back[order] = np.arange(len(order))
    return _Stretches(keys[order], [texts[i] for i in order], inner[order], docs[order], bucket[order], use, starts, back)


def _sorted_replies(table: pa.Table, kind: int) -> list[tuple[int, bytes]]:
    found = [(b, r) for b, k, r in zip(table.column("bucket").to_pylist(), table.column("kind").to_pylist(), table.column("reply").to_pylist()) if k == kind]
    return sorted(found)


#: What a row of the second round holds: stretches of a batch for a bucket, or where the batch uses its stretches.
_PIECES = "batch long, bucket long, uses boolean, packed binary"


def _tell_stretches(docs: pa.Table, replies: pa.Table, p: Repeats, n_buckets: int) -> pa.Table:
    rows: list[tuple[int, int, bool, bytes]] = []
    if len(docs):
        found = _stretches(_load(docs, p), _sorted_replies(replies, 0), p, n_buckets)
        number = docs.column("batch")[0].as_py()
        sizes = np.array([len(x) for x in found.texts], np.uint16)
        spans = _spans(found.bucket)
        for b, lo, hi in spans:
            rows.append((number, b, False, _packed(found.keys[lo:hi], sizes[lo:hi], found.at[lo:hi], found.docs[lo:hi], b"".join(found.texts[lo:hi]))))
        counts = np.array([hi - lo for _, lo, hi in spans], np.int32)
        steps = np.diff(found.use_start, prepend=0).astype(np.int32)
        jumps = np.diff(found.use, prepend=0).astype(np.int32)
        rows.append((number, number % n_buckets, True, _packed(counts, sizes, steps, jumps, found.place.astype(np.int32))))
    kinds = [pa.int64(), pa.int64(), pa.bool_(), pa.binary()]
    return pa.table([pa.array([r[i] for r in rows], kind) for i, kind in enumerate(kinds)], names=["batch", "bucket", "uses", "packed"])


def _judge_stretches(table: pa.Table, p: Repeats) -> pa.Table:
    """For each stretch sent, the smallest doc_id of each of its strings over all documents. Rows of uses go back as they came.

    Rows stay packed; the stretches of a part of the bucket's hashes, about p.part_bytes of them, are unpacked and compared at a time.
    """
    carried = table.filter(table.column("uses"))
    table = table.filter(pc.invert(table.column("uses")))
    rows = table.column("packed").to_pylist()
    n_parts = max(1, -(-sum(zstandard.frame_content_size(x) for x in rows) // p.part_bytes))
    least: list[list[np.ndarray]] = [[] for _ in rows]
    places: list[list[np.ndarray]] = [[] for _ in rows]
    lines: list[list[tuple[int, np.ndarray]]] = [[] for _ in rows]
    for part in range(n_parts):
        texts: list[bytes] = []
        seen: dict[tuple[int, bytes], int] = {}
        keys: list[int] = []
        docs: list[int] = []
        inner: list[int] = []
        uses: list[list[int]] = []
        for i, row in enumerate(rows):
            k, s, a, d, b = _unpacked(row, np.uint64, np.uint16, np.uint16, np.int64, None)
            # low bits: a bucket's hashes share their high ones
            mine = np.flatnonzero(mix(k) % U64(n_parts) == part) if n_parts > 1 else np.arange(len(k))
            ends = np.cumsum(s, dtype=np.int64)[mine]
            use = []
            for key, start, end, doc, at in zip(k[mine].tolist(), (ends - s[mine]).tolist(), ends.tolist(), d[mine].tolist(), a[mine].tolist()):
                piece = b[start:end]
                j = seen.get((key, piece))
                if j is None:
                    j = seen[key, piece] = len(texts)
                    texts.append(piece)
                    keys.append(key)
                    docs.append(doc)
                    inner.append(at)
                elif doc < docs[j]:
                    docs[j] = doc
                use.append(j)
            places[i].append(mine)
            uses.append(use)
        del seen
        smallest, owners = _compare(texts, np.array(keys, np.uint64), np.array(inner, np.int64), np.array(docs, np.int64), p)
        for i, use in enumerate(uses):
            least[i].append(smallest[use] if use else np.zeros(0, np.int64))
            lines[i] += [(at, owners[j]) for at, j in zip(places[i][-1].tolist(), use) if j in owners]
    replies = []
    for mine, found, own in zip(places, least, lines):
        back = np.argsort(np.concatenate(mine), kind="stable")
        many = np.zeros(len(back), bool)
        many[[at for at, _ in own]] = True
        own.sort(key=lambda x: x[0])
        replies.append(_packed(np.concatenate(found)[back], np.packbits(many), np.concatenate([x for _, x in own]) if own else np.zeros(0, np.int64)))
        own.clear()
    return pa.table(
        {
            "batch": pa.array(table.column("batch").to_pylist() + carried.column("batch").to_pylist(), pa.int64()),
            "kind": pa.array([1] * len(rows) + [2] * len(carried), pa.int32()),
            "bucket": pa.array(table.column("bucket").to_pylist() + carried.column("bucket").to_pylist(), pa.int64()),
            "reply": pa.array(replies + carried.column("packed").to_pylist(), pa.binary()),
        }
    )


def _may_meet(texts: list[bytes], block: np.ndarray, at: np.ndarray, p: Repeats) -> np.ndarray:
    """Which stretches may share a string with another of their block.

    A string names its anchor, so where two stretches share one, they agree around their anchors. By
    how many bytes of the string are before the anchor there are _THIRDS cases; in each, so many
    bytes around the anchor are in every string. A stretch that has none of these in common with
    another shares nothing. Bytes are compared by hash: a collision costs time only.
    """
    slack = p.length - p.gram
    cuts = [slack * i // _THIRDS for i in range(_THIRDS + 1)]
    sizes = np.array([len(x) for x in texts], np.int64)
    begins = np.cumsum(sizes) - sizes
    data = np.frombuffer(b"".join(texts), np.uint8)
    salt, may = mix(block.astype(np.uint64)), np.zeros(len(texts), bool)
    for lo, hi in zip(cuts[:-1], cuts[1:]):
        width = p.length - (hi - lo)
        # lo to hi bytes before the anchor: from lo before it to where a string with hi before it ends
        fits = np.flatnonzero((at >= lo) & (at - lo + width <= sizes))
        if len(fits):
            h = _rolling(data, width)[begins[fits] + at[fits] - lo] ^ salt[fits]
            _, back, times = np.unique(h, return_inverse=True, return_counts=True)
            may[fits[times[back] > 1]] = True
    return may


def _compare(texts: list[bytes], key: np.ndarray, at: np.ndarray, least: np.ndarray, p: Repeats) -> tuple[np.ndarray, dict[int, np.ndarray]]:
    """The smallest doc_id of stretches that share no string with others under their key, and for the others that of each of their strings."""
    sizes = np.array([len(x) for x in texts], np.int64)
    _, block, inside = np.unique(key, return_inverse=True, return_counts=True)
    owners: dict[int, np.ndarray] = {}
    crowd = np.flatnonzero(inside[block] > 1)
    if len(crowd):
        crowd = crowd[_may_meet([texts[i] for i in crowd.tolist()], block[crowd], at[crowd], p)]
    crowd = crowd[np.argsort(block[crowd], kind="stable")]
    weight = np.bincount(block[crowd], weights=sizes[crowd] + 1, minlength=len(inside))
    # blocks of like size are sorted together, about p.sort_bytes at a time
    crowd = crowd[np.lexsort((block[crowd], weight[block[crowd]]))]
    room = np.cumsum(sizes[crowd] + 1) // p.sort_bytes
    start = 0
    while start < len(crowd):
        stop = int(np.searchsorted(room, room[start], "right"))
        while stop < len(crowd) and block[crowd[stop]] == block[crowd[stop - 1]]:
            stop += 1
        _least_by_string(crowd[start:stop], texts, block, least, p.length, owners)
        start = stop
    return least, owners


def _least_by_string(of: np.ndarray, texts: list[bytes], block: np.ndarray, least: np.ndarray, length: int, owners: dict[int, np.ndarray]) -> None:
    """Sort the suffixes of each block's stretches; equal strings are neighbours and share their smallest doc_id."""
    joined = np.frombuffer(b"\x00".join(texts[i] for i in of) + b"\x00", np.uint8)
    sizes = np.array([len(texts[i]) for i in of], np.int64)
    begins = np.concatenate([[0], np.cumsum(sizes + 1)])
    change = np.flatnonzero(np.concatenate([[True], block[of][1:] != block[of][:-1]]))
    offsets = np.concatenate([begins[change], begins[-1:]])
    order = suffix_arrays(joined.astype(np.int32) + 1, offsets)
    piece = np.repeat(np.arange(len(of)), sizes + 1)
    whole = np.arange(len(joined)) + length <= (begins[:-1] + sizes)[piece]
    order = order[whole[order]]  # suffixes that are at least a string long
    n = len(order)
    same = block[of][piece[order[1:]]] == block[of][piece[order[:-1]]]
    for j in range(length):
        near = np.flatnonzero(same)
        if not len(near):
            break
        same[near] = joined[order[near] + j] == joined[order[near + 1] + j]
    heads = np.flatnonzero(np.concatenate([[True], ~same]))
    smallest = np.minimum.reduceat(least[of][piece[order]], heads)
    by_start = np.zeros(len(joined), np.int64)
    by_start[order] = np.repeat(smallest, np.diff(np.concatenate([heads, [n]])))
    for i, j in enumerate(of.tolist()):
        owners[j] = by_start[begins[i] : begins[i] + sizes[i] - length + 1]


def _covered(docs: np.ndarray, offsets: np.ndarray, replies: pa.Table, p: Repeats) -> np.ndarray:
    """Which bytes of a batch go."""
    cover = np.zeros(int(offsets[-1]) + 1, np.int32)
    for _, blob in _sorted_replies(replies, 2):
        counts, sizes, steps, jumps, place = _unpacked(blob, np.int32, np.uint16, np.int32, np.int32, np.int32)
        sizes, start, use = sizes.astype(np.int64), np.cumsum(steps, dtype=np.int64), place[np.cumsum(jumps)]
        cuts = np.cumsum(counts)
        least = np.zeros(len(sizes), np.int64)
        split = np.zeros(len(sizes), bool)
        strings: list[np.ndarray] = []
        for hi, n, (_, reply) in zip(cuts.tolist(), counts.tolist(), _sorted_replies(replies, 1), strict=True):
            smallest, bits, flat = _unpacked(reply, np.int64, np.uint8, np.int64)
            least[hi - n : hi] = smallest
            split[hi - n : hi] = np.unpackbits(bits)[:n]
            strings.append(flat)
        mine = docs[np.searchsorted(offsets, start, "right") - 1]
        even = np.flatnonzero(~split[use] & (least[use] < mine))
        np.add.at(cover, start[even], 1)
        np.add.at(cover, start[even] + sizes[use[even]], -1)
        inside = np.where(split, sizes - p.length + 1, 0)
        first = np.cumsum(inside) - inside
        odd = np.flatnonzero(split[use])
        times = inside[use[odd]]
        step = np.arange(int(times.sum())) - np.repeat(np.cumsum(times) - times, times)
        flat = np.concatenate(strings) if strings else np.zeros(0, np.int64)
        hit = flat[np.repeat(first[use[odd]], times) + step] < np.repeat(mine[odd], times)
        at = (np.repeat(start[odd], times) + step)[hit]
        np.add.at(cover, at, 1)
        np.add.at(cover, at + p.length, -1)
    return np.cumsum(cover[:-1], dtype=np.int32) > 0


def _cut(table: pa.Table, replies: pa.Table, p: Repeats, schema: pa.Schema) -> pa.Table:
    """The columns of schema: measures of what is left of each document, what is left as bytes or text, and the row's other columns."""
    out: dict[str, list] = {k: [] for k in ("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept", "text")}
    if len(table):
        table, same = _ordered(table)
        docs = table.column("doc_id").to_numpy()
        leaders, leader = np.unique(same, return_inverse=True)
        data, offsets = text_buffer(table.column("text").take(pa.array(leaders)))
        gone = _covered(docs[leaders], offsets, replies, p)
        missing = table.column("text").is_null().to_pylist()
        keep = "kept" in schema.names or "text" in schema.names
        for doc, i, null in zip(docs.tolist(), leader.tolist(), missing):
            lo, hi = int(offsets[i]), int(offsets[i + 1])
            mark = gone[lo:hi]
            if doc != docs[leaders[i]] and hi - lo >= p.length:
                mark = np.ones(hi - lo, bool)  # a copy of an earlier document goes whole
            n = int(np.count_nonzero(mark))
            rest = data[lo:hi] if n == 0 else data[lo:hi][~mark]
            spans = int(mark[0]) + int(np.count_nonzero(mark[1:] & ~mark[:-1])) if n else 0
            rest = rest.tobytes()
            text = None if null or not keep else rest.decode("utf-8", "ignore")
            for name, value in zip(out, (doc, hi - lo, n, spans, hashlib.sha256(rest).hexdigest(), rest if keep else None, text)):
                out[name].append(value)
    columns = [table.column(f.name).combine_chunks() if f.name == "rest" else pa.array(out[f.name], f.type) for f in schema]
    return pa.table(columns, names=schema.names)


_MEASURES = [("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())]


def _exchanged(docs: DataFrame, p: Repeats, fields: list[tuple[str, pa.DataType]], schema: str) -> DataFrame:
    """The five steps, over doc_id, text and (if there) rest; the result has the fields given."""
    hashed = docs.filter(F.col("doc_id").isNotNull()).withColumn("text_hash", F.xxhash64(F.coalesce("text", F.lit(""))))
    by_text = staged(hashed.groupBy("text_hash").agg(F.sum(F.coalesce(F.octet_length("text"), F.lit(0)).cast("long")).alias("n")), "sizes")
    total = by_text.agg(F.sum("n").alias("n")).first()["n"] or 0
    batch_bytes, bucket_bytes = p.sizes(total)
    n_batches = max(1, -(-total // batch_bytes))
    n_buckets = max(1, -(-total // bucket_bytes))
    # fewer rows than batches: each stands for more than a batch's bytes
    spread = by_text.filter(F.col("n") > batch_bytes).select("text_hash", F.ceil(F.col("n") / batch_bytes).alias("parts"))
    shift = F.pmod(F.xxhash64("doc_id"), F.coalesce("parts", F.lit(1)))
    dealt = hashed.join(F.broadcast(spread), "text_hash", "left").select(*docs.columns, F.pmod(F.col("text_hash") + shift, F.lit(n_batches)).alias("batch"))
    told = dealt.groupBy("batch").applyInArrow(lambda t: freed(_tell_anchors(t, p, n_buckets)), "batch long, bucket long, anchors binary")
    reply = "batch long, kind int, bucket long, reply binary"
    flags = told.groupBy("bucket").applyInArrow(lambda t: freed(_judge_anchors(t, p)), reply)
    pieces = dealt.groupBy("batch").cogroup(flags.groupBy("batch")).applyInArrow(lambda a, b: freed(_tell_stretches(a, b, p, n_buckets)), _PIECES)
    owners = pieces.groupBy("bucket").applyInArrow(lambda t: freed(_judge_stretches(t, p)), reply)
    wanted = pa.schema(fields)
    return dealt.groupBy("batch").cogroup(owners.groupBy("batch")).applyInArrow(lambda a, b: freed(_cut(a, b, p, wanted)), schema)


def remove_repeats(docs: DataFrame, params: Repeats = Repeats(), keep_bytes: bool = True) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and (if wanted) the kept bytes of each document."""
    docs = plain(docs, doc_id="long", text="string")
    fields = _MEASURES + ([("kept", pa.binary())] if keep_bytes else [])
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", kept binary" if keep_bytes else "")
    return _exchanged(docs, params, fields, schema)


def without_repeats(docs: DataFrame, params: Repeats = Repeats()) -> DataFrame:
    """The documents with repeated passages cut out of their texts; characters cut in two go whole.

    All columns of docs stay, in the one exchange of the texts; n_chars, where there is one, follows
    the text. Documents with a null doc_id stay as they are.
    """
    others = [c for c in docs.columns if c not in ("doc_id", "text")]
    rest = F.struct(*[F.col(f"`{c}`") for c in others]) if others else F.struct(F.lit(1).alias("none"))
    packed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), rest.alias("rest"))
    kind = packed.schema["rest"].dataType
    fields = [("doc_id", pa.int64()), ("n_removed", pa.int64()), ("text", pa.string()), ("rest", to_arrow_type(kind))]
    cut = _exchanged(packed, params, fields, f"doc_id long, n_removed long, text string, rest {kind.simpleString()}")
    length = F.when(F.col("n_removed") > 0, F.length("text").cast("long")).otherwise(F.col("rest.n_chars").cast("long")) if "n_chars" in others else None
    columns = [F.col(c) if c in ("doc_id", "text") else length.alias(c) if c == "n_chars" else F.col(f"rest.`{c}`").alias(c) for c in docs.columns]
    nameless = docs.filter(F.col("doc_id").isNull())
    return cut.select(*columns).unionByName(nameless)
