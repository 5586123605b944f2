"""Token ids in binary files (operator 7): frequency-ranked, in byte-aligned variable-length coding with separate control bytes.

Texts are encoded with the tokenizers library. Ids are replaced by their rank in the corpus, so
that frequent ids take one byte. Four ids share a control byte, two bits each for the length of
the id's bytes; control bytes and data bytes lie apart. Decoding looks the lengths of four ids up
by control byte in a table and gathers bytes in numpy.

The files are a Parquet table in a shared folder: a row is a chunk of consecutive documents
(shard, chunk, doc_ids, sizes, control, data); the rank table is in every shard's first row. Documents lie
in ascending doc_id order: shards are ranges of doc_id, chunks follow within them.

How it scales. One exchange moves ids (2 bytes each) from where texts are encoded to the shard
that holds their range of doc_id; counts of ids over all documents and the files are both made
from that one exchange. Counts meet as at most one row for each id and task. Shards are bounded by
bytes: sizes of texts are sorted by doc_id, 16 bytes a document, and a shard ends where the next
document would take it beyond `shard_bytes` (only documents of one doc_id are never parted). From
8 TB of text on, shards grow, so that there are never more than about a million bounds.

Speed of encoding: pieces of text between single spaces never share a token with what is before
them, so distinct pieces are encoded once for as long as a worker remembers them, known by two 64-bit
hashes of different polynomials; where the first one agrees and the second does not, the text is
encoded whole. Texts where pieces do not hold (a space after other white space, the special token's own characters, a zero byte)
are encoded whole. Both ways use the tokenizers library and give the same ids.

Edges: null and empty texts have the end id only; rows with a null doc_id are left out; rows that
repeat a doc_id follow each other in the order of their ids' bytes, and are each a row of the result; other
columns are ignored. An empty table makes no files' rows and an empty result.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import IntMap, plain, release, slices, span_hashes, text_buffer, text_bytes, work_path


@dataclass(frozen=True)
class TokenFiles:
    tokenizer: str
    end_id: int = 2
    shard_bytes: int = 8 << 20
    chunk_ids: int = 1 << 18
    remember: int = 400_000


# ---------------------------------------------------------------- encoding


class PieceEncoder:
    """Ids of whole texts, with memory for pieces between single spaces: 64-bit hashes and ids in arrays, about 80 bytes a piece.

    Beyond `remember` pieces the rarer half goes, so that a worker's memory doesn't grow with the text it encodes.
    """

    def __init__(self, path: str, remember: int):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # cores belong to Spark's tasks
        import regex
        from tokenizers import Tokenizer, pre_tokenizers

        self.whole = Tokenizer.from_file(path)
        self.parts = Tokenizer.from_file(path)
        own = self.parts.pre_tokenizer
        self.parts.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.Split("\x00", "isolated"), own])
        mark = self.whole.encode("\x00", add_special_tokens=False).ids
        if len(mark) != 1:
            raise ValueError("the tokenizer has no single id for a zero byte")
        self.mark, self.remember = mark[0], remember
        special = [t.content for t in self.whole.get_added_tokens_decoder().values()]
        self.odd = regex.compile("|".join([r"\s ", "\x00", *map(regex.escape, special)]))
        self.known, self.flat, self.sizes, self.second, self.used = IntMap(), np.zeros(0, np.uint16), np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64)

    def _forget(self) -> None:
        """Keep the more frequent pieces, at most half of `remember`; uses long ago count less."""
        most = self.remember // 2
        kept = np.flatnonzero(self.used > 1)
        if len(kept) > most:
            kept = np.sort(kept[np.argsort(-self.used[kept], kind="stable")[:most]])
        place = np.full(len(self.sizes), -1)
        place[kept] = np.arange(len(kept))
        filled = np.flatnonzero(self.known.keys != -1)
        keys, at = self.known.keys[filled], place[self.known.values[filled]]
        self.flat = self.flat[np.repeat(place >= 0, self.sizes)]
        self.sizes, self.second, self.used = self.sizes[kept], self.second[kept], self.used[kept] >> 1
        self.known = IntMap()
        self.known.put(keys[at >= 0], at[at >= 0])

    def encode(self, texts: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
        """16-bit ids of all texts in a row, and n + 1 offsets."""
        strings = [t or "" for t in texts.to_pylist()]
        odd = np.array([self.odd.search(t) is not None for t in strings], bool)
        data, offsets = text_buffer(texts)
        head = data == 32
        head[offsets[:-1][offsets[:-1] < offsets[1:]]] = True
        starts = np.flatnonzero(head)
        owner = np.searchsorted(offsets, starts, "right") - 1
        ends = np.concatenate([starts[1:], [len(data)]]).astype(np.int64)
        use = ~odd[owner]
        starts, ends, owner = starts[use], ends[use], owner[use]
        h = span_hashes(data, starts, ends).view(np.int64)
        h[h == -1] = 0
        again = span_hashes(data, starts, ends, second=True)
        if len(self.sizes) > self.remember:
            self._forget()
        piece = self.known.get(h)
        new = np.flatnonzero(piece < 0)
        if len(new):
            distinct, where = np.unique(h[new], return_index=True)
            where = new[where]
            raw = data.tobytes()
            self._learn(distinct, [raw[a:b].decode() for a, b in zip(starts[where].tolist(), ends[where].tolist())], again[where])
            piece[new] = self.known.get(h[new])
        self.used += np.bincount(piece, minlength=len(self.used))
        odd[owner[self.second[piece] != again]] = True
        begins = np.cumsum(self.sizes) - self.sizes
        counts = self.sizes[piece]
        total = np.concatenate([[0], np.cumsum(counts)])
        ids = self.flat[np.arange(int(total[-1])) + np.repeat(begins[piece] - total[:-1], counts)]
        cuts = total[np.searchsorted(owner, np.arange(len(strings) + 1))]
        if not odd.any():
            return ids, cuts
        parts = [np.array(self.whole.encode(t, add_special_tokens=False).ids, np.uint16) if o else ids[a:b] for t, o, a, b in zip(strings, odd.tolist(), cuts[:-1].tolist(), cuts[1:].tolist())]
        return np.concatenate(parts), np.concatenate([[0], np.cumsum([len(x) for x in parts])])

    def _learn(self, hashes: np.ndarray, pieces: list[str], second: np.ndarray) -> None:
        n = len(self.sizes)
        flat, sizes = [self.flat], [self.sizes]
        for at in range(0, len(pieces), 20_000):
            part = pieces[at : at + 20_000]
            ids = np.array(self.parts.encode_batch_fast(["\x00".join(part)], add_special_tokens=False)[0].ids, np.uint16)
            cuts = np.flatnonzero(ids == self.mark)
            sizes.append(np.diff(np.concatenate([[-1], cuts, [len(ids)]])) - 1)
            flat.append(np.delete(ids, cuts))
        self.flat, self.sizes = np.concatenate(flat), np.concatenate(sizes)
        self.second = np.concatenate([self.second, second])
        self.used = np.concatenate([self.used, np.zeros(len(second), np.int64)])
        self.known.put(hashes, np.arange(n, n + len(hashes)))


@lru_cache(maxsize=2)
def _encoder(path: str, remember: int) -> PieceEncoder:
    return PieceEncoder(path, remember)


def _encoding(p: TokenFiles, bounds: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = _encoder(p.tokenizer, p.remember)
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                docs = part.column("doc_id").to_numpy()
                ids, cuts = encoder.encode(part.column("text"))
                raw = np.insert(ids, cuts[1:], p.end_id).astype("<u2").tobytes()
                cuts = 2 * (cuts + np.arange(len(cuts)))
                shard = np.searchsorted(bounds, docs, "right")
                yield pa.RecordBatch.from_arrays([pa.array(shard, pa.int64()), part.column("doc_id"), pa.array([raw[a:b] for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist())], pa.binary())], names=["shard", "doc_id", "ids"])
            release()

    return run


# ---------------------------------------------------------------- the coding


@lru_cache(maxsize=1)
def _lengths() -> np.ndarray:
    """Lengths of the four ids that a control byte stands for."""
    return (np.arange(256)[:, None] >> np.array([0, 2, 4, 6]) & 3) + 1


def pack(values: np.ndarray) -> tuple[bytes, bytes]:
    """Control bytes and data bytes of unsigned 32-bit values."""
    values = np.ascontiguousarray(values, "<u4")
    size = 1 + (values > 0xFF).astype(np.uint8) + (values > 0xFFFF) + (values > 0xFFFFFF)
    codes = np.zeros(-(-len(values) // 4) * 4, np.uint8)
    codes[: len(values)] = size - 1
    control = codes.reshape(-1, 4) << np.array([0, 2, 4, 6], np.uint8)
    kept = np.arange(4)[None, :] < size[:, None]
    return np.bitwise_or.reduce(control, axis=1).astype(np.uint8).tobytes(), values.view(np.uint8).reshape(-1, 4)[kept].tobytes()


def unpack(control: bytes, data: bytes, n: int) -> np.ndarray:
    """The n values, by table lookup of lengths."""
    size = _lengths()[np.frombuffer(control, np.uint8)].ravel()[:n]
    at = np.cumsum(size) - size
    raw = np.concatenate([np.frombuffer(data, np.uint8), np.zeros(4, np.uint8)])
    out = np.zeros(n, np.uint32)
    for j in range(int(size.max()) if n else 0):
        out |= np.where(size > j, raw[at + j], 0).astype(np.uint32) << np.uint32(8 * j)
    return out


# ---------------------------------------------------------------- files


def _count_ids(table: pa.Table) -> pa.Table:
    n = np.bincount(np.frombuffer(b"".join(table.column("ids").to_pylist()), "<u2"), minlength=1 << 16)
    ids = np.flatnonzero(n)
    return pa.table({"id": pa.array(ids, pa.int32()), "n": pa.array(n[ids], pa.int64())})


_CHUNK = "shard long, chunk long, n_docs long, n_tokens long, doc_ids binary, sizes binary, control binary, data binary, ranked binary"


def _write_shard(table: pa.Table, ranks: pa.Table, p: TokenFiles) -> pa.Table:
    names = [x.split()[0] for x in _CHUNK.split(", ")]
    rows: dict[str, list] = {x: [] for x in names}
    if len(table):
        table = table.sort_by([("doc_id", "ascending"), ("ids", "ascending")])
        ranked = ranks.column("ranked")[0].as_py()
        rank = np.zeros(1 << 16, np.uint32)
        order = np.frombuffer(ranked, "<u2")
        rank[order] = np.arange(len(order))
        docs, blobs = table.column("doc_id").to_numpy(), table.column("ids").to_pylist()
        sizes = np.array([len(x) // 2 for x in blobs], np.int64)
        shard = table.column("shard")[0].as_py()
        which = (np.cumsum(sizes) - sizes) // p.chunk_ids
        for k, (a, b) in enumerate(zip(*[np.searchsorted(which, np.unique(which), side) for side in ("left", "right")])):
            control, data = pack(rank[np.frombuffer(b"".join(blobs[a:b]), "<u2")])
            values = (shard, k, int(b - a), int(sizes[a:b].sum()), docs[a:b].astype("<i8").tobytes(), sizes[a:b].astype("<i8").tobytes(), control, data, ranked if k == 0 else None)
            for name, value in zip(names, values):
                rows[name].append(value)
    release()
    kinds = [pa.int64()] * 4 + [pa.binary()] * 5
    return pa.table({k: pa.array(v, t) for (k, v), t in zip(rows.items(), kinds)})


def _bounds(docs: DataFrame, shard_bytes: int) -> np.ndarray:
    """The first doc_id of each shard. At most one for each shard and each task of the sort goes to the driver, where stretches of neighbouring tasks are put together again: shards follow from bytes, not from the number of tasks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first, held, last = None, 0, None
        for batch in batches:
            done = []
            for doc, n in zip(batch.column("doc_id").to_pylist(), batch.column("n").to_pylist()):
                if first is None or held + n > shard_bytes and doc != last:
                    if first is not None:
                        done.append((first, held))
                    first, held = doc, 0
                held, last = held + n, doc
            yield _stretches(done)
        if first is not None:
            yield _stretches([(first, held)])

    sizes = docs.select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n")).repartitionByRange("doc_id").sortWithinPartitions("doc_id")
    found = sizes.mapInArrow(run, "bound long, n long").toArrow().sort_by("bound")
    bounds, held = [], 0
    for bound, n in zip(found.column("bound").to_pylist(), found.column("n").to_pylist()):
        if not bounds or held + n > shard_bytes:
            bounds.append(bound)
            held = 0
        held += n
    return np.array(bounds, np.int64)


def _stretches(rows: list[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64()) for i in (0, 1)], names=["bound", "n"])


def write(docs: DataFrame, path: str, p: TokenFiles) -> None:
    """Encode all documents and write their files below path."""
    docs = plain(docs, doc_id="long", text="string").filter(F.col("doc_id").isNotNull())
    total = text_bytes(docs)
    bounds = _bounds(docs, max(p.shard_bytes, total >> 20)) if total > p.shard_bytes else np.zeros(0, np.int64)
    ids = docs.mapInArrow(_encoding(p, bounds), "shard long, doc_id long, ids binary")
    counts = ids.groupBy("shard").applyInArrow(_count_ids, "id int, n long").groupBy("id").agg(F.sum("n").alias("n"))
    # one row: the ids of the vocabulary that occur, most frequent first
    order = counts.groupBy(F.lit(0).alias("all")).agg(F.sort_array(F.collect_list(F.struct((-F.col("n")).alias("k"), "id"))).alias("v"))
    ranked = order.select(F.unhex(F.array_join(F.transform("v", lambda x: F.concat(F.lpad(F.hex(x["id"].bitwiseAND(255)), 2, "0"), F.lpad(F.hex(F.shiftright(x["id"], 8)), 2, "0"))), "")).alias("ranked"))
    ranks = ranked.select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(len(bounds)).cast("long"))).alias("shard"), "ranked")
    chunks = ids.groupBy("shard").cogroup(ranks.groupBy("shard")).applyInArrow(lambda a, b: _write_shard(a, b, p), _CHUNK)
    chunks.write.parquet(path)


def read(docs_path: str, spark) -> DataFrame:
    """doc_id, shard, chunk, position (within the chunk), n_tokens, first (ids before it in the chunk) and ids (32-bit, little-endian) of each document."""
    files = spark.read.schema(_CHUNK).parquet(docs_path)
    ranked = files.filter("ranked is not null").select("shard", F.col("ranked").alias("table"))
    return files.drop("ranked").join(ranked, "shard").mapInArrow(_decode, "shard long, chunk long, position long, doc_id long, first long, n_tokens long, ids binary")


def _decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for row in range(len(batch)):
            get = lambda name: batch.column(name)[row].as_py()  # noqa: B023, E731
            order = np.frombuffer(get("table"), "<u2").astype("<u4")
            docs, sizes = np.frombuffer(get("doc_ids"), "<i8"), np.frombuffer(get("sizes"), "<i8")
            ids = order[unpack(get("control"), get("data"), int(sizes.sum()))].tobytes()
            ends = np.cumsum(sizes)
            n = len(docs)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([get("shard")] * n, pa.int64()),
                    pa.array([get("chunk")] * n, pa.int64()),
                    pa.array(np.arange(n), pa.int64()),
                    pa.array(docs),
                    pa.array(ends - sizes),
                    pa.array(sizes),
                    pa.array([ids[4 * (e - s) : 4 * e] for s, e in zip(sizes.tolist(), ends.tolist())], pa.binary()),
                ],
                names=["shard", "chunk", "position", "doc_id", "first", "n_tokens", "ids"],
            )


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in _decode(batches):
        crc = pa.array([zlib.crc32(x) for x in batch.column("ids").to_pylist()], pa.int64())
        yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in ("shard", "chunk", "doc_id", "first", "n_tokens")], crc], names=["shard", "chunk", "doc_id", "first", "n_tokens", "ids_crc32"])


def digests(path: str, spark) -> DataFrame:
    """doc_id, start, n_tokens and ids_crc32 of each document, from the files alone."""
    files = spark.read.schema(_CHUNK).parquet(path)
    ranked = files.filter("ranked is not null").select("shard", F.col("ranked").alias("table"))
    rows = files.drop("ranked").join(ranked, "shard").mapInArrow(_digest, "shard long, chunk long, doc_id long, first long, n_tokens long, ids_crc32 long")
    # ids before each chunk: a running sum within shards, and one over the few sums of shards
    from pyspark.sql import Window

    chunks = files.select("shard", "chunk", "n_tokens")
    shards = chunks.groupBy("shard").agg(F.sum("n_tokens").alias("n"))
    before = shards.select("shard", (F.sum("n").over(Window.orderBy("shard")) - F.col("n")).alias("before"))
    inside = chunks.select("shard", "chunk", (F.sum("n_tokens").over(Window.partitionBy("shard").orderBy("chunk")) - F.col("n_tokens")).alias("inside"))
    starts = inside.join(before, "shard").select("shard", "chunk", (F.col("before") + F.col("inside")).alias("base"))
    return rows.join(starts, ["shard", "chunk"]).select("doc_id", (F.col("base") + F.col("first")).alias("start"), "n_tokens", "ids_crc32")


def encoded(docs: DataFrame, p: TokenFiles) -> DataFrame:
    """Write the files of docs in the shared folder and give back their digests."""
    spark = docs.sparkSession
    path = work_path(spark, "tokens")
    write(docs, path, p)
    return digests(path, spark)
