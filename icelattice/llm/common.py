"""What the text operators share: shared work folders, sizes, and numpy kernels over Arrow text.

The kernels look at a whole Arrow batch at once: the UTF-8 bytes of all its texts lie in one
buffer, and words, shingles and hashes are found in that buffer without a Python loop over
words.
"""

from __future__ import annotations

import atexit
import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

U64 = np.uint64

try:
    _TRIM = ctypes.CDLL(None).malloc_trim
except (AttributeError, OSError):  # not glibc
    _TRIM = None
_MIX1 = U64(0xFF51AFD7ED558CCD)
_MIX2 = U64(0xC4CEB9FE1A85EC53)


# ---------------------------------------------------------------- shared folder


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors and the driver share: spark.checkpoint.dir, as the session has it.

    Only where it is unset (tests on one machine) a temporary folder is made and set; with a master
    that is not local ValueError is raised, as other machines would not see that folder.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir is unset: driver and executors need a folder they share")
    made = _LOCAL.get("dir")
    if made is None:
        made = _LOCAL["dir"] = tempfile.mkdtemp(prefix="icelattice-")
        spark.sparkContext.setCheckpointDir(f"file://{made}/rdd")
    return f"file://{made}"


_LOCAL: dict[str, str] = {}


def work_path(spark: SparkSession, name: str) -> str:
    """A new path below the shared folder; it goes when the driver's Python ends."""
    path = f"{shared_dir(spark)}/icelattice-{uuid.uuid4().hex[:12]}/{name}"
    atexit.register(_remove, spark, path.rpartition("/")[0])
    return path


def _remove(spark: SparkSession, path: str) -> None:
    sc = spark.sparkContext
    if sc._jsc is None or sc._jsc.sc().isStopped():
        return
    hadoop = sc._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(sc._jsc.hadoopConfiguration()).delete(hadoop, True)


def remove_path(spark: SparkSession, path: str) -> None:
    """Delete a work table that no later step reads."""
    _remove(spark, path)


def staged(df: DataFrame, name: str) -> DataFrame:
    """Write df as a table in the shared folder and read it again: lineage ends here, and a lost executor costs nothing."""
    spark = df.sparkSession
    path = work_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def text_bytes(docs: DataFrame, column: str = "text") -> int:
    """Total bytes of a column, counted over all rows; numbers of buckets follow from it."""
    return docs.select(F.sum(F.octet_length(column)).alias("n")).first()["n"] or 0


def plain(df: DataFrame, **kinds: str) -> DataFrame:
    """The named columns alone, by name and cast to the types given; other columns, whatever they are called, are left out."""
    return df.select(*[F.col(f"`{name}`").cast(kind).alias(name) for name, kind in kinds.items()])


# ---------------------------------------------------------------- Arrow and numpy


def text_buffer(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of all texts in a row, and n + 1 offsets; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    column = column.fill_null(b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "") if column.null_count else column
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    n, at = len(column), column.offset
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64 if wide else np.int32)[at : at + n + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(table: pa.Table | pa.RecordBatch, column: str, most: int) -> Iterator[pa.Table | pa.RecordBatch]:
    """Cut rows into runs of about `most` bytes of a text column, so that numpy's temporaries stay small."""
    _, offsets = text_buffer(table.column(column))
    start, n = 0, len(offsets) - 1
    while start < n:
        end = max(start + 1, int(np.searchsorted(offsets, offsets[start] + most, "right")) - 1)
        yield table.slice(start, end - start)
        start = end


def release() -> None:
    """Give freed memory back to the system: Python workers live on, and share their executor's memory with its JVM."""
    pa.default_memory_pool().release_unused()
    if _TRIM is not None:
        _TRIM(0)


def freed(result: pa.Table) -> pa.Table:
    """The result of a call that has returned; what the call's own variables held is given back to the system."""
    release()
    return result


def trimmed(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """run, with memory given back before the first batch and after the last, when its own variables are gone: a worker keeps nothing of a task for the next stage but what the operator remembers."""

    def trimming(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        yield from run(batches)
        release()

    return trimming


def mix(h: np.ndarray) -> np.ndarray:
    """Finalise 64-bit hashes (a bijection)."""
    h = h ^ (h >> U64(33))
    h = h * _MIX1
    h ^= h >> U64(33)
    h *= _MIX2
    h ^= h >> U64(33)
    return h


BASE = U64(0x9E3779B97F4A7C15)
_BASE_INVERSE = U64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_BYTE = mix(np.arange(1, 257, dtype=np.uint64))


def _powers(base: np.uint64, n: int) -> np.ndarray:
    p = np.full(n, base, np.uint64)
    if n:
        p[0] = 1
    return np.multiply.accumulate(p)


_SECOND = U64(0xD1342543DE82EF95)
_SECOND_INVERSE = U64(pow(0xD1342543DE82EF95, -1, 1 << 64))
_SECOND_BYTE = mix(np.arange(70001, 70257, dtype=np.uint64))


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, second: bool = False) -> np.ndarray:
    """A 64-bit hash of each span of bytes, by one pass of prefix sums of a polynomial; second: another one, with another base and other values of bytes."""
    n = len(data)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((_SECOND_BYTE if second else _BYTE)[data] * _powers(_SECOND if second else BASE, n), out=sums[1:])
    inverse = _powers(_SECOND_INVERSE if second else _BASE_INVERSE, n + 1)
    return mix((sums[ends] - sums[starts]) * inverse[starts] + (ends - starts).astype(np.uint64))


_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and text numbers of the words (runs without ASCII white space) of a buffer of texts."""
    inside = ~_SPACE[data]
    first = np.zeros(len(data), bool)
    cuts = offsets[:-1][offsets[:-1] < offsets[1:]]
    first[cuts] = True
    before = np.empty(len(data), bool)
    if len(data):
        before[0] = False
        before[1:] = inside[:-1]
    starts = np.flatnonzero(inside & (first | ~before))
    last = np.zeros(len(data), bool)
    last[offsets[1:][offsets[:-1] < offsets[1:]] - 1] = True
    after = np.empty(len(data), bool)
    if len(data):
        after[-1] = False
        after[:-1] = inside[1:]
    ends = np.flatnonzero(inside & (last | ~after)) + 1
    return starts, ends, np.searchsorted(offsets, starts, "right") - 1


_STEPS = [U64(x) for x in (0x9FB21C651E98DF25, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3, 0x1D8E4E27C47D124F, 0xEB44ACCAB455D165)]


def shingle_hashes(words: np.ndarray, owner: np.ndarray, n_texts: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all k-word shingles with their text numbers; a text of 1 to k - 1 words gives its whole sequence as one."""
    counts = np.bincount(owner, minlength=n_texts)
    n = len(words)
    full, of = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    if n >= k:
        h = np.zeros(n - k + 1, np.uint64)
        for j in range(k):
            h += mix(words[j : n - k + 1 + j] * _STEPS[j % 8] + U64(j))
        same = owner[: n - k + 1] == owner[k - 1 :]
        full, of = mix(h[same]), owner[: n - k + 1][same]
    short = np.flatnonzero((counts > 0) & (counts < k))
    if len(short):
        begin = np.concatenate([[0], np.cumsum(counts)])[short]
        h = np.full(len(short), U64(0x5851F42D4C957F2D)) + counts[short].astype(np.uint64)
        for j in range(k - 1):
            has = counts[short] > j
            h[has] = mix(h[has] * _STEPS[j % 8] + words[begin[has] + j])
        full, of = np.concatenate([full, h]), np.concatenate([of, short])
        order = np.argsort(of, kind="stable")
        full, of = full[order], of[order]
    return full, of


# ---------------------------------------------------------------- a hash map in numpy


_NONE = np.int64(-1)


class IntMap:
    """64-bit integers to integers, looked up and filled by arrays. -1 is never a key and means missing as a value."""

    def __init__(self, room: int = 1 << 12):
        self.keys, self.values, self.n = np.full(room, _NONE), np.full(room, _NONE), 0

    def get(self, keys: np.ndarray) -> np.ndarray:
        mask = len(self.keys) - 1
        at = (mix(keys.astype(np.uint64)) & U64(mask)).astype(np.int64)
        have = self.keys[at]
        out = np.where(have == keys, self.values[at], _NONE)
        open_ = np.flatnonzero((have != keys) & (have != _NONE))
        while len(open_):
            at[open_] = (at[open_] + 1) & mask
            have, wanted = self.keys[at[open_]], keys[open_]
            hit = have == wanted
            out[open_[hit]] = self.values[at[open_[hit]]]
            open_ = open_[~hit & (have != _NONE)]
        return out

    def put(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Add distinct keys that are not in the map."""
        while 2 * (self.n + len(keys)) > len(self.keys):
            old = self.keys != _NONE
            k, v = self.keys[old], self.values[old]
            self.__init__(2 * len(self.keys))
            self._fill(k, v)
        self._fill(keys, values)

    def _fill(self, keys: np.ndarray, values: np.ndarray) -> None:
        mask = len(self.keys) - 1
        at = (mix(keys.astype(np.uint64)) & U64(mask)).astype(np.int64)
        open_ = np.arange(len(keys))
        while len(open_):
            free = open_[self.keys[at[open_]] == _NONE]
            self.keys[at[free]] = keys[free]
            won = free[self.keys[at[free]] == keys[free]]
            self.values[at[won]] = values[won]
            done = np.zeros(len(keys), bool)
            done[won] = True
            open_ = open_[~done[open_]]
            at[open_] = (at[open_] + 1) & mask
        self.n += len(keys)
