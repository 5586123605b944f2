"""Text quality by compression (operator 8): zstandard dictionaries built from good and bad labelled text.

A text is compressed twice, with a dictionary of good text and with one of bad text. The
difference of the two sizes, over the text's length, says which it is closer to. A logistic
calibration turns the difference, with the compression ratio it is to be read against, into the
probability of label 1: text that repeats itself is small under either dictionary.

Fitting reads a bounded sample: at most `most_per_class` labelled documents of each class, those
with the smallest hash of doc_id, so the same sample at any parallelism. Half of them make the
dictionaries, the others calibrate. Scoring is a map over Arrow batches; dictionaries and weights
(a few hundred KB, whatever the corpus) go to the executors with the function.

Edges: null and empty texts have length 0 and get the score of the calibration at length 0; equal
texts get equal scores. Labels with a null quality are not used. Rows with a null doc_id are scored
like others and are not held out. Without labelled text of both classes (or with an empty table)
every score is the share of label 1 among the labels used, 0.5 without any. Other columns are
ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import plain, slices, text_buffer, trimmed


@dataclass(frozen=True)
class Fit:
    most_per_class: int = 3000
    dictionary_bytes: int = 96 << 10
    level: int = 3
    rounds: int = 60
    ridge: float = 1e-3


@dataclass(frozen=True)
class QualityModel:
    """Two dictionaries and the calibration; without dictionaries, a constant."""

    good: bytes
    bad: bytes
    weights: tuple[float, ...]
    centre: tuple[float, ...]
    scale: tuple[float, ...]
    constant: float
    level: int


def held_out(doc_id: Column, folds: int = 5) -> Column:
    """Whether a document is in the fold that fitting never sees."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(folds)) == 0, F.lit(False))


@lru_cache(maxsize=4)
def _compressors(good: bytes, bad: bytes, level: int) -> tuple[zstandard.ZstdCompressor, zstandard.ZstdCompressor]:
    out = []
    for content in (good, bad):
        d = zstandard.ZstdCompressionDict(content)
        d.precompute_compress(level=level)
        out.append(zstandard.ZstdCompressor(level=level, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False))
    return out[0], out[1]


def _measures(texts: list[bytes], good: bytes, bad: bytes, level: int) -> np.ndarray:
    """Calibration inputs of each text: size difference over length, ratio and their shapes, and length."""
    a, b = _compressors(good, bad, level)
    n = np.array([len(x) for x in texts], float)
    g = np.array([len(a.compress(x)) for x in texts], float)
    w = np.array([len(b.compress(x)) for x in texts], float)
    length = n + 16
    diff, ratio = (g - w) / length, np.minimum(g, w) / length
    return np.stack([diff, np.abs(diff), ratio, np.log(ratio + 0.01), np.maximum(0.2 - ratio, 0), np.log(length), diff * np.log(length)], 1)


def _logistic(x: np.ndarray, y: np.ndarray, rounds: int, ridge: float) -> np.ndarray:
    """Weights and bias by Newton's method; classes as they come, so that scores are probabilities."""
    x = np.concatenate([x, np.ones((len(x), 1))], 1)
    w = np.zeros(x.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge * len(y) * np.eye(len(w)), x.T @ (y - p) - ridge * len(y) * w)
        w = w + step
        if np.abs(step).max() < 1e-6:
            break
    return w


def _dictionary(samples: list[bytes], size: int) -> bytes:
    """A trained dictionary; where zstandard finds too little to train on, the samples' own bytes."""
    try:
        return zstandard.train_dictionary(size, samples).as_bytes()
    except zstandard.ZstdError:
        return b"\n".join(samples)[:size]


def fit_texts(good: list[bytes], bad: list[bytes], share: float | None = None, fit: Fit = Fit()) -> QualityModel:
    """share: of label 1 among all labels, where the classes were sampled apart."""
    n_good, n_bad = len(good), len(bad)
    constant = share if share is not None else n_good / (n_good + n_bad) if n_good + n_bad else 0.5
    if min(n_good, n_bad) < 4:
        return QualityModel(b"", b"", (), (), (), constant, fit.level)
    kept, tried = (good[::2], bad[::2]), (good[1::2], bad[1::2])
    d = [_dictionary([x for x in part if x], fit.dictionary_bytes) for part in kept]
    x = _measures([*tried[0], *tried[1]], d[0], d[1], fit.level)
    y = np.concatenate([np.ones(len(tried[0])), np.zeros(len(tried[1]))])
    centre, scale = x.mean(0), x.std(0) + 1e-9
    w = _logistic((x - centre) / scale, y, fit.rounds, fit.ridge)
    w[-1] += np.log(constant / (1 - constant)) - np.log(len(tried[0]) / len(tried[1]))  # back to the classes' true shares
    return QualityModel(d[0], d[1], tuple(w), tuple(centre), tuple(scale), constant, fit.level)


def score_texts(texts: list[bytes], m: QualityModel) -> np.ndarray:
    if not m.weights:
        return np.full(len(texts), m.constant)
    x = (_measures(texts, m.good, m.bad, m.level) - np.array(m.centre)) / np.array(m.scale)
    return 1 / (1 + np.exp(-np.clip(x @ np.array(m.weights[:-1]) + m.weights[-1], -30, 30)))


def fit_model(docs: DataFrame, labels: DataFrame, fit: Fit = Fit()) -> QualityModel:
    """A model from the labelled rows that are not held out."""
    docs, labels = plain(docs, doc_id="long", text="string"), plain(labels, doc_id="long", quality="int")
    usable = labels.filter(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    counts = {r["quality"]: r["n"] for r in usable.groupBy("quality").agg(F.count(F.lit(1)).alias("n")).collect()}
    total = sum(counts.values())
    parts = [usable.filter(F.col("quality") == q).orderBy(F.xxhash64("doc_id"), "doc_id").limit(fit.most_per_class) for q in (0, 1)]
    sample = parts[0].union(parts[1])  # at most 2 * most_per_class ids: small enough to broadcast, by their number
    rows = docs.join(F.broadcast(sample), "doc_id").select("doc_id", "text", "quality").collect()
    rows.sort(key=lambda r: (zlib.crc32(str(r["doc_id"]).encode()), r["doc_id"], r["text"] or ""))
    texts = {q: [(r["text"] or "").encode() for r in rows if r["quality"] == q] for q in (0, 1)}
    return fit_texts(texts[1], texts[0], counts.get(1, 0) / total if total else None, fit)


#: Bytes of text that are copied out of a batch at a time.
_SLICE = 1 << 20


def _texts(batch: pa.RecordBatch) -> list[bytes]:
    data, offsets = text_buffer(batch.column("text"))
    raw = data.tobytes()
    return [raw[a:b] for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())]


def scored(docs: DataFrame, model: QualityModel) -> DataFrame:
    """doc_id and score of each document."""
    docs = plain(docs, doc_id="long", text="string")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", _SLICE):
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(score_texts(_texts(part), model), pa.float64())], names=["doc_id", "score"])

    return docs.mapInArrow(trimmed(run), "doc_id long, score double")


def judged(docs: DataFrame, labels: DataFrame, fit: Fit = Fit(), threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score and predicted of each document."""
    found = scored(docs, fit_model(docs, labels, fit))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def filtered(docs: DataFrame, model: QualityModel, threshold: float = 0.3) -> DataFrame:
    """The documents that are not rejected, all columns as they were. Scored within the row's own batch, so that texts are not moved."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", _SLICE):
                yield part.filter(pa.array(score_texts(_texts(part), model) >= threshold))

    return docs.mapInArrow(trimmed(run), docs.schema)
