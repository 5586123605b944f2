"""Telephony audio columns (operator 3): companded samples, ADPCM blocks and resampled PCM.

mu-law and A-law codes are expanded by lookup tables of 256 entries. IMA ADPCM is decoded in
numpy across blocks: blocks do not depend on each other, so one step treats the same nibble of
every block. Decoded speech is resampled to the target rate by a windowed-sinc polyphase filter
and can be stored as 16-bit PCM.

The stored form is a RIFF/WAVE file. Its data chunk holds the bytes as they came, as 8-bit mu-law or
A-law codes or as ADPCM blocks, so storing loses nothing, whatever the bytes are; PCM is what reading
gives. Which format a payload is stored in follows from its own checksum, so equal payloads are stored
alike and every format is met in any table. `store` writes the files as a Parquet table; `read_back`
reads that table again and takes all its columns from there: digests, features, and the resampled
speech as 16-bit PCM files, which are stored wherever its result is written.

Edges: null and empty payloads make files with an empty data chunk unless they are padded first;
files that are cut short, or of a format not listed, raise ValueError with the reason. Rows that
repeat are stored each on its own, with equal bytes; a null doc_id stays null; an empty table stores no
files; other columns are ignored. Texts are stored whole, up to the 2 GB that an Arrow cell may have.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import plain, slices, text_buffer, work_path

PCM, ALAW, MULAW, IMA_ADPCM = 1, 6, 7, 17

# The quantizer steps of IMA ADPCM and what each code adds to the step's index.
_STEPS = np.array([7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118, 130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060, 1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484, 7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767])
_MOVES = np.array([-1, -1, -1, -1, 2, 4, 6, 8])


@lru_cache(maxsize=None)
def mulaw_table() -> np.ndarray:
    """16-bit samples of the 256 mu-law codes, by the rule of G.711."""
    code = ~np.arange(256) & 0xFF
    value = (((code & 0x0F) << 3) + 0x84) << ((code >> 4) & 7)
    return np.where(code & 0x80, 0x84 - value, value - 0x84).astype(np.int16)


@lru_cache(maxsize=None)
def alaw_table() -> np.ndarray:
    """16-bit samples of the 256 A-law codes, by the rule of G.711."""
    code = np.arange(256) ^ 0x55
    low, part = (code & 0x0F) << 4, (code >> 4) & 7
    value = np.where(part == 0, low + 8, (low + 0x108) << np.maximum(part - 1, 0))
    return np.where(code & 0x80, value, -value).astype(np.int16)


def expand(codes: bytes | np.ndarray, law: int) -> np.ndarray:
    table = {MULAW: mulaw_table, ALAW: alaw_table}[law]()
    return table[np.frombuffer(codes, np.uint8) if isinstance(codes, bytes) else codes]


def compress_mulaw(samples: np.ndarray) -> np.ndarray:
    """The nearest code of each sample; expanding and compressing again gives the same code, but for the second zero."""
    order = np.argsort(mulaw_table(), kind="stable")
    levels = mulaw_table()[order].astype(np.int64)
    at = np.clip(np.searchsorted(levels, samples), 1, 255)
    nearer = np.abs(levels[at - 1] - samples) <= np.abs(levels[at] - samples)
    return order[np.where(nearer, at - 1, at)].astype(np.uint8)


def decode_adpcm(data: bytes, block_align: int) -> np.ndarray:
    """Mono IMA ADPCM: a head of 4 bytes in each block (first sample, step index), then two samples a byte, low nibble first."""
    if block_align < 5:
        raise ValueError(f"an ADPCM block of {block_align} bytes has no samples")
    if not data:
        return np.zeros(0, np.int16)
    n = -(-len(data) // block_align)
    last = len(data) - (n - 1) * block_align
    if last < 4:
        raise ValueError("the last ADPCM block is cut in its head")
    blocks = np.zeros((n, block_align), np.uint8)
    blocks.ravel()[: len(data)] = np.frombuffer(data, np.uint8)
    out = np.empty((n, 1 + 2 * (block_align - 4)), np.int32)
    sample = blocks[:, 0].astype(np.int32) | blocks[:, 1].view(np.int8).astype(np.int32) << 8
    index = np.minimum(blocks[:, 2].astype(np.int32), 88)
    out[:, 0] = sample
    for i in range(2 * (block_align - 4)):
        code = (blocks[:, 4 + i // 2] >> (4 * (i % 2))) & 15
        step = _STEPS[index]
        size = step >> 3
        size = size + np.where(code & 4, step, 0) + np.where(code & 2, step >> 1, 0) + np.where(code & 1, step >> 2, 0)
        sample = np.clip(sample + np.where(code & 8, -size, size), -32768, 32767)
        index = np.clip(index + _MOVES[code & 7], 0, 88)
        out[:, i + 1] = sample
    return out.ravel()[: (n - 1) * out.shape[1] + 1 + 2 * (last - 4)].astype(np.int16)


def encode_adpcm(samples: np.ndarray, block_align: int) -> bytes:
    """The encoder that goes with decode_adpcm, across blocks; the last block is filled up with its last sample."""
    per = 1 + 2 * (block_align - 4)
    if not len(samples):
        return b""
    n = -(-len(samples) // per)
    x = np.concatenate([samples, np.full(n * per - len(samples), samples[-1])]).astype(np.int32).reshape(n, per)
    blocks = np.zeros((n, block_align), np.uint8)
    sample, index = x[:, 0].copy(), np.zeros(n, np.int32)
    blocks[:, 0], blocks[:, 1] = sample & 255, (sample >> 8) & 255
    for i in range(per - 1):
        step = _STEPS[index]
        rest = x[:, i + 1] - sample
        code = np.where(rest < 0, 8, 0)
        rest = np.abs(rest)
        size = step >> 3
        for bit, part in ((4, step), (2, step >> 1), (1, step >> 2)):
            has = rest >= part
            code |= np.where(has, bit, 0)
            rest = rest - np.where(has, part, 0)
            size = size + np.where(has, part, 0)
        sample = np.clip(sample + np.where(code & 8, -size, size), -32768, 32767)
        index = np.clip(index + _MOVES[code & 7], 0, 88)
        blocks[:, 4 + i // 2] |= (code << (4 * (i % 2))).astype(np.uint8)
    return blocks.tobytes()


@lru_cache(maxsize=None)
def _sinc(up: int, down: int, zeros: int = 8) -> np.ndarray:
    """Polyphase rows of a low-pass filter: one for each of the `up` phases of an output sample."""
    cut = min(1.0, up / down)
    half = int(np.ceil(zeros / cut))
    taps = np.arange(-half, half + 1)
    phase = np.arange(up)[:, None] / up
    x = (taps[None, :] - phase) * cut
    window = 0.5 + 0.5 * np.cos(np.pi * np.clip((taps[None, :] - phase) / (half + 1), -1, 1))
    rows = cut * np.sinc(x) * window
    return (rows / rows.sum(1, keepdims=True)).astype(np.float32)


def resample(samples: np.ndarray, rate: int, to: int) -> np.ndarray:
    """16-bit samples at another rate."""
    if rate == to or not len(samples):
        return samples.astype(np.int16)
    g = int(np.gcd(rate, to))
    up, down = to // g, rate // g
    bank = _sinc(up, down)
    half = bank.shape[1] // 2
    x = np.pad(samples.astype(np.float32), half, mode="edge")
    n = -(-len(samples) * up // down)
    out = np.empty(n, np.float32)
    for phase in range(up):  # outputs that share a phase are one correlation with a stride
        mine = np.flatnonzero((np.arange(min(n, up)) * down) % up == phase)
        for first in mine.tolist():
            at = np.arange(first, n, up)
            centre = at * down // up
            acc = np.zeros(len(at), np.float32)
            for j in np.flatnonzero(np.abs(bank[phase]) > 1e-7).tolist():  # the phase that meets the samples has one tap
                start = int(centre[0]) + j
                taken = x[start : start + down * (len(at) - 1) + 1 : down] if len(at) > 1 else x[start : start + 1]
                acc += bank[phase, j] * taken
            out[first::up] = acc
    return np.clip(np.rint(out), -32768, 32767).astype(np.int16)


def wav(data: bytes, code: int, rate: int, bits: int, block_align: int, note: bytes = b"") -> bytes:
    """A mono RIFF/WAVE file; a note goes into a chunk of its own, which players pass over."""
    extra = struct.pack("<HH", 2, 1 + 2 * (block_align - 4)) if code == IMA_ADPCM else b"" if code == PCM else struct.pack("<H", 0)
    speed = rate * block_align // (1 + 2 * (block_align - 4)) if code == IMA_ADPCM else rate * block_align
    form = struct.pack("<HHIIHH", code, 1, rate, speed, block_align, bits) + extra
    body = b"WAVE" + b"fmt " + struct.pack("<I", len(form)) + form + (b"size" + struct.pack("<I", len(note)) + note if note else b"") + b"data" + struct.pack("<I", len(data)) + data + b"\x00" * (len(data) % 2)
    return b"RIFF" + struct.pack("<I", len(body)) + body


def read_wav(file: bytes) -> tuple[int, int, int, bytes]:
    """Format code, rate, block size and stored bytes of a mono RIFF/WAVE file."""
    if file[:4] != b"RIFF" or file[8:12] != b"WAVE":
        raise ValueError("not a RIFF/WAVE file")
    at, form = 12, None
    while at + 8 <= len(file):
        name, size = file[at : at + 4], struct.unpack("<I", file[at + 4 : at + 8])[0]
        body = file[at + 8 : at + 8 + size]
        if len(body) < size:
            raise ValueError("the file is cut short")
        if name == b"fmt ":
            form = struct.unpack("<HHIIHH", body[:16])
        elif name == b"data":
            if form is None:
                break
            return form[0], form[2], form[4], body
        at += 8 + size + size % 2
    raise ValueError("no fmt and data chunks")


def payload_size(file: bytes) -> int:
    """Bytes of the payload before it was filled up, as the file tells."""
    at = file.find(b"size", 12, 64)
    if at < 0:
        raise ValueError("the file does not tell its payload's size")
    return struct.unpack("<Q", file[at + 8 : at + 16])[0]


def decode_all(heads: list[tuple[int, int, int, bytes]]) -> list[np.ndarray]:
    """16-bit samples of several files as read_wav gives them; whole ADPCM blocks of all files of one block size are decoded together."""
    out: list[np.ndarray | None] = [None] * len(heads)
    together: dict[int, list[int]] = {}
    for i, (code, rate, block, data) in enumerate(heads):
        if code == IMA_ADPCM and len(data) % block == 0:
            together.setdefault(block, []).append(i)
        else:
            out[i] = samples_of(code, block, data)
    for block, mine in together.items():
        per = 1 + 2 * (block - 4)
        every = decode_adpcm(b"".join(heads[i][3] for i in mine), block)
        ends = np.cumsum([len(heads[i][3]) // block * per for i in mine])
        for i, x in zip(mine, np.split(every, ends[:-1])):
            out[i] = x
    return out


def samples_of(code: int, block: int, data: bytes) -> np.ndarray:
    if code in (MULAW, ALAW):
        return expand(data, code)
    if code == IMA_ADPCM:
        return decode_adpcm(data, block)
    if code == PCM and block == 2:
        return np.frombuffer(data, "<i2")
    raise ValueError(f"format {code} with blocks of {block} bytes is not read")


def decode(file: bytes) -> tuple[np.ndarray, int]:
    """16-bit samples and rate of a file in any of the formats above."""
    code, rate, block, data = read_wav(file)
    return samples_of(code, block, data), rate


def features(samples: np.ndarray, frame: int = 160) -> str:
    """Duration, level and zero crossings of decoded speech, and the loudness of its frames in eight bands, as one string."""
    if not len(samples):
        return "n=0"
    n = -(-len(samples) // frame)
    frames = np.zeros((n, frame))
    frames.ravel()[: len(samples)] = samples
    energy = np.einsum("ij,ij->i", frames, frames)
    level = np.sort(10 * np.log10(energy / frame + 1))
    negative = samples < 0
    crossings = int(np.count_nonzero(negative[1:] != negative[:-1]))
    at = (n - 1) * np.array([0, 10, 25, 50, 75, 90, 100]) / 100
    low = at.astype(np.int64)
    bands = level[low] + (level[np.minimum(low + 1, n - 1)] - level[low]) * (at - low)
    peak = max(int(samples.max()), -int(samples.min()))
    return f"n={len(samples)};rms={np.sqrt(energy.sum() / len(samples)):.3f};mean={int(samples.sum(dtype=np.int64)) / len(samples):.3f};peak={peak};zc={crossings};db=" + ",".join(f"{b:.2f}" for b in bands)


_STORED = "doc_id long, media binary"
_OUT = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, codec string, feature string, pcm binary"

#: Formats of the stored files and their block sizes. The unit of payloads is a multiple of each.
CODECS = ((MULAW, 1), (ALAW, 1), (IMA_ADPCM, 64))
_NAMES = {MULAW: "mu-law", ALAW: "a-law", IMA_ADPCM: "ima-adpcm"}


def packed(raw: bytes, unit: int, rate: int) -> bytes:
    """The file of a payload: its bytes filled up with 255, behind a chunk that tells how many they were."""
    padded = raw + b"\xff" * (max(unit, -(-len(raw) // unit) * unit) - len(raw))
    code, block = CODECS[zlib.crc32(padded) % len(CODECS)]
    return wav(padded, code, rate, 4 if code == IMA_ADPCM else 8, block, struct.pack("<Q", len(raw)))


def stored(docs: DataFrame, unit: int = 576, rate: int = 8000, column: str = "text", slice_bytes: int = 1 << 20) -> DataFrame:
    """doc_id and the file (media) of each text's bytes."""
    if any(unit % block for _, block in CODECS):
        raise ValueError(f"payloads of multiples of {unit} bytes do not fill ADPCM blocks")
    docs = plain(docs, doc_id="long", **{column: "string"})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, column, slice_bytes):
                data, offsets = text_buffer(part.column(column))
                media = [packed(data[a:b].tobytes(), unit, rate) for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(media, pa.binary())], names=["doc_id", "media"])

    return docs.mapInArrow(run, _STORED)


def read_back(files: DataFrame, to: int = 16000, slice_bytes: int = 1 << 19) -> DataFrame:
    """What stored files hold, from the files alone: the payload's digests and the file's, and the speech resampled to rate `to` with its features."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "media", slice_bytes):
                files_ = part.column("media").to_pylist()
                heads = [read_wav(media) for media in files_]
                speech = decode_all(heads)
                rows: list[tuple] = []
                for media, (code, rate, _, back), samples in zip(files_, heads, speech):
                    pcm = resample(samples, rate, to)
                    rows.append((payload_size(media), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-32:]), len(media), hashlib.sha256(media).hexdigest(), _NAMES[code], features(pcm, to // 50), wav(pcm.tobytes(), PCM, to, 16, 2)))
                kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.binary()]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *[pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)]], names=[x.split()[0] for x in _OUT.split(", ")])

    return files.mapInArrow(run, _OUT)


def store(docs: DataFrame, path: str, **options) -> None:
    """Write the files of docs below path."""
    stored(docs, **options).write.option("compression", "zstd").parquet(path)


def store_payloads(docs: DataFrame, unit: int = 576, to: int = 16000, **options) -> DataFrame:
    """Store the files of docs in the shared folder and read them back."""
    spark = docs.sparkSession
    path = work_path(spark, "media")
    store(docs, path, unit=unit, **options)
    return read_back(spark.read.schema(_STORED).parquet(path), to)
