"""Each text operator against brute force, an exact round trip or held-out accuracy, and on hard tables."""

import hashlib
import random
import re
import time
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest

_tokenizer_assets = pytest.importorskip("icelattice._tokenizer_assets")

from icelattice.llm import compress_quality, html_blocks, license_scan, minmax_dedup, piece_transducer, suffix_dedup, telephony, template_leaks, token_files, url_filter  # noqa: E402
from icelattice.llm.lyndon import suffix_arrays  # noqa: E402

BPE = str(_tokenizer_assets.path("byte_bpe_50k.json"))
PIECES = str(_tokenizer_assets.path("piece_bpe_32k.model"))
KIND = "doc_id long, text string, batch string, kind int, rest string, score double"


def words(rng, n, vocabulary=400):
    return " ".join(f"w{rng.randrange(vocabulary)}" for _ in range(n))


def hard_rows():
    """Nulls in any column, empty and very long texts, ties, repeated rows; extra columns with clashing names."""
    rng = random.Random(4)
    base = words(rng, 120)
    out = [(0, None), (1, ""), (2, "a"), (3, base), (4, base), (5, base), (6, words(rng, 60) + " " + base[:200]), (7, "é" * 80), (8, "x " + "é" * 80), (9, words(rng, 20_000)), (10, " \n\t "), (11, "Word " * 200)]
    for i in range(12, 60):
        w = base.split()
        for _ in range(rng.choice([1, 2, 6, 14])):
            w[rng.randrange(120)] = f"e{rng.randrange(10**6)}"
        out.append((i, " ".join(w)))
    return [(d, t, "b", 1, None, 0.5) for d, t in out]


@pytest.fixture(scope="module")
def hard(spark):
    return spark.createDataFrame(hard_rows(), KIND)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], KIND)


def texts(df):
    return sorted((r["doc_id"], r["text"] or "") for r in df.collect())


# ---------------------------------------------------------------- 1


def test_suffix_arrays():
    rng = random.Random(1)
    for _ in range(150):
        blocks = []
        for _b in range(rng.randint(1, 5)):
            n, a = rng.choice([0, 1, 2, 5, 20, 60]), rng.choice([1, 2, 3, 26])
            s = [rng.randint(1, a) for _i in range(n)]
            blocks.append((s[:5] * 20)[:n] if rng.random() < 0.3 else s)
        offsets = np.concatenate([[0], np.cumsum([len(b) for b in blocks])]).astype(np.int64)
        found = suffix_arrays(np.array([x for b in blocks for x in b], np.int64), offsets).tolist()
        assert found == [o + i for b, o in zip(blocks, offsets.tolist()) for i in sorted(range(len(b)), key=lambda i: b[i:])]


def brute_repeats(rows, length=50):
    first, out = {}, {}
    for d, t in rows:
        b = t.encode()
        for i in range(len(b) - length + 1):
            first.setdefault(b[i : i + length], d)
    for d, t in rows:
        b = t.encode()
        gone = bytearray(len(b))
        for i in range(len(b) - length + 1):
            if first[b[i : i + length]] < d:
                gone[i : i + length] = b"\1" * length
        kept = bytes(x for x, g in zip(b, gone) if not g)
        out[d] = (len(b), sum(gone), len(re.findall(rb"\x01+", bytes(gone))), hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("crowd", [1, 4, 512])
def test_repeats_against_brute_force(hard, crowd):
    p = suffix_dedup.Repeats(crowd=crowd, batch_bytes=1 << 13, row_bytes=1, slice_bytes=999, part_bytes=2000)
    found = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffix_dedup.remove_repeats(hard, p).collect()}
    assert found == brute_repeats(texts(hard))


def test_repeats_sorted_where_they_may_meet(monkeypatch):
    """Buckets get like numbers of anchors, though these have the smallest hashes; stretches that agree in their anchor only are not sorted."""
    rng = random.Random(4)
    p = suffix_dedup.Repeats()
    same, anchor = words(rng, 12), "an anchor of 20 byte"
    table = pa.table({"doc_id": pa.array(range(400), pa.int64()), "text": [words(rng, 60) for _ in range(400)]})
    counts = np.bincount(suffix_dedup._ranges(suffix_dedup._load(table, p).anchor, 8, suffix_dedup._HASH_BITS), minlength=8)
    assert counts.min() > 0.5 * counts.max()
    pieces = [(f"{k:030d}".encode() + anchor.encode() + f"{k:x<30d}".encode(), 30) for k in range(5)]
    pieces += [(same.encode()[:30] + anchor.encode() + f"{k:y<30d}".encode(), 30) for k in range(2)]
    seen = []
    monkeypatch.setattr(suffix_dedup, "suffix_arrays", lambda data, offsets, f=suffix_dedup.suffix_arrays: seen.append(len(data)) or f(data, offsets))
    texts_, at = [x[0] for x in pieces], np.array([x[1] for x in pieces])
    least, owners = suffix_dedup._compare(texts_, np.full(7, 6, np.uint64), at, np.arange(7), p)
    assert sorted(owners) == [5, 6] and seen == [162] and owners[6][0] == 5 and least.tolist() == list(range(7))


def test_repeats_of_one_doc_id(spark):
    """Rows of one doc_id are parts of one document: they never remove each other's bytes, and each is measured on its own."""
    rng = random.Random(2)
    a, b, c = (words(rng, 40) for _ in range(3))
    rows = [(5, a), (5, a), (5, b + a), (7, a), (7, c + b), (7, c + b), (6, c), (6, None)]
    first = {}
    for d, t in rows:
        raw = (t or "").encode()
        for i in range(len(raw) - 49):
            first[raw[i : i + 50]] = min(d, first.get(raw[i : i + 50], d))
    expected = []
    for d, t in rows:
        raw = (t or "").encode()
        gone = bytearray(len(raw))
        for i in range(len(raw) - 49):
            if first[raw[i : i + 50]] < d:
                gone[i : i + 50] = b"\1" * 50
        expected.append((d, len(raw), sum(gone), hashlib.sha256(bytes(x for x, g in zip(raw, gone) if not g)).hexdigest()))
    found = suffix_dedup.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), suffix_dedup.Repeats(batch_bytes=200, row_bytes=1))
    assert sorted((r["doc_id"], r["n_bytes"], r["n_removed"], r["kept_sha256"]) for r in found.collect()) == sorted(expected)


def test_repeats_stage_keeps_columns(spark, hard, empty):
    out = suffix_dedup.without_repeats(hard.union(spark.createDataFrame([(None, "no id", "b", 1, None, 0.1)], KIND)))
    assert out.columns == hard.columns
    found = {r["doc_id"]: r["text"] for r in out.collect()}
    assert found[None] == "no id" and found[0] is None and found[4] == "" and found[3] == hard_rows()[3][1]
    assert suffix_dedup.remove_repeats(empty).collect() == [] and suffix_dedup.without_repeats(empty).collect() == []


# ---------------------------------------------------------------- 2


def test_licences_against_sql(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    duckdb.sql(f"CREATE OR REPLACE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    columns = ["doc_id", "digest", "license_id", "line_licenses"]
    expected = sorted(map(repr, duckdb.sql(f"SELECT {', '.join(columns)} FROM ({license_scan.oracle()})").fetchall()))
    assert sorted(map(repr, map(tuple, license_scan.scan(docs).select(columns).collect()))) == expected


def test_licence_forms(spark, hard, empty):
    mit = dict(license_scan.KNOWN)["MIT"]
    rows = [(1, mit, "", 1, "", 0.0), (2, "Copyright (c) 2020 Someone\n\n" + mit.upper().replace(",", " ;"), "", 1, "", 0.0), (3, "Intro\nreleased under the mit licence\nend", "", 1, "", 0.0), (4, mit + " more", "", 1, "", 0.0)]
    found = {r["doc_id"]: (r["license_id"], r["line_licenses"]) for r in license_scan.scan(spark.createDataFrame(rows, KIND)).collect()}
    assert found[1][0] == found[2][0] == "MIT" and found[3] == (None, "MIT-notice") and found[4] == (None, "")
    assert license_scan.scan(hard).count() == hard.count() and license_scan.scan(empty).collect() == []


def test_licences_with_titles_and_holders(spark):
    texts_ = dict(license_scan.KNOWN)
    rows = []
    for name, titles in license_scan.TITLES.items():
        for title in titles:
            for holder in ("Copyright (c) 2020 Someone", "Copyright © 2024 Some One", "Copyright Some One 2024", "© 2023 One", "   Copyright 1999-2003, The Authors. All rights reserved."):
                rows.append((name, f"{title}\n\n{holder}\n\n{texts_[name]}\n"))
    rows += [("BSD-2-Clause", texts_["BSD-2-Clause"].replace("the above copyright", "the above\ncopyright"))]
    docs = spark.createDataFrame([(i, t) for i, (_, t) in enumerate(rows)] + [(None, rows[0][1]), (0, "x\nReleased under the MIT License.")], "doc_id long, text string")
    found = license_scan.scan(docs).collect()
    assert sorted((r["doc_id"], r["license_id"] or "", r["line_licenses"]) for r in found if r["doc_id"] is not None) == sorted([(i, name, "" if t == rows[-1][1] else name) for i, (name, t) in enumerate(rows)] + [(0, "", "MIT-notice")])
    assert [r["license_id"] for r in found if r["doc_id"] is None] == ["MIT"]


def test_long_licences_as_published(spark):
    from pathlib import Path

    folder = Path("/usr/share/common-licenses")
    files = {"GPL-2.0": "GPL-2", "GPL-3.0": "GPL-3", "LGPL-2.1": "LGPL-2.1", "Apache-2.0": "Apache-2.0", "MPL-2.0": "MPL-2.0", "CC0-1.0": "CC0-1.0"}
    if not all((folder / f).exists() for f in files.values()):
        pytest.skip("no licence files on this machine")
    given = [(i, (folder / f).read_text(encoding="utf-8")) for i, f in enumerate(files.values())]
    wrapped = [(100 + i, " ".join(t.split()).upper()) for i, t in given if "(C)" not in t.upper()[:600]]  # in one line
    found = {r["doc_id"]: r["license_id"] for r in license_scan.scan(spark.createDataFrame(given + wrapped, "doc_id long, text string")).collect()}
    assert [found[i] for i in range(len(files))] == list(files)


# ---------------------------------------------------------------- 3


def test_media_round_trip(spark, hard, empty, tmp_path):
    given = hard.unionByName(spark.createDataFrame([(None, "no id", "b", 1, None, 0.5), (3, hard_rows()[3][1], "b", 1, None, 0.5)], KIND))
    telephony.store(given, f"file://{tmp_path}/media")
    files = spark.read.parquet(f"file://{tmp_path}/media")
    seen, formats = {}, set()
    for r in files.collect():
        seen.setdefault(r["doc_id"], []).append(bytes(r["media"]))
    found = telephony.store_payloads(given).collect()
    assert len(found) == len(hard_rows()) + 2
    for r in found:
        raw = (next((x[1] for x in hard_rows() if x[0] == r["doc_id"]), "no id") or "").encode()
        padded = raw + b"\xff" * (max(576, -(-len(raw) // 576) * 576) - len(raw))
        media, pcm = seen[r["doc_id"]][0], bytes(r["pcm"])
        assert telephony.read_wav(media)[3] == padded
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-32:]))
        assert (r["media_bytes"], r["media_sha256"]) == (len(media), hashlib.sha256(media).hexdigest())
        samples, rate = telephony.decode(media)
        up = telephony.resample(samples, rate, 16000)
        assert len(up) == 2 * len(samples) and (telephony.decode(pcm)[0] == up).all()
        assert r["feature"] == brute_features(up)
        formats.add(r["codec"])
    assert formats == {"mu-law", "a-law", "ima-adpcm"}
    assert telephony.store_payloads(empty).collect() == []
    with pytest.raises(ValueError):
        telephony.stored(empty, unit=100)


def test_tail_is_the_last_32_bytes(spark):
    rows = [(1, None), (2, "z" * 575), (3, "é" * 288), (4, "y" * 577)]
    found = {r["doc_id"]: r["tail_crc32"] for r in telephony.store_payloads(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    filled = zlib.crc32(b"\xff" * 32)
    assert found == {1: filled, 2: zlib.crc32(b"z" * 31 + b"\xff"), 3: zlib.crc32("é".encode() * 16), 4: filled}


def brute_features(samples):
    """Sample by sample, without numpy's help."""
    import math

    x = [int(v) for v in samples]
    levels = sorted(10 * math.log10(sum(v * v for v in x[i : i + 320]) / 320 + 1) for i in range(0, len(x), 320))

    def at(q):
        k = (len(levels) - 1) * q / 100
        low = int(k)
        return levels[low] + (levels[min(low + 1, len(levels) - 1)] - levels[low]) * (k - low)

    crossings = sum((a < 0) != (b < 0) for a, b in zip(x, x[1:]))
    return f"n={len(x)};rms={math.sqrt(sum(v * v for v in x) / len(x)):.3f};mean={sum(x) / len(x):.3f};peak={max(map(abs, x))};zc={crossings};db=" + ",".join(f"{at(q):.2f}" for q in (0, 10, 25, 50, 75, 90, 100))


def test_adpcm_against_a_plain_decoder():
    rng = random.Random(6)
    for size in (64, 128, 200):
        block = bytes(rng.randrange(256) for _ in range(size))
        sample = int.from_bytes(block[:2], "little", signed=True)
        index = min(block[2], 88)
        expected = [sample]
        for byte in block[4:]:
            for code in (byte & 15, byte >> 4):
                step = int(telephony._STEPS[index])
                size_ = (step >> 3) + (step if code & 4 else 0) + (step >> 1 if code & 2 else 0) + (step >> 2 if code & 1 else 0)
                sample = max(-32768, min(32767, sample - size_ if code & 8 else sample + size_))
                index = max(0, min(88, index + (-1, -1, -1, -1, 2, 4, 6, 8)[code & 7]))
                expected.append(sample)
        assert telephony.decode_adpcm(block, size).tolist() == expected


def test_codecs():
    assert telephony.mulaw_table()[[0, 127, 128, 255]].tolist() == [-32124, 0, 32124, 0]
    assert telephony.alaw_table()[[0x55, 0xD5, 0x2A, 0xAA]].tolist() == [-8, 8, -32256, 32256]
    codes = np.arange(256, dtype=np.uint8)
    again = telephony.mulaw_table()[telephony.compress_mulaw(telephony.mulaw_table().astype(np.int64))]
    assert (again == telephony.mulaw_table()[codes]).all()
    tone = (8000 * np.sin(np.arange(4000) * 0.1)).astype(np.int16)
    coded = telephony.encode_adpcm(tone, 256)
    back = telephony.decode_adpcm(coded, 256)[: len(tone)]
    assert np.abs(back.astype(int) - tone).mean() < 150
    one = np.concatenate([telephony.decode_adpcm(coded[k : k + 256], 256) for k in range(0, len(coded), 256)])
    assert (one[: len(tone)] == back).all()
    up = telephony.resample(tone, 8000, 16000)
    assert len(up) == 8000 and np.abs(up[100:-100:2].astype(int) - tone[50:-50]).max() < 200
    assert len(telephony.resample(tone, 8000, 11025)) == -(-4000 * 11025 // 8000)
    for bad in (b"", b"RIFF0000WAVE", telephony.wav(b"abc", 7, 8000, 8, 1)[:-2]):
        with pytest.raises(ValueError):
            telephony.read_wav(bad)


# ---------------------------------------------------------------- 4


def test_url_rules_and_model(spark, empty):
    urls = ["https://a.Example.COM/en/7?x", "http://example.com/en/8", "http://x.net/de/1", "http://example.net/de/8#t", "ftp://b.org/es/", "http://notcom/en/1", None, "", "no scheme", "http://", "https://casino-win.example.org/fr/1", "https://library.example.org/fr/1?u=/en/", "http://org/ES/1"]
    pages = spark.createDataFrame([(i, u, "h", "p") for i, u in enumerate(urls)], "page_id long, url string, host string, score string")
    found = {r["page_id"]: r for r in url_filter.judge(pages).collect()}
    assert [found[i]["rule"] for i in range(len(urls))] == ["example.com/en/7", "com/en/", "net/de/", "example.net/de/8", "org/es/", None, None, None, None, None, None, None, None]
    assert [found[i]["verdict"] for i in range(5)] == ["allow", "block", "allow", "block", "block"]
    assert (found[0]["host"], found[0]["path"]) == ("a.example.com", "/en/7") and (found[6]["host"], found[6]["path"]) == ("", "")
    assert found[10]["verdict"] == "block" and found[11]["verdict"] == "allow"
    for i, u in enumerate(urls):
        assert (found[i]["host"], found[i]["path"]) == url_filter._split(u)
    assert url_filter.judge(pages.limit(0)).collect() == []
    with pytest.raises(ValueError):
        url_filter.train([("http://a/", 1)])


def test_url_rules_of_the_query():
    assert [(r.action, r.host, r.path) for r in url_filter.RULES] == [("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/")]


def url_scores(model, urls):
    pairs = [url_filter._split(u) for u in urls]
    slots, owner, n = url_filter._grams([pa.array([p[i] for p in pairs]) for i in (0, 1)], model.bits, model.sizes)
    return 1 / (1 + np.exp(-url_filter._logits(slots, owner, n, model.weights, model.bias)))


@pytest.mark.parametrize("half", [0, 1])
def test_url_model_on_words_it_has_not_seen(half):
    model = url_filter.train(url_filter.labelled_urls(url_filter.BAD[half::2], url_filter.GOOD[half::2], seed=1))
    held = url_filter.labelled_urls(url_filter.BAD[1 - half :: 2], url_filter.GOOD[1 - half :: 2], n=2000, seed=2)
    blocked, bad = url_scores(model, [u for u, _ in held]) >= 0.25, np.array([y for _, y in held]) == 1
    assert blocked[bad].mean() > 0.7 and bad[blocked].mean() > 0.9 and (blocked == bad).mean() > 0.88


def test_url_scores_against_a_plain_sum(spark):
    model = url_filter.train(url_filter.labelled_urls(n=600))
    urls = ["http://casino-win.example.org/free", "https://museum.example.com/en/12", None, "", "x://é/ü?q", "http://a/" + "long/" * 30_000]

    def plain_score(url):
        total, count = 0.0, 0
        for field, text in enumerate(url_filter._split(url)):
            raw = b"\1" + text.encode() + b"\1"
            for size in model.sizes:
                for i in range(len(raw) - size + 1):
                    h = 0
                    for byte in raw[i : i + size]:
                        h = (h * 257 + byte) % 2**64
                    h = (h * 64 + 8 * field + size) % 2**64
                    for shift, by in ((33, 0xFF51AFD7ED558CCD), (33, 0xC4CEB9FE1A85EC53)):
                        h = (h ^ h >> shift) * by % 2**64
                    h ^= h >> 33
                    total, count = total + float(model.weights[h >> (64 - model.bits)]), count + 1
        return 1 / (1 + np.exp(-(total / np.sqrt(max(count, 1)) + model.bias)))

    pages = spark.createDataFrame([*enumerate(urls), (None, urls[0]), (0, urls[0])], "page_id long, url string")
    found = url_filter.judge(pages, (), model).collect()
    assert len(found) == 8
    for r in found:
        expected = plain_score(urls[r["page_id"] or 0])
        assert r["score"] == pytest.approx(expected) and r["verdict"] == ("block" if expected >= 0.25 else "allow")


# ---------------------------------------------------------------- 5

_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def brute_groups(rows, k):
    sets = {}
    for d, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", t.translate(_LOWER))
        sets[d] = {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()
    parent = {d: d for d in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                parent[max(x, y)] = min(x, y)
    return {d: (len(sets[d]), root(d), root(d) == d) for d in sets}


@pytest.mark.parametrize("options", [{"k": 4}, {"k": 5, "block": 2, "turns": 0}], ids=str)
def test_near_duplicates_against_brute_force(hard, options):
    p = minmax_dedup.MinMax(**options)
    found = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in minmax_dedup.near_duplicates(hard, p).collect()}
    assert found == brute_groups(texts(hard), p.k)


def test_near_duplicates_leave_one_small_table(spark, hard, monkeypatch, tmp_path):
    """Work tables go when the result is known: what a later step finds in the shared folder is the result alone."""
    monkeypatch.setattr(minmax_dedup, "work_path", lambda spark, name: f"file://{tmp_path}/{name}")
    found = minmax_dedup.near_duplicates(hard, minmax_dedup.MinMax(k=4))
    left = [p for p in (tmp_path / "tables").iterdir() if p.is_dir()]
    assert len(left) == 1 and spark.read.parquet(f"file://{left[0]}").columns == ["doc_id", "n_shingles", "component_id", "kept"]
    assert found.count() == len(hard_rows())


def test_near_duplicate_stage(spark, hard, empty):
    more = hard.union(spark.createDataFrame([(None, "no id", "b", 1, None, 0.1), (3, hard_rows()[3][1], "b", 1, None, 0.5)], KIND))
    out = minmax_dedup.without_near_duplicates(more)
    ids = [r["doc_id"] for r in out.collect()]
    assert out.columns == hard.columns and None in ids and 4 not in ids and ids.count(3) == 2
    assert minmax_dedup.near_duplicates(empty).collect() == []


def test_min_max_estimates():
    rng = np.random.default_rng(2)
    p = minmax_dedup.MinMax(bands=64)
    both, a, b = (rng.integers(0, 2**63, n).astype(np.uint64) for n in (800, 100, 100))
    sets = [np.unique(np.concatenate([both, x])) for x in (a, b)]
    sig = minmax_dedup.signatures(np.concatenate(sets), np.array([0, len(sets[0]), len(sets[0]) + len(sets[1])]), p)
    assert abs((sig[0] == sig[1]).mean() - 0.8) < 0.1


# ---------------------------------------------------------------- 6


def test_leaks(spark, hard, empty, sf):
    bench = spark.createDataFrame([(1, "Alice bought 12 apples for 3 kg and gave 12 to Bob in the old market.", "x"), (2, "one two three", "y"), (3, None, "z"), (4, "7 8 9", "z")], "item_id long, text string, doc_id string")
    rows = ["So Alice bought 15 apples for 7 lb and gave 15 to Carol in the old market. End", "Alice bought 15 apples for 7 lb and gave 16 to Carol in the old", "ONE, two; three!", "nothing of it", None, "7 8 9 7 8 9"]
    docs = spark.createDataFrame([(i, t, "", 0, "", 0.0) for i, t in enumerate(rows)], KIND)
    found = {(r["doc_id"], r["item_id"]): r["reparameterised"] for r in template_leaks.leaks(docs, bench).collect()}
    assert found == {(0, 1): True, (2, 2): False}
    assert sorted(r["doc_id"] for r in template_leaks.without_leaks(docs, bench).collect()) == [1, 3, 4, 5]
    small = template_leaks.Leaks(bitmap_windows=0, part_hits=3, slice_bytes=40)
    assert {(r["doc_id"], r["item_id"]) for r in template_leaks.leaks(docs, bench, small).collect()} == set(found)
    assert template_leaks.leaks(empty, bench).collect() == [] and template_leaks.leaks(hard, bench.limit(0)).collect() == []
    given, items = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    whole = {(d["doc_id"], b["item_id"]) for d in given.collect() for b in items.collect() if b["text"] in (d["text"] or "")}
    assert whole <= {(r["doc_id"], r["item_id"]) for r in template_leaks.leaks(given, items).collect()}


def brute_leaks(docs, items):
    """Windows, slots and cover by plain loops over characters, for texts that hold an item once at most."""

    def read(text):
        out = []
        for m in re.finditer(r"[0-9]+(?:[.,][0-9]+)*|[A-Za-z]+", text):
            raw, before = m[0], text[: m.start()].rstrip(" \t\r'")
            inside = bool(before) and before[-1] not in ".!?:;\"\n(|"
            if raw[0].isdigit():
                out.append(("#", raw))
            elif out and out[-1][0] == "#" and raw.lower() in template_leaks.UNITS:
                out.append(("unit", raw.lower()))
            elif raw[0].isupper() and inside:
                out.append(("name", raw.lower()))
            else:
                out.append((raw.lower(), None))
        return out

    def shape(w):
        return tuple(t if v is None else "\0" + t for t, v in w)

    found = set()
    for i, item in items:
        b = read(item)
        k = min(5, len(b))
        for d, text in docs:
            a = read(text)
            pairs = [(x, y) for x in range(len(a) - k + 1) for y in range(len(b) - k + 1) if shape(a[x : x + k]) == shape(b[y : y + k]) and sum(v is None for _, v in a[x : x + k]) >= min(2, k)]
            votes = {}
            for x, y in pairs:
                for (_, v), (_, w) in zip(a[x : x + k], b[y : y + k]):
                    if w is not None:
                        votes.setdefault(w, []).append(v)
            stands = {w: max(sorted(set(v)), key=v.count) for w, v in votes.items()}
            good = [(x, y) for x, y in pairs if all(w is None or stands[w] == v for (_, v), (_, w) in zip(a[x : x + k], b[y : y + k]))]
            covered = {j for _, y in good for j in range(y, y + k)}
            if b and len(covered) >= 0.8 * len(b) - 1e-9:
                found.add((d, i))
    return found


def test_leaks_against_brute_force(spark):
    rng = random.Random(9)
    names, things, units = ["Tom", "Ann", "Bob", "Eve"], "apples pears plums nuts".split(), ["kg", "lb", "miles"]
    items, docs = [], []
    for i in range(25):
        a, b = rng.sample(names, 2)
        items.append((i, f"On the way {a} finds {rng.randint(2, 99)} {rng.choice(things)} and gives {rng.randint(2, 9)} {rng.choice(units)} of {rng.choice(things)} to {b} who lives {words(rng, 6, 50)} far away"))
    for d in range(160):
        _, text = rng.choice(items)
        kind = d % 4
        if kind:
            text = re.sub(r"[0-9]+", lambda m: str(rng.randint(100, 999)), text)
        if kind >= 2:
            parts = text.split(" ")
            for _ in range(rng.randint(0, 9)):
                parts[rng.randrange(len(parts))] = f"z{'abcdefgh'[rng.randrange(8)]}"
            text = " ".join(parts)
        docs.append((d, f"so it was said: {words(rng, rng.randint(0, 30), 30)} then {text} and {words(rng, 9, 30)}"))
    docs += [(500, ""), (501, None), (500, docs[0][1]), (502, words(rng, 30_000)), (None, docs[0][1])]
    frame = spark.createDataFrame([(d, t, None, 0, "", 0.0) for d, t in docs], KIND)
    bench = spark.createDataFrame([*items, (90, None), (91, ""), (3, items[3][1])], "item_id long, text string")
    expected = brute_leaks([(d, t) for d, t in docs if t and len(t) < 5000 and d is not None], items)
    for p in (template_leaks.Leaks(), template_leaks.Leaks(bitmap_windows=0, part_hits=100)):
        assert {(r["doc_id"], r["item_id"]) for r in template_leaks.leaks(frame, bench, p).collect()} == expected
    each = sorted({t for _, t in docs if t and len(t) < 5000})
    held = {each[k] for k, _ in brute_leaks(list(enumerate(each)), items)}
    kept = sorted(repr((r["doc_id"], r["text"])) for r in template_leaks.without_leaks(frame, bench).collect())
    assert kept == sorted(repr((d, t)) for d, t in docs if t not in held)
    assert template_leaks.without_leaks(frame, bench).columns == frame.columns


def test_leaks_by_occurrence():
    item = "If Tom has 5 apples and Ann has 9 pears then Tom buys 4 more apples from Ann"

    def copy(tom, five, ann, nine, four):
        return f"If {tom} has {five} apples and {ann} has {nine} pears then {tom} buys {four} more apples from {ann}"

    one, two, three = copy("Bob", 7, "Eve", 3, 2), copy("Max", 8, "Zoe", 6, 1), copy("Jim", 1, "Kay", 2, 3)
    moved = copy("Bob", 7, "Eve", 3, 2).replace("pears then", "pears and so then")
    halves = "If Bob has 7 apples and Eve has 3 pears. If Max has 8 apples and Zoe has 6 pears"
    p = template_leaks.Leaks()
    items = template_leaks.index_items([1], [item], p)
    rows = [f"{item}. {one}. {two}.", f"{one}. {two}.", f"{one}. {two}. {three}. {item}.", f"{moved}. {two}. {three}", one, halves]
    found = {d: (c / n, differs) for d, _, n, c, differs in template_leaks.find(pa.array(rows), items, p)}
    assert found == {0: (1.0, False), 1: (1.0, True), 2: (1.0, False), 3: (1.0, True), 4: (1.0, True)}


# ---------------------------------------------------------------- 7


def test_token_files(spark, hard, empty):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(BPE)
    p = token_files.TokenFiles(BPE, shard_bytes=1 << 13, chunk_ids=500)
    more = hard.union(spark.createDataFrame([(70, "a  b\n c <|endoftext|> 's", "b", 1, None, 0.1), (71, "\x00 日本 😀", "", 1, "", 0.0)], KIND))
    found = {r["doc_id"]: (r["start"], r["n_tokens"], r["ids_crc32"]) for r in token_files.encoded(more, p).collect()}
    at = 0
    for d, text in texts(more):
        ids = np.array([*t.encode(text, add_special_tokens=False).ids, 2], "<u4")
        assert found[d] == (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    assert token_files.encoded(empty, p).collect() == []


def test_shards_are_bounded_by_bytes(spark):
    rng = random.Random(7)
    rows = [(i * i, "x" * (rng.randrange(2000) if i % 50 else 30_000)) for i in range(400)] + [(400, "y" * 900)] * 30
    bounds = token_files._bounds(spark.createDataFrame(rows, "doc_id long, text string").repartition(5), 8000)
    held, texts_ = {}, {}
    for d, t in rows:
        shard = int(np.searchsorted(bounds, d, "right"))
        held[shard] = held.get(shard, 0) + len(t)
        texts_.setdefault(shard, set()).add(d)
    assert len(held) > 40 and all(n <= 8000 or len(texts_[s]) == 1 for s, n in held.items())


def test_shards_do_not_follow_the_number_of_tasks(spark):
    """Many small tasks of the sort make as many shards, and so rows of counts, as a few do."""
    docs = spark.createDataFrame([(i, "x" * 100) for i in range(2000)], "doc_id long, text string")
    before = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.enabled")}
    try:
        found = []
        spark.conf.set("spark.sql.adaptive.enabled", "false")
        for tasks in (2, 40):
            spark.conf.set("spark.sql.shuffle.partitions", str(tasks))
            found.append(len(token_files._bounds(docs, 50_000)))
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    assert found[0] <= 5 and found[1] <= 8
    assert len(token_files._bounds(docs.limit(0), 50_000)) == 0


def test_workers_keep_no_memory_of_a_task(spark):
    """Between tasks a worker holds what the operator remembers, not what its arrays took."""
    import os

    from pyspark.sql import functions as F

    def held(batches):
        for _ in batches:
            pass
        own = dict(line.split(":") for line in open("/proc/self/smaps_rollup").read().splitlines()[1:])
        yield pa.RecordBatch.from_arrays([pa.array([os.getpid()]), pa.array([int(own["Anonymous"].split()[0]) >> 10])], names=["pid", "mb"])

    def most(df=None):
        if df is not None:
            df.write.format("noop").mode("overwrite").save()
        return {r["pid"]: r["mb"] for r in spark.range(0, 4, 1, 4).mapInArrow(held, "pid long, mb long").collect()}

    docs = spark.range(0, 6000, 1, 1).select(F.col("id").alias("doc_id"), F.array_join(F.transform(F.sequence(F.lit(0), F.lit(300)), lambda k: F.concat(F.lit("w"), F.xxhash64("id", k) % 9973)), " ").alias("text"))
    most(piece_transducer.encoded(docs.limit(100), PIECES))
    after = most(piece_transducer.encoded(docs, PIECES))
    assert max(after.values()) - min(after.values()) <= 30, after


def test_token_memory_is_bounded():
    """Two workers share 3,000 MB with a heap of 1,800: what one remembers stays below 40 MB, and frequent pieces stay known."""
    assert 80 * token_files.TokenFiles(BPE).remember <= 40 << 20
    encoder = token_files.PieceEncoder(BPE, 2000)
    for k in range(12):
        texts = [f"the of and the of and x{k}y{i} z{i % 7}" for i in range(1000)]
        ids, cuts = encoder.encode(pa.array(texts))
        for i in (0, 500, 999):
            assert ids[cuts[i] : cuts[i + 1]].tolist() == encoder.whole.encode(texts[i], add_special_tokens=False).ids
        assert len(encoder.sizes) == len(encoder.second) == len(encoder.used) == encoder.known.n <= 2000 + 1100
        assert encoder.sizes.sum() == len(encoder.flat)
    encoder._forget()
    data = np.frombuffer(b"the of and", np.uint8)
    common = token_files.span_hashes(data, np.array([0, 3, 6]), np.array([3, 6, 10])).view(np.int64)
    assert (encoder.known.get(common) >= 0).all() and len(encoder.sizes) <= 1000


def test_pieces_with_one_hash_are_told_apart(monkeypatch):
    from tokenizers import Tokenizer

    whole = token_files.span_hashes
    monkeypatch.setattr(token_files, "span_hashes", lambda data, a, b, second=False: whole(data, a, b, True) if second else whole(data, a, b) % np.uint64(5))
    given = ["one two three", "four five six seven", "one eight", "", "nine ten one two"]
    encoder = token_files.PieceEncoder(BPE, 1000)
    for _ in range(2):
        ids, cuts = encoder.encode(pa.array(given))
        t = Tokenizer.from_file(BPE)
        assert [ids[a:b].tolist() for a, b in zip(cuts[:-1], cuts[1:])] == [t.encode(x, add_special_tokens=False).ids for x in given]


def test_variable_length_coding():
    rng = np.random.default_rng(1)
    for n in (0, 1, 3, 4, 5, 1000):
        values = (rng.integers(0, 2**32, n) >> rng.integers(0, 32, n)).astype(np.uint32)
        control, data = token_files.pack(values)
        assert len(control) == -(-n // 4)
        assert (token_files.unpack(control, data, n) == values).all()


# ---------------------------------------------------------------- 8


def test_quality_held_out(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    found = compress_quality.judged(docs, labels).join(labels, "doc_id").collect()
    held = [(r["score"], r["quality"]) for r in found if r["held_out"]]
    for r in found:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and r["predicted"] == (r["score"] >= 0.3)
    pairs = [(a > b) + 0.5 * (a == b) for a, x in held if x for b, y in held if not y]
    assert np.mean(pairs) > 0.9


def test_quality_edges(spark, hard, empty):
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert {r["score"] for r in compress_quality.judged(hard, none).collect()} == {0.5}
    labels = spark.createDataFrame([(i, None if i % 7 == 0 else i % 2) for i in range(60)], "doc_id long, quality int")
    scores = {r["doc_id"]: r["score"] for r in compress_quality.judged(hard, labels).collect()}
    assert len(scores) == hard.count() and all(0 <= s <= 1 for s in scores.values()) and scores[3] == scores[4] and scores[0] == scores[1]
    assert compress_quality.judged(empty, labels).collect() == []


def test_quality_filter(spark, hard, empty):
    sf = "/root/testdata/sf0.001"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = compress_quality.fit_model(docs, labels)
    given = hard.unionByName(spark.createDataFrame([(None, "no id at all", None, None, None, None), (None, None, "b", 1, "r", 0.5), (3, "another text of that id", "b", 1, "r", 0.5)], KIND))
    kept = compress_quality.filtered(given, model)
    assert kept.columns == given.columns
    rows = given.collect()
    scores = compress_quality.score_texts([(r["text"] or "").encode() for r in rows], model)
    assert sorted(map(repr, kept.collect())) == sorted(repr(r) for r, x in zip(rows, scores) if x >= 0.3)
    assert compress_quality.filtered(empty, model).collect() == []
    judged = compress_quality.judged(given, labels).collect()
    assert len(judged) == len(rows) and all(not r["held_out"] for r in judged if r["doc_id"] is None)
    one = [r["score"] for r in compress_quality.judged(docs.filter("doc_id < 20"), labels.limit(0)).collect()]
    assert set(one) == {0.5}


def test_quality_model_is_the_same_at_any_parallelism(spark):
    sf = "/root/testdata/sf0.001"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    texts_ = [b"", b"a", b"word " * 300, "é ü".encode() * 50]
    one, other = (compress_quality.score_texts(texts_, compress_quality.fit_model(d, x)) for d, x in ((docs, labels), (docs.repartition(7), labels.repartition(3))))
    assert (one == other).all()


# ---------------------------------------------------------------- 9


def test_pieces_equal_the_library(hard, empty):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    t = piece_transducer.transducer(PIECES)
    rng = random.Random(3)
    given = ["", "  ", " a", "a ", "   x    yy     z", "中文 日本語", "😀 hi😀", "▁▁ a▁b", "a\x00b", *["".join(rng.choice("ab ▁ \nethinrgos.,'é😀") for _ in range(rng.randint(1, 60))) for _ in range(200)]]
    ids, at = piece_transducer.encode(t, given)
    for text, a, b in zip(given, at[:-1], at[1:]):
        assert ids[a:b].tolist() == sp.encode(text)
        assert piece_transducer.decode(t, ids[a:b]) == sp.decode(sp.encode(text))
    for r in piece_transducer.encoded(hard, PIECES).collect():
        text = next(x[1] for x in hard_rows() if x[0] == r["doc_id"]) or ""
        assert r["ids"] == sp.encode(text) and r["round_trip"]
    assert piece_transducer.encoded(empty, PIECES).collect() == []


def test_very_long_words():
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    t = piece_transducer.transducer(PIECES)
    rng = random.Random(8)
    given = ["x" + " " * n + "y" for n in (1, 2, 255, 256, 257, 1000, 5003)]
    given += ["ab" * 1000, "abc" * 900, "a" * 3001, "\n" * 1500, "ha" * 777 + " " * 900 + "x", "".join(rng.choice("abcde") for _ in range(5000)), "你好" * 400, "word" * 300 + "😀" * 300, "▁" * 700, "a" + "▁ " * 500]
    given += ["".join(rng.choice(["  ", "   ", "ing", "ab", "a", "▁", "== "]) for _ in range(900)) for _ in range(20)]
    ids, at = piece_transducer.encode(t, given)
    for text, a, b in zip(given, at[:-1], at[1:]):
        assert ids[a:b].tolist() == sp.encode(text)
    began = time.perf_counter()
    for text in ("x" + " " * 10**6 + "y", "a" * 10**6, "".join(rng.choice("abcdefgh") for _ in range(200_000))):
        ids, _ = piece_transducer.encode(t, [text])
        assert piece_transducer.decode(t, ids) == text
    assert time.perf_counter() - began < 60  # linear: seconds here, hours if it were quadratic


def test_squeezed_spaces():
    m = piece_transducer.PieceModel(("<unk>", "▁", "a", "b", "▁a"), (0.0, -1.0, -1.0, -1.0, -1.5), (2, 1, 1, 1, 1), piece_transducer.UNIGRAM, True, True)
    t = piece_transducer.compile_model(m)
    points, at = piece_transducer.normal(t, ["  a   b ", "", "   ", "a", " b"])
    assert ["".join(map(chr, points[i:j])) for i, j in zip(at[:-1], at[1:])] == ["▁a▁b", "", "", "▁a", "▁b"]


def test_unigram_paths():
    rng = random.Random(5)
    pieces = ["<unk>", "▁", "a", "b", "c", "ab", "bc", "abc", "▁a", "▁ab", "ca", "cab"]
    scores = [0.0, *[-rng.uniform(1, 9) for _ in pieces[1:]]]
    m = piece_transducer.PieceModel(tuple(pieces), tuple(scores), (2, *[1] * (len(pieces) - 1)), piece_transducer.UNIGRAM)
    t = piece_transducer.compile_model(m)
    cost = {p: -s for p, s in zip(pieces[1:], scores[1:])}
    for _ in range(100):
        text = "".join(rng.choice("abc ") for _ in range(rng.randint(1, 12)))
        whole = "▁" + text.replace(" ", "▁")
        best = [0.0] + [float("inf")] * len(whole)
        for j in range(1, len(whole) + 1):
            best[j] = min(best[i] + cost.get(whole[i:j], float("inf")) for i in range(max(0, j - 3), j))
        ids, _at = piece_transducer.encode(t, [text])
        assert sum(cost[pieces[i]] for i in ids) == pytest.approx(best[-1])
        assert "".join(pieces[i] for i in ids) == whole
    text = "".join(rng.choice("abc") for _ in range(4000))
    word = np.array([ord(c) for c in "▁" + text], np.int64)
    found = piece_transducer.long_path(t, word)
    whole, _ = piece_transducer.shortest_paths(t, word, np.array([0]), np.array([len(word)]))
    assert sum(cost[pieces[i]] for i in found) == pytest.approx(sum(cost[pieces[i]] for i in whole))
    assert "".join(pieces[i] for i in found) == "▁" + text
    ids, _at = piece_transducer.encode(t, ["az"])  # a character without a piece
    assert [pieces[i] for i in ids][-1] == "<unk>"


# ---------------------------------------------------------------- 10


def test_pages(spark, sf):
    page = "<html><head><title>t</title><style>p{}</style><script>var a='</p>';</script></head><body><nav><ul><li><a href='/a'>Menu</a></li></ul></nav><article><h1>A  title &amp; more</h1><p>First\n paragraph, &lt;here&gt;.<p>Second one&hellip;</p></article><div class='comments'><p>A comment.</p></div><footer>&copy; x</footer></body></html>"
    pages = spark.createDataFrame([(1, "u", page, "x"), (2, None, None, "x"), (3, "u", "", "x"), (4, "u", page, "x"), (5, "u", "<p", "x")], "page_id long, url string, html string, text string")
    found = {r["page_id"]: r for r in html_blocks.main_text(pages).collect()}
    assert found[1]["text"] == "A title & more\n\nFirst paragraph, <here>.\n\nSecond one…" == found[4]["text"]
    assert found[2]["text"] == found[3]["text"] == "" and found[2]["n_chars"] == 0 and found[1]["n_chars"] == len(found[1]["text"])
    assert html_blocks.main_text(pages.limit(0)).collect() == []


def test_page_labels_held_out():
    made = html_blocks.training_pages(150, 99)
    found = html_blocks.extract([p for p, _ in made], html_blocks.trained())
    assert np.mean([t == "\n\n".join(m) for t, (_, m) in zip(found, made)]) > 0.9


PAGES = {
    "divs in a div": ("<html><head><title>t</title></head><body><nav><a href='/'>Home</a> <a href='/n'>News</a></nav><div class='content'><div>The first part of the story tells how it began.</div><div>The second part says how it went on, and who came.</div></div><footer>Copyright 2024 Site</footer></body></html>", ["The first part of the story tells how it began.", "The second part says how it went on, and who came."]),
    "words of notices in an article": ("<html><body><header>Site</header><article><h1>Law</h1><p>Comments on copyright law.</p><p>Some more on cookies and the policy of the court, which was long.</p></article><footer><p>All rights reserved</p></footer></body></html>", ["Law", "Comments on copyright law.", "Some more on cookies and the policy of the court, which was long."]),
    "a caption": ("<html><body><nav><ul><li><a href='/'>Home</a></li></ul></nav><article><h1>A trip</h1><p>We went to the mountains in May.</p><figure><img src='x.png'><figcaption>The lake at dawn.</figcaption></figure><p>It was cold.</p></article><footer>&copy; x</footer></body></html>", ["A trip", "We went to the mountains in May.", "The lake at dawn.", "It was cold."]),
    "table, listing and terms": ("<html><body><article><h1>Data</h1><table><tr><th>Name</th><th>Size</th></tr><tr><td>Oslo</td><td>700</td></tr></table><pre>x = 1\ny = 2</pre><dl><dt>Term</dt><dd>What it means here.</dd></dl></article><div class='comments'><p>Nice post!</p></div></body></html>", ["Data", "Name", "Size", "Oslo", "700", "x = 1 y = 2", "Term", "What it means here."]),
}


@pytest.mark.parametrize("page", PAGES)
def test_layouts_of_articles(page):
    html, blocks = PAGES[page]
    assert html_blocks.extract([html], html_blocks.trained()) == ["\n\n".join(blocks)]


def test_pages_of_another_making():
    """Layouts written by hand, with English words: not by the generator that the network is trained on."""
    rng = random.Random(12)
    vocabulary = "the river town council a new bridge was opened on monday and people said that it had taken long enough to build while others thought the price too high for what they got".split()

    def line(n):
        return " ".join(rng.choice(vocabulary) for _ in range(n)).capitalize() + "."

    def blog(body):
        return f"<!doctype html><html lang=en><head><meta charset=utf-8><title>Blog</title></head><body><header id='masthead'><a href='/'>Our blog</a></header><nav class='main-navigation'><ul><li><a href='/a'>About</a><li><a href='/c'>Contact</a></ul></nav><main><article class='post hentry'>{body}</article></main><aside class='widget-area'><h2>Recent posts</h2><ul><li><a href='/1'>{line(4)}</a></ul></aside><section id='comments'><h2>2 comments</h2><div class='comment-body'><p>{line(6)}</p></div></section><footer class='site-footer'><p>&copy; 2023 Our blog. All rights reserved.</p></footer></body></html>"

    def news(body):
        return f"<html><body><div class='cookie-notice'><p>We use cookies. <button>Accept</button></p></div><div class='topnav'><a href='/w'>World</a> | <a href='/s'>Sport</a></div><div id='main'><div class='article-text'>{body}</div><div class='ad'>{line(5)}</div></div><div class='footer'><a href='/t'>Terms</a> <a href='/p'>Privacy</a></div></body></html>"

    def manual(body):
        return f"<html><body><nav class='sidebar'><ul><li><a href='/i'>Install</a></li><li><a href='/u'>Use</a></li></ul></nav><main role='main'>{body}</main><form class='search'><label>Search</label><input name=q></form><footer><p>Made with care</p></footer></body></html>"

    right, total, kept, wanted = 0, 0, 0, 0
    for k in range(90):
        main, body = [], []
        for j in range(rng.randint(2, 9)):
            text = line(rng.randint(8, 60)) + (" " + line(12) if rng.random() < 0.4 else "")
            tag = "h1" if j == 0 else rng.choice(["p", "p", "p", "p", "blockquote", "h2", "li"])
            text = line(rng.randint(3, 7))[:-1] if tag[0] == "h" else text
            main.append(text)
            body.append(f"<ul><li>{text}</li></ul>" if tag == "li" else f"<{tag}>{text}</{tag}>")
        page = (blog, news, manual)[k % 3]("".join(body))
        found = html_blocks.extract([page], html_blocks.trained())[0].split("\n\n")
        right += found == main
        total += 1
        kept += sum(x in found for x in main)
        wanted += len(main)
        assert not any("cookies" in x or "rights reserved" in x or x in ("World | Sport", "Install", "Use", "Search") for x in found)
    assert kept / wanted > 0.97 and right / total > 0.8


def test_long_and_repeated_pages(spark):
    long_page = "<article>" + "".join(f"<p>Line {i} of a very long page.</p>" for i in range(20_000)) + "</article>"
    pages = spark.createDataFrame([(1, "u", long_page), (1, "u", long_page), (None, "u", "<article><p>No number here.</p></article>")], "page_id long, url string, html string")
    found = html_blocks.main_text(pages).collect()
    assert sorted((r["page_id"] or 0, r["text"].count("Line")) for r in found) == [(0, 0), (1, 20_000), (1, 20_000)]


def test_every_word_of_a_block_is_read():
    block = html_blocks.Block("word " * 200 + "末尾", ("p",), (), 0)
    other = html_blocks.Block("word " * 200 + "另外", ("p",), (), 0)
    a, b = html_blocks.vectors([block])[0], html_blocks.vectors([other])[0]
    at = html_blocks._PATH + html_blocks._MARK
    assert (a[at : at + html_blocks._WORD] > 0).sum() == 2 and (a != b).sum() == 2


def test_unclosed_hidden_elements():
    pages = {
        "<html><head><title>T</title><body><article><p>Text.</article>": ["Text."],
        "<html><head><meta charset=utf-8><title>T</title><p>Text.": ["Text."],
        "<head><title>T</title> bare <p>Text.": ["bare", "Text."],
        "<head><noscript><img src=x></noscript><title>T</title></head><body>Text.": ["Text."],
        "<head><noscript><link rel=x><title>T</title><body><p>Text.": ["Text."],
        "<body><svg><g><text>no</text><p>Text.": ["Text."],
        "<body><svg><foreignObject><p>no</p></foreignObject></svg><p>Text.": ["Text."],
        "<body><noscript>a<p>Text.": ["a", "Text."],
        "<body><noscript>no<p>no</noscript><p>Text.": ["Text."],
        "<head><template><body><p>no</template></head><p>Text.": ["Text."],
    }
    assert {p: [b.text for b in html_blocks.blocks_of(p)] for p in pages} == pages


# ---------------------------------------------------------------- the pipeline


def test_pipeline_against_brute_force(spark):
    import corpus_pipeline
    import sentencepiece

    sf = "/root/testdata/sf0.001"
    docs, labels, bench = (spark.read.parquet(f"{sf}/{x}.parquet") for x in ("documents", "labels", "benchmark"))
    assert [name for name, _ in corpus_pipeline.STAGES][0] == "quality classifier" and len(corpus_pipeline.STAGES) == 5
    rows = texts(docs)
    model = compress_quality.fit_model(docs, labels)
    scores = compress_quality.score_texts([t.encode() for _, t in rows], model)
    rows = [r for r, s in zip(rows, scores) if s >= 0.3]
    groups = brute_groups(rows, 5)
    rows = [(d, t) for d, t in rows if groups[d][2]]
    first, cut = {}, []
    for d, t in rows:
        b = t.encode()
        for i in range(len(b) - 49):
            first.setdefault(b[i : i + 50], d)
    for d, t in rows:
        b = t.encode()
        gone = bytearray(len(b))
        for i in range(len(b) - 49):
            if first[b[i : i + 50]] < d:
                gone[i : i + 50] = b"\1" * 50
        cut.append((d, bytes(x for x, g in zip(b, gone) if not g).decode("utf-8", "ignore")))
    p = template_leaks.Leaks()
    items = bench.collect()
    held = {d for d, *_ in template_leaks.find(pa.array([t for _, t in cut]), template_leaks.index_items([r["item_id"] for r in items], [r["text"] for r in items], p), p)}
    rows = [r for i, r in enumerate(cut) if i not in held]
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    expected = {d: sp.encode(t) for d, t in rows}
    found = {r["doc_id"]: r["ids"] for r in corpus_pipeline.run(spark, sf).collect()}
    assert found == expected
