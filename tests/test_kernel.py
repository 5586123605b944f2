"""The numpy kernel and the choice of majors, against brute force."""

import itertools
from collections import Counter
from fractions import Fraction

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from icelattice.operators import kernel
from icelattice.plans import costs, majors
from icelattice.plans.spec import VARIANTS, CubeSpec, variant


def brute(rows, min_sup):
    cells = Counter()
    for r in rows:
        for mask in itertools.product((0, 1), repeat=len(r)):
            cells[tuple(x * k for x, k in zip(r, mask))] += 1
    return {k: v for k, v in cells.items() if v >= min_sup}


def solved(rows, min_sup, v, **more):
    codes = np.array(rows, np.int64)
    n, d = codes.shape
    cells, counts = kernel.solve(np.zeros(n, np.int64), codes, np.ones(n, np.int64), np.zeros((1, d), np.int64), min_sup, v, **more)
    out = dict(zip(map(tuple, cells.tolist()), counts.tolist()))
    assert len(out) == len(cells), "a cell is there twice"
    return out


relations = st.integers(1, 5).flatmap(lambda d: st.lists(st.tuples(*[st.integers(1, 4)] * d), min_size=1, max_size=40))


@settings(max_examples=60, deadline=None)
@given(relations, st.sampled_from([1, 2, 3, 8]), st.sampled_from(sorted(VARIANTS)), st.sampled_from([None, 1, 4, 16, 64]))
def test_every_version_gives_the_cube(rows, min_sup, name, limit):
    v = VARIANTS[name] if limit is None else VARIANTS[name].with_limit(limit)
    expected = brute(rows, min_sup)
    assert solved(rows, min_sup, v) == expected
    assert solved(rows, min_sup, v, compress=False, index_dtype="int64") == expected


def test_children_split_into_parts(monkeypatch):
    monkeypatch.setattr(kernel, "MOST_ROWS", 7)
    rows = np.random.default_rng(1).integers(1, 6, (60, 4)).tolist()
    assert solved(rows, 2, VARIANTS["v1.2"].with_limit(4)) == brute(rows, 2)


@settings(max_examples=80, deadline=None)
@given(st.lists(st.lists(st.integers(1, 20), min_size=0, max_size=6), min_size=1, max_size=4), st.integers(1, 60), st.sampled_from(["v1.0", "v1.21", "v1.22"]))
def test_heap_and_sort_agree(lists, limit, name):
    counts = [sorted(x, reverse=True) for x in lists]
    tuples = max([sum(x) for x in counts] + [1])
    v = VARIANTS[name].with_limit(limit)
    chosen = majors.select(counts, tuples, v)
    assert costs.table_size(chosen) <= limit
    dim = np.concatenate([np.full(len(x), i) for i, x in enumerate(counts)]).astype(int)
    if not len(dim):
        return
    rank = np.concatenate([np.arange(len(x)) for x in counts])
    cnt = np.concatenate([np.array(x, int) for x in counts])
    cards = np.array([len(counts[i]) for i in dim])
    picked = majors.select_arrays(np.zeros(len(dim), int), dim, rank, cnt, np.array([tuples]), v, cards)
    by_dim = [int(picked[dim == i].sum()) for i in range(len(counts))]
    if name != "v1.22" or all(counts):
        exact = _exact(counts, tuples, v, limit)
        assert by_dim == chosen or costs.table_size(by_dim) == costs.table_size(chosen) or chosen == exact


def _exact(counts, tuples, v, limit):
    mc, sums = [0] * len(counts), [0] * len(counts)
    while True:
        best = None
        for i, c in enumerate(counts):
            if mc[i] < len(c):
                w = Fraction(c[mc[i]]) / (1 + Fraction(sums[i], tuples)) * (mc[i] + 1) * (Fraction(v.first_factor) if mc[i] == 0 else 1)
                if best is None or w > best[0]:
                    best = (w, i)
        if best is None:
            return mc
        i = best[1]
        grown = costs.table_size([m + (k == i) for k, m in enumerate(mc)])
        if grown > limit:
            return mc
        sums[i] += counts[i][mc[i]]
        mc[i] += 1


def test_collapse_forms_agree():
    rng = np.random.default_rng(3)
    shape = (3, 4, 2, 5)
    base = rng.integers(0, 9, shape).ravel()
    stride = np.array([[40, 10, 5, 1]])
    one = kernel.collapse(base.copy(), np.zeros(1, int), stride, np.array([shape]), np.zeros(base.size, int))
    assert (one == kernel.collapse_two_arrays(base, shape)).all()
    assert (one == kernel.collapse_separate(base, shape)).all()
    cube = base.reshape(shape)
    assert one.reshape(shape)[0, 2, 0, 1] == cube[:, 2, :, 1].sum()
    with pytest.raises(ValueError):
        kernel.collapse_separate(np.zeros(1), (1,) * 21)


def test_measures():
    assert majors.work_done(100, [0, 0, 0]) == 100
    assert majors.work_done(100, [100, 100, 100]) == 800 == costs.naive_work(100, 3)
    assert costs.residual_work(100, [100, 100, 100]) == 0
    assert costs.memory_model(10, 4, [0.5**k for k in range(60)])["relative"] == pytest.approx(3)
    assert costs.selection_steps([2, 2], heap=False) == 8
    assert costs.table_stats(10, 4)["pruned_share"] == 0.6


def test_dense_case_has_one_call_and_sparse_case_one_cell():
    rows = list(itertools.product((1, 2), repeat=4)) * 4
    report = kernel.Report()
    solved(rows, 1, VARIANTS["v1.0"], report=report)
    assert report.calls == [1]
    report = kernel.Report()
    solved(rows, 1, VARIANTS["sparse_only"], report=report)
    assert len(report.calls) == 5


def test_specs_are_checked():
    for bad in ((), tuple("abc" * 21 + "d"), ("a", "a")):
        with pytest.raises(ValueError):
            CubeSpec(bad)
    with pytest.raises(ValueError):
        CubeSpec(("a",), 0)
    with pytest.raises(ValueError):
        variant("v9")


def test_entry_is_read_without_a_session():
    """Names and SQL are there before any Spark session is."""
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parent.parent
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), set(e.oracle_sql()) <= set(e.queries()))"], cwd=root, capture_output=True, text=True)
    assert said.returncode == 0 and said.stdout.split()[1] == "True", said.stderr[-500:]


def test_codes_that_need_several_words():
    """Codes of 30 bits: two dimensions to a word, and rows too wide to be merged as one number."""
    rng = np.random.default_rng(3)
    far = 1 << 29
    rows = (rng.integers(1, 5, (200, 5)) + far * rng.integers(0, 2, (200, 5))).tolist()
    assert kernel.Layout.of([max(c) for c in zip(*rows)]).words == 3
    for name in ("v1.0", "v1.22", "v1.3", "minor_mass", "sparse_only"):
        assert solved(rows, 3, VARIANTS[name].with_limit(8)) == brute(rows, 3)


def test_large_calls_go_part_by_part(monkeypatch):
    """Tables in parts, and weighted tuples of many calls, some below the threshold."""
    monkeypatch.setattr(kernel, "MOST_CELLS", 5)
    monkeypatch.setattr(kernel, "MOST_ROWS", 16)
    rng = np.random.default_rng(4)
    codes, call, w = rng.integers(1, 4, (300, 4)), rng.integers(0, 40, 300), rng.integers(1, 4, 300)
    codes[:, 0] = -1
    fixed = np.zeros((40, 4), np.int64)
    fixed[:, 0] = np.arange(1, 41)
    cells, counts = kernel.solve(call, codes, w, fixed, 6, VARIANTS["v1.3"].with_limit(6))
    expected = Counter()
    for c, row, n in zip(call.tolist(), codes.tolist(), w.tolist()):
        for mask in itertools.product((0, 1), repeat=3):
            expected[(c + 1, *[x * k for x, k in zip(row[1:], mask)])] += n
    assert dict(zip(map(tuple, cells.tolist()), counts.tolist())) == {k: n for k, n in expected.items() if n >= 6}


def test_slots_of_many_texts_are_those_of_md5():
    import hashlib

    from icelattice.sources import hashing

    texts = [b"", b"7", *[b"x" * n for n in (50, 51, 52, 53, 54, 55, 56, 64, 200)], *[f"{i}-{i % 7}-{i * i}".encode() for i in range(9000)]]
    ends = np.concatenate([[0], np.cumsum([len(t) for t in texts])])
    salts = [b":10", b":1", b"", b":2"]
    got = hashing.md5_slots(np.frombuffer(b"".join(texts), np.uint8), ends, salts)
    for salt, slots in zip(salts, got):
        assert slots.tolist() == [int(hashlib.md5(t + salt).hexdigest()[:8], 16) % 4096 for t in texts]


def test_cells_go_out_before_the_run_ends():
    rng = np.random.default_rng(3)
    codes = rng.integers(1, 11, (4000, 6))
    layout = kernel.Layout.of([10] * 6)
    done = kernel.Report()
    cells = kernel.stream(np.zeros(4000, np.int64), layout.pack(codes), None, layout.pack(np.zeros((1, 6), int)), layout, 2, variant("v1.3"), done)
    next(cells)
    before = done.emitted
    rest = sum(len(n) for _, n in cells)
    assert rest > 0 and before + rest == done.emitted
