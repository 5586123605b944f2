"""Factorized cubing in numpy, for many calls at once: where a call's tuples fit in a task.

All calls of a level go through each step together: values are counted and ranked, majors chosen,
base cells counted in one flat table (each call has its own part of it), stars collapsed in that
table one dimension after the other, cells of min_sup or more emitted, and the tuples of every
minor value become the calls of the next level. Codes: 1 and more is a value, 0 a value that no
iceberg cell of the call has, -1 a dimension that is fixed, or masked because its minors were
treated in an earlier subspace. Inside, a tuple is one number (or a few) in which each dimension has
its bits, 0 where it has no code: rows are sorted, merged and masked as numbers, and a dimension
without codes costs nothing.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np

from ..plans.majors import select_arrays
from ..plans.spec import Variant

#: Child rows of one step; more are treated some calls at a time, so that memory stays bounded.
MOST_ROWS = 1 << 19
#: Table cells held at once; more only for one call.
MOST_CELLS = 1 << 22


@dataclass
class Report:
    """What a run did: calls and tuples by level, table cells allocated and emitted, steps."""

    calls: list[int] = field(default_factory=list)
    tuples: list[int] = field(default_factory=list)
    table_cells: int = 0
    emitted: int = 0
    touches: int = 0

    def level(self, depth: int, calls: int, tuples: int) -> None:
        while len(self.calls) <= depth:
            self.calls.append(0)
            self.tuples.append(0)
        self.calls[depth] += calls
        self.tuples[depth] += tuples


def collapse(table: np.ndarray, first: np.ndarray, stride: np.ndarray, radix: np.ndarray, owner: np.ndarray) -> np.ndarray:
    """Star collapse in one array: slot 0 of a dimension, which holds what has no major there, takes all its majors' counts too.

    first, stride and radix describe the part of each call; owner is the call of each table cell.
    """
    n = len(table)
    for d in range(stride.shape[1]):
        at = np.flatnonzero(table)
        c = owner[at]
        digit = (at - first[c]) // stride[c, d] % radix[c, d]
        some = digit > 0
        at, c, digit = at[some], c[some], digit[some]
        table = table + np.bincount(at - digit * stride[c, d], weights=table[at], minlength=n).astype(np.int64)
    return table


def collapse_two_arrays(table: np.ndarray, shape: tuple[int, ...]) -> np.ndarray:
    """The same for one call with a second array: sums along each axis replace its slot 0."""
    out = table.reshape(shape).copy()
    for axis in range(len(shape)):
        total = out.sum(axis=axis)
        index = [slice(None)] * len(shape)
        index[axis] = 0
        out[tuple(index)] = total
    return out.ravel()


def collapse_separate(table: np.ndarray, shape: tuple[int, ...]) -> np.ndarray:
    """The same with a slot of its own for what has no major (2 more than majors in each dimension); only for few dimensions."""
    if len(shape) > 20:
        raise ValueError("a slot for other values makes at least 2 ** dimensions cells")
    wide = np.zeros([s + 1 for s in shape], table.dtype)
    wide[tuple(np.ix_(*[[s, *range(1, s)] for s in shape]))] = table.reshape(shape)
    for axis in range(len(shape)):
        index = [slice(None)] * len(shape)
        index[axis] = 0
        wide[tuple(index)] = wide.sum(axis=axis)
    return wide[tuple(slice(0, s) for s in shape)].ravel()


@dataclass(frozen=True)
class Layout:
    """Where each dimension's code is in a tuple's words: 62 bits of a word are used, and a code never lies across two."""

    word: tuple[int, ...]
    shift: tuple[int, ...]
    bits: tuple[int, ...]

    @classmethod
    def of(cls, largest: Sequence[int]) -> Layout:
        """For dimensions whose codes go up to these."""
        word, shift, bits, at, used = [], [], [], 0, 0
        for most in largest:
            b = max(1, int(most).bit_length())
            if used + b > 62:
                at, used = at + 1, 0
            word.append(at)
            shift.append(used)
            bits.append(b)
            used += b
        return cls(tuple(word), tuple(shift), tuple(bits))

    @property
    def words(self) -> int:
        return self.word[-1] + 1

    def field(self, d: int) -> int:
        return ((1 << self.bits[d]) - 1) << self.shift[d]

    def pack(self, codes: np.ndarray) -> list[np.ndarray]:
        """Words of rows of codes; what is not above 0 leaves its place empty."""
        out = [np.zeros(len(codes), np.int64) for _ in range(self.words)]
        for d, (k, s) in enumerate(zip(self.word, self.shift)):
            out[k] |= np.maximum(codes[:, d], 0).astype(np.int64) << s
        return out

    def code(self, words: Sequence[np.ndarray], d: int) -> np.ndarray:
        return (words[self.word[d]] >> self.shift[d]) & ((1 << self.bits[d]) - 1)


def ordered(call: np.ndarray, words: list[np.ndarray], w: np.ndarray | None, n_calls: int, compress: bool) -> tuple[np.ndarray, list[np.ndarray], np.ndarray | None]:
    """Rows in the order of their calls. Equal tuples of a call become one, with their weights added, where call and tuple fit in one number; w is None where all are 1."""
    used = int(np.bitwise_or.reduce(words[0])).bit_length() if len(words) == 1 else 63
    if not compress or used + n_calls.bit_length() > 63:
        if len(call) and (call[1:] < call[:-1]).any():
            order = np.argsort(call, kind="stable")
            call, words, w = call[order], [x[order] for x in words], None if w is None else w[order]
        return call, words, w
    key = (call << used) | words[0]
    if w is None:
        key.sort()
    else:
        order = np.argsort(key)
        key, w = key[order], w[order]
    head = np.ones(len(key), bool)
    head[1:] = key[1:] != key[:-1]
    at = np.flatnonzero(head)
    if len(at) < len(key):
        w = np.diff(np.append(at, len(key))) if w is None else np.add.reduceat(w, at)
        key = key[at]
    return key >> used, [key & ((1 << used) - 1)], w


def _sums(index: np.ndarray, w: np.ndarray | None, n: int) -> np.ndarray:
    if w is None:
        return np.bincount(index, minlength=n)
    return np.bincount(index, weights=w, minlength=n).astype(np.int64)


def _collapse_all(table: np.ndarray, first: np.ndarray, stride: np.ndarray, radix: np.ndarray) -> np.ndarray:
    """Star collapse of the tables of many calls: large ones by their shape, small ones together."""
    size = radix.prod(1)
    large = size > 4096
    for c in np.flatnonzero(large).tolist():
        part = table[first[c] : first[c] + size[c]].reshape(radix[c][radix[c] > 1])
        for axis in range(part.ndim):
            view = np.moveaxis(part, axis, 0)
            view[0] += view[1:].sum(0)
    small = np.flatnonzero(~large)
    if len(small) == len(size):
        return _collapse_small(table, first, stride, radix, np.repeat(np.arange(len(size)), size))
    if len(small):
        within = np.repeat(~large, size)
        start = np.cumsum(size[small]) - size[small]
        table[within] = _collapse_small(table[within], start, stride[small], radix[small], np.repeat(np.arange(len(small)), size[small]))
    return table


def _collapse_small(table: np.ndarray, first: np.ndarray, stride: np.ndarray, radix: np.ndarray, owner: np.ndarray) -> np.ndarray:
    some = np.flatnonzero((radix > 1).any(0))
    return collapse(table, first, stride[:, some], radix[:, some], owner)


#: Cells (words) and their counts, as they are found.
Cells = Iterator[tuple[list[np.ndarray], np.ndarray]]


class _Run:
    """One run of the kernel: what all its levels share. Cells go out as they are found, so none wait for the run's end."""

    def __init__(self, layout: Layout, min_sup: int, v: Variant, report: Report | None, compress: bool, index_dtype: str):
        self.layout, self.min_sup, self.v, self.report, self.compress, self.index_dtype = layout, min_sup, v, report, compress, index_dtype

    def emit(self, words: list[np.ndarray], counts: np.ndarray) -> Cells:
        if self.report is not None:
            self.report.emitted += len(counts)
        yield words, counts

    def level(self, call: np.ndarray, words: list[np.ndarray], w: np.ndarray | None, fixed: list[np.ndarray], totals: np.ndarray, depth: int) -> Cells:
        """The cells of all calls given, and of those below them. totals: tuples of each call, min_sup or more; tuples without a code may be left out of its rows."""
        lay, v, min_sup, n_calls, d_n = self.layout, self.v, self.min_sup, len(totals), len(self.layout.word)
        if not n_calls:
            return
        call, words, w = ordered(call, words, w, n_calls, self.compress)
        if self.report is not None:
            self.report.level(depth, n_calls, int(totals.sum()))
        seen = [int(np.bitwise_or.reduce(x)) if len(x) else 0 for x in words]
        live = [d for d in range(d_n) if seen[lay.word[d]] & lay.field(d)]
        # count
        keys: dict[int, tuple[int, np.ndarray | None]] = {}
        found, card = [], np.zeros((n_calls, d_n), np.int64)
        for d in live:
            digit = lay.code(words, d)
            if self.report is not None:
                self.report.touches += int(np.count_nonzero(digit))
            width = int(digit.max()) + 1
            if n_calls * width <= max(1 << 16, 32 * len(call)):
                if n_calls > 1:
                    digit += call * width
                cnt = _sums(digit, w, n_calls * width)
                cnt[::width] = 0
                if v.low_cardinality:
                    card[:, d] = np.count_nonzero(cnt.reshape(n_calls, width), axis=1)
                kept = np.flatnonzero(cnt >= min_sup)
                keys[d] = (width, digit if len(call) <= MOST_ROWS else None)
                found.append((kept // width, d, kept % width, cnt[kept], kept, n_calls * width))
            else:
                value, back = np.unique(call * width + digit, return_inverse=True)
                cnt = _sums(back, w, len(value))
                cnt[value % width == 0] = 0
                if v.low_cardinality:
                    card[:, d] = np.bincount(value[cnt > 0] // width, minlength=n_calls)
                kept = np.flatnonzero(cnt >= min_sup)
                keys[d] = (width, back)
                found.append((value[kept] // width, d, value[kept] % width, cnt[kept], kept, len(value)))
        empty = np.zeros(0, np.int64)
        s_call, s_code, s_cnt = (np.concatenate([x[i] for x in found] or [empty]) for i in (0, 2, 3))
        s_dim = np.concatenate([np.full(len(x[0]), x[1]) for x in found] or [empty])
        values = np.bincount(s_call * d_n + s_dim, minlength=n_calls * d_n).reshape(n_calls, d_n)
        # majors: all values, where the table has room for all; else sorted by count and chosen
        limit = np.minimum(np.maximum(totals, v.low), v.high)
        room = np.zeros(n_calls, bool) if v.marginal is not None or v.low_cardinality else (1.0 + values).prod(1) <= np.maximum(limit, 1)
        major, place, codes_at = np.ones(len(s_call), bool), np.zeros((n_calls, d_n), np.int64), s_code
        digit_of = np.zeros(len(s_call), np.int64)
        if len(s_call):
            group = s_dim * n_calls + s_call
            head = np.ones(len(group), bool)
            head[1:] = group[1:] != group[:-1]
            heads = np.flatnonzero(head)
            place[s_call[heads], s_dim[heads]] = heads
            digit_of = np.arange(1, len(group) + 1) - np.repeat(heads, np.diff(np.append(heads, len(group))))
        tight = np.flatnonzero(~room[s_call])
        if len(tight):
            order = tight[np.lexsort((s_code[tight], -s_cnt[tight], s_dim[tight], s_call[tight]))]
            o_call, o_dim = s_call[order], s_dim[order]
            head = np.ones(len(order), bool)
            head[1:] = (o_call[1:] != o_call[:-1]) | (o_dim[1:] != o_dim[:-1])
            heads = np.flatnonzero(head)
            rank = np.arange(len(order)) - np.repeat(heads, np.diff(np.append(heads, len(order))))
            major[order] = select_arrays(o_call, o_dim, rank, s_cnt[order], totals, v, card[o_call, o_dim] if v.low_cardinality else None)
            digit_of[order] = rank + 1
            place[o_call[heads], o_dim[heads]] = len(s_code) + heads
            codes_at = np.concatenate([s_code, s_code[order]])
        mc = np.bincount(s_call[major] * d_n + s_dim[major], minlength=n_calls * d_n).reshape(n_calls, d_n)
        radix = mc + 1
        stride = np.ones_like(radix)
        stride[:, :-1] = np.cumprod(radix[:, :0:-1], axis=1)[:, ::-1]
        size = radix.prod(1)
        # one look at each code: above 0 a major's part of the table index, below 0 a minor's number, 0 pruned
        minors = np.flatnonzero(~major)
        meaning = digit_of * stride[s_call, s_dim]
        meaning[minors] = -1 - np.arange(len(minors))
        kind = np.int32 if limit.max() < 1 << 30 else np.int64
        index, looked, lo = np.zeros(len(call), kind), {}, 0
        rest = [np.zeros(len(call), np.int64) for _ in words]
        for s, d, _, cnt, kept, span in found:
            look = np.zeros(span, kind)
            look[kept] = meaning[lo : lo + len(kept)]
            lo += len(kept)
            width, back = keys.pop(d)
            is_what = look[call * width + lay.code(words, d) if back is None else back]
            del back
            index += np.maximum(is_what, 0)
            if len(minors):
                k = lay.word[d]
                rest[k] |= np.where(is_what != 0, words[k] & lay.field(d), 0)
                if (meaning[lo - len(kept) : lo] < 0).any():
                    looked[d] = np.minimum(is_what, 0).astype(np.int16) if len(minors) < 1 << 15 else is_what
        del keys, found
        yield from self.dense(call, index, w, fixed, totals, radix, stride, size, place, codes_at)
        if len(minors):
            del index, meaning
            yield from self.sparse(call, rest, w, fixed, looked, s_call[minors], s_dim[minors], s_code[minors], s_cnt[minors], mc, depth)

    def dense(self, call, index, w, fixed, totals, radix, stride, size, place, codes_at) -> Cells:
        """Cells of majors and stars only, for calls whose tables have MOST_CELLS cells together, or one call."""
        lay, n_calls = self.layout, len(totals)
        bare = np.flatnonzero(size == 1)
        if len(bare):
            yield from self.emit([x[bare] for x in fixed], totals[bare])
        if self.report is not None:
            self.report.table_cells += int(size.sum())
        ends, bounds, lo = np.cumsum(size), np.searchsorted(call, np.arange(n_calls + 1)), 0
        while lo < n_calls:
            hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + MOST_CELLS, "right")))
            a, b = bounds[lo], bounds[hi]
            these = lo + np.flatnonzero(size[lo:hi] > 1)
            if len(these):
                first = np.zeros(hi - lo, np.int64)
                first[these - lo] = np.cumsum(size[these]) - size[these]
                cells = int(size[these].sum())
                c = call[a:b] - lo
                at, ws = index[a:b] + first[c], None if w is None else w[a:b]
                if len(these) < hi - lo:
                    inside = size[lo:hi][c] > 1
                    at, c, ws = at[inside], c[inside], None if ws is None else ws[inside]
                at = at.astype((np.uint16 if cells <= 1 << 16 else np.int64) if self.index_dtype == "auto" else self.index_dtype)  # two bytes where they are enough
                table = _sums(at, ws, cells)
                table[first[these - lo]] += totals[these] - _sums(c, ws, hi - lo)[these - lo]
                start = first[these - lo]
                table = _collapse_all(table, start, stride[these], radix[these])
                full = np.flatnonzero(table >= self.min_sup)
                mine = np.searchsorted(start, full, "right") - 1
                inner, mine_of = full - start[mine], these[mine]
                out = [x[mine_of] for x in fixed]
                for d in np.flatnonzero((radix[these] > 1).any(0)).tolist():
                    digit = inner // stride[mine_of, d] % radix[mine_of, d]
                    some = np.flatnonzero(digit)
                    out[lay.word[d]][some] |= codes_at[place[mine_of[some], d] + digit[some] - 1] << lay.shift[d]
                yield from self.emit(out, table[full])
            lo = hi

    def sparse(self, call, rest, w, fixed, looked, m_call, m_dim, m_code, m_cnt, mc, depth) -> Cells:
        """A call for each minor value; minors of dimensions that had their turn are taken out of the rows."""
        lay, v, d_n = self.layout, self.v, mc.shape[1]
        dims = [d for d in range(d_n) if d in looked]
        if v.reorder == "none":
            turns = [(d, None) for d in dims]
        elif v.reorder == "minor_mass":
            mass = np.zeros(mc.shape)
            np.add.at(mass, (m_call, m_dim), -m_cnt)
            key = np.where(mc == 0, 0.0, 1.0) * 1e18 + mass
            turn = np.argsort(np.argsort(key, axis=1, kind="stable"), axis=1, kind="stable")
            turns = [(d, turn[:, d] == t) for t in range(d_n) for d in dims]
        else:
            turns = [(d, mc[:, d] == 0) for d in dims] + [(d, mc[:, d] > 0) for d in dims]
        waiting: list[tuple] = []
        rows_waiting = 0

        def go() -> Cells:
            nonlocal waiting, rows_waiting
            parts, waiting, rows_waiting = waiting, [], 0
            if parts:
                before = np.cumsum([0, *[len(p[4]) for p in parts]])
                calls = np.concatenate([p[0] + x for p, x in zip(parts, before)])
                weights = None if w is None else np.concatenate([p[2] for p in parts])
                words = [np.concatenate([p[1][k] for p in parts]) for k in range(lay.words)]
                below = [np.concatenate([p[3][k] for p in parts]) for k in range(lay.words)]
                yield from self.level(calls, words, weights, below, np.concatenate([p[4] for p in parts]), depth + 1)

        for d, mine in turns:
            chosen = (m_dim == d) if mine is None else (m_dim == d) & mine[m_call]
            which = np.flatnonzero(chosen)
            if not len(which):
                continue
            number = np.cumsum(chosen) - 1
            at = np.flatnonzero(looked[d] < 0)
            minor = -1 - looked[d][at].astype(np.int64)
            if mine is not None:
                ok = chosen[minor]
                at, minor = at[ok], minor[ok]
            rest[lay.word[d]][at] &= ~lay.field(d)
            left = [x[at] for x in rest]
            some = np.flatnonzero(left[0] if len(left) == 1 else np.bitwise_or.reduce(left))
            if len(some) < len(at):
                at, minor, left = at[some], minor[some], [x[some] for x in left]
            below = [x[m_call[which]] for x in fixed]
            below[lay.word[d]] |= m_code[which] << lay.shift[d]
            for part in self.parts(number[minor], left, None if w is None else w[at], below, m_cnt[which]):
                if len(part[0]) > MOST_ROWS // 4:
                    yield from self.level(*part, depth + 1)
                    continue
                waiting.append(part)
                rows_waiting += len(part[0])
                if rows_waiting > MOST_ROWS // 2:
                    yield from go()
        yield from go()

    def parts(self, call, words, w, fixed, totals) -> Iterator[tuple]:
        """Calls of about MOST_ROWS rows together, or one call."""
        if len(call) <= MOST_ROWS or len(totals) == 1:
            yield call, words, w, fixed, totals
            return
        order = np.argsort(call, kind="stable")
        ends = np.cumsum(np.bincount(call, minlength=len(totals)))
        lo = 0
        while lo < len(totals):
            done = int(ends[lo - 1]) if lo else 0
            hi = max(lo + 1, int(np.searchsorted(ends, done + MOST_ROWS, "right")))
            mine = order[done : ends[hi - 1]]
            yield call[mine] - lo, [x[mine] for x in words], None if w is None else w[mine], [x[lo:hi] for x in fixed], totals[lo:hi]
            lo = hi


def stream(call: np.ndarray, words: list[np.ndarray], w: np.ndarray | None, fixed: list[np.ndarray], layout: Layout, min_sup: int, v: Variant, report: Report | None = None, depth: int = 0, compress: bool = True, index_dtype: str = "auto") -> Cells:
    """Cells in words, and their counts, of all calls, as they are found; see solve. w is None where all are 1."""
    run = _Run(layout, min_sup, v, report, compress, index_dtype)
    ones = None if w is None or (w == 1).all() else w
    totals = _sums(call, ones, len(fixed[0]))
    enough = totals >= min_sup
    if not enough.all():  # such a call has no cells
        number = np.cumsum(enough) - 1
        some = np.flatnonzero(enough[call])
        call, words, ones = number[call[some]], [x[some] for x in words], None if ones is None else ones[some]
        fixed, totals = [x[enough] for x in fixed], totals[enough]
    for part in run.parts(call, words, ones, fixed, totals):
        yield from run.level(*part, depth)


def solve_words(call: np.ndarray, words: list[np.ndarray], w: np.ndarray, fixed: list[np.ndarray], layout: Layout, min_sup: int, v: Variant, report: Report | None = None, depth: int = 0, compress: bool = True, index_dtype: str = "auto") -> tuple[list[np.ndarray], np.ndarray]:
    """All cells of stream together."""
    found = list(stream(call, words, w, fixed, layout, min_sup, v, report, depth, compress, index_dtype))
    empty = [np.zeros(0, np.int64)]
    return [np.concatenate([c[k] for c, _ in found] or empty) for k in range(layout.words)], np.concatenate([n for _, n in found] or empty)


def solve(call: np.ndarray, codes: np.ndarray, w: np.ndarray, fixed: np.ndarray, min_sup: int, v: Variant, report: Report | None = None, depth: int = 0, compress: bool = True, index_dtype: str = "auto") -> tuple[np.ndarray, np.ndarray]:
    """Cells (one row of codes for each, 0 for a star) and their counts, of all calls.

    call: number of each tuple's call; codes: tuples by dimensions; w: weights; fixed: by call, the codes fixed (0: none).
    """
    layout = Layout.of([max(int(codes[:, d].max(initial=0)), int(fixed[:, d].max(initial=0))) for d in range(codes.shape[1])])
    cells, counts = solve_words(call, layout.pack(codes), w, layout.pack(fixed), layout, min_sup, v, report, depth, compress, index_dtype)
    return np.stack([layout.code(cells, d) for d in range(codes.shape[1])], 1), counts
