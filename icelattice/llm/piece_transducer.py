"""SentencePiece encoding and decoding by weighted finite-state transducers (operator 9).

Three transducers are compiled from a model file into one machine in arrays, which is composed with
each input:

* the normaliser: an arc that reads nothing and writes the meta symbol before a text, and one that
  reads a space and writes the meta symbol. Composed, they are a first position of each text and the
  symbol that the machine reads for a space;
* the pieces: a trie whose arcs read characters and whose final states write a piece. Its weight is
  the negated score in unigram models. In models of merged pairs the scores are only an order of
  merges, and no sum of weights per piece gives their segmentations; there the state also holds the
  piece last written, and an arc has weight 0 where the two pieces stand side by side after all
  merges, and infinity where a merge would have crossed their border. This constraint on neighbours
  is exact: one path of weight 0 is left for any input;
* byte fallback: an arc for each character that no piece has, which writes the bytes of that character.

The segmentation is the shortest path in the tropical semiring (weights add along a path, the
smallest path wins). All distinct words of a batch are composed and relaxed together: one numpy
step treats the arcs that end at the same distance from the start of every word. Words already
seen by a worker are looked up.

What the machine does at a position depends only on the positions that the longest piece reaches
back to. So a very long word (a run of spaces, a text without spaces) is cut into blocks that overlap.
All blocks are relaxed at once as if each began a word; where a block's states agree with its
predecessor's over the reach of the longest piece, they agree from there on, and where they do not,
the block is relaxed again from its predecessor's states. The work grows with the length of a word.

Decoding writes the pieces' bytes, and takes the meta symbols back.

Edges: null and empty texts have no ids and decode to the empty text; a literal meta symbol in a
text decodes to a space, as with any such model; rows that repeat are encoded alike; a null doc_id stays
null; an empty table gives no rows; other columns are ignored. Models with a precompiled normalisation
map, with user-defined symbols, or with merged pieces of characters that are no pieces themselves, are
refused with ValueError.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import BASE, U64, IntMap, _BASE_INVERSE, _powers, mix, plain, slices, trimmed

META = "▁"
UNIGRAM, MERGES = 1, 2


# ---------------------------------------------------------------- model files


def _fields(data: bytes) -> Iterator[tuple[int, int, object]]:
    """Field number, wire type and value of a protocol buffer message."""
    at = 0

    def varint() -> int:
        nonlocal at
        value = shift = 0
        while True:
            byte = data[at]
            at += 1
            value |= (byte & 127) << shift
            shift += 7
            if byte < 128:
                return value

    while at < len(data):
        tag = varint()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, kind, varint()
        elif kind == 2:
            size = varint()
            yield tag >> 3, kind, data[at : at + size]
            at += size
        else:
            size = 4 if kind == 5 else 8
            yield tag >> 3, kind, data[at : at + size]
            at += size


@dataclass(frozen=True)
class PieceModel:
    """What a model file says: pieces, scores, kinds (1 normal, 2 unknown, 3 control, 4 user defined, 5 unused, 6 byte) and settings."""

    pieces: tuple[str, ...]
    scores: tuple[float, ...]
    kinds: tuple[int, ...]
    type: int = MERGES
    dummy_prefix: bool = True
    squeeze_spaces: bool = False


def load_model(path: str) -> PieceModel:
    with open(path, "rb") as f:
        data = f.read()
    pieces, scores, kinds = [], [], []
    kind, prefix, squeeze = UNIGRAM, True, True
    for number, _, value in _fields(data):
        if number == 1:
            own = {n: v for n, _, v in _fields(value)}
            pieces.append(own[1].decode())
            scores.append(struct.unpack("<f", own[2])[0] if 2 in own else 0.0)
            kinds.append(own.get(3, 1))
        elif number == 2:
            kind = {n: v for n, _, v in _fields(value)}.get(3, UNIGRAM)
        elif number == 3:
            own = {n: v for n, _, v in _fields(value)}
            if own.get(2):
                raise ValueError("the model has a precompiled normalisation map, which is not read")
            prefix, squeeze = bool(own.get(3, 1)), bool(own.get(4, 1))
    if kind not in (UNIGRAM, MERGES):
        raise ValueError(f"model type {kind} is not read")
    if 4 in kinds:
        raise ValueError("the model has user-defined symbols, which are not read")
    return PieceModel(tuple(pieces), tuple(scores), tuple(kinds), kind, prefix, squeeze)


# ---------------------------------------------------------------- compiling


def merge(symbols: list[int], pair: dict[tuple[int, int], int], order: list[int]) -> tuple[list[int], tuple[int, int] | None]:
    """Merge neighbours, best order first and leftmost among equals, until none can be; and the last pair merged."""
    last = None
    while len(symbols) > 1:
        best = min(((order[m], i) for i in range(len(symbols) - 1) if (m := pair.get((symbols[i], symbols[i + 1]), -1)) >= 0), default=None)
        if best is None:
            break
        i = best[1]
        last = (symbols[i], symbols[i + 1])
        symbols = [*symbols[:i], pair[last], *symbols[i + 2 :]]
    return symbols, last


@dataclass
class Transducer:
    """The composed machine in arrays, and what a worker remembers."""

    model: PieceModel
    symbol: np.ndarray  # code point to symbol: the character's number among those that pieces have, or -1
    arcs: IntMap  # (trie state, symbol) to state
    final: np.ndarray  # piece written at a state, or -1
    cost: np.ndarray
    order: np.ndarray
    left: np.ndarray
    right: np.ndarray
    pairs: IntMap  # two pieces to the piece they are merged to
    alone: np.ndarray  # code point that is no piece of its own: byte fallback
    unlikely: float  # weight of byte fallback in unigram models
    fallback: np.ndarray  # byte to its piece, or the unknown piece alone
    length: np.ndarray  # characters of each piece
    reach: int  # of the longest piece
    text: list[bytes]
    known: IntMap = field(default_factory=IntMap)  # neighbours to 0 (kept apart) or 1 (merge across)
    words: IntMap = field(default_factory=IntMap)
    flat: list[np.ndarray] = field(default_factory=list)
    sizes: list[np.ndarray] = field(default_factory=list)
    n_words: int = 0


def compile_model(m: PieceModel) -> Transducer:
    ids = {p: i for i, (p, k) in enumerate(zip(m.pieces, m.kinds)) if k == 1}
    n = len(m.pieces)
    chars = sorted({c for p in ids for c in p} | {META})
    symbol = np.full(0x110000, -1, np.int32)
    symbol[[ord(c) for c in chars]] = np.arange(len(chars))
    symbol[ord(" ")] = symbol[ord(META)]  # the normaliser, composed
    if m.type == MERGES and any(c not in ids for c in chars):
        raise ValueError("the model merges characters that are no pieces, which is not read")
    rank = sorted(ids.values(), key=lambda i: (-m.scores[i], i))
    order = [-1] * n
    place, before = -1, None
    for i in rank:  # pieces of equal score are equal in order
        place += m.scores[i] != before
        before = m.scores[i]
        if len(m.pieces[i]) > 1:
            order[i] = place
    pair = {}
    for p, i in ids.items():
        for cut in range(1, len(p)):
            a, b = ids.get(p[:cut]), ids.get(p[cut:])
            if a is not None and b is not None:
                pair[a, b] = i
    left, right = np.full(n, -1, np.int64), np.full(n, -1, np.int64)
    usable = dict(ids)
    if m.type == MERGES:
        for p, i in ids.items():
            if len(p) > 1:
                parts = [ids.get(c, -1) for c in p]
                done, last = merge(parts, pair, order) if -1 not in parts else (parts, None)
                if done == [i] and last:
                    left[i], right[i] = last
                else:
                    del usable[p]  # no text is ever merged to this piece
    arcs: dict[tuple[int, int], int] = {}
    final = [-1]
    for p, i in usable.items():
        state = 0
        for c in p:
            key = (state, int(symbol[ord(c)]))
            if key not in arcs:
                arcs[key] = len(final)
                final.append(-1)
            state = arcs[key]
        final[state] = i
    table, pairs = IntMap(), IntMap()
    table.put(np.array([s << 24 | c for s, c in arcs], np.int64), np.array(list(arcs.values()), np.int64))
    pairs.put(np.array([a << 32 | b for a, b in pair], np.int64), np.array(list(pair.values()), np.int64))
    of_byte = {int(p[3:5], 16): i for i, (p, k) in enumerate(zip(m.pieces, m.kinds)) if k == 6}
    unknown = next((i for i, k in enumerate(m.kinds) if k == 2), 0)
    fallback = np.array([of_byte[b] for b in range(256)] if len(of_byte) == 256 else [unknown], np.int64)
    text = [bytes([int(p[3:5], 16)]) if k == 6 else " ⁇ ".encode() if k == 2 else b"" if k == 3 else p.replace(META, " ").encode() for p, k in zip(m.pieces, m.kinds)]
    length = np.array([len(p) for p in m.pieces], np.int64)
    reach = max((len(p) for p in usable), default=1)
    alone = np.ones(0x110000, bool)
    alone[[ord(c) for c in chars if c in ids]] = False
    unlikely = 10 - min((m.scores[i] for i in ids.values()), default=0.0)
    return Transducer(m, symbol, table, np.array(final, np.int64), -np.array(m.scores, float), np.array(order, np.int64), left, right, pairs, alone, unlikely, fallback, length, reach, text)


# ---------------------------------------------------------------- composition and shortest paths


def _apart(t: Transducer, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Whether merging the text of two neighbouring pieces gives these two pieces.

    The merges that made the pieces are taken back, the latest first, on the sides that face each
    other; a merge across the border that would have come earlier than the one taken back last shows
    that they would not have stayed apart.
    """
    ok = np.ones(len(a), bool)
    bound = np.full(len(a), np.iinfo(np.int64).max)
    live = np.arange(len(a))
    a, b = a.copy(), b.copy()
    while len(live):
        x, y = a[live], b[live]
        across = t.pairs.get(x << 32 | y)
        bad = (across >= 0) & (t.order[across] < bound[live])
        ok[live[bad]] = False
        go = ~bad & ((t.order[x] >= 0) | (t.order[y] >= 0))
        live, x, y = live[go], x[go], y[go]
        take = t.order[x] > t.order[y]
        bound[live] = np.where(take, t.order[x], t.order[y] + 1)
        a[live] = np.where(take, t.right[x], x)
        b[live] = np.where(take, y, t.left[y])
    return ok


def _compatible(t: Transducer, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    keys = a << 32 | b
    found = t.known.get(keys)
    new = np.flatnonzero(found < 0)
    if len(new):
        distinct, back = np.unique(keys[new], return_inverse=True)
        value = _apart(t, distinct >> 32, distinct & 0xFFFFFFFF).astype(np.int64)
        if t.known.n > 1 << 21:
            t.known = IntMap()
        t.known.put(distinct[t.known.get(distinct) < 0], value[t.known.get(distinct) < 0])
        found[new] = value[back]
    return found == 1


def _lattice(t: Transducer, points: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Arcs of the inputs composed with the machine: first position, one past the last, and the piece, or for byte fallback the number of pieces and the character's code point."""
    limit = np.repeat(ends, ends - starts)
    symbols = t.symbol[points].astype(np.int64)
    at = np.arange(len(points))
    state, begin = np.zeros(len(points), np.int64), at
    none = np.flatnonzero(t.alone[points])
    out = [(none, none + 1, len(t.length) + points[none])]
    while len(at):
        state = t.arcs.get(state << 24 | symbols[at])
        go = state >= 0
        at, begin, state = at[go] + 1, begin[go], state[go]
        piece = t.final[state]
        has = piece >= 0
        out.append((begin[has], at[has], piece[has]))
        go = at < limit[begin]
        at, begin, state = at[go], begin[go], state[go]
    return tuple(np.concatenate([x[i] for x in out]) if out else np.zeros(0, np.int64) for i in range(3))


def _relax(t: Transducer, points: np.ndarray, starts: np.ndarray, ends: np.ndarray, last: np.ndarray, best: np.ndarray, skip: int = 0) -> None:
    """Shortest paths to every position of each word (words lie in a row in points; a position is one past the characters read): the piece that ends there, and in unigram models the path's weight.

    Positions up to `skip` characters from a word's start are given, and stay.
    """
    n_pieces, merges = len(t.length), t.model.type == MERGES
    begin, end, piece = _lattice(t, points, starts, ends)
    first = np.repeat(starts, ends - starts)
    depth = end - first[begin]
    if skip:
        new = depth > skip
        begin, end, piece, depth = begin[new], end[new], piece[new], depth[new]
    order = np.argsort(depth, kind="stable")
    begin, end, piece, depth = begin[order], end[order], piece[order], depth[order]
    opening = begin == first[begin]
    # a word's end is the next one's start: states are kept at the position after, and none is read at a start
    cuts = np.searchsorted(depth, np.arange(skip + 1, (int(depth[-1]) if len(depth) else skip) + 2))
    for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
        b, e, p, o = begin[lo:hi], end[lo:hi], piece[lo:hi], opening[lo:hi]
        if merges:
            ok = o.copy()
            rest = np.flatnonzero(~o)
            before, mine = last[b[rest]], p[rest]
            free = (before >= n_pieces) | (mine >= n_pieces)  # no merge reaches a character without a piece
            ok[rest[free]] = True
            tied = np.flatnonzero(~free & (before >= 0))
            ok[rest[tied]] = _compatible(t, before[tied], mine[tied])
            last[e[ok]] = p[ok]
        else:
            cost = np.where(p < n_pieces, t.cost[np.minimum(p, n_pieces - 1)], t.unlikely)
            weight = np.where(o, 0.0, best[b]) + cost
            rank = np.lexsort((-(e - b), weight, e))
            head = np.ones(len(rank), bool)
            head[1:] = e[rank][1:] != e[rank][:-1]
            win = rank[head]
            best[e[win]], last[e[win]] = weight[win], p[win]


def _states(n: int) -> tuple[np.ndarray, np.ndarray]:
    return np.full(n + 1, -1, np.int64), np.full(n + 1, np.inf)


def _lengths(t: Transducer, piece: np.ndarray) -> np.ndarray:
    return np.where(piece < len(t.length), t.length[np.minimum(piece, len(t.length) - 1)], 1)


def shortest_paths(t: Transducer, points: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pieces of each word, and how many each has."""
    last, best = _states(len(points))
    _relax(t, points, starts, ends, last, best)
    at = ends.copy()
    live = np.arange(len(starts))
    found: list[tuple[np.ndarray, np.ndarray]] = []
    while len(live):
        piece = last[at[live]]
        found.append((live, piece))
        at[live] -= _lengths(t, piece)
        live = live[at[live] > starts[live]]
    if not found:
        return np.zeros(0, np.int64), np.zeros(len(starts), np.int64)
    word = np.concatenate([x[0] for x in found])
    out = np.concatenate([x[1] for x in found])
    step = np.concatenate([np.full(len(x[0]), i) for i, x in enumerate(found)])
    order = np.lexsort((-step, word))
    return out[order], np.bincount(word, minlength=len(starts))


#: Characters of a block, and of its overlap with the one before; most blocks relaxed at once.
_BLOCK, _OVERLAP, _GROUP = 512, 64, 64


def _tried(t: Transducer, points: np.ndarray, begins: list[int], stops: list[int]) -> list[np.ndarray]:
    """The states of some blocks as if each began a word; equal blocks (in a run of spaces, say) are relaxed once."""
    seen: dict[bytes, int] = {}
    of = [seen.setdefault(points[b:e].tobytes(), len(seen)) for b, e in zip(begins, stops)]
    blocks = [np.frombuffer(x, np.int64) for x in seen]
    close = np.cumsum([len(x) + 1 for x in blocks]) - 1  # a position between blocks, so that no end is a start
    open_ = close - [len(x) for x in blocks]
    joined = np.zeros(int(close[-1]), np.int64)
    for x, o in zip(blocks, open_.tolist()):
        joined[o : o + len(x)] = x
    own, weights = _states(len(joined))
    words = np.sort(np.concatenate([open_, close[:-1]]))
    _relax(t, joined, words, np.concatenate([words[1:], close[-1:]]), own, weights)
    states = [own[o : o + len(x) + 1] for x, o in zip(blocks, open_.tolist())]
    return [states[k] for k in of]


def long_path(t: Transducer, points: np.ndarray) -> np.ndarray:
    """Pieces of one long word, block by block."""
    n, reach = len(points), t.reach
    overlap = max(_OVERLAP, 3 * reach)
    last, best = _states(n)
    done, group = 0, 8
    while done < n:
        begin = 0
        if done:  # on from a border of the path so far: what repeats then repeats in step with the blocks
            begin = _border(t, last, done, done - overlap + reach)
        begins = list(range(begin, n, _BLOCK))[:group] if t.model.type == MERGES else [begin]
        stops = [min(n, b + _BLOCK + overlap) for b in begins]
        tried = _tried(t, points, begins, stops) if t.model.type == MERGES else [None]
        agreed = True
        for b, e, mine in zip(begins, stops, tried):
            if e <= done:
                continue
            if mine is not None:
                agree = (mine[1 : done - b + 1] == last[b + 1 : done + 1]).astype(np.int64)
                if not done or (len(agree) >= reach and (np.convolve(agree, np.ones(reach, np.int64), "valid") == reach).any()):
                    last[done + 1 : e + 1] = mine[done - b + 1 :]
                    done = e
                    continue
            agreed = False
            part_last, part_best = last[b : e + 1].copy(), best[b : e + 1].copy()
            _relax(t, points[b:e], np.array([0]), np.array([e - b]), part_last, part_best, done - b)
            last[done + 1 : e + 1], best[done + 1 : e + 1] = part_last[done - b + 1 :], part_best[done - b + 1 :]
            done = e
            break
        group = min(2 * group, _GROUP) if agreed else max(1, group // 4)
    out, at, n_pieces, lengths, states = [], n, len(t.length), t.length.tolist(), last.tolist()
    while at > 0:
        piece = states[at]
        out.append(piece)
        at -= lengths[piece] if piece < n_pieces else 1
    return np.array(out[::-1], np.int64)


def _border(t: Transducer, last: np.ndarray, at: int, low: int) -> int:
    """The first border at or before `low` on the path to a position."""
    n_pieces = len(t.length)
    while at > low:
        piece = int(last[at])
        at -= int(t.length[piece]) if piece < n_pieces else 1
    return at


def _written(t: Transducer, pieces: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Byte fallback's arcs write the pieces of their characters' bytes."""
    n_pieces = len(t.length)
    odd = np.flatnonzero(pieces >= n_pieces)
    if not len(odd):
        return pieces, sizes
    if len(t.fallback) == 1:
        pieces = pieces.copy()
        pieces[odd] = t.fallback[0]
        return pieces, sizes
    raw = [chr(c).encode("utf-8", "surrogatepass") for c in (pieces[odd] - n_pieces).tolist()]
    times = np.ones(len(pieces), np.int64)
    times[odd] = [len(x) for x in raw]
    word = np.repeat(np.arange(len(sizes)), sizes)
    out = np.repeat(pieces, times)
    begin = (np.cumsum(times) - times)[odd]
    size = times[odd]
    out[np.repeat(begin, size) + np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)] = t.fallback[np.frombuffer(b"".join(raw), np.uint8)]
    return out, np.bincount(word, weights=times, minlength=len(sizes)).astype(np.int64)


#: Characters beyond which a word is cut into blocks, and characters composed at once.
_LONG, _AT_ONCE = 256, 1 << 17


def _learn(t: Transducer, hashes: np.ndarray, points: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
    """Encode words not seen before and remember them under their hashes."""
    sizes = ends - starts
    order = np.argsort(sizes, kind="stable")  # long ones last; words of like length together
    hashes, starts, ends, sizes = hashes[order], starts[order], ends[order], sizes[order]
    short = int(np.searchsorted(sizes, _LONG, "right"))
    total = np.cumsum(sizes[:short])
    lo = 0
    while lo < short:
        hi = max(lo + 1, int(np.searchsorted(total, (total[lo - 1] if lo else 0) + _AT_ONCE, "right")))
        size = sizes[lo:hi]
        close = np.cumsum(size)
        at = np.arange(int(close[-1])) + np.repeat(starts[lo:hi] - (close - size), size)
        pieces, counts = _written(t, *shortest_paths(t, points[at], close - size, close))
        t.flat.append(pieces.astype(np.int32))
        t.sizes.append(counts)
        lo = hi
    for a, b in zip(starts[short:].tolist(), ends[short:].tolist()):
        pieces = long_path(t, points[a:b])
        pieces, counts = _written(t, pieces, np.array([len(pieces)], np.int64))
        t.flat.append(pieces.astype(np.int32))
        t.sizes.append(counts)
    t.words.put(hashes, np.arange(t.n_words, t.n_words + len(hashes)))
    t.n_words += len(hashes)
    t.flat, t.sizes = [np.concatenate(t.flat)], [np.concatenate(t.sizes)]


def normal(t: Transducer, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """What the normaliser writes, as code points of all texts in a row, and n + 1 offsets."""
    m = t.model
    points = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
    lengths = np.array([len(x) for x in texts], np.int64)
    points = np.where(points == 32, ord(META), points)
    cuts = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int64)
    if m.squeeze_spaces and len(points):  # spaces at the ends and after a space write nothing
        space = points == ord(META)
        owner = np.repeat(np.arange(len(texts)), lengths)
        after = np.ones(len(points), bool)
        after[:-1] = space[1:] | (owner[1:] != owner[:-1])
        kept = ~(space & after)
        words = np.flatnonzero(~space)
        first = np.full(len(texts), len(points), np.int64)
        np.minimum.at(first, owner[words], words)
        kept &= np.arange(len(points)) >= first[owner]
        points, lengths = points[kept], np.bincount(owner[kept], minlength=len(texts))
        cuts = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int64)
    some = lengths > 0
    if m.dummy_prefix and some.any():
        points = np.insert(points, cuts[:-1][some], ord(META))
        cuts = np.concatenate([[0], np.cumsum(lengths + some)]).astype(np.int64)
    return points, cuts


def encode(t: Transducer, texts: list[str], remember: int = 500_000, remember_ids: int = 4_000_000) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all texts in a row, and n + 1 offsets."""
    points, cuts = normal(t, texts)
    if not len(points):
        return np.zeros(0, np.int32), np.zeros(len(texts) + 1, np.int64)
    none = t.symbol[points] < 0
    meta = points == ord(META)
    head = np.zeros(len(points), bool)
    head[cuts[:-1][cuts[1:] > cuts[:-1]]] = True
    head[1:] |= (meta[1:] & ~meta[:-1]) | none[1:] | none[:-1]
    starts = np.flatnonzero(head)
    ends = np.concatenate([starts[1:], [len(points)]])
    # 64-bit hashes of words by prefix sums, as for bytes
    sums = np.zeros(len(points) + 1, np.uint64)
    np.cumsum(mix(points.astype(np.uint64) + U64(77)) * _powers(BASE, len(points)), out=sums[1:])
    h = mix((sums[ends] - sums[starts]) * _powers(_BASE_INVERSE, len(points) + 1)[starts] + (ends - starts).astype(np.uint64)).view(np.int64)
    h[h == -1] = 0
    distinct, where, inverse = np.unique(h, return_index=True, return_inverse=True)
    if t.n_words > remember or sum(map(len, t.flat)) > remember_ids:
        t.words, t.flat, t.sizes, t.n_words = IntMap(), [], [], 0
    at = t.words.get(distinct)
    new = np.flatnonzero(at < 0)
    if len(new):
        _learn(t, distinct[new], points, starts[where[new]], ends[where[new]])
        at = t.words.get(distinct)
    sizes = t.sizes[0]
    begins = np.cumsum(sizes) - sizes
    word = at[inverse]
    counts = sizes[word]
    total = np.concatenate([[0], np.cumsum(counts)])
    ids = t.flat[0][np.arange(int(total[-1])) + np.repeat(begins[word] - total[:-1], counts)]
    return ids, total[np.searchsorted(starts, cuts)]


def decode(t: Transducer, ids: np.ndarray) -> str:
    """The text of some ids; bytes that are not UTF-8 become replacement characters."""
    text = b"".join(map(t.text.__getitem__, ids.tolist()))
    if t.model.dummy_prefix and text[:1] == b" ":
        text = text[1:]
    return text.decode("utf-8", "replace")


@lru_cache(maxsize=2)
def transducer(path: str) -> Transducer:
    return compile_model(load_model(path))


# ---------------------------------------------------------------- on Spark


def encoded(docs: DataFrame, model_path: str, keep_ids: bool = True, slice_bytes: int = 1 << 20) -> DataFrame:
    """doc_id, n_pieces, ids_crc32 (of the ids as little-endian 32-bit integers), n_bytes, round_trip (the ids decode to the text) and, if wanted, ids."""
    docs = plain(docs, doc_id="long", text="string")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = transducer(model_path)
        for batch in batches:
            for part in slices(batch, "text", slice_bytes):
                texts = [x or "" for x in part.column("text").to_pylist()]
                ids, offsets = encode(t, texts)
                rows: list[tuple] = []
                for text, a, b in zip(texts, offsets[:-1].tolist(), offsets[1:].tolist()):
                    mine = ids[a:b]
                    rows.append((b - a, zlib.crc32(mine.astype("<u4").tobytes()), len(text.encode()), decode(t, mine) == text))
                columns = [part.column("doc_id"), *[pa.array([r[i] for r in rows], k) for i, k in enumerate((pa.int64(), pa.int64(), pa.int64(), pa.bool_()))]]
                names = ["doc_id", "n_pieces", "ids_crc32", "n_bytes", "round_trip"]
                if keep_ids:
                    columns.append(pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(ids, pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(columns, names=names)

    return docs.mapInArrow(trimmed(run), "doc_id long, n_pieces long, ids_crc32 long, n_bytes long, round_trip boolean" + (", ids array<int>" if keep_ids else ""))
