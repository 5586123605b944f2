"""Suffix arrays by grouping suffixes on their Lyndon prefixes, for many short blocks at once.

The construction is linear and not recursive. Suffixes start in groups by first symbol. Groups
are processed in descending order: each member points to its previous smaller suffix, and every
suffix so pointed at takes the group's word once for each member that points to it, and so moves
behind the rest of its own group. When all groups are done, a group holds the suffixes with one
Lyndon prefix. The second pass goes over the array from its front: the suffix before the one just
emitted, and those on its chain of previous-smaller pointers, come next in their groups. Nothing
is renamed.

Each numpy step treats the current group of every block, so the Python cost is one loop over the
length of the longest block, not over all symbols. Blocks never interact.
"""

from __future__ import annotations

import numpy as np


def _flat(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The integers of all ranges [start, start + count) in a row."""
    total = int(counts.sum())
    return np.arange(total) + np.repeat(starts - (np.cumsum(counts) - counts), counts)


def _previous_smaller(members: np.ndarray, group: np.ndarray, key: np.ndarray, link: np.ndarray) -> np.ndarray:
    """For each member of a group, the last position before it whose group is lower; -1 where none is left in its block."""
    at = members - 1
    open_ = np.flatnonzero((at >= 0) & (group[at] > key))
    while len(open_):
        at[open_] = link[at[open_]]
        near = at[open_]
        open_ = open_[(near >= 0) & (group[near] > key[open_])]
    link[members] = at
    open_ = np.flatnonzero((at >= 0) & (group[at] == key))
    while len(open_):  # members in a run of equal words share what the first one points at
        at[open_] = link[at[open_]]
        near = at[open_]
        open_ = open_[(near >= 0) & (group[near] == key[open_])]
    link[members] = at
    return at


def suffix_arrays(text: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Suffix arrays of the blocks text[offsets[b]:offsets[b + 1]], as positions in text, block after block.

    text: integers of 1 and more. A suffix ends where its block ends, and the shorter of two
    suffixes with a common prefix comes first.
    """
    sizes = np.diff(offsets)
    filled = sizes > 0
    n_blocks = int(filled.sum())
    if n_blocks == 0:
        return np.zeros(0, np.int64)
    # a sentinel of 0 ends each block
    lengths = sizes[filled] + 1
    base = np.concatenate([[0], np.cumsum(lengths)])
    n = int(base[-1])
    if n >= 1 << 31:
        raise ValueError("blocks of 2 GB together are too long for one call")
    symbols = np.zeros(n, np.int32)
    symbols[_flat(base[:-1], lengths - 1)] = text[_flat(offsets[:-1][filled], sizes[filled])]
    block = np.repeat(np.arange(n_blocks, dtype=np.int32), lengths)

    order = np.lexsort((symbols, block)).astype(np.int32)
    slot_of = np.empty(n, np.int32)
    slot_of[order] = np.arange(n, dtype=np.int32)
    new = np.ones(n, bool)
    new[1:] = (symbols[order][1:] != symbols[order][:-1]) | (block[order][1:] != block[order][:-1])
    heads = np.flatnonzero(new)
    group = np.empty(n, np.int32)
    group[order] = np.repeat(heads, np.diff(np.concatenate([heads, [n]])))
    del new, symbols, block
    end = np.zeros(n + 1, np.int32)  # one past a group's last slot, by the group's first slot
    end[heads] = np.concatenate([heads[1:], [n]])
    link = np.full(n, -1, np.int32)
    first = base[:-1]

    live = np.arange(n_blocks)
    top = base[1:].copy()  # all slots from here on are processed
    while len(live):
        heads = group[order[top[live] - 1]]
        counts = top[live] - heads
        members = order[_flat(heads, counts)]
        top[live] = heads
        floor = np.repeat(first[live], counts)
        target = _previous_smaller(members, group, np.repeat(heads, counts), link)
        target = target[target >= floor]
        live = live[heads > first[live]]
        if not len(target):
            continue
        target.sort()
        lead = np.ones(len(target), bool)
        lead[1:] = target[1:] != target[:-1]
        cuts = np.flatnonzero(lead)
        times = np.diff(np.concatenate([cuts, [len(target)]]))
        target = target[cuts]
        old = group[target]
        rank = np.lexsort((times, old))
        target, old, times = target[rank], old[rank], times[rank]
        m = len(target)
        lead = np.ones(m, bool)
        lead[1:] = old[1:] != old[:-1]
        cuts = np.flatnonzero(lead)
        moved = np.diff(np.concatenate([cuts, [m]]))
        at = np.repeat(cuts, moved)
        close = end[old]
        goal = close - np.repeat(moved, moved) + (np.arange(m) - at)
        # those in the way change places with those that move
        came = slot_of[target]
        begin = close - np.repeat(moved, moved)
        vacated = np.sort(came[came < begin])
        sitting = order[goal]
        mark = np.zeros(m, bool)
        inside = came >= begin
        spot = np.repeat(cuts, moved)[inside] + (came[inside] - begin[inside])
        mark[spot] = True
        displaced = sitting[~mark]
        order[vacated] = displaced
        slot_of[displaced] = vacated
        order[goal] = target
        slot_of[target] = goal
        # new groups: one for each number of copies, behind what stays
        head = lead.copy()
        head[1:] |= times[1:] != times[:-1]
        cut = np.flatnonzero(head)
        size = np.diff(np.concatenate([cut, [m]]))
        fresh = goal[cut]
        stays = old[lead]
        end[stays] = begin[lead]
        end[fresh] = fresh + size
        group[target] = np.repeat(fresh, size)

    # second pass: emit
    del slot_of, end, order
    result = np.full(n, -1, np.int32)
    result[first] = base[1:] - 1  # the sentinels come first
    fill = np.zeros(n, np.int32)
    placed = np.zeros(n, bool)
    placed[base[1:] - 1] = True
    step = 0
    live = np.arange(n_blocks)
    while len(live):
        at = result[first[live] + step] - 1
        low = first[live]
        ok = at >= low
        at, low = at[ok], low[ok]
        while len(at):
            go = ~placed[at]
            at, low = at[go], low[go]
            if not len(at):
                break
            g = group[at]
            result[g + fill[g]] = at
            fill[g] += 1
            placed[at] = True
            at = link[at]
            ok = at >= low
            at, low = at[ok], low[ok]
        step += 1
        live = live[lengths[live] > step]
    keep = np.ones(n, bool)
    keep[first] = False
    positions = result[keep]
    return positions - np.repeat(first, lengths - 1) + np.repeat(offsets[:-1][filled], lengths - 1)
