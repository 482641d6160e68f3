"""Long common substrings inside a block of strings: threshold-bounded interval expansion.

The block's suffixes are sorted once for its Burrows-Wheeler transform. From the interval of all suffixes,
intervals of suffixes that share a prefix are extended to the left by one letter, breadth first; an interval
found at depth d ends where the common prefix of two neighbours is d long, so prefix lengths come out in
increasing order and the walk stops at the least length asked for. Neighbours still unresolved share it."""

from __future__ import annotations

import numpy as np


def stable_order(keys: np.ndarray, below: int) -> np.ndarray:
    """Places of ``keys`` (0 to ``below`` - 1, as int64) in ascending order, equal keys as they stand. Plain numbers sort
    several times faster than places do, so each key carries its own place in its low bits wherever both fit."""
    bits = len(keys).bit_length()
    if (below - 1).bit_length() + bits > 63:
        return np.argsort(keys, kind="stable")
    return np.sort(keys << bits | np.arange(len(keys))) & ((1 << bits) - 1)


def suffix_order(symbols: np.ndarray, depth: int) -> np.ndarray:
    """Order of the suffixes by (at least) their first ``depth`` symbols, by doubling; all of them if cheap."""
    n = len(symbols)
    # The first symbols are packed directly, as many as fit beside a place; only symbols that occur have numbers (from 1).
    present = np.bincount(symbols) > 0
    small = np.cumsum(present)[symbols]
    width = int(present.sum()).bit_length()
    step = max(1, (63 - n.bit_length()) // width)
    packed = np.zeros(n, np.int64)
    for k in range(min(step, n)):
        packed[: n - k] |= small[k:] << width * (step - 1 - k)
    order = stable_order(packed, 1 << width * step)
    ordered = packed[order]
    fresh = np.concatenate([[False], ordered[1:] != ordered[:-1]])
    groups = np.cumsum(fresh)
    rank = np.empty(n, np.int64)
    rank[order] = groups
    while groups[-1] < n - 1 and step < depth:
        second = np.zeros(n, np.int64)
        if step < n:
            second[: n - step] = rank[step:] + 1
        # Only suffixes that still tie are sorted again, inside their groups.
        tied = np.ones(n, bool)
        starts = np.concatenate([[True], fresh[1:]])
        tied = ~(starts & np.concatenate([starts[1:], [True]]))
        places = np.flatnonzero(tied)
        members = order[places]
        key = rank[members] * np.int64(n + 2) + second[members]
        inner = stable_order(key, n * (n + 2))
        order[places] = members[inner]
        key = key[inner]
        change = np.concatenate([[True], key[1:] != key[:-1]])
        fresh[places] |= change
        fresh[0] = False
        groups = np.cumsum(fresh)
        rank[order] = groups
        step *= 2
    return order


def unresolved_neighbours(symbols: np.ndarray, order: np.ndarray, least: int) -> np.ndarray:
    """For each place i of the suffix order: do suffixes i-1 and i share at least ``least`` symbols?

    ``order`` must be complete up to suffixes that share more than that."""
    n = len(symbols)
    transform = symbols[order - 1]  # the symbol before each suffix; the text is read as a circle
    back = np.empty(n, np.int64)
    back[np.argsort(transform, kind="stable")] = np.arange(n)  # last-to-first mapping
    wide = transform.astype(np.int64)
    open_at = np.ones(n + 1, bool)
    open_at[0] = open_at[n] = False
    lo, hi = np.array([0], np.int64), np.array([n - 1], np.int64)
    for _ in range(least):
        sizes = hi - lo + 1
        total = int(sizes.sum())
        owner = np.repeat(np.arange(len(lo)), sizes)
        at = np.arange(total) - np.repeat(np.cumsum(sizes) - sizes, sizes) + np.repeat(lo, sizes)
        key = owner * 512 + wide[at]
        sort = stable_order(key, len(lo) * 512)
        key, at = key[sort], at[sort]
        edge = np.flatnonzero(key[1:] != key[:-1])
        first, last = at[np.concatenate([[0], edge + 1])], at[np.concatenate([edge, [total - 1]])]
        lo, hi = back[first], back[last]
        new = open_at[hi + 1]
        lo, hi = lo[new], hi[new]
        if not len(lo):
            break
        sort = stable_order(hi, n)
        lo, hi = lo[sort], hi[sort]
        once = np.concatenate([[True], hi[1:] != hi[:-1]])
        lo, hi = lo[once], hi[once]
        open_at[hi + 1] = False
    return open_at[:n]


def repeated_windows(strings: list[bytes], least: int) -> list[np.ndarray]:
    """For each string, which of its windows of ``least`` bytes also start elsewhere in the block."""
    lengths = np.array([len(s) for s in strings], np.int64)
    starts = np.cumsum(lengths + 1) - lengths - 1
    raw = np.frombuffer(b"\0".join(strings) + b"\0", np.uint8)
    symbols = raw.astype(np.int16) + 1
    symbols[starts + lengths] = 0
    order = suffix_order(symbols, 2 * least)
    same = unresolved_neighbours(symbols, order, least)
    hit = np.zeros(len(symbols), bool)
    pairs = np.flatnonzero(same)
    hit[order[pairs]] = True
    hit[order[pairs - 1]] = True
    return [hit[s : s + max(0, n - least + 1)] for s, n in zip(starts.tolist(), lengths.tolist(), strict=True)]
