"""Repeats of a minimum length in a set of short strings, from a Burrows-Wheeler transform.

Common prefixes of neighbouring suffixes are derived level by level: every interval of suffixes that share a string is
extended backward by each symbol, and an interval end that has no value yet gets the level's. The search stops at the
minimum length; ends still without a value then share at least so much.
"""

from __future__ import annotations

import numpy as np


def suffix_array(symbols: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(suffix array, its inverse) by doubling; only suffixes not yet told apart are sorted again.

    As many symbols as an integer holds are sorted at once to begin with; symbols are not negative, and the end is below all.
    """
    n = len(symbols)
    bits = int(symbols.max(initial=0) + 1).bit_length()
    packed, wide = symbols + 1, max(1, min(63 // bits, n))
    for k in range(1, wide):
        packed <<= bits
        packed[: n - k] |= symbols[k:] + 1
    order = np.argsort(packed)
    sorted_ = packed[order]
    new = np.ones(n, bool)
    new[1:] = sorted_[1:] != sorted_[:-1]
    start = np.maximum.accumulate(np.where(new, np.arange(n), 0))
    rank = np.empty(n, np.int64)
    rank[order] = start
    alone = new & np.append(new[1:], True)
    active, step = order[~alone], wide
    while len(active):
        after = active + step
        second = np.where(after < n, rank[np.minimum(after, n - 1)] + 1, 0)
        key = rank[active] * (n + 1) + second
        by = np.argsort(key)
        active, key = active[by], key[by]
        first = rank[active]
        new = np.ones(len(active), bool)
        new[1:] = key[1:] != key[:-1]
        place = np.arange(len(active))
        group = np.ones(len(active), bool)
        group[1:] = first[1:] != first[:-1]
        inside = place - np.maximum.accumulate(np.where(group, place, 0))
        head = np.maximum.accumulate(np.where(new, place, 0))
        rank[active] = first + inside[head]
        alone = new & np.append(new[1:], True)
        active = active[~alone]
        step *= 2
    order = np.empty(n, np.int64)
    order[rank] = np.arange(n)
    return order, rank


def repeated_starts(strings: list[bytes], length: int) -> list[np.ndarray]:
    """For each string the places where `length` bytes start that also start at another place of any string."""
    k = len(strings)
    sizes = np.array([len(s) for s in strings], np.int64)
    if not k or not sizes.sum():
        return [np.zeros(0, np.int64) for _ in strings]
    starts = np.concatenate(([0], np.cumsum(sizes + 1)))[:-1]
    n = int(sizes.sum()) + k
    symbols = np.empty(n, np.int64)
    ends = starts + sizes
    symbols[ends] = np.arange(k)  # each end is a symbol of its own, below all bytes
    body = np.ones(n, bool)
    body[ends] = False
    symbols[body] = np.frombuffer(b"".join(strings), np.uint8).astype(np.int64) + k
    order, rank = suffix_array(symbols)
    before = (order - 1) % n
    bwt, backward = symbols[before], rank[before]
    shared = np.full(n + 1, -1, np.int16 if length < 1 << 15 else np.int64)
    shared[0] = shared[n] = 0
    low, high = np.array([0]), np.array([n])
    for level in range(length):
        if not len(low):
            break
        width = high - low
        interval = np.repeat(np.arange(len(low)), width)
        place = np.arange(len(interval)) - np.repeat(np.cumsum(width) - width, width) + low[interval]
        if len(low) < len(interval):
            to = backward[place]
            by = np.argsort(interval * n + to)
            to, symbol, interval = to[by], bwt[place[by]], interval[by]
            new = np.ones(len(to), bool)
            new[1:] = (interval[1:] != interval[:-1]) | (symbol[1:] != symbol[:-1])
            low = to[new]
            high = to[np.append(np.flatnonzero(new)[1:], len(to)) - 1] + 1
        else:
            low = backward[place]
            high = low + 1
        unset = shared[high] < 0
        low, high = low[unset], high[unset]
        shared[high] = level
    far = shared < 0
    found = np.sort(order[far[:-1] | far[1:]])
    bounds = np.searchsorted(found, np.append(starts, n))
    return [found[a:b] - s for a, b, s in zip(bounds[:-1], bounds[1:], starts)]
