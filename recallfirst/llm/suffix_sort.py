"""Two-stage suffix sorting in memory, for blocks of candidate text.

Only suffixes smaller than their successor are sorted directly; all others are induced from them by scanning the buckets of
first symbols once in order, each bucket as one array operation. Order is exact to ``depth`` symbols.
"""

from __future__ import annotations

import numpy as np


def smaller_than_next(t: np.ndarray) -> np.ndarray:
    """Whether each suffix is smaller than the one after it; the last one, before the empty suffix, is not."""
    n = len(t)
    out = np.zeros(n, bool)
    if n < 2:
        return out
    step = np.sign(t[1:].astype(np.int32) - t[:-1])
    at = np.where(step != 0, np.arange(n - 1), n - 1)
    decides = np.minimum.accumulate(at[::-1])[::-1]  # next place where neighbours differ
    inside = decides < n - 1
    out[:-1][inside] = step[decides[inside]] > 0
    return out


def _sorted_directly(t: np.ndarray, starts: np.ndarray, depth: int) -> np.ndarray:
    """``starts`` in the order of their suffixes' first ``depth`` bytes, a shorter suffix before those it begins."""
    if not len(starts):
        return starts.astype(np.int64)
    depth = min(depth, len(t))
    padded = np.concatenate([t, np.zeros(depth, np.uint8)])
    # a view of overlapping fixed-width strings; from the back, so that of suffixes equal with their padding the shorter leads
    views = np.ndarray((len(t),), f"S{depth}", padded, strides=(1,))
    first, out = t[starts], []
    for c in np.unique(first):  # bucket by bucket, so few strings are held at once
        back = starts[first == c][::-1]
        out.append(back[np.argsort(views[back], kind="stable")])
    return np.concatenate(out).astype(np.int64)


def suffix_array(t: np.ndarray, depth: int) -> np.ndarray:
    """Starts of all suffixes of ``t`` (unsigned bytes) in the order of their first ``depth`` symbols at least."""
    n = len(t)
    if not n:
        return np.zeros(0, np.int64)
    small = smaller_than_next(t)
    direct = _sorted_directly(t, np.flatnonzero(small), depth)
    first = t[direct]
    bounds = np.searchsorted(first, np.arange(257))
    waiting: list[list[np.ndarray]] = [[] for _ in range(256)]
    out = []

    def induce(found: np.ndarray, symbol: int) -> np.ndarray:
        """Hand each suffix before ``found`` that is not smaller than its successor to its bucket; returns those of the same bucket."""
        before = found[found > 0] - 1
        before = before[~small[before]]
        symbols = t[before]
        own = symbols == symbol
        other, symbols = before[~own], symbols[~own]
        if len(other):
            order = np.argsort(symbols, kind="stable")
            other, symbols = other[order], symbols[order]
            cuts = np.flatnonzero(np.diff(symbols)) + 1
            for part in np.split(other, cuts):
                waiting[t[part[0]]].append(part)
        return before[own]

    waiting[t[-1]].append(np.array([n - 1]))
    for c in range(256):
        queue = np.concatenate(waiting[c]) if waiting[c] else np.zeros(0, np.int64)
        while len(queue):
            out.append(queue)
            queue = induce(queue, c)
        part = direct[bounds[c] : bounds[c + 1]]
        if len(part):
            out.append(part)
            induce(part, c)
    return np.concatenate(out)


def common_prefixes(t: np.ndarray, order: np.ndarray, limit: int) -> np.ndarray:
    """Common prefix, up to ``limit`` symbols, of each suffix in ``order`` with the one before it (the first: 0)."""
    out = np.zeros(len(order), np.int64)
    if len(order) < 2:
        return out
    wide = np.concatenate([t, np.zeros(limit + 8, np.uint8)])
    words = np.ndarray((len(wide) - 7,), "<u8", wide, strides=(1,))
    left, right, open_ = order[:-1], order[1:], np.arange(len(order) - 1)
    at = 0
    while at < limit and len(open_):
        x = words[left[open_] + at] ^ words[right[open_] + at]
        ends = x != 0
        done, y = open_[ends], x[ends]
        out[done + 1] = at + (np.frexp((y & (~y + np.uint64(1))).astype(np.float64))[1] - 1) // 8
        open_ = open_[~ends]
        at += 8
    out[open_ + 1] = at
    return np.minimum(np.minimum(out, limit), np.minimum(len(t) - order, np.concatenate([[0], len(t) - order[:-1]])))
