"""Similarity of records that share a block, between two chunks of records: pairs are made, counted and measured in one task."""

from __future__ import annotations

import numpy as np


def ragged(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Positions start, start + 1, .. of ``size`` many each, one after the other."""
    ends = np.cumsum(size)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(start - ends + size, size)


class Lists:
    """Lists of whole numbers, flat."""

    def __init__(self, rows):
        self.size = np.array([len(x) for x in rows], np.int64)
        self.start = np.cumsum(self.size) - self.size
        self.flat = np.concatenate([np.asarray(x, np.int64) for x in rows]) if len(rows) else np.zeros(0, np.int64)

    def numbered(self) -> int:
        """Replace the values by numbers from 0, of which there are so many."""
        names, flat = np.unique(self.flat, return_inverse=True)
        self.flat = flat.astype(np.int32)
        return len(names)


def overlaps(rec: np.ndarray, first: np.ndarray, keys: Lists, feats: Lists, same: bool, step: int = 512):
    """(u, v, sim_ppm) in parts: the Jaccard similarity, in millionths, of the ``feats`` of every two records, once, that share one of their ``keys``, one of
    them in ``first`` and the other not, or both of them anywhere if ``same``."""
    n_keys, mark = keys.numbered(), np.zeros(feats.numbered(), bool)
    left, right = (np.arange(len(rec)),) * 2 if same else (np.flatnonzero(first), np.flatnonzero(~first))
    held = np.repeat(right, keys.size[right])
    of = keys.flat[ragged(keys.start[right], keys.size[right])]
    order = np.argsort(of, kind="stable")
    held, count = held[order], np.bincount(of, minlength=n_keys)
    begin = np.cumsum(count) - count
    for at in range(0, len(left), step):
        part = left[at : at + step]
        own, k = np.repeat(part, keys.size[part]), keys.flat[ragged(keys.start[part], keys.size[part])]
        u, v = np.repeat(own, count[k]), held[ragged(begin[k], count[k])]
        if same:
            u, v = u[rec[u] < rec[v]], v[rec[u] < rec[v]]
        code = np.unique(u * len(rec) + v)
        u, v = code // len(rec), code % len(rec)
        both = np.empty(len(u), np.int64)
        cuts = np.flatnonzero(np.diff(u, prepend=-1))
        for lo, hi in zip(cuts.tolist(), np.append(cuts, len(u))[1:].tolist(), strict=True):
            a, others = u[lo], v[lo:hi]
            words = feats.flat[feats.start[a] : feats.start[a] + feats.size[a]]
            mark[words] = True
            hit = np.append(0, np.cumsum(mark[feats.flat[ragged(feats.start[others], feats.size[others])]]))
            ends = np.cumsum(feats.size[others])
            both[lo:hi] = hit[ends] - hit[ends - feats.size[others]]
            mark[words] = False
        union = feats.size[u] + feats.size[v] - both
        x, y = rec[u], rec[v]
        yield np.minimum(x, y), np.maximum(x, y), np.where(union > 0, both * 1_000_000 // np.maximum(union, 1), 0)
