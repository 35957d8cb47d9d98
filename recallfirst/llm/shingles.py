"""Word-shingle sets of whole texts, by array arithmetic over the bytes of a batch.

A word's hash is a polynomial of its bytes read off one running sum, so cost does not depend on the number of words;
a shingle's hash mixes the hashes of its words. Sets are arrays of unsigned 64-bit numbers: 6 bits of a frequency class
over 58 bits of hash, so that sorting them is the global order, rare shingles first.
"""

from __future__ import annotations

import numpy as np

BUCKET_BITS = 20
_WHITE = np.zeros(256, bool)
_WHITE[[32, 9, 10, 11, 12, 13]] = True
_BASE = np.uint64(0x9E3779B97F4A7C15)
_ONE = np.uint64(0xBF58476D1CE4E5B9)
_TWO = np.uint64(0x94D049BB133111EB)


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * _ONE
    h = (h ^ (h >> np.uint64(27))) * _TWO
    return h ^ (h >> np.uint64(31))


def _letters() -> np.ndarray:
    """A random-looking number for each byte, A-Z as their lower case."""
    b = np.arange(256, dtype=np.uint64)
    b[65:91] += np.uint64(32)
    return _mix((b + np.uint64(1)) * _BASE)


def _powers(n: int, store: dict) -> tuple[np.ndarray, np.ndarray]:
    if len(store.get("up", ())) < n:
        inverse = np.uint64(pow(int(_BASE), -1, 2**64))
        size = max(n, 1 << 20)
        up = np.full(size, _BASE, np.uint64)
        down = np.full(size, inverse, np.uint64)
        up[0] = down[0] = 1
        store["up"], store["down"], store["letters"] = np.multiply.accumulate(up), np.multiply.accumulate(down), _letters()
    return store["up"], store["down"]


def word_hashes(texts: list[bytes], store: dict) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of the texts in order, and each text's first word (one more at the end)."""
    buf = np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)
    up, down = _powers(len(buf), store)
    white = _WHITE[buf]
    edge = np.flatnonzero(white[1:] != white[:-1]) + 1
    if not white[0]:
        edge = np.concatenate([[0], edge])
    start, end = edge[0::2], edge[1::2]
    run = np.zeros(len(buf) + 1, np.uint64)
    np.cumsum(store["letters"][buf] * up[: len(buf)], out=run[1:])
    h = _mix((run[end] - run[start]) * down[start])
    sizes = np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts))
    return h, np.searchsorted(start, np.concatenate([[0], np.cumsum(sizes)]))


def shingle_hashes(texts: list[bytes], width: int, store: dict) -> list[np.ndarray]:
    """For each text the sorted distinct hashes of its ``width``-word shingles; a shorter text is one shingle."""
    h, first = word_hashes(texts, store)
    n = max(0, len(h) - width + 1)
    acc = np.full(n, width, np.uint64)
    for k in range(width):
        acc = (acc ^ (acc >> np.uint64(29))) * _BASE + h[k : k + n]
    acc = _mix(acc)
    out = []
    for a, b in zip(first, first[1:], strict=False):
        if b - a >= width:
            out.append(np.unique(acc[a : b - width + 1]))
        elif b == a:
            out.append(acc[:0])
        else:
            one = np.full(1, b - a, np.uint64)
            for x in h[a:b]:
                one = (one ^ (one >> np.uint64(29))) * _BASE + x
            out.append(_mix(one))
    return out


def ordered(hashes: np.ndarray, classes: np.ndarray) -> np.ndarray:
    """The set in global order: rare shingles first, then by hash."""
    bucket = (hashes >> np.uint64(64 - BUCKET_BITS)).astype(np.int64)
    return np.sort((classes[bucket].astype(np.uint64) << np.uint64(58)) | (hashes >> np.uint64(6)))
