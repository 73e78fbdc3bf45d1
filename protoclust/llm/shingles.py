"""Sets of hashed word shingles of whole texts, many texts at a time in numpy."""

from __future__ import annotations

from functools import lru_cache

import numpy as np

from .common import mix64

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BLANK = np.zeros(256, bool)
_BLANK[[0x20, *range(0x09, 0x0E)]] = True
_BASE = np.uint64(0x9E3779B97F4A7C15)
_STEP = np.uint64(0xD6E8FEB86659FD93)


@lru_cache(maxsize=1)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    inverse = np.uint64(pow(int(_BASE), -1, 1 << 64))
    up, down = np.full(n, _BASE), np.full(n, inverse)
    up[0] = down[0] = np.uint64(1)
    return np.cumprod(up, dtype=np.uint64), np.cumprod(down, dtype=np.uint64)


def word_hashes(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash, document) of the words, A-Z lowered, of the texts that ``off`` cuts out of ``raw``."""
    n = len(raw)
    if not n:
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    text = _LOWER[raw]
    word = ~_BLANK[text]
    edge = np.zeros(n + 1, bool)
    edge[off] = True
    before = np.concatenate([[False], word[:-1]])
    start = np.flatnonzero(word & (~before | edge[:-1]))
    after = np.concatenate([word[1:], [False]])
    end = np.flatnonzero(word & (~after | edge[1:])) + 1
    up, down = _powers(1 << max(18, int(n - 1).bit_length()))
    run = np.zeros(n + 1, np.uint64)
    np.cumsum((text.astype(np.uint64) + np.uint64(1)) * up[:n], out=run[1:])
    h = mix64((run[end] - run[start]) * down[start] + (end - start).astype(np.uint64))
    return h, np.searchsorted(off, start, side="right") - 1


def shingle_sets(raw: np.ndarray, off: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray]:
    """(values, offsets): each text's distinct shingles of ``words`` words, sorted; fewer words make one shingle."""
    h, doc = word_hashes(raw, off)
    docs = len(off) - 1
    count = np.bincount(doc, minlength=docs)
    first = np.concatenate([[0], np.cumsum(count)])
    made = h[: max(0, len(h) - words + 1)].copy()
    for k in range(1, words):
        made = made * _STEP + h[k : k + len(made)]
    made = mix64(made)
    values, sizes = [], np.zeros(docs + 1, np.int64)
    for d, (a, b) in enumerate(zip(first[:-1].tolist(), first[1:].tolist(), strict=True)):
        if b - a >= words:
            s = np.sort(made[a : b - words + 1])
            keep = np.empty(len(s), bool)
            keep[0] = True
            np.not_equal(s[1:], s[:-1], out=keep[1:])
            s = s[keep]
        elif b > a:
            s = np.array([b - a], np.uint64)
            for w in range(a, b):
                s = mix64(s * _STEP + h[w : w + 1])
        else:
            continue
        values.append(s)
        sizes[d + 1] = len(s)
    return np.concatenate(values) if values else np.empty(0, np.uint64), np.cumsum(sizes)


def set_keys(values: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit keys of each set, the same for equal sets."""
    out = []
    for salt in (0x243F6A8885A308D3, 0x13198A2E03707344):
        run = np.zeros(len(values) + 1, np.uint64)
        np.cumsum(mix64(values ^ np.uint64(salt)), out=run[1:])
        out.append(mix64(run[off[1:]] - run[off[:-1]]))
    return out[0], out[1]
