"""Vectorised words and shingles of Arrow string columns: 64-bit fingerprints by numpy, no loop over words in Python."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

_SEED = np.random.default_rng(20240117)
#: A random 64-bit value for each byte, and an odd multiplier for positions.
_BYTE = _SEED.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_STEP = np.uint64(0x9E3779B97F4A7C15)
_POWERS = np.ones(1, np.uint64)


def _powers(n: int) -> np.ndarray:
    global _POWERS
    if len(_POWERS) < n:
        with np.errstate(over="ignore"):
            _POWERS = np.cumprod(np.concatenate([[np.uint64(1)], np.full(max(n, 2 * len(_POWERS)), _STEP)]), dtype=np.uint64)
    return _POWERS


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def chunks(texts: pa.Array, most: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first, last, bytes, offsets) of runs of rows with about ``most`` bytes each; a longer text is a run of its own. Null is empty."""
    if texts.null_count:
        texts = texts.fill_null("")
    texts = texts.cast(pa.large_string())
    n = len(texts)
    if not n:
        return
    raw = texts.buffers()
    offsets = np.frombuffer(raw[1], np.int64)[texts.offset : texts.offset + n + 1]
    data = np.frombuffer(raw[2], np.uint8) if raw[2] is not None and raw[2].size else np.zeros(0, np.uint8)
    first = 0
    while first < n:
        last = max(first + 1, int(np.searchsorted(offsets, offsets[first] + most, "right")) - 1)
        last = min(last, n)
        yield first, last, data[offsets[first] : offsets[last]], offsets[first : last + 1] - offsets[first]
        first = last


class Words:
    """Words of a run of texts: ``start`` and ``end`` (bytes), ``hash``, and ``first[i]:first[i + 1]``, those of text i."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, lower: bool):
        if lower:
            data = np.where((data >= 65) & (data <= 90), data + np.uint8(32), data)
        self.data, n = data, len(data)
        space = (data == 32) | ((data >= 9) & (data <= 13))
        begins = np.ones(n, bool)
        begins[1:] = space[:-1]
        cuts = offsets[:-1]
        begins[cuts[cuts < n]] = True
        begins &= ~space
        self.start = np.flatnonzero(begins)
        ends = np.ones(n, bool)
        ends[:-1] = space[1:]
        stops = offsets[1:] - 1
        ends[stops[stops >= 0]] = True
        ends &= ~space
        self.end = np.flatnonzero(ends) + 1
        self.first = np.searchsorted(self.start, offsets)
        if len(self.start):
            word = np.cumsum(begins) - 1
            place = np.arange(n) - self.start[np.maximum(word, 0)]
            place[space] = 0
            with np.errstate(over="ignore"):
                value = _BYTE[data] * _powers(int(place.max()) + 1)[place]
                value[space] = 0
                self.hash = mix(np.add.reduceat(value, self.start))
        else:
            self.hash = np.zeros(0, np.uint64)

    def word(self, i: int) -> bytes:
        return self.data[self.start[i] : self.end[i]].tobytes()


def grams(hashes: np.ndarray, k: int) -> np.ndarray:
    """Fingerprint of the k words from each word on; the last k - 1 entries run over the end and mean nothing."""
    n = len(hashes)
    out = np.zeros(n, np.uint64)
    with np.errstate(over="ignore"):
        for j in range(min(k, n)):
            out[: n - j] = out[: n - j] * np.uint64(0xD6E8FEB86659FD93) + hashes[j:]
        return mix(out + np.uint64(k))


def shingle_sets(texts: pa.Array, k: int, lower: bool = True) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first, last, hashes, bounds): text first + i has the distinct shingles hashes[bounds[i]:bounds[i + 1]], sorted.

    With fewer than k words, the whole sequence is the one shingle; without words, the set is empty.
    """
    for first, last, data, offsets in chunks(texts):
        w = Words(data, offsets, lower)
        counts = np.diff(w.first)
        here = grams(w.hash, k) if len(w.hash) else w.hash
        doc = np.repeat(np.arange(last - first), counts)
        left = np.repeat(w.first[1:], counts) - np.arange(len(doc))
        keep = left >= k
        for i in np.flatnonzero((counts > 0) & (counts < k)):
            a, b = w.first[i], w.first[i + 1]
            here[a] = grams(w.hash[a:b], int(b - a))[0]
            keep[a] = True
        doc, here = doc[keep], here[keep]
        order = np.lexsort((here, doc))
        doc, here = doc[order], here[order]
        if len(doc):
            new = np.ones(len(doc), bool)
            new[1:] = (doc[1:] != doc[:-1]) | (here[1:] != here[:-1])
            doc, here = doc[new], here[new]
        yield first, last, here, np.searchsorted(doc, np.arange(last - first + 1))
