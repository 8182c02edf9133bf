"""64-bit hashes of the words of whole Arrow text columns, in numpy, without Python per word.

A word is a run of bytes other than space and \\t-\\r, with A-Z lowered.  Its hash is a polynomial
in its bytes (read from one running sum over the buffer), mixed at the end.  Words beyond a
quarter of a megabyte are hashed by BLAKE2 instead, so that buffers stay small."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

BLOCK = 1 << 19  # bytes looked at in one go
_LONG_WORD = 1 << 18
_MASK = (1 << 64) - 1
_RADIX = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_RADIX, -1, 1 << 64)

_rng = np.random.Generator(np.random.PCG64(20240229))
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[0x41:0x5B] += 0x20
_VALUE = _rng.integers(1, _MASK, 256, dtype=np.uint64)[_LOWER]
_COMBINE = _rng.integers(1, _MASK, 64, dtype=np.uint64) | np.uint64(1)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64-bit integers."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.empty(n, dtype=np.uint64)
    out[0] = 1
    filled = 1
    while filled < n:  # doubling: b^(i+filled) = b^i * b^filled
        more = min(filled, n - filled)
        out[filled : filled + more] = out[:more] * np.uint64(pow(base, filled, 1 << 64))
        filled += more
    return out


class _Tables:
    up = down = np.ones(1, dtype=np.uint64)

    @classmethod
    def of(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            cls.up, cls.down = _powers(_RADIX, n), _powers(_INVERSE, n)
        return cls.up, cls.down


def _block(data: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of one buffer and where the words start; ``first``: positions that open a document."""
    if not len(data):
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    space = _SPACE[data]
    opened = np.empty(len(data), dtype=bool)
    opened[0] = True
    opened[1:] = space[:-1]
    opened[first] = True
    starts = np.flatnonzero(opened & ~space)
    closed = np.empty(len(data), dtype=bool)
    closed[-1] = True
    closed[:-1] = space[1:]
    closed[first[first > 0] - 1] = True
    ends = np.flatnonzero(closed & ~space)
    up, down = _Tables.of(len(data))
    terms = _VALUE[data]
    terms *= up[: len(data)]
    sums = np.cumsum(terms, dtype=np.uint64)
    hashed = (sums[ends] - sums[starts] + terms[starts]) * down[starts]
    hashed = mix(hashed + (ends - starts).astype(np.uint64) * np.uint64(_RADIX))
    for i in np.flatnonzero(ends - starts >= _LONG_WORD):
        word = _LOWER[data[starts[i] : ends[i] + 1]].tobytes()
        hashed[i] = int.from_bytes(hashlib.blake2b(word, digest_size=8).digest(), "little")
    return hashed, starts


def column_words(column: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Yields (first document, word hashes, bounds) for runs of documents: ``bounds[i]:bounds[i+1]``
    are the words of document first+i.  Null counts as empty."""
    wide = pa.types.is_large_string(column.type)
    buffers = column.buffers()
    if not len(column):
        return
    offsets = np.frombuffer(buffers[1], dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(buffers[2], dtype=np.uint8) if buffers[2] is not None and buffers[2].size else np.empty(0, np.uint8)
    at = 0
    while at < len(column):
        until = int(np.searchsorted(offsets, offsets[at] + BLOCK, side="right")) - 1
        if until > at:
            lo = offsets[at]
            first = offsets[at:until] - lo
            first = first[first < offsets[until] - lo]
            words, starts = _block(data[lo : offsets[until]], first)
            yield at, words, np.searchsorted(starts, offsets[at : until + 1] - lo)
            at = until
        else:  # one document larger than a block, cut at white space
            parts, lo, hi = [], int(offsets[at]), int(offsets[at + 1])
            while lo < hi:
                cut = min(lo + BLOCK, hi)
                if cut < hi:
                    blank = np.flatnonzero(_SPACE[data[lo:cut]])
                    while not len(blank) and cut < hi:
                        blank = np.flatnonzero(_SPACE[data[cut : min(cut + BLOCK, hi)]]) + (cut - lo)
                        cut = min(cut + BLOCK, hi)
                    cut = lo + int(blank[-1]) + 1 if len(blank) else hi
                parts.append(_block(data[lo:cut], np.zeros(1, np.int64))[0])
                lo = cut
            words = np.concatenate(parts)
            yield at, words, np.array([0, len(words)])
            at += 1


def shingles(words: np.ndarray, size: int = 5) -> np.ndarray:
    """The distinct hashes of ``size``-word shingles, sorted; fewer words are one shingle, none is none."""
    n = len(words)
    if not n:
        return words
    if n < size:
        total = np.uint64(n)
        for w, c in zip(words, _COMBINE[size:], strict=False):
            total = np.uint64((int(total) + int(w) * int(c)) & _MASK)
        return mix(np.array([total], dtype=np.uint64))
    total = np.zeros(n - size + 1, dtype=np.uint64)
    for j in range(size):
        total += words[j : n - size + 1 + j] * _COMBINE[j]
    return np.unique(mix(total))
