"""Vectorised word and shingle hashing over Arrow string columns.

A word is a maximal run of bytes outside 0x20 and 0x09-0x0D.  Everything works on the UTF-8 bytes of
a whole Arrow batch at once, in blocks of bounded size, so no Python object is made per word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

BLOCK_BYTES = 1 << 20
SHINGLE_WORDS = 5

_rng = np.random.default_rng(20240607)
_BYTE = _rng.integers(1, 2**63, 256, dtype=np.uint64)
_MULT = np.uint64(0x9E3779B97F4A7C15)
_STEP = np.uint64(0xD6E8FEB86659FD93)
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_BYTE_LOWER = _BYTE[LOWER]
_INVERSE = np.uint64(pow(int(_MULT), -1, 1 << 64))


def _powers(base: np.uint64) -> np.ndarray:
    p = np.full(BLOCK_BYTES + 1, base, np.uint64)
    p[0] = 1
    return np.multiply.accumulate(p)


_POWERS, _INVERSE_POWERS = _powers(_MULT), _powers(_INVERSE)


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    h = h.astype(np.uint64, copy=True)
    h ^= h >> np.uint64(33)
    h *= np.uint64(0xFF51AFD7ED558CCD)
    h ^= h >> np.uint64(33)
    h *= np.uint64(0xC4CEB9FE1A85EC53)
    h ^= h >> np.uint64(33)
    return h


def slices(texts: pa.Array, limit: int = 2 << 20) -> Iterator[tuple[int, pa.Array]]:
    """Cut a column into runs of whole texts of about ``limit`` bytes; a longer text is a run of its own."""
    _, off = raw(texts)
    lo, n = 0, len(texts)
    while lo < n:
        hi = int(np.searchsorted(off, off[lo] + limit, "right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield lo, texts.slice(lo, hi - lo)
        lo = hi


def raw(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and offsets of a string column; nulls count as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.null_count:
        texts = texts.fill_null("")
    texts = texts.cast(pa.large_binary())
    n = len(texts)
    off = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + n + 1] if n else np.zeros(1, np.int64)
    data = texts.buffers()[2] if n else None
    buf = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None and data.size else np.zeros(0, np.uint8)
    return buf, off - off[0]


def spans(buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word starts, word ends (exclusive) and, for each text, the index of its first word (n + 1 values)."""
    if not len(buf):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(off), np.int64)
    solid = ~_SPACE[buf]
    edge = np.zeros(len(buf) + 1, bool)
    edge[off] = True
    start = solid.copy()
    start[1:] &= ~solid[:-1] | edge[1:-1]
    end = solid.copy()
    end[:-1] &= ~solid[1:] | edge[1:-1]
    starts, ends = np.flatnonzero(start), np.flatnonzero(end) + 1
    return starts, ends, np.searchsorted(starts, off, "left")


def span_hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool = True) -> np.ndarray:
    """64-bit hash of each byte span; spans lie in order and do not overlap.

    The hash is a polynomial in the position within the span: one running sum over a block of bytes
    gives it for all spans of the block, as a difference times an inverse power.
    """
    out = np.empty(len(starts), np.uint64)
    byte = _BYTE_LOWER if lower else _BYTE
    lo = 0
    while lo < len(starts):
        hi = int(np.searchsorted(ends, starts[lo] + BLOCK_BYTES, "right"))
        if hi == lo:  # one span longer than a block
            whole = np.zeros(1, np.uint64)
            for at in range(int(starts[lo]), int(ends[lo]), BLOCK_BYTES):
                v = byte[buf[at : min(at + BLOCK_BYTES, int(ends[lo]))]]
                whole = mix(whole * _STEP + np.add.reduce(v * _POWERS[: len(v)], keepdims=True))
            out[lo] = whole[0]
            lo += 1
            continue
        base = starts[lo]
        v = byte[buf[base : ends[hi - 1]]]
        v *= _POWERS[: len(v)]
        total = np.zeros(len(v) + 1, np.uint64)
        np.cumsum(v, out=total[1:])
        s = starts[lo:hi] - base
        out[lo:hi] = (total[ends[lo:hi] - base] - total[s]) * _INVERSE_POWERS[s]
        lo = hi
    return mix(out ^ ((ends - starts).astype(np.uint64) * _STEP))


def word_hashes(texts: pa.Array, lower: bool = True):
    """Hashes of all words, and the index of each text's first word."""
    buf, off = raw(texts)
    starts, ends, first = spans(buf, off)
    return span_hashes(buf, starts, ends, lower), first


def _join(h: np.ndarray, k: int) -> np.ndarray:
    """Order-sensitive hash of every window of k words."""
    acc = np.zeros(len(h) - k + 1, np.uint64)
    for j in range(k):
        acc = acc * _STEP + h[j : len(h) - k + 1 + j]
        acc ^= acc >> np.uint64(29)
    return mix(acc + np.uint64(k))


def shingle_sets(texts: pa.Array, k: int = SHINGLE_WORDS) -> Iterator[np.ndarray]:
    """Per text, the sorted distinct hashes of its k-word shingles; a shorter text is one shingle of all its words."""
    h, first = word_hashes(texts)
    grams = _join(h, k) if len(h) >= k else np.zeros(0, np.uint64)
    for lo, hi in zip(first[:-1].tolist(), first[1:].tolist()):
        n = hi - lo
        if n >= k:
            yield np.unique(grams[lo : hi - k + 1])
        elif n:
            yield _join(h[lo:hi], n)
        else:
            yield np.zeros(0, np.uint64)


def ngram_hashes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words and adjacent word pairs, and the text index of each."""
    h, first = word_hashes(texts)
    owner = np.repeat(np.arange(len(first) - 1), np.diff(first))
    if len(h) < 2:
        return h, owner
    pair = _join(h, 2)
    inside = owner[1:] == owner[:-1]
    return np.concatenate([h, pair[inside]]), np.concatenate([owner, owner[1:][inside]])
