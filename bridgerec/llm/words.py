"""Words and shingles of whole texts on byte buffers. Words are runs of other characters than U+0020 and U+0009 to U+000D."""

from __future__ import annotations

import numpy as np
import xxhash

from .common import binary_array
from .tokens import _SPACE

_MIX1, _MIX2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9)


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return np.where((data >= 65) & (data <= 90), data + 32, data).astype(np.uint8)


def word_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Byte starts and ends of the words of concatenated texts."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    solid = ~_SPACE[data]
    fresh = np.zeros(len(data) + 1, bool)
    fresh[offsets[:-1]] = True
    fresh = fresh[:-1]
    starts = np.flatnonzero(solid & np.append(True, ~solid[:-1] | fresh[1:]))
    ends = np.flatnonzero(solid & np.append(~solid[1:] | fresh[1:], True)) + 1
    return starts, ends


def coded(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, list[bytes]]:
    """A code for each span [start, end) and the distinct values by code. Spans are in order and don't overlap."""
    if not len(starts):
        return np.zeros(0, np.int64), []
    tiles = np.column_stack([starts, ends]).ravel()
    enc = binary_array(data, tiles).dictionary_encode()
    return enc.indices.to_numpy()[::2].astype(np.int64), enc.dictionary.to_pylist()


def hashes(values: list[bytes], seed: int = 0) -> np.ndarray:
    return np.fromiter((xxhash.xxh3_64_intdigest(v, seed) for v in values), np.uint64, len(values))


def mix(h: np.ndarray, more: np.ndarray) -> np.ndarray:
    """A 64-bit hash of the sequence that h stands for with ``more`` behind it."""
    x = h * _MIX1 + more
    x ^= x >> np.uint64(29)
    x *= _MIX2
    return x ^ (x >> np.uint64(32))


def shingle_sets(data: np.ndarray, offsets: np.ndarray, width: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text; fewer words than ``width`` make one shingle, no words none."""
    data = lower_ascii(data)
    starts, ends = word_bounds(data, offsets)
    codes, values = coded(data, starts, ends)
    h = hashes(values)[codes] if len(codes) else np.zeros(0, np.uint64)
    first = np.searchsorted(starts, offsets)
    n = np.diff(first)
    long = np.zeros(0, np.uint64)
    if len(h) >= width:
        long = mix(h[: len(h) - width + 1], h[1 : len(h) - width + 2])
        for k in range(2, width):
            long = mix(long, h[k : len(h) - width + 1 + k])
    out = []
    for i in range(len(n)):
        if n[i] >= width:
            out.append(np.unique(long[first[i] : first[i] + n[i] - width + 1]))
        elif n[i]:
            x = np.full(1, 0x5EED + int(n[i]), np.uint64)
            for k in range(int(n[i])):
                x = mix(x, h[first[i] + k : first[i] + k + 1])
            out.append(x)
        else:
            out.append(np.zeros(0, np.uint64))
    return out
