"""Five-word shingles of whole texts as 64-bit numbers, and their MinHash signatures."""

from __future__ import annotations

import numpy as np
import xxhash

SHINGLE = 5
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_BASE = 0x9E3779B97F4A7C15 | 1
_WORD_SPACES = np.zeros(256, bool)
_WORD_SPACES[[9, 10, 11, 12, 13, 32]] = True
_LOWER = bytes(c + 0x20 if 0x41 <= c <= 0x5A else c for c in range(256))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64 bits."""
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


class Powers:
    """Powers of an odd base and of its inverse modulo 2^64, grown on demand."""

    def __init__(self) -> None:
        self.up = self.down = np.ones(1, np.uint64)

    def to(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, 2 * len(self.up), 1 << 16)
            inverse = pow(_BASE, -1, 1 << 64)
            grow = lambda b: np.concatenate(([np.uint64(1)], np.cumprod(np.full(size - 1, b, np.uint64), dtype=np.uint64)))
            self.up, self.down = grow(np.uint64(_BASE)), grow(np.uint64(inverse))
        return self.up, self.down


def word_spans(raw: bytes, powers: Powers) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """One number a word, in order, and where it begins and ends; words are separated by ASCII white space."""
    if not raw:
        none = np.zeros(0, np.int64)
        return none.astype(np.uint64), none, none
    data = np.frombuffer(raw, np.uint8)
    space = _WORD_SPACES[data]
    edge = np.flatnonzero(np.diff(space, prepend=True, append=True))
    begin, end = edge[0::2], edge[1::2]
    up, down = powers.to(len(data) + 1)
    run = np.concatenate(([np.uint64(0)], np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], dtype=np.uint64)))
    return mix((run[end] - run[begin]) * down[begin] + (end - begin).astype(np.uint64)), begin, end


def word_hashes(raw: bytes, powers: Powers) -> np.ndarray:
    """One number a white-space separated word, in order; A-Z count as a-z."""
    return word_spans(raw.translate(_LOWER), powers)[0]


def shingle_set(raw: bytes, powers: Powers, n: int = SHINGLE) -> np.ndarray:
    """Sorted distinct shingles; a text of fewer than n words is one shingle of all of them, one of none is empty."""
    words = word_hashes(raw, powers)
    if len(words) == 0:
        return words
    n_own = min(n, len(words))
    total = np.zeros(len(words) - n_own + 1, np.uint64)
    for k in range(n_own):
        total = mix(total * np.uint64(31) + words[k : k + len(total)])
    return np.unique(total)


def key_of(shingles: np.ndarray) -> bytes:
    return xxhash.xxh3_128_digest(shingles.tobytes())


class MinHash:
    def __init__(self, n: int, seed: int = 11) -> None:
        rng = np.random.default_rng(seed)
        self.a = rng.integers(0, 1 << 32, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.b = rng.integers(0, 1 << 63, n, dtype=np.uint64)
        self.n = n

    def signature(self, shingles: np.ndarray) -> np.ndarray:
        """The high 32 bits of each multiply-shift hash, least over the set; all ones for an empty set."""
        out = np.full(self.n, 0xFFFFFFFF, np.uint32)
        for lo in range(0, len(shingles), 4096):
            part = shingles[lo : lo + 4096]
            for k in range(self.n):
                least = np.uint32(int((part * self.a[k] + self.b[k]).min()) >> 32)
                if least < out[k]:
                    out[k] = least
        return out
