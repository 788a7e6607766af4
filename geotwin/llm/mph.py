"""A minimal perfect hash over distinct 64-bit keys, built and probed in vector operations.

Level by level, keys hash into a bit array of about `gamma` bits a key; bits hit by one key alone are set, and the
other keys go on to the next level. A key's index is the number of set bits before its own: 0 to n - 1, each once.
"""
from __future__ import annotations

import struct

import numpy as np


def mix(x: np.ndarray, seed: int) -> np.ndarray:
    x = (x + np.uint64((seed * 0x9E3779B97F4A7C15 + 0x632BE59BD9B4E019) & (2**64 - 1))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(29))


class MinimalHash:
    def __init__(self, words: np.ndarray, sizes: list[int]):
        self.words, self.sizes = words, sizes
        self.ranks = np.concatenate(([0], np.cumsum(np.bitwise_count(words), dtype=np.int64)))[:-1] if len(words) else np.zeros(0, np.int64)

    @classmethod
    def build(cls, keys: np.ndarray, gamma: float = 2.0) -> MinimalHash:
        parts, sizes = [], []
        while len(keys):
            bits = max(64, -(-int(gamma * len(keys)) // 64) * 64)
            at = mix(keys, len(sizes)) % np.uint64(bits)
            alone = np.bincount(at.astype(np.int64), minlength=bits) == 1
            parts.append(np.packbits(alone, bitorder="little").view("<u8"))
            sizes.append(bits)
            keys = keys[~alone[at]]
            if len(sizes) > 200:
                raise ValueError("the keys are not distinct")
        return cls(np.concatenate(parts) if parts else np.zeros(0, np.uint64), sizes)

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        """The index of each key; -1 or any index for a key that was not built in."""
        out = np.full(len(keys), -1, np.int64)
        left, base = np.arange(len(keys)), 0
        for level, bits in enumerate(self.sizes):
            at = mix(keys[left], level) % np.uint64(bits)
            word, bit = base + (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
            w = self.words[word]
            hit = (w >> bit) & np.uint64(1) == 1
            before = np.bitwise_count(w[hit] & ((np.uint64(1) << bit[hit]) - np.uint64(1)))
            out[left[hit]] = self.ranks[word[hit]] + before
            left, base = left[~hit], base + bits // 64
            if not len(left):
                break
        return out

    def to_bytes(self) -> bytes:
        return struct.pack(f"<I{len(self.sizes)}Q", len(self.sizes), *self.sizes) + self.words.astype("<u8").tobytes()

    @classmethod
    def from_bytes(cls, raw: bytes) -> tuple[MinimalHash, int]:
        """The function and the number of bytes read."""
        (n,) = struct.unpack_from("<I", raw)
        sizes = list(struct.unpack_from(f"<{n}Q", raw, 4))
        at, words = 4 + 8 * n, sum(sizes) // 64
        return cls(np.frombuffer(raw, "<u8", words, at).astype(np.uint64), sizes), at + 8 * words
