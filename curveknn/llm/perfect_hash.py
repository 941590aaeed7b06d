"""Minimal perfect hashing of 64-bit keys by cascaded bit arrays, vectorised; about three bits a key and constant-time lookup."""

from __future__ import annotations

import numpy as np

GAMMA = 1.7
MAX_LEVELS = 80


def mix(keys: np.ndarray, seed: int) -> np.ndarray:
    """A 64-bit finaliser (xor-shift-multiply)."""
    z = keys + np.uint64((seed * 0x9E3779B97F4A7C15 + 0x9E3779B97F4A7C15) & (2**64 - 1))
    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


def stamp(keys: np.ndarray) -> np.ndarray:
    """32-bit fingerprint that tells keys of the set from others."""
    return (mix(keys, 1 << 20) >> np.uint64(32)).astype("<u4")


class PerfectHash:
    def __init__(self, sizes: np.ndarray, words: np.ndarray):
        self.sizes, self.words = sizes.astype(np.int64), words.astype(np.uint64)
        self.bases = np.concatenate(([0], np.cumsum(self.sizes)))
        self.ranks = np.concatenate(([0], np.cumsum(np.bitwise_count(self.words), dtype=np.int64)))

    @classmethod
    def build(cls, keys: np.ndarray) -> PerfectHash:
        """keys: distinct uint64. At each level the keys that are alone in their cell stay, the rest go to the next level."""
        left, sizes, bits = keys.astype(np.uint64), [], []
        while len(left):
            if len(sizes) == MAX_LEVELS:
                raise ValueError("keys are not distinct")
            m = -(-int(GAMMA * len(left) + 63) // 64) * 64
            cell = (mix(left, len(sizes)) % np.uint64(m)).astype(np.int64)
            alone = np.bincount(cell, minlength=m) == 1
            sizes.append(m)
            bits.append(np.packbits(alone, bitorder="little"))
            left = left[~alone[cell]]
        flat = np.concatenate(bits) if bits else np.empty(0, np.uint8)
        return cls(np.array(sizes, np.int64), flat.view("<u8"))

    def __len__(self) -> int:
        return int(self.ranks[-1])

    def index(self, keys: np.ndarray) -> np.ndarray:
        """0..n-1 for keys of the set; for others any value or -1."""
        keys = np.asarray(keys, np.uint64)
        out = np.full(len(keys), -1, np.int64)
        open_ = np.arange(len(keys))
        for level, m in enumerate(self.sizes.tolist()):
            if not len(open_):
                break
            at = (mix(keys[open_], level) % np.uint64(m)).astype(np.int64) + self.bases[level]
            word, bit = at >> 6, (at & 63).astype(np.uint64)
            here = (self.words[word] >> bit) & np.uint64(1) == 1
            below = np.bitwise_count(self.words[word] & ((np.uint64(1) << bit) - np.uint64(1))).astype(np.int64)
            out[open_[here]] = (self.ranks[word] + below)[here]
            open_ = open_[~here]
        return out
