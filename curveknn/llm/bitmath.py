"""SimHash fingerprints and Hamming arithmetic on 64-bit words."""

from __future__ import annotations

from itertools import accumulate

import numpy as np
import xxhash

SEED = 42
_CHUNK = 1 << 15


def shingle_hashes(text: str, width: int) -> np.ndarray:
    """XXH64 of each run of ``width`` words (repeats included); of the whole sequence if it is shorter; none if no words."""
    words = text.encode("utf-8", "surrogatepass").lower().split()  # bytes: lower() and split() know ASCII alone
    if not words:
        return np.empty(0, np.uint64)
    joined = b" ".join(words)
    digest = xxhash.xxh64_intdigest
    if len(words) <= width:
        return np.array([digest(joined, SEED)], np.uint64)
    ends = list(accumulate(map(len, words), lambda at, n: at + 1 + n))
    starts = [0, *(e + 1 for e in ends[: len(ends) - width])]
    return np.fromiter((digest(joined[a:b], SEED) for a, b in zip(starts, ends[width - 1 :])), np.uint64, len(starts))


def majority(hashes: np.ndarray) -> int:
    """Bits that are set in more than half of the hashes; zero without any."""
    n = len(hashes)
    if n <= 1:
        return int(hashes[0]) if n else 0
    counts = np.zeros(64, np.int64)
    for at in range(0, n, _CHUNK):
        part = hashes[at : at + _CHUNK].astype("<u8")
        counts += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > n, bitorder="little").tobytes(), "little")


def simhash(text: str, width: int = 4) -> int:
    return majority(shingle_hashes(text, width))


def distance(a: np.ndarray, b: np.ndarray | np.uint64) -> np.ndarray:
    return np.bitwise_count(a ^ b)


def local_links(points: np.ndarray, tau: int) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the graph that joins points at ``tau`` or fewer differing bits.

    A breadth-first sweep compares each reached point with those not reached yet.  In a dense group of near copies the first
    sweeps reach nearly all, so the work stays near linear and no list of all pairs is made.
    """
    edges: list[tuple[int, int]] = []
    if len(points) <= 64 and (np.bitwise_count(points[:, None] ^ points[None, :]) <= tau).sum() <= len(points):
        return edges
    left = points
    while len(left) > 1:
        front, left = left[:1], left[1:]
        while len(front) and len(left):
            found = np.zeros(len(left), bool)
            step = max(1, (1 << 21) // len(left))
            for at in range(0, len(front), step):
                part = front[at : at + step]
                near = (np.bitwise_count(part[:, None] ^ left[None, :]) <= tau) & ~found
                hit = near.any(axis=0)
                if hit.any():
                    who = near[:, hit].argmax(axis=0)
                    edges += zip(part[who].tolist(), left[hit].tolist())
                    found |= hit
            front, left = left[found], left[~found]
    return edges
