"""Splitting a box into several key ranges, which skips keys between its corners that lie outside it."""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

from .zorder import encode_int

RANGES = "array<struct<z_lo:bigint,z_hi:bigint>>"


def split_box(lo: list[int], hi: list[int], bits: int, most: int = 8) -> list[tuple[int, int]]:
    """At most ``most`` key ranges that together hold every cell of the box: the largest cells that stick out are halved first."""
    d = len(lo)
    lo, hi = [int(x) for x in lo], [int(x) for x in hi]

    def cell(prefix: int, depth: int) -> tuple[list[int], list[int]]:
        """Corner cells of all keys that start with ``depth`` bits of ``prefix``."""
        low, high = [0] * d, [0] * d
        for at in range(bits * d):
            axis, b = at % d, bits - 1 - at // d
            if at < depth:
                bit = prefix >> (depth - 1 - at) & 1
                low[axis] |= bit << b
                high[axis] |= bit << b
            else:
                high[axis] |= 1 << b
        return low, high

    done: list[tuple[int, int]] = []
    open_ = [(0, 0)]  # (depth, prefix), shallow ones first
    while open_ and len(open_) + len(done) < 4 * most:
        depth, prefix = heapq.heappop(open_)
        low, high = cell(prefix, depth)
        if any(h < a or b < w for w, h, a, b in zip(low, high, lo, hi)):
            continue
        size = bits * d - depth
        if size == 0 or all(a <= w and h <= b for w, h, a, b in zip(low, high, lo, hi)):
            done.append((prefix << size, (prefix + 1 << size) - 1))
        else:
            for bit in (0, 1):
                heapq.heappush(open_, (depth + 1, prefix << 1 | bit))
    for depth, prefix in open_:
        low, high = cell(prefix, depth)
        if all(h >= a and b >= w for w, h, a, b in zip(low, high, lo, hi)):
            size = bits * d - depth
            done.append((prefix << size, (prefix + 1 << size) - 1))
    first, last = encode_int(lo, bits), encode_int(hi, bits)
    runs: list[list[int]] = []
    for a, b in sorted((max(a, first), min(b, last)) for a, b in done):
        if a > b:
            continue
        if runs and a <= runs[-1][1] + 1:
            runs[-1][1] = max(runs[-1][1], b)
        else:
            runs.append([a, b])
    while len(runs) > most:  # close the narrowest gaps
        i = min(range(len(runs) - 1), key=lambda k: runs[k + 1][0] - runs[k][1])
        runs[i][1] = runs.pop(i + 1)[1]
    return [(a, b) for a, b in runs]


def split_column(lo: list[Column], hi: list[Column], bits: int, most: int = 8) -> Column:
    @F.pandas_udf(RANGES)
    def split(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([[{"z_lo": x, "z_hi": y} for x, y in split_box(list(p), list(q), bits, most)] for p, q in zip(a, b)])

    return split(F.array(*lo), F.array(*hi))


@F.udtf(returnType="z_lo bigint, z_hi bigint")
class SplitBox:
    """For SQL: SELECT * FROM split_box(array(lo..), array(hi..), bits, most), after `register`."""

    def eval(self, lo: list, hi: list, bits: int, most: int):
        yield from split_box(lo, hi, bits, most)


def register(spark) -> None:
    spark.udtf.register("split_box", SplitBox)
