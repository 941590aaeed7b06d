"""Search for one point in two or three short jobs: the driver holds the bucket table, and reads only the blocks that the point needs.

The answers are those of the set-wise plans.  What reaches the driver is the directory (`MAX_HELD` buckets at most), the key counts of the blocks
of one bucket a run, and one window a run; a repair's interval is scanned and cut to k rows where it lies.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Sequence
from math import isqrt

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import metric as metrics
from ..functions import zorder
from .index import CurveIndex

#: Directories of more buckets are not held on the driver; one point is then searched like many.
MAX_HELD = 100_000
ANSWER = T.StructType([T.StructField("qid", T.LongType()), T.StructField("pid", T.LongType()), T.StructField("dist2", T.LongType()), T.StructField("dist", T.DoubleType()), T.StructField("rank", T.IntegerType())])


def table(idx: CurveIndex) -> dict[int, tuple[list[int], list[tuple[int, int, int, int]], int]] | None:
    """For each run its buckets' greatest keys, their (base, end, bucket, ord_min), and its rows; None where a point is no special case."""
    if idx.whole is not None or idx.path is None or idx.curve != "z" or not zorder.fits(idx.spec.d, idx.spec.key_bits) or idx.size()[1] > MAX_HELD:
        return None
    if idx.held is None:
        idx.held = {r.run: ([b.z_max for b in r.buckets], [(b.base, b.end, b.bucket, b.ord_min) for b in r.buckets], r.total) for r in idx.guide().collect()}
    return idx.held


def key_of(idx: CurveIndex, run: int, cells: Sequence[int]) -> int:
    return zorder.encode_int([c + s for c, s in zip(cells, idx.vectors[run])], idx.spec.key_bits)


def any_of(conditions: list):
    out = conditions[0]
    for c in conditions[1:]:
        out = out | c
    return out


def ranks(idx: CurveIndex, probes: list[tuple[int, int, bool]]) -> list[int]:
    """(run, key, closed) -> rows of the run with a key below (closed: or equal to) it. One job over the key blocks of the buckets named."""
    held, out, asked = table(idx), [0] * len(probes), []
    for i, (run, key, closed) in enumerate(probes):
        tops, buckets, total = held[run]
        at = (bisect_right if closed else bisect_left)(tops, key)
        out[i] = total if at == len(tops) else buckets[at][0]
        if at < len(tops):
            asked.append((i, run, buckets[at][2], key, closed))
    if asked:
        here = lambda run, bucket: (F.col("run") == run) & (F.col("bucket") == bucket)
        below = [F.when(here(run, bucket), F.size(F.filter("zs", lambda z: z <= F.lit(key) if closed else z < F.lit(key)))).otherwise(0).alias(f"c{i}") for i, run, bucket, key, closed in asked]
        places = sorted({(run, bucket) for _, run, bucket, _, _ in asked})
        counts = idx.keys.where(any_of([here(*p) for p in places])).select(*below).toArrow()
        for i, *_ in asked:
            out[i] += sum(counts.column(f"c{i}").to_pylist())
    return out


def pieces(idx: CurveIndex, run: int, p_from: int, p_to: int) -> list:
    """Conditions that hold for the rows at positions [p_from, p_to) of a run, one a bucket."""
    _, buckets, _ = table(idx)[run]
    first = bisect_right([b[1] for b in buckets], p_from)
    out = []
    for base, end, bucket, ord_min in buckets[first:]:
        if base >= p_to:
            break
        o1, o2 = max(p_from - base, 0) + ord_min, min(p_to, end) - base - 1 + ord_min
        out.append((F.col("run") == run) & (F.col("bucket") == bucket) & F.col("ord").between(o1, o2))
    return out


def measured(idx: CurveIndex, point: Sequence[int], where: list) -> DataFrame:
    far = metrics.dist2([F.lit(int(x)).cast("long") for x in point], [F.col(y) for y in idx.spec.coords])
    return idx.rows.where(any_of(where)).select("run", "z", "pid", far.alias("dist2"))


def windows(idx: CurveIndex, point: Sequence[int], gamma: int, runs: Sequence[int]) -> list[tuple[int, int, int]]:
    """(run, a, b): 2 * gamma + 1 positions around the point's place in each run."""
    cells = [min(max(int(x), 0), idx.spec.top) for x in point]
    out = []
    for run, s in zip(runs, ranks(idx, [(run, key_of(idx, run, cells), False) for run in runs])):
        last = table(idx)[run][2] - 1
        a = max(min(min(s, last) - gamma, last - 2 * gamma), 0)
        out.append((run, a, min(last, a + 2 * gamma)))
    return out


def near(idx: CurveIndex, point: Sequence[int], spans: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """(run, dist2, pid) of the rows in the windows."""
    where = [c for run, a, b in spans for c in pieces(idx, run, a, b + 1)]
    got = measured(idx, point, where).select("run", "dist2", "pid").toArrow()
    return sorted(zip(*(got.column(i).to_pylist() for i in range(3))))


def shown(idx: CurveIndex, rows: list[tuple[int, int]], extra: bool | None = None) -> DataFrame:
    """(dist2, pid) in order -> the answer as a local relation."""
    cols = [pa.array([0] * len(rows), pa.int64()), pa.array([p for _, p in rows], pa.int64()), pa.array([d for d, _ in rows], pa.int64()), pa.array([d**0.5 for d, _ in rows], pa.float64()), pa.array(range(1, len(rows) + 1), pa.int32())]
    kind = ANSWER
    if extra is not None:
        cols.append(pa.array([extra] * len(rows), pa.bool_()))
        kind = T.StructType([*ANSWER.fields, T.StructField("certified", T.BooleanType())])
    return idx.spark.createDataFrame(pa.table(cols, names=kind.names), kind)


def curve_knn(point: Sequence[int], idx: CurveIndex, k: int, gamma: int, runs: Sequence[int] | None = None) -> DataFrame:
    held = table(idx)
    runs = [r for r in (range(idx.n_runs) if runs is None else sorted(set(runs))) if r in held]
    found = near(idx, point, windows(idx, point, gamma, runs)) if runs else []
    return shown(idx, sorted({(d, p) for _, d, p in found})[:k])


def exact_knn(point: Sequence[int], idx: CurveIndex, k: int, gamma: int) -> DataFrame:
    """Certify by the positions scanned, else scan the shortest interval and cut it to k rows."""
    runs = sorted(table(idx))
    if not runs:
        return shown(idx, [], True)
    spans = windows(idx, point, max(gamma, k), runs)
    found = near(idx, point, spans)
    top, probes, boxes = (1 << idx.spec.key_bits) - 1, [], []
    for run in runs:
        own = [d for r, d, _ in found if r == run][:k]
        radius = None if len(own) < k else isqrt(own[-1]) + (isqrt(own[-1]) ** 2 < own[-1])
        corner = lambda side, x, v: (0 if side < 0 else top) if radius is None else min(max(int(x) + v + side * radius, 0), top)
        lo, hi = ([corner(side, x, v) for x, v in zip(point, idx.vectors[run])] for side in (-1, 1))
        probes += [(run, zorder.encode_int(lo, idx.spec.key_bits), False), (run, zorder.encode_int(hi, idx.spec.key_bits), True)]
    ends = ranks(idx, probes)
    for (run, a, b), p_lo, p_hi in zip(spans, ends[::2], ends[1::2]):
        if a <= p_lo and p_hi - 1 <= b:
            return shown(idx, sorted({(d, p) for _, d, p in found})[:k], True)
        boxes.append((p_hi - p_lo, run, p_lo, p_hi))
    _, run, p_lo, p_hi = min(boxes)
    best = measured(idx, point, pieces(idx, run, p_lo, p_hi)).orderBy("dist2", "pid").limit(k).select("dist2", "pid").toArrow()
    return shown(idx, sorted(zip(*(best.column(i).to_pylist() for i in range(2)))), False)
