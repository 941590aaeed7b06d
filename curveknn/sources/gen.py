"""Reproducible synthetic point sets, the same however the rows are dealt."""

from __future__ import annotations

import random

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.grid import PointSpec

BITS = 20


def _unit(i: Column, *salt: int) -> Column:
    return F.shiftrightunsigned(F.xxhash64(i, *[F.lit(s) for s in salt]), 11) / float(1 << 53)


def spec(d: int) -> PointSpec:
    return PointSpec(d, BITS, ("band",))


def uniform(spark: SparkSession, n: int, d: int, seed: int = 42) -> DataFrame:
    """(pid, y.., band): uniform cells of 20 bits; band 0..999 for predicates of any selectivity."""
    i = F.col("id")
    cells = [F.floor(_unit(i, seed, j) * (1 << BITS)).cast("long").alias(f"y{j + 1}") for j in range(d)]
    return spark.range(n).select(i.alias("pid"), *cells, F.pmod(F.xxhash64(i, F.lit(seed), F.lit(999)), F.lit(1000)).cast("int").alias("band"))


def clustered(spark: SparkSession, n: int, d: int, clusters: int = 50, seed: int = 42, spread: float = 0.02) -> DataFrame:
    """Points around random centres, the sum of three uniforms away on each axis; band is the cluster."""
    r = random.Random(f"c{seed}:{d}")
    centres = [[r.uniform(0.1, 0.9) for _ in range(d)] for _ in range(clusters)]
    i = F.col("id")
    which = F.pmod(F.xxhash64(i, F.lit(seed), F.lit(-1)), F.lit(clusters)).cast("int")
    cells = []
    for j in range(d):
        centre = F.element_at(F.array(*[F.lit(c[j]) for c in centres]), which + 1)
        noise = (_unit(i, seed, j, 1) + _unit(i, seed, j, 2) + _unit(i, seed, j, 3) - 1.5) * spread
        cells.append(F.least(F.greatest(F.floor((centre + noise) * (1 << BITS)), F.lit(0)), F.lit((1 << BITS) - 1)).cast("long").alias(f"y{j + 1}"))
    return spark.range(n).select(i.alias("pid"), *cells, which.alias("band"))


def uniform_queries(m: int, d: int, seed: int = 7) -> list[tuple[int, ...]]:
    r = random.Random(f"q{seed}:{d}")
    return [(i, *(r.randrange(1 << BITS) for _ in range(d))) for i in range(m)]
