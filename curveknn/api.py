"""The surface for users: build once, then ask for neighbours with any condition."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession

from .functions.grid import PointSpec
from .operators import exact, join, knn, measure, update
from .operators.index import CurveIndex


class Neighbours:
    def __init__(self, index: CurveIndex):
        self.index = index

    @classmethod
    def build(cls, points: DataFrame, spec: PointSpec, alpha: int | None = None, seed: int = 42, buckets: int | None = None, path: str | None = None) -> Neighbours:
        return cls(CurveIndex.build(points, spec, alpha, seed, buckets, path=path))

    @classmethod
    def load(cls, spark: SparkSession, path: str, spec: PointSpec, vectors: list[tuple[int, ...]], generation: int = 0) -> Neighbours:
        return cls(CurveIndex.load(spark, path, spec, vectors, generation))

    def knn(self, point: Sequence[int], k: int, exact_: bool = True, where: Column | str | None = None) -> DataFrame:
        return exact.exact_knn([point], self.index, k, where=where) if exact_ else knn.curve_knn([point], self.index, k, where=where)

    def join(self, q: DataFrame, k: int, exact_: bool = True, where_p: Column | str | None = None, where_q: Column | str | None = None, where_pq: Column | str | None = None) -> DataFrame:
        if exact_:
            return join.exact_knn_join(q, self.index, k, where_p=where_p, where_q=where_q, where_pq=where_pq)
        return join.curve_knn_join(q, self.index, k, where_p=where_p, where_q=where_q, where_pq=where_pq)

    def within(self, q: DataFrame, theta: int, how: str = "inner") -> DataFrame:
        return join.within_join(q, self.index, theta, how)

    def insert(self, points: DataFrame) -> Neighbours:
        return Neighbours(update.insert(self.index, points))

    def delete(self, ids: DataFrame) -> Neighbours:
        return Neighbours(update.delete(self.index, ids))

    def upsert(self, points: DataFrame) -> Neighbours:
        return Neighbours(update.upsert(self.index, points))

    def compact(self) -> Neighbours:
        return Neighbours(update.compact(self.index))

    def stats(self) -> DataFrame:
        return measure.space(self.index)
