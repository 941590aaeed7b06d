"""Connected components of an edge list by repeated random contraction, as DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialize


def contract(edges: DataFrame, max_rounds: int = 64) -> DataFrame:
    """edges(a long, b long) -> (node long, label long), one row for each node that has an edge.

    Each round every node points to the neighbour (or itself) that comes first in an order drawn anew for the round, and the
    edges move to those targets.  A constant share of the nodes vanishes a round, for chains and stars alike.  Labels are
    arbitrary members of the component.  Nothing but one flag a round reaches the driver; each round is a written table.
    """
    edges = materialize(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    labels = None
    for turn in range(max_rounds):
        if edges.isEmpty():
            break
        both = edges.select("a", "b").union(edges.select(F.col("b"), F.col("a")))
        near = both.groupBy("a").agg(F.min(F.struct(F.xxhash64("b", F.lit(turn)).alias("o"), "b")).alias("m"))
        own = F.struct(F.xxhash64("a", F.lit(turn)).alias("o"), F.col("a").alias("b"))
        step = materialize(near.select(F.col("a").alias("node"), F.least(F.col("m"), own)["b"].alias("to")), "step")
        if labels is None:
            labels = step.select("node", F.col("to").alias("label"))
        else:
            old = labels
            moved = old.join(step.select(F.col("node").alias("label"), "to"), "label", "left")
            labels = materialize(moved.select("node", F.coalesce("to", "label").alias("label")), "labels")
        left = step.select(F.col("node").alias("a"), F.col("to").alias("x"))
        right = step.select(F.col("node").alias("b"), F.col("to").alias("y"))
        moved = edges.join(left, "a").join(right, "b").where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
        done = edges
        edges = materialize(moved, "edges")
        discard(done)
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    if labels is None:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("label"))
    return labels
