"""Token counts by heap-and-linked-list byte-pair merging; no identifiers are made.

Defined results: a null text counts as empty (0 bytes, 0 tokens); special strings inside a text count as one token each.
Repeated rows each give a row; an empty table gives none.  Map only: nothing is shuffled.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table
from .tokens import DEFAULT, counter


def count_tokens(docs: DataFrame, key: str = "doc_id", text: str = "text", vocabulary: str = DEFAULT, limit: int = 512) -> DataFrame:
    def run(batches):
        count = counter(vocabulary).count
        for b in batches:
            texts = [t or "" for t in b.column("text").to_pylist()]
            tokens = [count(t) for t in texts]
            n_bytes = [len(t.encode("utf-8", "surrogatepass")) for t in texts]
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), pa.array(n_bytes, pa.int64()), pa.array(tokens, pa.int64()), pa.array([n > limit for n in tokens], pa.bool_())],
                names=["doc_id", "n_bytes", "n_tokens", "over_limit"],
            )

    return docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")


def op6_token_counts(spark, sf_dir: str) -> DataFrame:
    """Every document's tokens; null texts count as empty ones."""
    return count_tokens(table(spark, sf_dir, "documents"))
