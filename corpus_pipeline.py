"""A corpus pipeline of five stages over `documents`; each stage's rows are written and read again as the next one's."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from curveknn.llm.common import materialize, table
from curveknn.llm.decontamination import remove_contaminated
from curveknn.llm.language_id import reject_unidentified
from curveknn.llm.line_dedup import dedup_lines
from curveknn.llm.packing import pack
from curveknn.llm.simhash_dedup import keep_one


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter (null and empty ones too), or with no word in a script of the labelled languages, go; repeated rows
    are treated alike; without labelled documents all go."""
    return reject_unidentified(docs)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of 50 words or more that occurred before, in (doc_id, line) order with null ids first, go from the texts; all documents
    stay, if need be with an empty text."""
    return dedup_lines(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each near-duplicate class stays, by doc_id (a null id comes first), then by the hash of the text; of rows
    equal in id and text one stays; texts without words are copies of each other."""
    return keep_one(docs)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which benchmark passages hit a twentieth of the words or more go; null texts have no words and stay."""
    return remove_contaminated(docs, table(spark, sf_dir, "benchmark"))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces with their places in sequences of at most 1024; a null text is an end id alone, repeated rows are packed each."""
    return pack(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language_id", language),
    ("line_dedup", lines),
    ("near_dedup", near_duplicates),
    ("decontamination", benchmark),
    ("packing", packing),
]

#: The language model and the exact tokenizer can't be put in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
