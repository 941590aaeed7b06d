"""Best-fit packing planned on the histogram of lengths; pieces take planned slots by their rank within their length.

The plan sees at most ``capacity`` counts, whatever the number of documents.  Ranks come from a counter within each block of
rows plus the number of equal lengths in earlier blocks, so no length, however common, meets in one task.

Defined results: a null or empty text is one piece that holds the end id alone; repeated rows are packed as often as they
occur; an empty table packs nothing.  Only documents over ``capacity`` ids are cut: all pieces but the first have ``capacity`` ids.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, table
from .tokens import DEFAULT, encoder

CAPACITY = 1024
PIECES = "doc_id long, piece int, start long, length int, ids_crc32 long, block int, local_rank long"


def cuts(n: int, capacity: int) -> list[int]:
    """Starts of the pieces of n ids; the first takes what does not fill a whole piece."""
    first = n % capacity
    return [0, *range(first or capacity, n, capacity)]


def cut_pieces(docs: DataFrame, capacity: int = CAPACITY, vocabulary: str = DEFAULT) -> DataFrame:
    """docs(doc_id, text) -> a row for each piece, with its rank among the pieces of its length in its block of rows."""

    def run(batches):
        enc = encoder(vocabulary)
        block = TaskContext.get().partitionId()
        seen: Counter[int] = Counter()
        for b in batches:
            rows = []
            for doc, text in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist()):
                ids = enc.with_end(text or "").astype("<u4")
                raw, n = memoryview(ids).cast("B"), len(ids)
                starts = cuts(n, capacity)
                for k, (s, e) in enumerate(zip(starts, [*starts[1:], n])):
                    rows.append((doc, k, s, e - s, zlib.crc32(raw[4 * s : 4 * e]), block, seen[e - s]))
                    seen[e - s] += 1
            cols = list(zip(*rows)) or [[]] * 7
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=[f.split()[0] for f in PIECES.split(", ")])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, PIECES)


def plan(histogram: dict[int, int], capacity: int = CAPACITY) -> tuple[dict[int, list[tuple[int, int, int, int]]], int]:
    """Best fit, longest first, on counts: for each length its slots (first rank, first sequence, pieces a sequence, offset) and
    the number of sequences.  Sequences with the same room are kept as ranges, so a step places a whole range at once."""
    room: dict[int, list[tuple[int, int]]] = {}
    rooms: list[int] = []  # those with a sequence, ascending
    slots: dict[int, list[tuple[int, int, int, int]]] = {}
    n_seq = 0

    def put(r: int, first: int, count: int) -> None:
        if r and count:
            if r not in room:
                room[r] = []
                insort(rooms, r)
            room[r].append((first, count))

    for length in sorted(histogram, reverse=True):
        left, rank, mine = histogram[length], 0, []
        while left:
            at = bisect_left(rooms, length)
            if at < len(rooms):
                r = rooms[at]
                first, count = room[r].pop()
                if not room[r]:
                    del room[r]
                    rooms.pop(at)
                take = min(count, left)
                put(r, first + take, count - take)
                mine.append((rank, first, 1, capacity - r))
                put(r - length, first, take)
            else:
                each = capacity // length
                full, rest = divmod(left, each)
                if full:
                    mine.append((rank, n_seq, each, 0))
                    put(capacity - each * length, n_seq, full)
                if rest:
                    mine.append((rank + full * each, n_seq + full, each, 0))
                    put(capacity - rest * length, n_seq + full, 1)
                n_seq += full + bool(rest)
                take = left
            left -= take
            rank += take
        slots[length] = mine
    return slots, n_seq


def pack(docs: DataFrame, capacity: int = CAPACITY, vocabulary: str = DEFAULT) -> DataFrame:
    """docs(doc_id, text) -> (doc_id, piece, start, length, ids_crc32, sequence_id, offset)."""
    pieces = materialize(cut_pieces(docs, capacity, vocabulary), "pieces")
    counts = pieces.groupBy("block", "length").agg(F.count("*").alias("n"))
    histogram = {r.length: r.n for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    slots, _ = plan(histogram, capacity)
    arrays = {length: tuple(np.array(c, np.int64) for c in zip(*rows)) for length, rows in slots.items()}
    before = Window.partitionBy("length").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select("block", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    ranked = pieces.join(base, ["block", "length"]).select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("base") + F.col("local_rank")).alias("rank"))
    given = docs.sparkSession.sparkContext.broadcast(arrays)

    def place(batches):
        for b in batches:
            length, rank = (b.column(c).to_numpy() for c in ("length", "rank"))
            seq, off = np.zeros(len(rank), np.int64), np.zeros(len(rank), np.int64)
            for one in np.unique(length):
                here = length == one
                first_rank, first_seq, each, offset = given.value[int(one)]
                at = np.searchsorted(first_rank, rank[here], "right") - 1
                turn = rank[here] - first_rank[at]
                seq[here] = first_seq[at] + turn // each[at]
                off[here] = offset[at] + turn % each[at] * one
            keep = ["doc_id", "piece", "start", "length", "ids_crc32"]
            cols = [b.column(c) if c != "length" else pa.array(length.astype(np.int64)) for c in keep]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(seq), pa.array(off)], names=[*keep, "sequence_id", "offset"])

    return ranked.mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def op7_best_fit_packing(spark, sf_dir: str) -> DataFrame:
    """Every document's pieces and their places; null texts are an end id alone, repeated rows are packed each."""
    return pack(table(spark, sf_dir, "documents"))
