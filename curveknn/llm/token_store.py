"""Token-id shards with a minimal perfect hash index for keyed access.

Format of a shard: ``shard-NNNNN.ids`` holds the raw little-endian ids (16 bits each where the vocabulary allows, else 32) of its
documents in ascending key order, end id included, nothing else.  ``shard-NNNNN.idx`` holds a JSON line of array names, types and
lengths, then the arrays: first-id offsets of its documents, the bit arrays of the perfect hash, and for each hash slot the 32-bit stamp
of its key, its first document and their number.  The keys themselves are not stored: a key is found by slot, stamp and offset.
``shards`` (Parquet) names the shards with counts, key ranges and numbers of null keys.

A shard holds at most about ``SHARD_DOCS`` documents, so its index, which a task holds as a whole, has a bound that does not grow with the data.

Defined results: null keys come first and are found under None; a null text holds the end id alone; repeated keys are stored
one after the other and a lookup returns them all; a key that is not stored gives nothing, but for one in 2^32 of them whose stamp
agrees by chance; an empty table makes an empty store.
"""

from __future__ import annotations

import json
import zlib
from array import array
from bisect import bisect_left, bisect_right

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh_path, table
from .perfect_hash import PerfectHash, stamp
from .tokens import DEFAULT, encoder

SHARDS = "shard int, n_docs long, n_ids long, low long, high long, width int, n_null long"
#: Documents of a shard, on average: 20 bytes of index each.
SHARD_DOCS = 1 << 20
BUFFER = 4 << 20


def open_store(uri: str) -> tuple[fs.FileSystem, str]:
    """Any file system that Arrow reaches by URI, or a plain path."""
    return fs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (fs.LocalFileSystem(), uri)


def name(shard: int, kind: str) -> str:
    return f"shard-{shard:05d}.{kind}"


def pack_arrays(arrays: dict[str, np.ndarray]) -> bytes:
    head = json.dumps([[k, a.dtype.str, len(a)] for k, a in arrays.items()]).encode()
    return head + b"\n" + b"".join(np.ascontiguousarray(a).tobytes() for a in arrays.values())


def unpack_arrays(raw: bytes) -> dict[str, np.ndarray]:
    cut = raw.index(b"\n")
    out, at = {}, cut + 1
    for k, dtype, n in json.loads(raw[:cut]):
        out[k] = np.frombuffer(raw, dtype, n, at)
        at += out[k].nbytes
    return out


def index_arrays(known: np.ndarray, nulls: int, offsets: np.ndarray) -> dict[str, np.ndarray]:
    """Known keys ascending, after ``nulls`` documents without one."""
    firsts = np.flatnonzero(np.concatenate(([True], known[1:] != known[:-1]))) if len(known) else np.empty(0, np.int64)
    distinct = known[firsts].view("<u8")
    ph = PerfectHash.build(distinct)
    slot = ph.index(distinct)
    stamps, first, count = np.zeros(len(distinct), "<u4"), np.zeros(len(distinct), "<u4"), np.zeros(len(distinct), "<u4")
    stamps[slot], first[slot], count[slot] = stamp(distinct), firsts + nulls, np.diff(np.append(firsts, len(known)))
    return {"nulls": np.array([nulls], "<i8"), "offsets": offsets.astype("<i8"), "sizes": ph.sizes.astype("<i8"), "words": ph.words.astype("<u8"), "stamps": stamps, "first": first, "count": count}


def id_width(vocabulary_size: int, wide: bool | None = None) -> int:
    return 4 if wide or (wide is None and vocabulary_size > 1 << 16) else 2


def write_store(docs: DataFrame, path: str, shards: int | None = None, vocabulary: str = DEFAULT, wide: bool | None = None) -> list:
    """docs(doc_id, text) -> the shards' rows. Range partitions on (doc_id, hash of text) become shards in key order.

    Ids take 32 bits if ``wide``, 16 if not; None: as the vocabulary's size asks. A shard is written under the name of its task attempt and then renamed, so a lost or repeated task leaves no half shard.
    """
    spark = docs.sparkSession
    n = shards or max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-docs.count() // SHARD_DOCS))
    order = [F.col("doc_id").asc_nulls_first(), F.xxhash64("text").asc()]
    dealt = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").repartitionByRange(n, *order).sortWithinPartitions(*order)
    fs_, root = open_store(path)
    fs_.create_dir(root, recursive=True)

    def run(batches):
        store, base = open_store(path)
        shard, attempt = TaskContext.get().partitionId(), TaskContext.get().taskAttemptId()
        enc = encoder(vocabulary)
        width = id_width(enc.whole.get_vocab_size(), wide)
        kind = f"<u{width}"
        known, lengths, nulls = array("q"), array("q"), 0
        draft = {k: f"{base}/.{name(shard, k)}.{attempt}" for k in ("ids", "idx")}
        with store.open_output_stream(draft["ids"], buffer_size=BUFFER) as out:
            for b in batches:
                for key, text in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist()):
                    ids = enc.with_end(text or "")
                    out.write(ids.astype(kind).tobytes())
                    lengths.append(len(ids))
                    if key is None:
                        nulls += 1
                    else:
                        known.append(key)
        if not lengths:
            store.delete_file(draft["ids"])
            return
        offsets = np.concatenate(([0], np.cumsum(lengths, dtype=np.int64)))
        with store.open_output_stream(draft["idx"]) as out:
            out.write(pack_arrays(index_arrays(np.array(known, "<i8"), nulls, offsets)))
        for k, at in draft.items():
            store.move(at, f"{base}/{name(shard, k)}")
        row = (shard, len(lengths), int(offsets[-1]), known[0] if known else None, known[-1] if known else None, width, nulls)
        kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, kinds)], names=[x.split()[0] for x in SHARDS.split(", ")])

    rows = sorted(dealt.mapInArrow(run, SHARDS).collect(), key=lambda r: r.shard)  # a row for each shard
    spark.createDataFrame(rows, SHARDS).coalesce(1).write.parquet(f"{path}/shards")
    return rows


class Index:
    """A shard's index: documents (their places in the shard) of a key."""

    def __init__(self, raw: bytes):
        a = self.arrays = unpack_arrays(raw)
        self.offsets, self.nulls = a["offsets"], int(a["nulls"][0])
        self.hash = PerfectHash(a["sizes"], a["words"])

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each key its first document and their number (0: not stored): hash slot, check of the stamp, then the slot's entry."""
        own = keys.astype(np.int64).view(np.uint64)
        slot = self.hash.index(own)
        there = slot >= 0
        there[there] = self.arrays["stamps"][slot[there]] == stamp(own[there])
        first, count = np.zeros(len(own), np.int64), np.zeros(len(own), np.int64)
        first[there], count[there] = self.arrays["first"][slot[there]], self.arrays["count"][slot[there]]
        return first, count


class Window:
    """Byte ranges of a file, read in large pieces."""

    def __init__(self, f, size: int = BUFFER):
        self.f, self.size, self.at, self.held = f, size, 0, b""

    def read(self, start: int, n: int) -> bytes:
        if start < self.at or start + n > self.at + len(self.held):
            self.f.seek(start)
            self.at, self.held = start, self.f.read(max(n, self.size))
        return self.held[start - self.at : start - self.at + n]


def shard_rows(spark: SparkSession, path: str) -> list:
    """A row for each shard."""
    return sorted(spark.read.schema(SHARDS).parquet(f"{path}/shards").collect(), key=lambda r: r.shard)


def holding(shards: list, lows: list[int], highs: list[int], key: int | None) -> list:
    """Shards that may hold the key, found by bisection: those with known keys are in key order."""
    return shards[bisect_left(highs, key) : bisect_right(lows, key)]


def read_store(spark: SparkSession, path: str, keys: DataFrame) -> DataFrame:
    """keys(doc_id) -> (doc_id, start, n_tokens, ids_crc32) of each document stored under them, start counted over the whole store.

    Each distinct key is sent to the shard whose range holds it and resolved there by the shard's perfect hash; the ids are then
    read from the file at the offsets found, neighbouring ones in one read.
    """
    rows = shard_rows(spark, path)
    bases = np.concatenate(([0], np.cumsum([r.n_ids for r in rows], dtype=np.int64))).tolist()
    facts = {r.shard: (base, r.width) for r, base in zip(rows, bases)}
    with_known, with_null = [r for r in rows if r.low is not None], [r.shard for r in rows if r.n_null]
    lows, highs, names = (np.array([getattr(r, c) for r in with_known], np.int64) for c in ("low", "high", "shard"))

    def route(batches):
        for b in batches:
            col = b.column("doc_id")
            own = col.drop_null().to_numpy().astype(np.int64)
            from_, to = np.searchsorted(highs, own, "left"), np.searchsorted(lows, own, "right")
            times = np.maximum(to - from_, 0)  # over one where equal keys part between shards
            which = np.repeat(from_, times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
            yield pa.RecordBatch.from_arrays([pa.array(names[which], pa.int32()), pa.array(np.repeat(own, times))], names=["shard", "doc_id"])
            if col.null_count:
                yield pa.RecordBatch.from_arrays([pa.array(with_null, pa.int32()), pa.array([None] * len(with_null), pa.int64())], names=["shard", "doc_id"])

    def load(batches):
        store, root = open_store(path)
        held, index, file, window = None, None, None, None
        for b in batches:
            shard, col = b.column("shard").to_numpy(), b.column("doc_id")
            cuts = [0, *(np.flatnonzero(shard[1:] != shard[:-1]) + 1).tolist(), len(shard)]
            for x, y in zip(cuts, cuts[1:]):
                if x == y:
                    continue
                if shard[x] != held:
                    held = shard[x]
                    with store.open_input_stream(f"{root}/{name(held, 'idx')}") as f:
                        index = Index(f.read())
                    if file:
                        file.close()
                    file = store.open_input_file(f"{root}/{name(held, 'ids')}")
                    window = Window(file)
                base, width = facts[int(held)]
                part = col.slice(x, y - x)
                known = part.drop_null().to_numpy()
                first, count = index.find(known)
                at = np.repeat(first, count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
                given = np.repeat(known, count)
                if part.null_count:
                    at = np.concatenate((np.arange(index.nulls), at))
                starts = index.offsets[at]
                sizes = index.offsets[at + 1] - starts
                crcs = [zlib.crc32(np.frombuffer(window.read(a * width, n * width), f"<u{width}").astype("<u4").tobytes()) for a, n in zip(starts.tolist(), sizes.tolist())]
                ids = pa.concat_arrays([pa.nulls(len(at) - len(given), pa.int64()), pa.array(given, pa.int64())])
                yield pa.RecordBatch.from_arrays([ids, pa.array(starts + base), pa.array(sizes), pa.array(crcs, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])
        if file:
            file.close()

    asked = keys.select(F.col("doc_id").cast("long").alias("doc_id")).distinct().mapInArrow(route, "shard int, doc_id long")
    asked = asked.distinct() if with_null else asked
    dealt = asked.repartition(max(1, len(rows)), "shard").sortWithinPartitions("shard", F.col("doc_id").asc_nulls_first())
    return dealt.mapInArrow(load, "doc_id long, start long, n_tokens long, ids_crc32 long")


class Store:
    """Keyed access: the shards' key ranges name the shard by bisection, its perfect hash the document. The last ``keep`` indexes stay in memory."""

    def __init__(self, spark: SparkSession, path: str, keep: int = 8):
        self.fs, self.root = open_store(path)
        self.shards = shard_rows(spark, path)
        self.known = [r for r in self.shards if r.low is not None]
        self.lows, self.highs = [r.low for r in self.known], [r.high for r in self.known]
        self.keep, self.held = keep, {}

    def _index(self, shard: int) -> Index:
        if shard not in self.held:
            if len(self.held) >= self.keep:
                del self.held[next(iter(self.held))]
            with self.fs.open_input_stream(f"{self.root}/{name(shard, 'idx')}") as f:
                self.held[shard] = Index(f.read())
        return self.held[shard]

    def get(self, key: int | None) -> list[np.ndarray]:
        """Ids of all documents under the key; none if it is absent."""
        out = []
        for r in [r for r in self.shards if r.n_null] if key is None else holding(self.known, self.lows, self.highs, key):
            index = self._index(r.shard)
            first, count = (0, index.nulls) if key is None else (int(x[0]) for x in index.find(np.array([key], np.int64)))
            if count:
                with self.fs.open_input_file(f"{self.root}/{name(r.shard, 'ids')}") as f:
                    for i in range(first, first + count):
                        a, b = index.offsets[i : i + 2].tolist()
                        f.seek(a * r.width)
                        out.append(np.frombuffer(f.read((b - a) * r.width), f"<u{r.width}"))
        return out


def op10_token_store(spark, sf_dir: str) -> DataFrame:
    """Every document as it is found in the store under its key; null texts hold the end id alone, repeated and null ids give all their rows."""
    path = fresh_path(spark, "token-store")
    docs = table(spark, sf_dir, "documents")
    write_store(docs, path)
    return read_store(spark, path, docs.select("doc_id"))
