"""Near-duplicate classes by SimHash, with candidates from the generalised pigeonhole principle.

Fingerprint bits are grouped by correlation, each group gets its own threshold by dynamic programming on estimated candidate
counts (the thresholds of m groups sum to tau - m + 1, so any two fingerprints within tau agree within the threshold on at
least one group), and one side of each group is probed with all flips within that threshold.  Hits are verified on all bits.

`keep_one` keeps one of each class of near copies (five-word shingles at a similarity of 0.8 or more). Its candidates are the links between
SimHash fingerprints of those shingles; as some similar texts are further apart than that, texts that share one of their first shingles in a
common order, which no similar pair misses, follow where they are not yet in one class. Every candidate is checked on the whole texts.

Defined results: a null or blank text has fingerprint zero and links like any other; repeated rows share their class; a null id
never names a class that has another; an empty table gives an empty result.  Extra columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations
from math import ceil, comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bitmath import local_links, majority, shingle_hashes, simhash
from .common import boxed, materialize, slices_of, table
from .components import contract

BITS = 64
#: Fingerprints that one task holds of one bucket; larger buckets are dealt in pairs of blocks.
BLOCK = 32_768
#: Fingerprints from which correlations and bucket sizes are estimated for the plan. The plan changes cost, never results.
PLAN_SAMPLE = 20_000


@dataclass(frozen=True)
class Part:
    bits: tuple[int, ...]
    threshold: int

    @property
    def flips(self) -> list[int]:
        return [sum(1 << b for b in c) for t in range(1, self.threshold + 1) for c in combinations(self.bits, t)]

    @property
    def mask(self) -> int:
        return sum(1 << b for b in self.bits)


def group_bits(sample: np.ndarray, m: int) -> list[tuple[int, ...]]:
    """Put correlated bits into the same group: greedy, each group grown from its most correlated free bit, sizes as equal as can be."""
    if len(sample) < 2:
        flat = np.eye(BITS)
    else:
        rows = np.unpackbits(sample.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(float)
        rows -= rows.mean(axis=0)
        scale = np.sqrt((rows**2).sum(axis=0))
        flat = np.abs(rows.T @ rows) / np.maximum(np.outer(scale, scale), 1e-9)
    free = list(range(BITS))
    out = []
    for g in range(m):
        size = (len(free) + m - g - 1) // (m - g)
        mine = [free.pop(0)]
        while len(mine) < size:
            best = max(free, key=lambda b: flat[b, mine].sum())
            free.remove(best)
            mine.append(best)
        out.append(tuple(sorted(mine)))
    return out


def expected_pairs(sample: np.ndarray, bits: tuple[int, ...], threshold: int) -> float:
    """Share of sample pairs that agree within the threshold on these bits."""
    if threshold < 0 or len(sample) < 2:
        return 0.0
    mask = np.uint64(sum(1 << b for b in bits))
    some = sample[:512] & mask
    rest = sample & mask
    near = sum(int((np.bitwise_count(some[i] ^ rest) <= threshold).sum()) for i in range(len(some))) - len(some)
    uniform = sum(comb(len(bits), t) for t in range(threshold + 1)) / 2 ** len(bits)
    return max(near / (len(some) * max(1, len(rest) - 1)), uniform)


def plan_parts(sample: np.ndarray, n: int, tau: int) -> list[Part]:
    """Choose the number of groups and their thresholds so that probes and estimated candidates together cost least."""
    best: tuple[float, list[Part]] | None = None
    for m in range(min(2, tau + 1), tau + 2):
        groups = group_bits(sample, m)
        budget = tau - m + 1

        def cost(bits: tuple[int, ...], t: int) -> float:
            if t < 0:
                return 0.0
            probes = sum(comb(len(bits), x) for x in range(t + 1))
            return n * (1 + probes) * 40 + expected_pairs(sample, bits, t) * n * n / 2  # a row to shuffle costs as much as 40 comparisons

        # table[s]: least cost of the groups so far whose thresholds sum to s, thresholds from -1 (group unused)
        table_: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
        for bits in groups:
            nxt: dict[int, tuple[float, list[int]]] = {}
            priced = {t: cost(bits, t) for t in range(-1, min(3, tau) + 1)}
            for s, (c, ts) in table_.items():
                for t, extra in priced.items():
                    if (s + t not in nxt) or nxt[s + t][0] > c + extra:
                        nxt[s + t] = (c + extra, [*ts, t])
            table_ = nxt
        if budget in table_ and (best is None or table_[budget][0] < best[0]):
            best = (table_[budget][0], [Part(b, t) for b, t in zip(groups, table_[budget][1]) if t >= 0])
    assert best is not None
    return best[1]


def fingerprint_rows(docs: DataFrame, width: int = 4) -> DataFrame:
    """docs(doc_id, text) -> (doc_id, text_hash, fp long): map only, the text never leaves its task."""

    def run(batches):
        for b in batches:
            fps = np.fromiter((simhash(t or "", width) for t in b.column("text").to_pylist()), np.uint64, b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("text_hash"), pa.array(fps.view(np.int64))], names=["doc_id", "text_hash", "fp"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_hash"), "text").mapInArrow(run, "doc_id long, text_hash long, fp long")


def links(fps: DataFrame, tau: int, parts: list[Part], block: int = BLOCK) -> DataFrame:
    """fps(fp long, distinct) -> edges (a, b) that connect all fingerprints within ``tau`` bits of each other."""
    sides = F.array(
        *[
            F.struct(F.lit(i).alias("part"), F.col("fp").bitwiseAND(F.lit(np.uint64(p.mask).astype(np.int64).item())).alias("sig"), F.lit(False).alias("probe"))
            for i, p in enumerate(parts)
        ]
    )
    rows = fps.select("fp", F.explode(sides).alias("s")).select("fp", "s.*")
    flips = [(i, np.uint64(x).astype(np.int64).item()) for i, p in enumerate(parts) for x in p.flips]
    if flips:
        at = F.array(*[F.struct(F.lit(i).alias("part"), F.lit(x).alias("flip"), F.lit(np.uint64(parts[i].mask).astype(np.int64).item()).alias("mask")) for i, x in flips])
        probes = fps.select("fp", F.explode(at).alias("s")).select("fp", "s.part", F.col("fp").bitwiseAND(F.col("s.mask")).bitwiseXOR(F.col("s.flip")).alias("sig"), F.lit(True).alias("probe"))
        rows = rows.unionByName(probes)
    # Buckets over the block size are dealt as pairs of blocks. There are at most rows / block of them.
    full = F.broadcast(rows.groupBy("part", "sig").agg(F.count("*").alias("n")).where(F.col("n") > block).select("part", "sig", F.ceil(F.col("n") / block).cast("int").alias("blocks")))
    dealt = rows.join(full, ["part", "sig"], "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    mine = F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int")
    dealt = dealt.withColumn("mine", mine).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    keyed = dealt.select("part", "sig", F.least("mine", "other").alias("x"), F.greatest("mine", "other").alias("y"), "fp", "probe")
    keys = ["part", "sig", "x", "y"]

    def bucket(points: np.ndarray, probe: np.ndarray) -> list[tuple[int, int]]:
        # probes and stored ones alike: each pair within tau is a true link, whichever group found it
        return [] if probe.all() else local_links(np.unique(points), tau)

    def run(batches):
        held: list[np.ndarray] = []
        last = None

        def flush(rows_):
            points = np.concatenate([r[0] for r in rows_])
            if len(points) < 2:
                return []
            return bucket(points, np.concatenate([r[1] for r in rows_]))

        def emit(edges):
            e = np.array(edges, np.uint64).reshape(-1, 2).view(np.int64)
            return pa.RecordBatch.from_arrays([pa.array(e[:, 0]), pa.array(e[:, 1])], names=["a", "b"])

        edges: list[tuple[int, int]] = []
        for b in batches:
            if not b.num_rows:
                continue
            cols = [b.column(k).to_numpy(zero_copy_only=False) for k in keys]
            fp = b.column("fp").to_numpy(zero_copy_only=False).view(np.uint64)
            probe = b.column("probe").to_numpy(zero_copy_only=False)
            change = np.flatnonzero(np.logical_or.reduce([c[1:] != c[:-1] for c in cols])) + 1
            bounds = [0, *change.tolist(), b.num_rows]
            for s, e in zip(bounds, bounds[1:]):
                key = tuple(c[s] for c in cols)
                if key != last and held:
                    edges += flush(held)
                    held = []
                last = key
                held.append((fp[s:e], probe[s:e]))
            if len(edges) >= 10_000:
                yield emit(edges)
                edges = []
        if held:
            edges += flush(held)
        if edges:
            yield emit(edges)

    return keyed.repartition(*[F.col(k) for k in keys]).sortWithinPartitions(*keys).mapInArrow(run, "a long, b long")


def classes(prints: DataFrame, tau: int) -> DataFrame:
    """Written rows (doc_id, text_hash, fp) -> (fp, keeper): for each fingerprint the first row of its class, by (doc_id, hash), nulls last."""
    place = F.struct(F.col("doc_id").isNull().alias("unknown"), "doc_id", "text_hash")
    distinct = materialize(prints.groupBy("fp").agg(F.min(place).alias("first")), "fps")
    n = distinct.count()
    labels = contract(links(distinct.select("fp"), tau, plan_parts(fp_sample(distinct, n), max(2, n), tau)))
    named = distinct.join(labels.select(F.col("node").alias("fp"), "label"), "fp")
    best = named.groupBy("label").agg(F.min("first").alias("keeper"))
    linked = named.join(best, "label").select("fp", "keeper")
    # written, so that the join with the documents has plain exchanges on both sides, which Spark splits where a fingerprint is common
    return materialize(distinct.join(linked, "fp", "left").select("fp", F.coalesce("keeper", "first").alias("keeper")), "classes")


def near_duplicates(docs: DataFrame, tau: int = 4, width: int = 4) -> DataFrame:
    """docs(doc_id, text) -> (doc_id, fp long, component_id): the class of each document by its smallest doc_id reachable; null ids count only where no document of the class has one."""
    prints = materialize(fingerprint_rows(docs, width), "simhash")
    return prints.join(classes(prints, tau), "fp").select("doc_id", "fp", F.col("keeper.doc_id").alias("component_id"))


# -- near copies by word-shingle similarity -----------------------------------------------------------------------------
SHINGLE, SIMILARITY = 5, 0.8
#: Shingles found this often in the sampled texts count as common and come last in the order, the most frequent at the end.
#: The order changes cost, never results.
COMMON_SAMPLE, COMMON, MOST_COMMON = 5_000, 2, 1 << 16


def distinct_of(hashes: np.ndarray) -> np.ndarray:
    """Distinct shingle hashes, sorted; a text without words has one that stands for that, so that such texts are alike."""
    found = np.unique(hashes)
    return found if len(found) else np.zeros(1, np.uint64)


def shingle_set(text: str | None) -> np.ndarray:
    return distinct_of(shingle_hashes(text or "", SHINGLE))


def common_shingles(docs: DataFrame) -> np.ndarray:
    """Common shingles of a sample of the texts, from rare to frequent."""

    def run(batches):
        for b in slices_of(batches):
            sets = [shingle_set(t) for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(sets).view(np.int64))], names=["shingle"])

    some = docs.select("text").sample(False, min(1.0, COMMON_SAMPLE / max(1, docs.count())), 7)
    counts = some.mapInArrow(run, "shingle long").groupBy("shingle").agg(F.count("*").alias("n")).where(F.col("n") >= COMMON)
    most = counts.orderBy(F.desc("n"), "shingle").limit(MOST_COMMON).select("shingle").toArrow()
    return most.column("shingle").to_numpy().view(np.uint64)[::-1]


def prefix(found: np.ndarray, common: np.ndarray, place: np.ndarray) -> np.ndarray:
    """The first shingles of a set in the order of all sets: two sets of enough similarity have one in common.

    ``common`` is sorted and ``place`` holds its ranks. Of n shingles at least SIMILARITY * n are shared, so the first shared one
    has at most the rest before it.
    """
    at = np.minimum(np.searchsorted(common, found), max(0, len(common) - 1))
    rank = np.where(common[at] == found, place[at], -1) if len(common) else np.full(len(found), -1)
    least = ceil(SIMILARITY * len(found) - 1e-6)
    return found[np.lexsort((found, rank))[: len(found) - least + 1]]


def copy_nodes(docs: DataFrame) -> DataFrame:
    """A row for each distinct text (by 64-bit hash): fingerprint, number of shingles, prefix, and its first row by (doc_id, hash)."""
    ordered = common_shingles(docs)
    place = np.argsort(ordered, kind="stable")
    common = ordered[place]

    def run(batches):
        for b in slices_of(batches):
            hashes = [shingle_hashes(t or "", SHINGLE) for t in b.column("text").to_pylist()]
            sets = [distinct_of(h) for h in hashes]
            heads = [prefix(s, common, place).view(np.int64) for s in sets]
            fps = np.array([majority(h) for h in hashes], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("text_hash"), pa.array(fps), pa.array([len(s) for s in sets], pa.int32()), pa.array(heads, pa.list_(pa.int64()))], names=["doc_id", "text_hash", "fp", "size", "prefix"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_hash"), "text").mapInArrow(run, "doc_id long, text_hash long, fp long, size int, prefix array<long>")
    first = F.struct(F.col("doc_id").isNotNull().alias("known"), "doc_id", "text_hash")
    return rows.groupBy("text_hash").agg(F.min(first).alias("first"), F.any_value("fp").alias("fp"), F.any_value("size").alias("size"), F.any_value("prefix").alias("prefix"))


def keyed_rows(docs: DataFrame) -> DataFrame:
    """Rows in a box with the keys that name them: the id as text (empty: none) and the hash of the text."""
    return boxed(docs).withColumn("_id", F.coalesce(F.col("_row.doc_id").cast("long").cast("string"), F.lit(""))).withColumn("_h", F.xxhash64("_row.text"))


def row_keys(places: DataFrame) -> DataFrame:
    return places.select(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias("_id"), F.col("text_hash").alias("_h"))


def shingle_sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """Shingle hashes (sorted) of the whole texts of the wanted rows (_id, _h): (text_hash, shingles)."""

    def run(batches):
        for b in slices_of(batches):
            sets = [shingle_set(t).view(np.int64) for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("_h"), pa.array(sets, pa.list_(pa.int64()))], names=["text_hash", "shingles"])

    rows = keyed_rows(docs).join(wanted, ["_id", "_h"], "left_semi").select("_h", F.col("_row.text").alias("text"))
    return rows.mapInArrow(run, "text_hash long, shingles array<long>").groupBy("text_hash").agg(F.any_value("shingles").alias("shingles"))


def similar(a, b):
    """Jaccard similarity of two sets is high enough."""
    common = F.size(F.array_intersect(a, b))
    return common >= SIMILARITY * (F.size(a) + F.size(b) - common)


def may_be_similar(size_a, at_a, size_b, at_b):
    """Sets of these sizes whose first shared shingle is at these places can still share enough."""
    rest = F.least(size_a - at_a, size_b - at_b)
    return rest * (1 + SIMILARITY) >= SIMILARITY * (size_a + size_b) - 1e-6


def enough(shared, size_a, size_b):
    """Sets whose prefixes share so many shingles can be similar.

    Up to the end of the prefix that ends first, all shared shingles are in both prefixes; after it, at most the rest of that set.
    """
    rest = F.greatest(*[F.ceil(SIMILARITY * n - 1e-6) - 1 for n in (size_a, size_b)])
    return (shared + rest) * (1 + SIMILARITY) >= SIMILARITY * (size_a + size_b) - 1e-6


def with_enough(pairs: DataFrame, held: DataFrame) -> DataFrame:
    """Pairs (a, b) whose prefixes share enough; held(text_hash, size, some): repeated prefix shingles."""
    left, right = (held.select(F.col("text_hash").alias(k), F.col("size").alias(f"size_{k}"), F.col("some").alias(f"some_{k}")) for k in "ab")
    both = pairs.join(left, "a").join(right, "b")
    return both.where(enough(F.size(F.array_intersect("some_a", "some_b")), F.col("size_a"), F.col("size_b"))).select("a", "b")


def checked(docs: DataFrame, nodes: DataFrame, pairs: DataFrame) -> DataFrame:
    """Written pairs (a, b) of texts -> those that are similar enough on their whole texts."""
    ends = pairs.select(F.col("a").alias("text_hash")).union(pairs.select("b")).distinct()
    wanted = nodes.join(ends, "text_hash", "left_semi").select("first.doc_id", "first.text_hash")
    sets = materialize(shingle_sets(docs, row_keys(wanted)), "shingles")
    left, right = (sets.select(F.col("text_hash").alias(k), F.col("shingles").alias(f"s{k}")) for k in "ab")
    return materialize(pairs.join(left, "a").join(right, "b").where(similar(F.col("sa"), F.col("sb"))).select("a", "b"), "checked")


def fingerprint_pairs(nodes: DataFrame, tau: int = 4) -> DataFrame:
    """Written nodes -> pairs (a, b) of texts that join all whose fingerprints are joined by links of at most ``tau`` bits: each text with the
    least one of its fingerprint, and those of linked fingerprints."""
    distinct = materialize(nodes.groupBy("fp").agg(F.min("text_hash").alias("head"), F.count("*").alias("n")), "fps")
    n = distinct.count()
    linked = materialize(links(distinct.select("fp"), tau, plan_parts(fp_sample(distinct, n), max(2, n), tau)), "linked")
    left, right = (distinct.select(F.col("fp").alias(f"fp_{k}"), F.col("head").alias(k)) for k in "ab")
    across = linked.select(F.col("a").alias("fp_a"), F.col("b").alias("fp_b")).join(left, "fp_a").join(right, "fp_b").select("a", "b")
    within = nodes.select("fp", F.col("text_hash").alias("b")).join(distinct.where("n > 1").select("fp", F.col("head").alias("a")), "fp").where("a <> b").select("a", "b")
    return within.unionByName(across)


def copy_edges(docs: DataFrame, nodes: DataFrame) -> DataFrame:
    """Written nodes -> edges (a, b) between similar texts that join all that similar pairs join.

    First come the links between fingerprints.  What these miss shares a shingle of its prefixes: each text is compared with the least
    text of each shingle, which settles large groups in one pair a member, then all pairs of a shingle whose texts are not yet in one
    class are compared; pairs within a class could join nothing more.
    """
    near = materialize(fingerprint_pairs(nodes), "near")
    rows = nodes.select("text_hash", "size", F.posexplode("prefix").alias("at", "shingle"))
    repeated = rows.groupBy("shingle").agg(F.min("text_hash").alias("head"), F.count("*").alias("n")).where("n > 1").drop("n")
    shared = materialize(rows.join(repeated, "shingle"), "shared")
    heads = shared.where("text_hash = head").select("shingle", F.col("size").alias("head_size"), F.col("at").alias("head_at"))
    ok = may_be_similar(F.col("size"), F.col("at"), F.col("head_size"), F.col("head_at"))
    stars = materialize(shared.where("text_hash <> head").join(heads, "shingle").where(ok).select(F.col("head").alias("a"), F.col("text_hash").alias("b")).distinct(), "stars")
    held = materialize(shared.groupBy("text_hash").agg(F.any_value("size").alias("size"), F.transform(F.array_sort(F.collect_list(F.struct("at", "shingle"))), lambda x: x["shingle"]).alias("some")), "held")
    likely = with_enough(stars, held).unionByName(near).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    first = checked(docs, nodes, materialize(likely, "likely"))
    labels = contract(first)
    own = shared.join(labels.select(F.col("node").alias("text_hash"), "label"), "text_hash", "left").select("shingle", "text_hash", "size", "at", F.coalesce("label", "text_hash").alias("class"))
    own = materialize(own, "own")
    mixed = own.groupBy("shingle").agg(F.min("class").alias("low"), F.max("class").alias("high")).where("low <> high").select("shingle")
    own = own.join(mixed, "shingle", "left_semi")
    own = own.join(held.select("text_hash", "some"), "text_hash")
    x, y = (own.select("shingle", *[F.col(c).alias(f"{c}_{k}") for c in ("text_hash", "size", "at", "class", "some")]) for k in "ab")
    # a pair is made once, at the first shingle that both prefixes hold, and only if they share enough
    shared_ = F.array_intersect("some_a", "some_b")  # in the order of all prefixes
    ok = may_be_similar(F.col("size_a"), F.col("at_a"), F.col("size_b"), F.col("at_b")) & (F.get(shared_, F.lit(0)) == x.shingle) & enough(F.size(shared_), F.col("size_a"), F.col("size_b"))
    across = x.join(y, (x.shingle == y.shingle) & F.expr("text_hash_a < text_hash_b AND class_a <> class_b") & ok)
    across = across.select(F.col("text_hash_a").alias("a"), F.col("text_hash_b").alias("b")).join(stars, ["a", "b"], "left_anti")
    return first.unionByName(checked(docs, nodes, materialize(across, "across")))


def fp_sample(distinct: DataFrame, n: int) -> np.ndarray:
    share = min(1.0, 2.0 * PLAN_SAMPLE / max(1, n))
    return np.array([r.fp for r in distinct.select("fp").sample(False, share, 7).limit(PLAN_SAMPLE).collect()], np.int64).view(np.uint64)


def keep_one(docs: DataFrame) -> DataFrame:
    """Of each class of near copies (five-word shingles at a similarity of 0.8 or more, and what these join; candidates from fingerprints,
    then from first shingles) the first row by (doc_id, hash of the text) stays, nulls first; columns as they were."""
    nodes = materialize(copy_nodes(docs), "nodes")
    labels = contract(copy_edges(docs, nodes))
    named = materialize(nodes.select("text_hash", "first").join(labels.select(F.col("node").alias("text_hash"), "label"), "text_hash"), "named")
    best = named.groupBy("label").agg(F.min("first").alias("best")).select("best.text_hash")
    lost = named.select("text_hash").join(best, "text_hash", "left_anti")
    keepers = materialize(row_keys(nodes.join(lost, "text_hash", "left_anti").select("first.doc_id", "first.text_hash")), "keepers")
    left = keyed_rows(docs).join(keepers, ["_id", "_h"], "left_semi")
    once = Window.partitionBy("_id", "_h").orderBy("_h")  # rows equal in id and text are alike
    return left.withColumn("_rank", F.row_number().over(once)).where("_rank = 1").select("_row.*")


def op1_simhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    """Every document's fingerprint and class; null and blank texts have fingerprint zero, repeated rows each give a row."""
    out = near_duplicates(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")

