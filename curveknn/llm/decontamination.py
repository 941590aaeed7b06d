"""Benchmark decontamination: a broadcast set of normalised test n-grams, a scan of every document's token windows, verified hits.

Words are runs of digits, letters a-z (after lower-casing A-Z) and all non-ASCII characters.  A benchmark item gives each window
of ``width`` consecutive words, or one window of all its words if it has fewer.  A document word inside any occurrence of a window
is hit.  Defined results: null or wordless texts have no words, no windows and are never contaminated; repeated items keep
their own ids, which may be of any type; an empty benchmark hits nothing.  Extra columns pass through untouched.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import boxed, materialize, table

WIDTH = 13
#: Most bytes that a window set takes; a larger benchmark is scanned in slices of this size, one after the other.
MAX_BROADCAST = 64 << 20
_KEEP = bytes(b if b >= 0x80 or 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A else (b + 32 if 0x41 <= b <= 0x5A else 0x20) for b in range(256))
_PRIME = np.uint64(0x9E3779B97F4A7C15)


def words(text: str) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(_KEEP).split()


class WindowSet:
    """All windows of the items in a few arrays: the items' word numbers one after the other, and for each window length the sorted
    rolling hashes with the places that they start at.  A hit on the hash is verified on the word numbers."""

    def __init__(self, items: list[tuple[object, str | None]], width: int = WIDTH):
        self.number: dict[bytes, int] = {}
        found = [[self.number.setdefault(x, len(self.number)) for x in words(text or "")] for _, text in items]
        self.items = [item for item, _ in items]
        self.ids = np.fromiter((x for w in found for x in w), np.uint32, sum(map(len, found)))
        sizes = np.array([len(w) for w in found], np.int64)
        self.ends = np.cumsum(sizes)
        self.hashes: dict[int, np.ndarray] = {}
        self.places: dict[int, np.ndarray] = {}
        for n in sorted({min(width, k) for k in sizes.tolist() if k}):
            rolled = self._roll(self.ids.astype(np.uint64), n)
            inside = np.zeros(len(rolled), bool)
            for end, size in zip(self.ends.tolist(), sizes.tolist()):
                if size >= n and n == min(width, size):
                    inside[end - size : end - n + 1] = True
            at = np.flatnonzero(inside)
            order = at[np.argsort(rolled[at], kind="stable")]
            self.hashes[n], self.places[n] = rolled[order], order.astype(np.uint32)
        self.seen: dict[tuple[int, int], tuple] = {}

    @staticmethod
    def cost(text: str | None) -> int:
        """Bytes that a text takes in the set at most: 4 a word number, 12 a window, and each word once as a key of about 150."""
        w = words(text or "")
        return 16 * len(w) + sum(150 + len(x) for x in set(w))

    @property
    def nbytes(self) -> int:
        arrays = [self.ids, self.ends, *self.hashes.values(), *self.places.values()]
        return sum(a.nbytes for a in arrays) + sum(150 + len(x) for x in self.number)

    def __getstate__(self):
        return {**self.__dict__, "seen": {}}

    @staticmethod
    def _roll(ids: np.ndarray, n: int) -> np.ndarray:
        out = np.zeros(max(0, len(ids) - n + 1), np.uint64)
        for k in range(n):
            out *= _PRIME
            out += ids[k : k + len(out)] + np.uint64(1)
        return out

    def owners(self, n: int, hash_: np.uint64, ids: np.ndarray) -> tuple:
        """Items with the window of these word numbers."""
        a, b = (np.searchsorted(self.hashes[n], hash_, side) for side in ("left", "right"))
        at = self.places[n][a:b].astype(np.int64)
        same = at[(self.ids[at[:, None] + np.arange(n)] == ids).all(axis=1)]
        return tuple({self.items[i] for i in np.searchsorted(self.ends, same, "right").tolist()})

    def scan(self, text: str | None) -> tuple[int, list[tuple[int, int]], set]:
        """Words of the text, hit spans [from, to) in words, items found."""
        w = words(text or "")
        if not w or not self.hashes:
            return len(w), [], set()
        get = self.number.get
        ids = np.array([get(x, -1) for x in w], np.int64)
        edge = np.flatnonzero(np.diff(np.concatenate(([False], ids >= 0, [False]))))
        starts, ends = edge[::2], edge[1::2]
        spans, items = [], set()
        for n, known in self.hashes.items():
            long = ends - starts >= n
            for a, b in zip(starts[long].tolist(), ends[long].tolist()):
                rolled = self._roll(ids[a:b].astype(np.uint64), n)
                at = np.searchsorted(known, rolled)
                hit = known[np.minimum(at, len(known) - 1)] == rolled
                for i in np.flatnonzero(hit).tolist():
                    who = self._known(n, rolled[i], ids[a + i : a + i + n])
                    if who:
                        spans.append((a + i, a + i + n))
                        items.update(who)
        return len(w), spans, items

    def _known(self, n: int, hash_: np.uint64, ids: np.ndarray) -> tuple:
        """`owners`, with the last windows remembered: many documents hold the same passage."""
        key = (n, ids.tobytes())
        if key not in self.seen:
            if len(self.seen) >= 4096:
                self.seen.clear()
            self.seen[key] = self.owners(n, hash_, ids)
        return self.seen[key]


def covered(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def benchmark_slices(benchmark: DataFrame, limit: int = MAX_BROADCAST):
    """Benchmark items in lists whose window sets take at most ``limit`` bytes each (a larger item is a list of its own)."""
    rows, size = [], 0
    for r in benchmark.select("item_id", "text").toLocalIterator():
        n = WindowSet.cost(r.text)
        if rows and size + n > limit:
            yield rows
            rows, size = [], 0
        rows.append((r.item_id, r.text))
        size += n
    yield rows


def hit_type(benchmark: DataFrame) -> T.StructType:
    """Item ids keep their type."""
    return T.StructType([T.StructField("n_words", T.LongType()), T.StructField("n_hit", T.LongType()), T.StructField("items", T.ArrayType(benchmark.schema["item_id"].dataType)), T.StructField("spans", T.ArrayType(T.ArrayType(T.LongType())))])


def scanned(docs: DataFrame, rows: list, kind: T.StructType, text: str, width: int, into: str):
    """docs with the hits of one slice, and the slice's broadcast."""
    given = docs.sparkSession.sparkContext.broadcast(WindowSet(rows, width))

    @F.pandas_udf(kind)
    def scan(col: pd.Series) -> pd.DataFrame:
        out = []
        for t in col:
            n, spans, items = given.value.scan(t)
            spans = covered(spans)
            out.append((n, sum(b - a for a, b in spans), sorted(items, key=lambda x: (x is None, x)), [list(s) for s in spans]))
        return pd.DataFrame(out, columns=["n_words", "n_hit", "items", "spans"])

    return docs.withColumn(into, scan.asNondeterministic()(F.col(text))), given


def with_hits(docs: DataFrame, benchmark: DataFrame, text: str = "text", width: int = WIDTH, into: str = "_hits", limit: int = MAX_BROADCAST) -> DataFrame:
    """Add a column with n_words, n_hit, items and the merged hit spans of each row.

    A benchmark whose window set fits the limit is broadcast and nothing is shuffled.  A larger one is scanned slice by slice: each
    pass writes the hits it finds by the hash of the text and lets its broadcast go, so one slice at a time is held; the passes' hits are joined at the end.
    """
    kind = hit_type(benchmark)
    slices = benchmark_slices(benchmark, limit)
    rows, more = next(slices), next(slices, None)
    if more is None:
        return scanned(docs, rows, kind, text, width, into)[0]
    key = F.struct(F.xxhash64(text), F.xxhash64(text, F.lit(1)))
    found = None
    texts = docs.select(F.col(text).alias("text"), key.alias("key"))
    while rows is not None:
        hits, given = scanned(texts, rows, kind, "text", width, "hits")
        part = materialize(hits.where(F.size("hits.items") > 0).select("key", "hits.*").dropDuplicates(["key"]), "hits")
        given.destroy()
        found = part if found is None else found.unionByName(part)
        rows, more = more, next(slices, None)
    per_text = found.groupBy("key").agg(F.flatten(F.collect_list("spans")).alias("spans"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"))

    @F.pandas_udf(kind)
    def merged(col: pd.Series, spans: pd.Series, items: pd.Series) -> pd.DataFrame:
        out = []
        for t, s, i in zip(col, spans, items):
            s = covered([tuple(map(int, x)) for x in s] if s is not None else [])
            out.append((len(words(t or "")), sum(b - a for a, b in s), sorted(i if i is not None else [], key=lambda x: (x is None, x)), [list(x) for x in s]))
        return pd.DataFrame(out, columns=["n_words", "n_hit", "items", "spans"])

    own = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_own"), F.col(text).alias("_text"), key.alias("_key"))
    joined = own.join(per_text.select(F.col("key").alias("_key"), "spans", "items"), "_key", "left")
    return joined.select("_own.*", merged.asNondeterministic()("_text", "spans", "items").alias(into))


def contaminated(n_hit, n_words):
    return (n_hit > 0) & (20 * n_hit >= n_words)


def remove_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Keep the documents in which benchmark passages make up under a twentieth of the words; columns as they were."""
    flagged = with_hits(boxed(docs), benchmark, "_row.text")
    return flagged.where(~contaminated(F.col("_hits.n_hit"), F.col("_hits.n_words"))).select("_row.*")


def remove_spans(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Cut the hit words out of the texts instead of dropping documents."""
    flagged = with_hits(boxed(docs), benchmark, "_row.text")

    @F.pandas_udf("string")
    def cut(text: pd.Series, spans: pd.Series) -> pd.Series:
        return pd.Series([t if s is None or not len(s) else _without(t, s) for t, s in zip(text, spans)], dtype=object)

    return flagged.select(F.col("_row").withField("text", cut("_row.text", "_hits.spans")).alias("_row")).select("_row.*")


def _without(text: str, spans) -> str:
    raw = text.encode("utf-8", "surrogatepass")
    flat = raw.translate(_KEEP)
    at, bounds = 0, []
    for w in flat.split():
        i = flat.index(w, at)
        at = i + len(w)
        bounds.append((i, at))
    keep, last = [], 0
    for a, b in spans:
        keep.append(raw[last : bounds[a][0]])
        last = bounds[b - 1][1]
    keep.append(raw[last:])
    return b"".join(keep).decode("utf-8", "surrogatepass")


def op4_decontamination(spark, sf_dir: str) -> DataFrame:
    """Every document's words, hit words and items; null texts have no words, repeated items keep their ids, an empty benchmark hits nothing."""
    hits = with_hits(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    ids = F.concat_ws(",", F.array_sort(F.transform("_hits.items", lambda x: x.cast("string"))))
    return hits.select(
        "doc_id",
        F.col("_hits.n_words").alias("n_words"),
        F.col("_hits.n_hit").alias("n_hit"),
        F.size("_hits.items").cast("long").alias("n_items"),
        F.sha2(ids, 256).alias("items_sha256"),
        contaminated(F.col("_hits.n_hit"), F.col("_hits.n_words")).alias("contaminated"),
    )


OP4_SQL = """
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM benchmark),
bw AS (SELECT item_id, least(13, len(w)) AS n, unnest(range(1, len(w) - least(13, len(w)) + 2)) AS i, w FROM b WHERE len(w) > 0),
win AS (SELECT DISTINCT item_id, n, array_to_string(w[i:i + n - 1], ' ') AS g FROM bw),
sizes AS (SELECT DISTINCT n FROM win),
dw AS (SELECT doc_id, n, unnest(range(1, len(w) - n + 2)) AS i, w FROM d, sizes WHERE len(w) >= n),
hit AS (SELECT dw.doc_id, dw.i, dw.n, win.item_id FROM (SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS g FROM dw) dw JOIN win ON win.g = dw.g AND win.n = dw.n),
pos AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM hit) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS ids FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS s FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(pos.n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(its.n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(its.ids, '')) AS items_sha256, coalesce(pos.n_hit, 0) > 0 AND 20 * coalesce(pos.n_hit, 0) >= len(d.w) AS contaminated
FROM d LEFT JOIN pos USING (doc_id) LEFT JOIN its USING (doc_id)
"""
