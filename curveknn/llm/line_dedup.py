"""Line dedup by winnowing: passages that occurred before are deleted, their first occurrence stays.

A line's content is its words joined by single spaces; blank lines have none and are passed over.  What goes is every maximal run of
lines of ``MIN_WORDS`` words or more whose content occurred earlier in (doc_id, line) order, be it in the same text.

Winnowing selects the least line hash of each window of ``MIN_WORDS`` words as a fingerprint, so two occurrences of a window always
share one, and positions are joined on the fingerprints.  Those whose fingerprint occurs once in the corpus cannot repeat and go.  A match is then
extended both ways without pairing the copies of a passage with each other: around each line stand the window that starts there and the one that
ends there, each with the fewest lines that hold ``MIN_WORDS`` words, and windows are joined on 128 bits of their whole
content with the first occurrence of that content.  Within a repeated run of enough words each line lies in a window that starts or in one that ends
inside the run, so the repeated windows that touch or overlap make up the run from its first line to its last, whichever
earlier text it shares most with.  Blank lines between two lines that go, go with them.

Defined results: null and empty texts stay as they are; null ids come first in the order; rows equal in id and text count as one
occurrence and are treated alike; the rows stay, if need be with an empty text; an empty table stays empty.
"""

from __future__ import annotations

from itertools import accumulate

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import boxed, materialize, slices_of, table

MIN_WORDS = 50
WINDOWS = "doc_id long, text_hash long, key long, spans array<struct<first:int,last:int,after:int,content:binary>>"


def windows(text: str, min_words: int = MIN_WORDS) -> dict[int, list[tuple[int, int, int, bytes]]]:
    """Selected fingerprint -> its windows (first line, last line, next line that is not blank, 128-bit hash of the content), those that start and those that end at each line."""
    at, hashes, contents, counts = [], [], [], []
    digest = xxhash.xxh3_128_digest
    for i, line in enumerate(text.encode("utf-8", "surrogatepass").split(b"\n")):
        words = line.split()
        if words:
            at.append(i)
            contents.append(digest(b" ".join(words)))
            hashes.append(int.from_bytes(contents[-1][:8]))
            counts.append(len(words))
    total = [0, *accumulate(counts)]
    packed = b"".join(contents)
    after = [*at[1:], len(text) + 1]
    out: dict[int, list[tuple[int, int, int, bytes]]] = {}
    end = last_end = 0
    low = -1
    taken = set()
    for i in range(len(at)):
        while end < len(at) and total[end] - total[i] < min_words:
            end += 1
        if total[end] - total[i] < min_words:
            break
        if low < i:
            low = min(range(i, end), key=hashes.__getitem__)
        else:
            low = min((low, *range(last_end, end)), key=hashes.__getitem__)
        last_end = end
        taken.add((i, end))
        out.setdefault(hashes[low], []).append((at[i], at[end - 1], after[end - 1], digest(packed[16 * i : 16 * end])))
    start = 0
    for end in range(1, len(at) + 1):
        while total[end] - total[start + 1] >= min_words:
            start += 1
        if total[end] - total[start] >= min_words and (start, end) not in taken:
            out.setdefault(min(hashes[start:end]), []).append((at[start], at[end - 1], after[end - 1], digest(packed[16 * start : 16 * end])))
    return out


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def window_rows(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    schema = pa.schema([("doc_id", pa.int64()), ("text_hash", pa.int64()), ("key", pa.int64()), ("spans", pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32()), ("after", pa.int32()), ("content", pa.binary())])))])

    def run(batches):
        for b in slices_of(batches):
            cols: list[list] = [[], [], [], []]
            for doc, th, text in zip(b.column("doc_id").to_pylist(), b.column("text_hash").to_pylist(), b.column("text").to_pylist()):
                for key, spans in windows(text or "", min_words).items():
                    cols[0].append(doc)
                    cols[1].append(th)
                    cols[2].append(signed(key))
                    cols[3].append([{"first": f, "last": e, "after": x, "content": h} for f, e, x, h in spans])
            yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(cols, schema)], schema=schema)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_hash"), "text").mapInArrow(run, WINDOWS)


def repeated_runs(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """docs(doc_id, text) -> (doc_id, text_hash, runs array<struct<first, last>>): the maximal runs of lines to delete."""
    rows = materialize(window_rows(docs, min_words), "windows")
    shared = materialize(rows.groupBy("key").agg(F.sum(F.size("spans")).alias("n")).where("n > 1").select("key"), "shared")
    spans = rows.join(shared, "key", "left_semi").select("doc_id", "text_hash", F.explode("spans").alias("s")).select("doc_id", "text_hash", "s.*")
    spans = materialize(spans, "spans")
    place = F.struct(F.col("doc_id").isNotNull().alias("known"), F.col("doc_id").alias("doc"), F.col("text_hash").alias("th"), F.col("first").alias("line"))
    earliest = materialize(spans.groupBy("content").agg(F.min(place).alias("e"), F.max(place).alias("l")).where("e <> l").select("content", "e"), "earliest")
    later = spans.withColumn("place", place).join(earliest, "content").where("place > e").select("doc_id", "text_hash", "first", "last", "after").distinct()
    own = Window.partitionBy("doc_id", "text_hash").orderBy("first", "last")
    reach = F.max("after").over(own.rowsBetween(Window.unboundedPreceding, -1))
    opened = later.withColumn("opens", F.when(F.col("first") <= reach, 0).otherwise(1))
    numbered = opened.withColumn("run", F.sum("opens").over(own.rowsBetween(Window.unboundedPreceding, 0)))
    runs = numbered.groupBy("doc_id", "text_hash", "run").agg(F.min("first").alias("first"), F.max("last").alias("last"))
    return materialize(runs.groupBy("doc_id", "text_hash").agg(F.sort_array(F.collect_list(F.struct("first", "last"))).alias("runs")), "runs")


def with_runs(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """Rows as (_row struct of all columns, _runs)."""
    runs = repeated_runs(docs.select("doc_id", "text"), min_words)
    named = runs.select(F.col("doc_id").alias("_doc"), F.col("text_hash").alias("_th"), F.col("runs").alias("_runs"))
    own = boxed(docs)
    # merged at every size: what is deleted grows with the corpus
    return own.join(named.hint("merge"), F.col("_row.doc_id").cast("long").eqNullSafe(F.col("_doc")) & (F.xxhash64("_row.text") == F.col("_th")), "left").select("_row", "_runs")


def cut(text, runs):
    lines = F.split(text, "\n", -1)
    kept = F.filter(lines, lambda line, i: ~F.exists(runs, lambda r: (i >= r["first"]) & (i <= r["last"])))
    return F.when(runs.isNull(), text).otherwise(F.array_join(kept, "\n"))


def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """The same rows and columns, texts without the runs that occurred before."""
    marked = with_runs(docs, min_words)
    return marked.select(F.col("_row").withField("text", cut(F.col("_row.text"), F.col("_runs"))).alias("_row")).select("_row.*")


def op2_line_dedup(spark, sf_dir: str) -> DataFrame:
    """Every document's lines, deleted lines and what is left; null and empty texts have one line and stay empty."""
    marked = with_runs(table(spark, sf_dir, "documents").select("doc_id", "text"))
    text = F.coalesce("_row.text", F.lit(""))
    deleted = F.coalesce(F.aggregate("_runs", F.lit(0), lambda n, r: n + r["last"] - r["first"] + 1), F.lit(0))
    out = marked.select(F.col("_row.doc_id").alias("doc_id"), F.size(F.split(text, "\n", -1)).cast("long").alias("n_lines"), deleted.cast("long").alias("n_deleted"), cut(text, F.col("_runs")).alias("clean"))
    return out.select("doc_id", "n_lines", "n_deleted", F.length("clean").cast("long").alias("n_chars"), F.sha2("clean", 256).alias("clean_sha256"))


#: By another way than the operator's: lines are joined pair by pair, neighbours on a diagonal make up the maximal matches.
OP2_SQL = """
WITH l AS (SELECT doc_id, unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS line, unnest(string_split(coalesce(text, ''), chr(10))) AS raw FROM documents),
n AS (SELECT doc_id, line, raw, regexp_extract_all(raw, '[^\\x20\\x09-\\x0D]+') AS w FROM l),
s AS (SELECT doc_id, line, array_to_string(w, ' ') AS content, len(w) AS k, row_number() OVER (PARTITION BY doc_id ORDER BY line) AS i FROM n WHERE len(w) > 0),
met AS (SELECT a.doc_id AS early, b.doc_id AS late, a.i - b.i AS diagonal, b.i, b.line, b.k FROM s a JOIN s b ON a.content = b.content AND (a.doc_id < b.doc_id OR (a.doc_id = b.doc_id AND a.i < b.i))),
apart AS (SELECT *, i - row_number() OVER (PARTITION BY early, late, diagonal ORDER BY i) AS island FROM met),
long AS (SELECT early, late, diagonal, island FROM apart GROUP BY ALL HAVING sum(k) >= 50),
gone AS (SELECT DISTINCT late AS doc_id, line, 1 AS g FROM apart JOIN long USING (early, late, diagonal, island)),
seen AS (SELECT l.doc_id, l.line, l.raw, CASE WHEN s.i IS NOT NULL THEN coalesce(gone.g, 0) END AS g FROM l LEFT JOIN s USING (doc_id, line) LEFT JOIN gone USING (doc_id, line)),
cut AS (SELECT *, coalesce(last_value(g IGNORE NULLS) OVER (PARTITION BY doc_id ORDER BY line ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 0) = 1
               AND coalesce(first_value(g IGNORE NULLS) OVER (PARTITION BY doc_id ORDER BY line ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING), 0) = 1 AS goes FROM seen),
kept AS (SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE goes) AS n_deleted, coalesce(string_agg(raw, chr(10) ORDER BY line) FILTER (WHERE NOT goes), '') AS clean FROM cut GROUP BY doc_id)
SELECT doc_id, n_lines, n_deleted, CAST(length(clean) AS BIGINT) AS n_chars, sha256(clean) AS clean_sha256 FROM kept
"""
