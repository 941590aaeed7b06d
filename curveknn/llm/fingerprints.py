"""Document fingerprints by consistent weighted sampling, in DataFrame functions alone.

Terms are pairs of neighbouring lower-cased words (the last word pairs with the end), weighted by their counts.  A fingerprint holds
``SAMPLES`` independent samples of the whole document: for each sample every weighted term gets r, c ~ Gamma(2, 1) and b ~ U(0, 1), fixed by
the term and the sample's number, t = floor(ln w / r + b) and the score ln c - r (t - b + 1); the term with the least score wins and
the pair (term, t) is the sample.  Two documents agree in a sample with the probability of their generalised Jaccard similarity, so the share
of equal samples estimates it with a standard error of at most 0.5 / sqrt(SAMPLES).

The three variables are built so that weight one, the common case, needs no more than one of them.  With a1, a2, e2 exponential, put
c = a1 + a2 and v = a1 / c, which is uniform and independent of c; then r = -ln v + e2 and b = 1 + ln v / r have the laws asked for,
and at w = 1 (t = 0) the score is just ln a1.  Since a1 = -ln u of a uniform u, least score is greatest u.
Scores are kept as u = exp(-exp(score)) in 32 bits, above 31 bits that name (term, t), which settle ties.

A term of weight one is drawn for all samples at once as far as that is possible: bit k of the j-th hash of the term is the j-th bit of u for
sample k, so the AND of the first m hashes shows the samples whose u starts with m ones.  In a document of n terms only those with m ones are looked
at, m so that 20 to 40 terms a sample are to be expected; the winner is among them.  The chance that none is, is about 1e-7 a
document; the sample then takes the best draw of the other samples.  Heavier terms are drawn for every sample.

A fingerprint is 8 hex digits a sample (the name), zeros where the document has no terms.  Likeness is the share of equal samples.

Defined results: null, empty and blank texts have the all-zero fingerprint, and two such are alike (1.0); equal texts have equal
fingerprints; repeated rows each give a row, in the order of their texts' hashes; null ids come first; an empty table gives none.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import table, text_or_empty

SAMPLES = 64  # one for each bit of a hash
#: Hashes of a term that are read as bits of all samples.
LEVELS = 12
_NAMES = (1 << 31) - 1
_BLANKS = "\t\n\r\f\x0b"


def with_terms(df: DataFrame, text: str) -> DataFrame:
    """Add _terms, the sorted hashes of all terms, and _ends, the place of each distinct term's last copy in it.

    Each step is a column of its own that the next one uses twice, which keeps Spark from inlining it into lambdas and lets it sort
    primitive arrays."""
    plain = reduce(lambda c, blank: F.replace(c, F.lit(blank), F.lit(" ")), _BLANKS, F.lower(F.col(text)))
    out = df.withColumn("_words", F.array_remove(F.split(plain, " "), ""))
    out = out.withColumn("_terms", F.sort_array(F.zip_with("_words", F.slice(F.col("_words"), F.lit(2), F.size("_words")), lambda a, b: F.xxhash64(a, b)))).drop("_words")
    return out.withColumn("_ends", F.array_remove(F.transform("_terms", lambda x, i: F.when(x == F.get("_terms", i + 1), -1).otherwise(i)), -1))


def seed(level: int) -> int:
    """The constant that makes a level's hash its own: multiples of an odd number, as signed longs."""
    x = ((level + 1) * 0x9E3779B97F4A7C15) % (1 << 64)
    return x - (1 << 64) if x >> 63 else x


def exponential(half: Column) -> Column:
    """Of a uniform number of 32 bits."""
    return -F.log((half + 0.5) / float(1 << 32))


def upper(h: Column) -> Column:
    return F.shiftrightunsigned(h, 32)


def lower_half(h: Column) -> Column:
    return h.bitwiseAND(F.lit((1 << 32) - 1))


def named(h: Column) -> Column:
    return F.shiftrightunsigned(h, 34).bitwiseOR(F.lit(1))


def bit(mask: Column, k: Column) -> Column:
    return F.call_function("shiftright", mask, k).bitwiseAND(F.lit(1))


def stepwise(rows: DataFrame, steps: dict[str, Column]) -> DataFrame:
    """Columns one after the other: later ones use earlier ones more than once, so each is worked out once."""
    for name, value in steps.items():
        rows = rows.withColumn(name, value)
    return rows


def candidate_draws(rows: DataFrame, keys: list[str]) -> DataFrame:
    """rows(keys, _term, _n, _m) -> (keys, _k, _draw) of the samples for which a term may win; _n 0 stands for no terms."""
    masks: dict[str, Column] = {}
    for j in range(LEVELS):
        own = F.xxhash64(F.col("_term").bitwiseXOR(F.lit(seed(j))))
        masks[f"_b{j + 1}"] = own if j == 0 else F.col(f"_b{j}").bitwiseAND(own)
    chosen = F.when(F.col("_n") == 0, F.lit(1).cast("long")).when((F.col("_n") > 1) | (F.col("_m") == 0), F.lit(-1).cast("long"))
    for j in range(1, LEVELS):
        chosen = chosen.when(F.col("_m") == j, F.col(f"_b{j}"))
    looked = stepwise(rows, masks).withColumn("_mask", chosen.otherwise(F.col(f"_b{LEVELS}"))).withColumn("_k", F.explode(F.lit(list(range(SAMPLES)))))
    met = looked.where(bit(F.col("_mask"), F.col("_k")) == 1)
    ones = F.lit(0).cast("long")
    for j in range(1, LEVELS + 1):
        ones = ones + bit(F.col(f"_b{j}"), F.col("_k"))
    # u in 32 bits: the leading ones, a zero if they end before the last level, then bits of the term's own hash for the sample
    u = stepwise(met.select(*keys, "_term", "_n", "_k", ones.cast("int").alias("_ones")), {
        "_h": F.xxhash64("_term", "_k"),
        "_u": F.lit(1 << 32) - F.call_function("shiftleft", F.lit(1).cast("long"), 32 - F.col("_ones")) + F.call_function("shiftrightunsigned", F.col("_h"), F.least(33 + F.col("_ones"), F.lit(32 + LEVELS))),
    })
    # null, hence not worked out, at weight one
    drawn = stepwise(u, {
        "_x": F.when(F.col("_n") > 1, F.xxhash64("_h", F.lit(1))),
        "_a1": F.when(F.col("_n") > 1, exponential(F.col("_u"))),
        "_c": F.col("_a1") + exponential(upper(F.col("_x"))),
        "_v": -F.log(F.col("_a1") / F.col("_c")),
        "_r": F.col("_v") + exponential(lower_half(F.col("_x"))),
        "_b": 1.0 - F.col("_v") / F.col("_r"),
        "_t": F.floor(F.log(F.col("_n").cast("double")) / F.col("_r") + F.col("_b")),
        "_w": F.exp(-F.exp(F.log("_c") - F.col("_r") * (F.col("_t") - F.col("_b") + 1.0))),
    })
    rank = F.when(F.col("_n") > 1, F.least(F.floor(F.col("_w") * float(1 << 32)), F.lit((1 << 32) - 1))).otherwise(F.col("_u"))
    name = F.when((F.col("_n") > 1) & (F.col("_t") != 0), named(F.xxhash64("_term", "_t"))).otherwise(named(F.col("_term")))
    draw = F.when(F.col("_n") > 0, F.shiftleft(rank, 31).bitwiseOR(name)).otherwise(F.lit(0).cast("long"))
    return drawn.select(*keys, "_k", draw.alias("_draw"))


def with_samples(df: DataFrame, text: str, keys: list[str], into: str) -> DataFrame:
    """A row for each distinct ``keys`` of df with the array<long> of its samples (0: no terms); keys must name its rows.

    Terms become rows and the samples are aggregates, so the draws run in generated code.  Nothing is shuffled if df is partitioned
    by some of the keys; else a row of samples a task and key is.
    """
    terms = with_terms(df.select(*keys, F.col(text).alias("_text")), "_text").drop("_text")
    level = F.least(F.greatest(F.floor(F.log2(F.size("_ends") / 20.0)), F.lit(0)), F.lit(LEVELS)).cast("int")
    rows = terms.select(*keys, "_terms", "_ends", F.coalesce(level, F.lit(0)).alias("_m"), F.posexplode_outer("_ends").alias("_i", "_e"))
    rows = rows.withColumn("_n", F.coalesce(F.col("_e") - F.coalesce(F.get("_ends", F.col("_i") - 1), F.lit(-1)), F.lit(0)))
    rows = rows.select(*keys, F.coalesce(F.get("_terms", F.coalesce("_e", F.lit(0))), F.lit(0)).alias("_term"), "_n", "_m")
    best = candidate_draws(rows, keys).groupBy(*keys, "_k").agg(F.max("_draw").alias("_draw"))
    wide = best.groupBy(*keys).agg(F.max("_draw").alias("_top"), *[F.max(F.when(F.col("_k") == k, F.col("_draw"))).alias(f"_s{k}") for k in range(SAMPLES)])
    return wide.select(*keys, F.array(*[F.coalesce(f"_s{k}", "_top") for k in range(SAMPLES)]).alias(into))


def as_text(samples: Column) -> Column:
    return F.lower(F.array_join(F.transform(samples, lambda x: F.lpad(F.hex(x.bitwiseAND(F.lit(_NAMES))), 8, "0")), ""))


def likeness(a: Column, b: Column) -> Column:
    """Share of equal samples; two documents without terms are alike."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x == y).cast("int")), F.lit(0), lambda s, x: s + x) / float(SAMPLES)


def dealt(rows: DataFrame, key: str, tie: str, blocks: int) -> DataFrame:
    """Add _range: rows in about ``blocks`` even ranges by (key, hash of ``tie``), nulls first. Only range bounds reach the driver.

    A key that fills several ranges is split by the hash, so neither null nor a common key makes a range large.
    """
    got = rows.agg(F.percentile_approx(key, [i / blocks for i in range(1, blocks)] or [0.5], 10_000).alias("b"), F.count("*").alias("n"), F.count(key).alias("known")).first()
    repeats: dict[int, int] = {}
    for b in got.b or []:
        repeats[b] = repeats.get(b, 0) + 1
    nulls = 1 + (blocks * (got.n - got.known)) // max(1, got.n)
    bounds, bases, base = sorted(repeats), [], nulls
    for b in bounds:  # the rows below the bound are one range, those at it as many as the bound was met
        bases.append(base)
        base += 1 + repeats[b]
    share = F.shiftright(F.xxhash64(tie), 32) / float(1 << 32) + 0.5  # in the order of the signed hash
    listed = lambda xs: F.split(F.lit(",".join(map(str, xs)) or "0"), ",").cast("array<bigint>")  # noqa: E731  # folded to one literal
    step = max(1, round(len(bounds) ** 0.5))
    tops = bounds[step - 1 :: step]
    whole = F.size(F.filter(listed(tops), lambda b: b < F.col(key))) * step if tops else F.lit(0)
    below = whole + F.size(F.filter(F.slice(listed(bounds), F.least(whole, F.lit(max(0, len(bounds) - 1))) + 1, step), lambda b: b < F.col(key)))
    place = F.least(below, F.lit(len(bounds))).cast("int") if bounds else F.lit(0)
    at = F.get(listed([*bases, base]), F.col("_p"))
    on = F.get(listed([*bounds, 0]), F.col("_p"))
    times = F.get(listed([*(repeats[b] for b in bounds), 0]), F.col("_p"))
    known = F.when((F.col("_p") < len(bounds)) & (on == F.col(key)), at + 1 + F.floor(share * times)).otherwise(at)
    return rows.withColumn("_p", place).withColumn("_range", F.when(F.col(key).isNull(), F.floor(share * nulls)).otherwise(known).cast("int")).drop("_p")


def next_rows(rows: DataFrame, key: str, tie: str, columns: list[str], blocks: int) -> DataFrame:
    """Add next_<column> of the row that follows in ascending key order (the last: of the first), ties by the hash of ``tie``.

    The first row of each range is also sent to the range before it (that of the first range to the last), so each range finds
    all its followers itself and rows move once.  Adds _range, _place within it and _copy, true for the rows that were sent.
    """
    tagged = dealt(rows, key, tie, blocks)
    order = [F.col(key).asc_nulls_first(), F.xxhash64(tie).asc()]
    first = tagged.groupBy("_range").agg(F.min(F.struct(F.col(key).isNotNull().alias("k"), F.col(key).alias("v"), F.xxhash64(tie).alias("h"))).alias("m")).collect()  # a row for each range
    found = sorted(((r["_range"], r.m.v, r.m.h) for r in first), key=lambda r: r[0])
    heads = [(r, v, h, prev) for (r, v, h), (prev, _, _) in zip(found, [*found[-1:], *found[:-1]])]
    guide = rows.sparkSession.createDataFrame(heads, f"_range int, _v {rows.schema[key].dataType.simpleString()}, _h long, _to int")
    copies = tagged.join(F.broadcast(guide), "_range").where(F.col("_v").eqNullSafe(F.col(key)) & (F.col("_h") == F.xxhash64(tie)))
    copies = copies.select(*rows.columns, F.col("_to").alias("_range"), F.lit(True).alias("_copy")).dropDuplicates(["_range"])
    both = tagged.withColumn("_copy", F.lit(False)).unionByName(copies)
    w = Window.partitionBy("_range").orderBy(F.col("_copy"), *order)
    return both.select("*", *[F.lead(c).over(w).alias(f"next_{c}") for c in columns], F.row_number().over(w).alias("_place"))


def with_edits(docs: DataFrame, blocks: int) -> DataFrame:
    """docs(doc_id, text) -> each document's fingerprint, its edited text's, and the likenesses.

    One shuffle brings the texts into ranges of ids; terms, samples and both likenesses are worked out within the ranges.
    """
    led = next_rows(docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")), "doc_id", "text", ["text"], blocks)
    n = F.length("text")
    half = F.floor(F.length("text") / 2).cast("int")
    edited = led.withColumn("edited", F.concat(F.substring("text", F.lit(1), n - half), F.substring(F.coalesce("next_text", F.lit("")), F.lit(1), half)))
    shown = edited.withColumn("_sha", F.unhex(F.sha2("edited", 256))).withColumn("n_chars", n.cast("long"))
    keys = ["_range", "_place", "_kind", "_copy", "doc_id", "n_chars", "_sha"]
    own, changed = F.struct(F.lit(0).alias("_kind"), F.col("text").alias("_body")), F.struct(F.lit(1).alias("_kind"), F.col("edited").alias("_body"))
    bodies = shown.withColumn("_e", F.explode(F.when(F.col("_copy"), F.array(own)).otherwise(F.array(own, changed)))).select("*", "_e.*")
    sampled = with_samples(bodies, "_body", keys, "_samples")
    # by place and kind: a document's own samples, those of its edited text, then those of the next document
    w = Window.partitionBy("_range").orderBy("_place", "_kind")
    out = sampled.select("*", F.lead("_samples", 1).over(w).alias("_edited"), F.lead("_samples", 2).over(w).alias("_next")).where("_kind = 0 AND NOT _copy")
    return out.select("doc_id", "n_chars", F.lower(F.hex("_sha")).alias("edited_sha256"), as_text(F.col("_samples")).alias("fingerprint"), as_text(F.col("_edited")).alias("edited_fingerprint"), likeness(F.col("_samples"), F.col("_edited")).alias("near_edited"), likeness(F.col("_samples"), F.col("_next")).alias("near_next"))


def op3_fingerprints(spark, sf_dir: str) -> DataFrame:
    """Every document's fingerprint, its edited text's and the likenesses; nulls, empty and repeated rows as told above."""
    return with_edits(table(spark, sf_dir, "documents"), 4 * int(spark.conf.get("spark.sql.shuffle.partitions")))  # more ranges than tasks, for even tasks
