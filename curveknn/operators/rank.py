"""Positions of keys in the runs, and rows of position intervals."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .index import BLOCK_BITS, CurveIndex

#: Query rows (times runs) that are broadcast to the index at most; beyond, both sides are shuffled.
MAX_BROADCAST = 50_000
#: Blocks of a bucket up to which a span's piece is read block by block.
SHORT = 8


def leading(condition: Callable[[Column], Column]) -> Column:
    """How many of a run's buckets, in order, fulfil a condition that no bucket fulfils after one that does not."""
    return leading_of("buckets", lambda b: b, condition)


#: Steps of a search in a sorted array, halved each time; an array has fewer than 2^31 entries.
_STEPS = [1 << i for i in range(30, -1, -1)]


def leading_of(entries: str, key: Callable[[Column], Column], condition: Callable[[Column], Column]) -> Column:
    """The same for a sorted array column, by the keys of its entries: a search by halved steps. Each step asks one entry, the array is never copied."""

    def step(at: Column, by: Column) -> Column:
        return F.when((at + by <= F.size(entries)) & condition(key(F.get(F.col(entries), at + by - 1))), at + by).otherwise(at)

    return F.aggregate(F.array(*map(F.lit, _STEPS)), F.lit(0), step)


def small(df: DataFrame, plan: str) -> DataFrame:
    return F.broadcast(df) if plan == "broadcast" else df


def ranks(probes: DataFrame, idx: CurveIndex, plan: str = "broadcast") -> DataFrame:
    """probes(run, key, closed, ...) -> the same with rank: rows of the run with a key below (closed: or equal to) the probe's, and total.

    Guide, then the bucket's fences, then the block's keys: each step is an equi-join that keeps one row a probe, so nothing is
    aggregated. Few probes are broadcast; many are shuffled with the buckets, where Spark can split a bucket that many ask for. A merge
    join holds its right rows of one key in the heap and never spills them: that is the bucket's or block's one row, not all probes of it.
    """
    keep = probes.columns

    def passed(z: Column) -> Column:
        return F.when(F.col("closed"), z <= F.col("key")).otherwise(z < F.col("key"))

    # a key beyond all rows goes to the last block, all of which is below it
    b = F.get(F.col("buckets"), F.least(leading(lambda x: passed(x["z_max"])), F.size("buckets") - 1))
    # exploded, since a filter on a plain column would go below it and search again
    located = probes.join(F.broadcast(idx.guide()), "run").select(*keep, "total", F.explode(F.array(b)).alias("_bk")).select(*keep, "total", "_bk.bucket", "_bk.base", "_bk.ord_min")
    inside = located.where("bucket >= 0")  # the comparison lets Spark prune partitions by what the probes need
    blk = F.col("first") + F.least(leading_of("tops", lambda z: z, passed), F.size("tops") - 1)
    at_block = small(inside, plan).join(fence_keys(idx), ["run", "bucket"]).select(*inside.columns, F.explode(F.array(blk)).alias("blk")).where("blk >= 0")
    below = leading_of("zs", lambda z: z, passed)
    return small(at_block, plan).join(idx.keys.select("run", "bucket", "blk", "zs", "o"), ["run", "bucket", "blk"]).select(*keep, "total", (F.col("base") + F.col("o") - F.col("ord_min") + below).alias("rank"))


def fence_keys(idx: CurveIndex) -> DataFrame:
    """A row for each bucket: its first block, and the last keys of it and those that follow; a join copies them for each probe."""
    return idx.fences.select("run", "bucket", F.col("fences")[0]["blk"].alias("first"), F.col("fences.z_max").alias("tops"))


def located(spans: DataFrame, idx: CurveIndex) -> DataFrame:
    """spans(run, p_from, p_to, ...) half-open position intervals -> a row for each bucket that they meet: rows o1..o2 of it, and ``off`` from ord to position."""
    keep = spans.columns
    from_ = leading(lambda x: x["end"] <= F.col("p_from"))
    to = leading(lambda x: x["base"] < F.col("p_to"))
    met = spans.where("p_from < p_to").join(F.broadcast(idx.guide()), "run").select(*keep, F.explode(F.slice("buckets", from_ + 1, F.greatest(to - from_, F.lit(0)))).alias("_bk"))
    first = F.greatest(F.col("p_from") - F.col("_bk.base"), F.lit(0)) + F.col("_bk.ord_min")
    last = F.least(F.col("p_to"), F.col("_bk.end")) - F.col("_bk.base") - 1 + F.col("_bk.ord_min")
    return met.select(*keep, F.col("_bk.bucket").alias("bucket"), first.alias("o1"), last.alias("o2"), (F.col("_bk.base") - F.col("_bk.ord_min")).alias("off")).where("bucket >= 0")


def key_bounds(spans: DataFrame, idx: CurveIndex, plan: str = "broadcast") -> DataFrame:
    """spans(run, p_from, p_to, size, ...) -> the same with keys lo and hi of all rows in them, null where a span ends with its run.

    Both are taken from the fences: no row with a key above lo and below hi is a block's rows or more away from the span.
    """
    keep = spans.columns
    at = F.array(F.struct(F.lit(0).alias("side"), F.col("p_from").alias("p")), F.struct(F.lit(1).alias("side"), (F.col("p_to") - 1).alias("p")))
    ends = spans.withColumn("_e", F.explode(at)).select(*keep, F.col("_e.side").alias("side"), F.col("_e.p").alias("_p"))
    ends = ends.select(*[F.col(c).alias(f"_{c}") if c in ("p_from", "p_to") else F.col(c) for c in keep], "side", F.col("_p").alias("p_from"), (F.col("_p") + 1).alias("p_to"))
    met = located(ends, idx).drop("p_from", "p_to").join(F.broadcast(idx.directory.select("run", "bucket", "z_min")), ["run", "bucket"])
    posts = small(met, plan).join(fence_keys(idx), ["run", "bucket"])
    place = (F.shiftright("o1", BLOCK_BITS) - F.col("first")).cast("int")
    z = F.when(F.col("side") == 1, F.get("tops", place)).when(place == 0, F.col("z_min")).otherwise(F.get("tops", F.greatest(place - 1, F.lit(0))))
    names = [f"_{c}" if c in ("p_from", "p_to") else c for c in keep]
    both = posts.select(*names, "side", z.alias("_z")).groupBy(*names).agg(F.max(F.when(F.col("side") == 0, F.col("_z"))).alias("lo"), F.max(F.when(F.col("side") == 1, F.col("_z"))).alias("hi"))
    cut = both.withColumns({"lo": F.when(F.col("_p_from") > 0, F.col("lo")), "hi": F.when(F.col("_p_to") < F.col("size"), F.col("hi"))})
    return cut.select(*[F.col(n).alias(c) for n, c in zip(names, keep)], "lo", "hi")


def blocks_read() -> Column:
    return F.shiftright("o2", BLOCK_BITS) - F.shiftright("o1", BLOCK_BITS) + 1


def scan(spans: DataFrame, idx: CurveIndex, plan: str = "broadcast", most: int | None = None, by_block: bool = False) -> DataFrame:
    """spans(run, p_from, p_to, ...) half-open position intervals -> the index rows in them, with pos.

    A piece of few blocks is joined on its block numbers; a longer one is one row for each bucket, joined on the bucket, so a span never
    turns into more rows than it has buckets and ``SHORT`` blocks. ``most``: no span has more rows. ``by_block``: join all pieces on blocks,
    which compares no row with spans of other blocks, where many spans of many blocks share buckets.
    """
    local, keep = located(spans, idx), spans.columns
    columns = [*keep, "z", "pid", *idx.spec.coords, *idx.spec.attrs, (F.col("ord") + F.col("off")).alias("pos")]
    short = (local if by_block else local.where(blocks_read() <= SHORT)).withColumn("blk", F.explode(F.sequence(F.shiftright("o1", BLOCK_BITS), F.shiftright("o2", BLOCK_BITS))))
    # a merge join holds the right rows of one key: those of a block, not all spans that meet it
    out = small(short, plan).join(idx.rows, ["run", "bucket", "blk"]).where("ord between o1 and o2").select(*columns)
    if by_block or most is not None and most <= (SHORT - 1) << BLOCK_BITS:
        return out
    long = local.where(blocks_read() > SHORT)
    return out.unionByName(idx.rows.join(small(long, plan), ["run", "bucket"]).where("ord between o1 and o2").select(*columns))


def pieces(rows: int, spans: int, idx: CurveIndex) -> int:
    """At most so many rows does `scan` make of spans with so many rows in all."""
    n, buckets = idx.size()
    return min(rows >> BLOCK_BITS, spans * (SHORT + 1) * 2) + 2 * spans + rows * buckets // max(1, n)


def query_blocks(q: DataFrame, most: int | None = None) -> list[DataFrame]:
    """A query set in parts that are small enough to be broadcast, by count; one part as a rule."""
    most = MAX_BROADCAST if most is None else most
    n = q.select(F.lit(1)).limit(most + 1).count()
    if n <= most:
        return [q]
    parts = -(-q.count() * 5 // (4 * most))
    return [q.where(F.pmod(F.xxhash64("qid"), F.lit(parts)) == i) for i in range(parts)]
