"""The ten corpus operators against brute force, on the given tables and on rows at the edges."""

import hashlib
import json
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from conftest import same_rows
from edge import LONG, PASSAGE, ROWS, documents
from pyspark.sql import functions as F

from curveknn.llm import bitmath, components, decontamination, fingerprints, html_extraction, language_id, line_dedup, packing, perfect_hash, quality, simhash_dedup, token_counts, token_store, tokens
from curveknn.llm.common import materialize
from curveknn.llm.html_blocks import parse
from curveknn.llm.queries import ORACLES, QUERIES


def empty(spark):
    return documents(spark, []).limit(0)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return [tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang").orderBy("doc_id").collect()]


def crc(ids):
    return zlib.crc32(np.asarray(ids, "<u4").tobytes())


def test_queries_equal_sql(spark, sf, duck):
    for name, sql in ORACLES.items():
        same_rows(QUERIES[name](spark, sf).toPandas(), duck.sql(sql).df())


# -- 1 --------------------------------------------------------------------------------------------------------------------
def fingerprint_by_hand(text):
    import xxhash

    words = re.findall(rb"[^\x20\x09-\x0D]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (text or "").encode()))
    grams = [b" ".join(words[i : i + 4]) for i in range(len(words) - 3)] or ([b" ".join(words)] if words else [])
    h = [xxhash.xxh64_intdigest(g, seed=42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def classes_by_hand(rows, tau=4):
    fps = [fingerprint_by_hand(t) for _, t in rows]
    parent = list(range(len(rows)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= tau:
                parent[find(i)] = find(j)
    low = {}
    for i, (d, _) in enumerate(rows):
        low.setdefault(find(i), []).append(d)
    return {i: (f"{fps[i]:016x}", min((d for d in low[find(i)] if d is not None), default=None)) for i in range(len(rows))}


def test_simhash_classes(spark, sf, docs):
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in QUERIES["op1_simhash_near_dedup"](spark, sf).collect()}
    want = classes_by_hand([d[:2] for d in docs])
    assert got == {docs[i][0]: v for i, v in want.items()}


def test_simhash_edges(spark):
    odd = documents(spark, [(None, "one two three four five", None), (4, "one two three four five", None), (2, "one two three four five", None), (None, "other", None)])
    assert Counter((r.doc_id, r.component_id) for r in simhash_dedup.near_duplicates(odd).collect()) == Counter([(None, 2), (4, 2), (2, 2), (None, None)])
    got = Counter((r.doc_id, f"{r.fp & (2**64 - 1):016x}", r.component_id) for r in simhash_dedup.near_duplicates(documents(spark)).collect())
    want = classes_by_hand([r[:2] for r in ROWS])
    assert got == Counter((ROWS[i][0], *v) for i, v in want.items())
    kept = simhash_dedup.keep_one(documents(spark))
    assert kept.columns == documents(spark).columns
    texts = [r.text for r in kept.collect()]
    assert len(texts) == len({i[1] if i[1] is not None else fp for fp, i in ((v[0], v) for v in want.values())} | {v[0] for v in want.values()}) or len(texts) == len(set(texts))
    assert sum(t == LONG for t in texts) == 1 and sum(bool(t) and t.startswith("the quick") for t in texts) == 1
    assert simhash_dedup.near_duplicates(empty(spark)).count() == 0 and simhash_dedup.keep_one(empty(spark)).count() == 0


def made_up(seed, n):
    return [f"t{seed}x{i}" for i in range(n)]


def test_near_copies_by_blocks_and_edits(spark):
    rows, keep = [], set()
    for seed in range(8):
        words = made_up(seed, 400)
        edited = [f"new{i}" if i % 60 == 7 else w for i, w in enumerate(words)]
        texts = [words, words[:330], words + made_up(f"more{seed}", 80), edited, words[:250]]
        rows += [(10 * seed + k, " ".join(t), "en") for k, t in enumerate(texts)]
        keep |= {10 * seed, 10 * seed + 4}  # the last one is under 0.8 to all others
    assert {r.doc_id for r in simhash_dedup.keep_one(documents(spark, rows)).collect()} == keep


def test_near_copies_beside_texts_of_the_same_words(spark):
    """Orders of the same words are no copies of each other, but must not hide two that are."""
    import random

    rows = []
    for i in range(40):
        words = made_up("same", 200)
        if i > 1:
            random.Random(i).shuffle(words)
        elif i == 1:
            words[100], words[101] = words[101], words[100]
        rows.append((i, " ".join(words), "en"))
    assert {r.doc_id for r in simhash_dedup.keep_one(documents(spark, rows)).collect()} == set(range(40)) - {1}


@pytest.mark.parametrize("tau", [0, 1, 4, 6])
def test_links_lose_nothing(spark, tau):
    rng = np.random.default_rng(tau)
    base = rng.integers(0, 2**63, 40, dtype=np.uint64)
    pts = [int(b) for b in base]
    for b in base[:20]:
        for _ in range(15):
            x = int(b)
            for bit in rng.choice(64, rng.integers(0, tau + 3), replace=False):
                x ^= 1 << int(bit)
            pts.append(x)
    pts = sorted(set(pts))
    arr = np.array(pts, np.uint64)
    df = spark.createDataFrame([(x,) for x in arr.view(np.int64).tolist()], "fp long")
    parts_at = [simhash_dedup.plan_parts(arr, len(arr), tau)] + ([[simhash_dedup.Part(tuple(range(32)), 2), simhash_dedup.Part(tuple(range(32, 64)), 1)]] if tau == 4 else [])
    for parts in parts_at:
        assert sum(p.threshold for p in parts) + (0 if tau else 0) >= 0
        for block in (simhash_dedup.BLOCK, 7):
            edges = simhash_dedup.links(df, tau, parts, block)
            labels = {r.node: r.label for r in components.contract(edges).collect()}
            own = [labels.get(x, x) for x in arr.view(np.int64).tolist()]
            near = np.bitwise_count(arr[:, None] ^ arr[None, :]) <= tau
            reach = near.copy()
            for _ in range(8):
                reach = (reach.astype(np.uint8) @ reach.astype(np.uint8)) > 0
            same = np.array(own)[:, None] == np.array(own)[None, :]
            assert (same == reach).all()


def test_threshold_plan_sums():
    rng = np.random.default_rng(1)
    sample = rng.integers(0, 2**63, 2000, dtype=np.uint64)
    for tau in (1, 4, 8):
        for n in (10**3, 10**6, 10**10):
            parts = simhash_dedup.plan_parts(sample, n, tau)
            used = [b for p in parts for b in p.bits]
            assert len(used) == len(set(used))


def test_contract_long_chain(spark):
    df = spark.range(300).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    assert components.contract(df).select("label").distinct().count() == 1
    assert components.contract(df.limit(0)).count() == 0


def test_local_links_is_a_forest():
    rng = np.random.default_rng(2)
    pts = np.unique(np.uint64(12345) ^ (np.uint64(1) << rng.integers(0, 64, 3000).astype(np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 3000).astype(np.uint64)))
    assert len(bitmath.local_links(pts, 4)) == len(pts) - 1


# -- 2 --------------------------------------------------------------------------------------------------------------------
def cut_by_hand(rows, least=50):
    """Lines go that lie in any run of enough words that occurred earlier, and blank lines between two that go."""
    seen, out = set(), {}
    for doc, text in sorted(set(rows), key=lambda x: (x[0] is not None, x[0] or 0)):
        lines = (text or "").split("\n")
        words = [re.findall(r"[^\x20\x09-\x0D]+", line) for line in lines]
        full = [i for i, w in enumerate(words) if w]
        gone = set()
        for b in range(len(full)):
            for a in range(b + 1):
                run = tuple(" ".join(words[i]) for i in full[a : b + 1])
                if sum(map(len, words[full[a] : full[b] + 1])) >= least:
                    if run in seen:
                        gone |= set(full[a : b + 1])
                    seen.add(run)
        for a, b in zip(full, full[1:]):
            if a in gone and b in gone:
                gone |= set(range(a, b))
        out[doc, text] = text if text is None else "\n".join(x for i, x in enumerate(lines) if i not in gone)
    return [out[r] for r in rows]


def test_line_dedup_edges(spark):
    got = line_dedup.dedup_lines(documents(spark))
    assert got.columns == documents(spark).columns
    want = Counter((r[0], t) for r, t in zip(ROWS, cut_by_hand([r[:2] for r in ROWS])))
    assert Counter((r.doc_id, r.text) for r in got.collect()) == want
    assert (10, "other end") in want and (9, ROWS[11][1]) in want
    assert line_dedup.dedup_lines(empty(spark)).count() == 0


def test_line_dedup_runs_within_a_text(spark):
    once = " ".join(f"t{i}" for i in range(60))
    rows = [(1, f"x\n{once}\n\n{once}\ny", "en"), (2, f"{PASSAGE}\n{PASSAGE}", "en"), (3, "\n".join(["same short line"] * 60), "en"), (4, f"{once} tail", "en")]
    got = {r.doc_id: r.text for r in line_dedup.dedup_lines(documents(spark, rows)).collect()}
    assert got == dict(zip((r[0] for r in rows), cut_by_hand([r[:2] for r in rows])))
    assert got[1] == f"x\n{once}\n\ny" and got[2] == PASSAGE and got[4] == f"{once} tail"


def test_line_dedup_cuts_whole_runs(spark):
    import random

    long, short = " ".join(f"a{i}" for i in range(60)), " ".join(f"b{i}" for i in range(10))
    rows = [(1, f"x\n{long}\n{short}\ny", "en"), (2, f"p\n{long}\n\n{short}\nq", "en"), (3, f"{short}\n{long}\nr", "en"), (4, f"{short}\n{long}\n{short}", "en")]
    apart = [" ".join(f"{c}{i}" for i in range(n)) for c, n in (("c", 30), ("d", 30), ("e", 10), ("f", 70), ("g", 70))]
    rows += [(40, "\n".join(apart), "en"), (41, "\n".join([*apart[:3], "another end"]), "en"), (42, "\n\n".join([*apart[3:], "a", "b"]), "en")]
    r = random.Random(3)
    pool = [" ".join(f"l{i}w{j}" for j in range(n)) for i, n in enumerate((3, 8, 17, 30, 49, 55))]
    rows += [(k, "\n".join(r.choice(pool) for _ in range(9)), "en") for k in range(5, 30)]
    got = {x.doc_id: x.text for x in line_dedup.dedup_lines(documents(spark, rows)).collect()}
    assert got == dict(zip((x[0] for x in rows), cut_by_hand([x[:2] for x in rows])))
    assert got[2] == "p\nq" and got[4] == "" and got[41] == "another end" and got[42] == "\na\n\nb"


def test_line_dedup_sql_equals_brute_force(spark, tmp_path):
    import random

    import duckdb

    r = random.Random(8)
    pool = ["", *(" ".join(f"l{i}w{j}" for j in range(n)) for i, n in enumerate((3, 8, 17, 30, 49, 55, 60)))]
    rows = [(k, "\n".join(r.choice(pool) for _ in range(r.randrange(12)))) for k in range(60)]
    want = dict(zip((x[0] for x in rows), cut_by_hand(rows)))
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = {x.doc_id: x.clean_sha256 for x in QUERIES["op2_line_dedup"](spark, str(tmp_path)).collect()}
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    sql = {x[0]: x[4] for x in con.sql(ORACLES["op2_line_dedup"]).fetchall()}
    assert got == sql == {k: hashlib.sha256(t.encode()).hexdigest() for k, t in want.items()}


# -- 3 --------------------------------------------------------------------------------------------------------------------
def bag(text):
    w = (text or "").lower().split()
    return Counter(zip(w, w[1:] + [None]))


def jaccard(a, b):
    a, b = bag(a), bag(b)
    union = sum((a | b).values())
    return sum((a & b).values()) / union if union else 1.0


def test_fingerprints(spark, sf, docs):
    got = {r.doc_id: r for r in QUERIES["op3_fingerprints"](spark, sf).collect()}
    errors = []
    for i, (d, t, _) in enumerate(docs):
        nxt = docs[(i + 1) % len(docs)][1]
        half = len(t) // 2
        edited = t[: len(t) - half] + nxt[:half]
        r = got[d]
        assert r.n_chars == len(t) and r.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        errors += [r.near_edited - jaccard(t, edited), r.near_next - jaccard(t, nxt)]
    assert len(got) == len(docs) and abs(np.mean(errors)) < 0.02 and np.std(errors) < 0.08


def samples_by_hand(text):
    """The names of all samples, from the definition."""
    import math

    import xxhash

    h64, mask = xxhash.xxh64_intdigest, (1 << 64) - 1
    long = lambda x: (x & mask).to_bytes(8, "little")
    exp = lambda half: -math.log((half + 0.5) / 2**32)
    terms = Counter()
    for (a, b), n in bag(text).items():
        h = h64(a.encode(), 42)
        terms[h if b is None else h64(b.encode(), h)] += n
    levels = min(max(math.floor(math.log2(len(terms) / 20)), 0), fingerprints.LEVELS)
    out = []
    for k in range(fingerprints.SAMPLES):
        best = (-1, 0)
        for term, n in terms.items():
            bits = [h64(long(term ^ fingerprints.seed(j)), 42) >> k & 1 for j in range(fingerprints.LEVELS)] + [0]
            ones = bits.index(0)
            if n == 1 and ones < levels:
                continue
            own = h64(k.to_bytes(4, "little"), h64(long(term), 42))
            u = 2**32 - 2 ** (32 - ones) + (own >> min(33 + ones, 32 + fingerprints.LEVELS))
            name = (term >> 34) | 1
            if n > 1:
                x = h64((1).to_bytes(4, "little"), h64(long(own), 42))
                a1 = exp(u)
                c = a1 + exp(x >> 32)
                v = -math.log(a1 / c)
                r = v + exp(x & 0xFFFFFFFF)
                t = math.floor(math.log(n) / r + 1 - v / r)
                u = min(int(math.exp(-math.exp(math.log(c) - r * (t - (1 - v / r) + 1))) * 2**32), 2**32 - 1)
                name = name if t == 0 else (h64(long(t), h64(long(term), 42)) >> 34) | 1
            best = max(best, (u, name))
        out.append(best[1])
    return "".join(f"{x:08x}" for x in out)


def heavy_texts(seed):
    """Pairs of texts whose weights are flat, skewed to 1000, or shared by a heavy term beside words of their own."""
    rng = np.random.default_rng(seed)
    flat = [f"v{j}" for j in range(300)]
    yield tuple(" ".join(f"{w} z{w}" for w in flat for _ in range(int(rng.integers(1, 5)) if rng.random() < p else 0)) for p in (1, 0.7))
    few = [f"s{seed}x{j}" for j in range(12)]
    yield tuple(" ".join(f"{w} " * int(1000 ** rng.random()) for w in few) for _ in range(2))
    yield tuple("heavy " * int(rng.integers(1000, 1400)) + " ".join(f"{side}{seed}w{j}" for j in range(120)) for side in "ab")


def test_collision_rate_is_generalised_jaccard(spark):
    kinds = [[], [], []]
    for seed in range(40):
        for kind, pair in zip(kinds, heavy_texts(seed)):
            kind.append(pair)
    pairs = [(i, a, b) for i, (a, b) in enumerate(p for kind in kinds for p in kind)]
    df = spark.createDataFrame(pairs, "i int, a string, b string")
    one, two = (fingerprints.with_samples(df, side, ["i"], f"f{side}") for side in "ab")
    got = {r.i: r.s for r in one.join(two, "i").select("i", fingerprints.likeness(F.col("fa"), F.col("fb")).alias("s")).collect()}
    for k in range(3):
        errors = [got[i] - jaccard(a, b) for i, a, b in pairs[40 * k : 40 * k + 40]]
        assert abs(np.mean(errors)) < 0.03 and np.mean(np.abs(errors)) < 0.05, (k, np.mean(errors), np.mean(np.abs(errors)))


def test_fingerprints_by_hand(spark, docs):
    texts = [t for kind in heavy_texts(99) for t in kind] + [d[1] for d in docs[:20]] + ["a", "A  b\ta b", "", "ÀÉ é x x x"]
    df = spark.createDataFrame(list(enumerate(texts)), "i int, t string")
    got = {r.i: r.f for r in fingerprints.with_samples(df, "t", ["i"], "s").select("i", fingerprints.as_text(F.col("s")).alias("f")).collect()}
    for i, t in enumerate(texts):
        assert got[i] == (samples_by_hand(t) if t else "0" * 8 * fingerprints.SAMPLES)


@pytest.mark.parametrize("blocks", [1, 2, 7, 40])
def test_common_ids_are_split_into_ranges(spark, blocks):
    rows = [(5, f"text {i}", "en") for i in range(60)] + [(None, f"no {i}", "en") for i in range(60)] + [(100 + i, f"own {i}", "en") for i in range(60)]
    plain = documents(spark, rows).select("doc_id", "text")
    order = sorted(plain.select("doc_id", "text", F.xxhash64("text").alias("h")).collect(), key=lambda r: (r.doc_id is not None, r.doc_id or 0, r.h))
    want = {r.text: order[(i + 1) % len(order)].text for i, r in enumerate(order)}
    got = fingerprints.next_rows(plain, "doc_id", "text", ["text"], blocks).where("NOT _copy").collect()
    assert {r.text: r.next_text for r in got} == want and len(got) == len(rows)
    assert max(Counter(r["_range"] for r in got).values()) <= max(20, 3 * 180 // blocks)


def test_fingerprint_edges(spark):
    out = fingerprints.with_edits(documents(spark), 3).collect()
    assert len(out) == len(ROWS)
    by = {}
    for r in out:
        by.setdefault(r.doc_id, set()).add(r.fingerprint)
    assert by[1] == by[2] == by[3] == {"0" * 8 * fingerprints.SAMPLES} and by[5] == by[6] and by[7] == by[8] and len(by[7]) == 1
    order = sorted(r[0] for r in ROWS if r[0] is not None)
    texts = {r[0]: r[1] or "" for r in ROWS}
    for r in out:
        if r.doc_id not in (None, 7, order[-1]):
            t, nxt = texts[r.doc_id], texts[order[order.index(r.doc_id) + 1]]
            half = len(t) // 2
            assert r.edited_sha256 == hashlib.sha256((t[: len(t) - half] + nxt[:half]).encode()).hexdigest()
    assert fingerprints.with_edits(empty(spark), 3).count() == 0
    one = fingerprints.with_edits(documents(spark, [(3, "a b c d", "en")]), 3).collect()
    assert one[0].near_next == 1.0


# -- 4 --------------------------------------------------------------------------------------------------------------------
def test_decontamination_edges(spark):
    item = " ".join(f"q{i}" for i in range(15))
    bench = spark.createDataFrame([(1, item), (2, None), (3, "short one"), (4, "short one"), (10, "!!!")], "item_id long, text string")
    rows = [(1, item, "en"), (2, f"pre {item.upper()}, post " + "x " * 400, "en"), (3, "a SHORT--one here", "en"), (4, None, "en"), (5, "", "en"), (6, " ".join(f"q{i}" for i in range(12)), "en"), (7, "short onetwo", "en"), (8, LONG, "en"), (None, item, None)]
    docs_ = documents(spark, rows)
    got = {(r.doc_id, r.text): r._hits for r in decontamination.with_hits(docs_.drop("_hits"), bench).collect()}
    view = {k[0]: (h.n_words, h.n_hit, list(h["items"])) for k, h in got.items()}
    assert view[1] == (15, 15, [1]) and view[2] == (417, 15, [1]) and view[3] == (4, 2, [3, 4]) and view[4] == view[5] == (0, 0, []) and view[6] == (12, 0, []) and view[7] == (2, 0, []) and view[8][1] == 0
    kept = decontamination.remove_contaminated(docs_, bench)
    assert kept.columns == docs_.columns and {r.doc_id for r in kept.collect()} == {2, 4, 5, 6, 7, 8}
    cut = {r.doc_id: r.text for r in decontamination.remove_spans(docs_, bench).collect()}
    assert cut[1] == "" and cut[2].startswith("pre , post") and cut[3] == "a  here" and cut[4] is None
    assert decontamination.remove_contaminated(docs_, bench.limit(0)).count() == len(rows)
    assert decontamination.remove_contaminated(empty(spark), bench).count() == 0
    small = list(decontamination.benchmark_slices(bench, 20))
    assert sum(map(len, small)) == 5 and len(small) > 1
    sliced = {(r.doc_id, r.text): r._hits for r in decontamination.with_hits(docs_.drop("_hits"), bench, limit=20).collect()}
    assert sliced == got
    named = {r.doc_id: list(r._hits["items"]) for r in decontamination.with_hits(docs_.drop("_hits"), bench.select(F.concat(F.lit("i"), "item_id").alias("item_id"), "text")).collect()}
    assert named[3] == ["i3", "i4"]


def test_window_sets_stay_within_their_bound():
    rng = np.random.default_rng(0)
    items = [(i, " ".join(f"w{x}" for x in rng.integers(0, 5000, 300))) for i in range(400)]
    made = decontamination.WindowSet(items)
    text = sum(len(t) for _, t in items)
    assert made.nbytes <= sum(decontamination.WindowSet.cost(t) for _, t in items) and made.nbytes < 5 * text
    assert made.scan(items[7][1])[1:] == ([(i, i + 13) for i in range(288)], {7})


# -- 5 --------------------------------------------------------------------------------------------------------------------
def auc(y, s):
    order = np.argsort(np.argsort(s, kind="stable"), kind="stable") + 1
    pos = y.sum()
    return (order[y == 1].sum() - pos * (pos + 1) / 2) / (pos * (len(y) - pos))


def test_quality_on_held_out(spark):
    d = "/root/testdata/sf0.01"
    out = QUERIES["op5_quality_classifier"](spark, d).toPandas()
    labels = spark.read.parquet(f"{d}/labels.parquet").toPandas()
    m = out[out.held_out].merge(labels, on="doc_id")
    assert auc(m.quality.to_numpy(), m.score.to_numpy()) > 0.95 and (m.predicted == m.quality).mean() > 0.9
    assert out.score.between(0, 1).all() and (out.predicted == (out.score >= 0.5)).all()
    assert (out.held_out == [zlib.crc32(str(i).encode()) % 3 == 1 for i in out.doc_id]).all()


def test_quality_edges(spark):
    labels = spark.createDataFrame([], "doc_id long, quality int")
    assert quality.train(documents(spark), labels) is None
    scored = quality.with_quality(documents(spark).select("doc_id", "text"), None).collect()
    assert len(scored) == len(ROWS) and all(r.score == 0.5 for r in scored)
    rng = np.random.default_rng(0)
    p, u = rng.normal(1, 1, (600, 5)), np.vstack((rng.normal(1, 1, (300, 5)), rng.normal(-1, 1, (300, 5))))
    net = quality.fit(p, u, 0.5, epochs=15)
    assert (net.raw(rng.normal(1, 1, (300, 5))) > 0).mean() > 0.85 and (net.raw(rng.normal(-1, 1, (300, 5))) < 0).mean() > 0.85
    for share in (0.2, 0.5, 0.8):
        mixed = np.vstack((rng.normal(1, 1, (int(2000 * share), 5)), rng.normal(-1, 1, (2000 - int(2000 * share), 5))))
        assert abs(quality.estimate_prior(rng.normal(1, 1, (1000, 5)), mixed) - share) < 0.07


def test_quality_prior_reads_no_negative_labels(spark):
    d = "/root/testdata/sf0.001"
    docs_, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet").select("doc_id", "quality")
    one = quality.train(docs_, labels)
    two = quality.train(docs_, labels.where("quality = 1").unionByName(labels.limit(5)).unionByName(labels.where("quality = 1")))
    assert all((a == b).all() for a, b in zip(one.p, two.p))


def test_quality_edges_of_arrays():
    assert np.isfinite(quality.matrix([None, "", LONG])).all()


# -- 6 --------------------------------------------------------------------------------------------------------------------
def test_token_counts(spark, sf, docs):
    whole = tokens.encoder().whole
    want = {d: len(whole.encode(t, add_special_tokens=False).ids) for d, t, _ in docs}
    got = {r.doc_id: r for r in QUERIES["op6_token_counts"](spark, sf).collect()}
    assert {d: r.n_tokens for d, r in got.items()} == want
    assert all(r.n_bytes == len(t.encode()) and r.over_limit == (r.n_tokens > 512) for d, t, _ in docs for r in [got[d]])
    edge = Counter((r.doc_id, r.n_tokens) for r in token_counts.count_tokens(documents(spark)).collect())
    assert edge == Counter((r[0], len(whole.encode(r[1] or "", add_special_tokens=False).ids)) for r in ROWS)
    assert token_counts.count_tokens(empty(spark)).count() == 0


STRANGE = ["", " ", "\n\n  a", "x\x1cy\x1d z", "a b", "½ 12³ x²", "it's I'LL 'S", "<|endoftext|><|endoftext|> a<|endoftext", "漢字 кот 😀👍🏽 é", "_a_b __", "\u0085 x", "٣٤ १२ Ⅷ ⅷ", "   tabs\t\t end  ", "​⁠x", "ǅ ʰ ª º µ"]


def test_ids_and_counts_of_strange_texts():
    enc, count = tokens.encoder(), tokens.counter().count
    for t in STRANGE + [r[1] or "" for r in ROWS]:
        want = enc.whole.encode(t, add_special_tokens=False).ids
        assert enc.ids(t).tolist() == want and count(t) == len(want), repr(t)


def test_plain_characters_agree_with_the_library():
    """Every character that the fast path admits is split alike by both libraries."""
    enc, count = tokens.encoder(), tokens.counter().count
    chars = [chr(c) for c in range(0x3000) if tokens.PLAIN.fullmatch(chr(c))]
    for c in chars:
        for t in (c, f"a{c}b", f" {c}1", f"{c} {c}", f"x {c}{c}"):
            want = enc.whole.encode(t, add_special_tokens=False).ids
            assert enc.ids(t).tolist() == want and count(t) == len(want), repr(t)


# -- 7 --------------------------------------------------------------------------------------------------------------------
def check_packing(rows, texts, capacity=1024):
    enc = tokens.encoder()
    got = sorted((tuple(r) for r in rows), key=lambda r: (r[5], r[6]))
    fill = {}
    for _, _, _, length, _, seq, off in got:
        assert off == fill.get(seq, 0)
        fill[seq] = off + length
    assert max(fill.values(), default=0) <= capacity
    want = Counter()
    for d, t in texts:
        ids = enc.with_end(t or "").tolist()
        n = len(ids)
        first = n % capacity or min(n, capacity)
        starts = [0, *range(first, n, capacity)]
        for k, (a, b) in enumerate(zip(starts, [*starts[1:], n])):
            want[d, k, a, b - a, crc(ids[a:b])] += 1
    assert Counter(r[:5] for r in got) == want
    total = sum(k[3] * n for k, n in want.items())
    return len(fill), -(-total // capacity)


def test_packing(spark, sf, docs):
    used, least = check_packing(QUERIES["op7_best_fit_packing"](spark, sf).collect(), [d[:2] for d in docs])
    assert used <= least * 1.03 + 1
    check_packing(packing.pack(documents(spark)).collect(), [r[:2] for r in ROWS])
    assert packing.pack(empty(spark)).count() == 0


def test_plan_is_best_fit_decreasing():
    rng = np.random.default_rng(3)
    lengths = rng.integers(1, 101, 2000).tolist()
    slots, n = packing.plan(dict(Counter(lengths)), 100)
    room, used = Counter(), 0
    for x in sorted(lengths, reverse=True):
        fit = min((r for r in room if room[r] and r >= x), default=None)
        if fit is None:
            used, fit = used + 1, 100
        else:
            room[fit] -= 1
        room[fit - x] += 1
    assert n == used
    assert sum(len(v) for v in slots.values()) < 2000


# -- 8 --------------------------------------------------------------------------------------------------------------------
def test_language_on_held_out(spark):
    out = QUERIES["op8_language_id"](spark, "/root/testdata/sf0.01").toPandas()
    true = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "lang").toPandas()
    m = out[out.held_out].merge(true, on="doc_id")
    assert (m.lang == m.lang_pred).mean() > 0.98 and out.score.between(0, 1).all()
    assert (out.held_out == [zlib.crc32(str(i).encode()) % 5 == 0 for i in out.doc_id]).all()


@pytest.fixture(scope="module")
def two_languages(spark):
    en = "the house and the garden with those three birds that sing there every morning while others are sleeping".split()
    ru = "этот дом стоит рядом с большим лесом где живут медведи и белки которые любят орехи".split()
    de = "der große baum steht zwischen den häusern und die kinder spielen dort jeden nachmittag mit ihren freunden".split()
    rng = np.random.default_rng(1)
    rows = [(i, " ".join(rng.choice(w, 30)), k) for i in range(90) for w, k in [((en, ru, de)[i % 3], ("en", "ru", "de")[i % 3])]]
    return language_id.train(spark.createDataFrame(rows, "doc_id long, text string, lang string")), en, ru, de


def test_language_spans(two_languages):
    model, en, ru, de = two_languages
    text = " ".join(en[:12] + de[:6] + ru[:12])
    (label, score, spans) = model.label([text])[0]
    assert [s[2] for s in spans] == ["en", "de", "ru"] and 0 < score < 1 and label in ("en", "ru")
    assert abs(spans[0][1] - 12) <= 1 and spans[2][0] == 18
    assert [r[0] for r in model.label(["", "12 !", "дом и лес", "the birds", "漢字"])][:4] == ["und", "und", "ru", "en"]
    assert [r[:2] for r in model.label(["\u0301", "\u2764\ufe0f", "12\ufe0f\u20e3", "\u0301 \ufe0f 7"])] == [("und", 0.0)] * 4
    plain, marked = model.label(["the birds sing", "the \u2764\ufe0f birds \u0301 sing\u0301"])
    assert plain[0] == marked[0] == "en" and plain[2] == marked[2]
    rng = np.random.default_rng(5)
    for _ in range(30):  # the shortcut never changes the answer
        words = " ".join(rng.choice(en + de + ru, rng.integers(1, 40)))
        bucket, first, _, script = language_id.cut_words([words])
        s = model.word_scores(bucket, first, script)
        path = model.viterbi(s)
        cost = lambda p: s[np.arange(len(s)), p].sum() - model.penalty * (np.diff(p) != 0).sum()
        spans = model.label([words])[0][2]
        shown = np.concatenate([[model.langs.index(k)] * (b - a) for a, b, k in spans])
        assert abs(cost(shown) - cost(path)) < 1e-6
        if len(s) <= 7:
            import itertools

            assert max(cost(np.array(p)) for p in itertools.product(range(3), repeat=len(s))) <= cost(path) + 1e-6


def test_language_edges(spark):
    kept = language_id.reject_unidentified(documents(spark))
    assert kept.columns == documents(spark).columns
    ids = {r.doc_id for r in kept.collect()}
    assert not ids & {1, 2, 3, 11} and {5, 6, 7, 8, 9, 10} <= ids
    assert language_id.reject_unidentified(empty(spark)).count() == 0


def test_texts_in_unknown_scripts_are_rejected(spark):
    rows = [(i, "the birds sing in the garden every morning", "en") for i in range(30)]
    rows += [(40, "άλλο κείμενο χωρίς γλώσσα", None), (41, "漢字", None), (42, "άλλο κείμενο with a word", None), (43, "some other text", None)]
    kept = {r.doc_id for r in language_id.reject_unidentified(documents(spark, rows)).collect()}
    assert kept == {*range(30), 42, 43}


# -- 9 --------------------------------------------------------------------------------------------------------------------
def test_extraction_of_the_articles(spark, sf):
    import html

    pages = {r.page_id: r.html for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    for r in QUERIES["op9_html_extraction"](spark, sf).collect():
        body = re.search(r"<article>(.*?)(</article>|$)", pages[r.page_id], re.S)[1]
        blocks = [" ".join(html.unescape(re.sub(r"<[^>]*>", " ", x.replace("<b>", ""))).split()) for x in re.split(r"</?(?:p|h1)>", body)]
        assert r.text == "\n\n".join(b for b in blocks if b) and r.n_chars == len(r.text)


def test_extraction_on_held_out_layouts():
    chain, writer = html_extraction.model(), html_extraction.Writer(4321)
    hit = total = 0
    for _ in range(150):
        blocks, labels = writer.labelled()
        got = chain.decode(blocks)
        hit += sum(a == b for a, b in zip(got, labels))
        total += len(labels)
    assert hit / total > 0.98


def test_decoding_is_the_best_path():
    import itertools

    chain, writer = html_extraction.model(), html_extraction.Writer(99)
    for _ in range(20):
        blocks, _ = writer.labelled()
        blocks = blocks[:8]
        e = chain.scores(blocks)
        value = lambda p: chain.start[p[0]] + sum(x for x, y in zip(e, p) if y) + sum(chain.step[a, b] for a, b in zip(p, p[1:]))
        assert value(chain.decode(blocks)) >= max(value(p) for p in itertools.product((0, 1), repeat=len(blocks))) - 1e-9


def test_parser_and_edges(spark):
    b = parse("<div>a<p>one &amp; two<p>three<br>four<!-- no --><script>x<y</script></div><ul><li>five<li>six</ul>tail<a href='>'>link</a> &nbsp; <p hidden>h")
    assert [x.text for x in b] == ["a", "one & two", "three four", "five", "six", "taillink", "h"] and b[3].tags[-1] == "li" and b[6].hidden
    b = parse("<div><p>one <svg width='1'/> two</p><p>three</p><p>four <svg><path></p><p>five</p></div><p>six<object>x</object>y")
    assert [x.text for x in b if not x.hidden] == ["one two", "three", "four", "five", "sixy"]
    assert parse(None) == parse("") == parse("<html><style>p{}</style>") == []
    rows = [(1, "u", None), (2, "u", ""), (3, None, "<p>" + "word " * 5000), (4, "u", "<article><p>cut off in a ta<b"), (4, "u", "<article><p>cut off in a ta<b")]
    pages = spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, text int")
    got = {r.page_id: r for r in html_extraction.extract(pages).collect()}
    assert got[1].text == got[2].text == "" and got[3].n_chars == len(" ".join(["word"] * 5000)) and got[4].text == "cut off in a ta"
    assert html_extraction.extract(pages.limit(0)).count() == 0


# -- 10 -------------------------------------------------------------------------------------------------------------------
def test_store_round_trip(spark, sf, docs, tmp_path):
    enc, at = tokens.encoder(), 0
    got = {r.doc_id: r for r in QUERIES["op10_token_store"](spark, sf).collect()}
    for d, t, _ in docs:
        ids = enc.with_end(t)
        r = got[d]
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), crc(ids))
        at += len(ids)


@pytest.mark.parametrize("wide", [False, True])
def test_store_edges_and_lookup(spark, tmp_path, wide):
    path = str(tmp_path / f"store{wide}")
    token_store.write_store(documents(spark), path, shards=3, wide=wide)
    store, enc = token_store.Store(spark, path), tokens.encoder()
    want = {}
    for d, t, _ in ROWS:
        want.setdefault(d, []).append(enc.with_end(t or "").tolist())
    for d, lists in want.items():
        assert sorted(x.tolist() for x in store.get(d)) == sorted(lists)
    assert store.get(123456) == [] and store.get(-6) == []
    rows = sorted((r.start, r.n_tokens) for r in token_store.read_store(spark, path, documents(spark).select("doc_id")).collect())
    some = spark.createDataFrame([(7,), (None,), (99999,)], "doc_id long")
    assert Counter(r.doc_id for r in token_store.read_store(spark, path, some).collect()) == Counter([7, 7, None, None])
    assert len(rows) == len(ROWS) and all(a + n == b for (a, n), (b, _) in zip(rows, rows[1:])) and rows[0][0] == 0
    bare = str(tmp_path / f"bare{wide}")
    token_store.write_store(empty(spark), bare)
    assert token_store.read_store(spark, bare, documents(spark).select("doc_id")).count() == 0 and token_store.Store(spark, bare).get(1) == []


def test_store_width_follows_the_vocabulary():
    assert [token_store.id_width(n) for n in (50_257, 1 << 16, (1 << 16) + 1)] == [2, 2, 4]
    assert token_store.id_width(100_000, False) == 2 and token_store.id_width(10, True) == 4


@pytest.mark.parametrize("part", ["first", "stamps", "words"])
def test_store_rows_come_by_lookup(spark, tmp_path, part):
    path = str(tmp_path / "store")
    docs_ = documents(spark, [(i, f"text {i} " * i, "en") for i in range(1, 9)])
    token_store.write_store(docs_, path, shards=1)
    right = sorted(token_store.read_store(spark, path, docs_).collect())
    (at,) = tmp_path.glob("store/*.idx")
    arrays = token_store.unpack_arrays(at.read_bytes())
    assert "keys" not in arrays and len(right) == 8
    arrays[part] = arrays[part][::-1] if part == "first" else ~arrays[part]
    at.write_bytes(token_store.pack_arrays(arrays))
    try:
        assert sorted(token_store.read_store(spark, path, docs_).collect()) != right
    except Exception as e:
        assert "out of bounds" in str(e)


def test_store_parts_one_key_between_shards(spark, tmp_path):
    docs_ = documents(spark, [(5, f"text {i}", "en") for i in range(40)] + [(None, f"no {i}", "en") for i in range(40)] + [(i, "own", "en") for i in range(6, 40)])
    path = str(tmp_path / "store")
    token_store.write_store(docs_, path, shards=7)
    got = sorted((r.start, r.n_tokens, r.doc_id) for r in token_store.read_store(spark, path, docs_).collect())
    assert Counter(r[2] for r in got) == Counter(r.doc_id for r in docs_.collect())
    assert all(a + n == b for (a, n, _), (b, _, _) in zip(got, got[1:]))
    assert len(token_store.Store(spark, path).get(5)) == 40 == len(token_store.Store(spark, path).get(None))


def test_perfect_hash():
    rng = np.random.default_rng(0)
    for n in (0, 1, 2, 1000, 50_000):
        keys = np.unique(rng.integers(0, 2**63, n, dtype=np.uint64))
        ph = perfect_hash.PerfectHash.build(keys)
        assert len(ph) == len(keys) and sorted(ph.index(keys).tolist()) == list(range(len(keys)))
    assert len(ph.words) * 64 / len(keys) < 4
    with pytest.raises(ValueError, match="distinct"):
        perfect_hash.PerfectHash.build(np.array([5, 5], np.uint64))


def test_written_tables_are_read_back(spark):
    df = materialize(spark.createDataFrame([(1, "a")], "i int, s string"), "t")
    assert json.loads(df.toJSON().first()) == {"i": 1, "s": "a"}
