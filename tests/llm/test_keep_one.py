"""The pipeline's near-duplicate step: candidates come from fingerprint links first, and classes stay those of brute force."""

import random

import numpy as np

from curveknn.llm import simhash_dedup as sd
from curveknn.llm.bitmath import simhash


def texts():
    r = random.Random(5)
    base = [" ".join(f"w{r.randrange(4000)}" for _ in range(r.choice([12, 60, 300]))) for _ in range(12)]
    out = [*base, "", "  ", None, "one", "one two"]
    for t in base:
        words = t.split()
        for n in (1, 2, max(1, len(words) // 20)):
            edited = list(words)
            for _ in range(n):
                edited[-1 - r.randrange(4)] = "x%d" % r.randrange(9)
            out.append(" ".join(edited))
    return [*out, base[0]]


def kept_by_hand(rows):
    sets = [set(sd.shingle_set(t).tolist()) for t in rows]
    cls = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if len(sets[i] & sets[j]) >= sd.SIMILARITY * len(sets[i] | sets[j]):
                cls = [cls[i] if c == cls[j] else c for c in cls]
    return {min(i for i in range(len(rows)) if cls[i] == c) for c in set(cls)}


def test_keep_one_checks_fingerprint_links_first(spark, monkeypatch):
    rows = texts()
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    fps = {t: simhash(t or "", sd.SHINGLE) for t in rows}
    near = {(s, t) for s in fps for t in fps if s != t and int(np.bitwise_count(np.uint64(fps[s] ^ fps[t]))) <= 4}
    assert near
    steps, asked = [], {}
    pairs, checked = sd.fingerprint_pairs, sd.checked

    def linked(nodes, *a):
        steps.append("fingerprints")
        out = pairs(nodes, *a)
        asked["near"] = {(r.a, r.b) for r in out.collect()}
        return out

    def check(docs_, nodes, cand):
        steps.append("check")
        asked.setdefault("first", {(r.a, r.b) for r in cand.collect()})
        return checked(docs_, nodes, cand)

    monkeypatch.setattr(sd, "fingerprint_pairs", linked)
    monkeypatch.setattr(sd, "checked", check)
    assert {r.doc_id for r in sd.keep_one(docs).collect()} == kept_by_hand(rows)
    assert steps[:2] == ["fingerprints", "check"]
    assert {(min(p), max(p)) for p in asked["near"]} <= asked["first"]
    # what is linked is one class of the pairs that are checked
    hashes = {r.text: r.h for r in docs.selectExpr("text", "xxhash64(text) AS h").collect()}
    of = {h: h for h in hashes.values()}
    for a, b in asked["near"]:
        of = {x: of[a] if c == of[b] else c for x, c in of.items()}
    assert all(of[hashes[s]] == of[hashes[t]] for s, t in near)
