"""Rank aggregation over sorted lists: the turns of rows by brute force, ties included, and what is written on the way."""

import random

import pytest

from curveknn.functions.grid import PointSpec
from curveknn.operators import baseline, index, rank

SPEC = PointSpec(2, 10)
QS = [(0, 0), (500, 500), (8, 905), (-50, 2000), (501, 499)]


def cloud(n):
    r = random.Random(n)
    return [(r.randrange(40) * 25, r.randrange(40) * 25) for _ in range(n)] + [(500, 500)] * 30


def by_hand(pts, q, k, vectors):
    need = len(vectors) // 2 + 1
    turns = {i: [] for i in range(len(pts))}
    for v in vectors:
        z, u = [sum(a * b for a, b in zip(p, v)) for p in pts], sum(a * b for a, b in zip(q, v))
        for rho, i in enumerate(sorted(turns, key=lambda i: (abs(z[i] - u), -i - 1 if z[i] < u else i)), 1):
            turns[i].append(rho)
    score = {i: sorted(t)[need - 1] for i, t in turns.items()}
    return [(i, score[i]) for i in sorted(score, key=lambda i: (score[i], i))[:k]]


@pytest.mark.parametrize("stop", ["majority", "threshold"])
def test_turns_by_hand_without_a_pool_of_rows_passed(spark, stop, monkeypatch):
    pts, written = cloud(3000), []
    rows = spark.createDataFrame([(i, *p) for i, p in enumerate(pts)], "pid long, y1 long, y2 long")
    lists = baseline.build_projections(rows, SPEC, 2 if stop == "threshold" else 3)
    settle = baseline.settle
    monkeypatch.setattr(baseline, "settle", lambda df, name="step": written.append(name) or settle(df, name))
    got = {}
    for r in baseline.rankagg_knn(QS, lists, 5, stop).orderBy("qid", "rank").collect():
        got.setdefault(r.qid, []).append((r.pid, r.score if stop == "majority" else r.dist2))
    near = {j: sorted(((p[0] - q[0]) ** 2 + (p[1] - q[1]) ** 2, i) for i, p in enumerate(pts))[:5] for j, q in enumerate(QS)}
    assert got == {j: by_hand(pts, q, 5, lists.vectors) if stop == "majority" else [(i, x) for x, i in near[j]] for j, q in enumerate(QS)}
    assert "pool" not in written


def test_lists_hold_no_attributes_and_leave_no_shuffle_files(spark, monkeypatch):
    within, wide = [], spark.range(400).selectExpr("id AS pid", "id % 37 * 20 AS y1", "id % 11 * 90 AS y2", "repeat('x', 100) AS note")
    fences = index.write_keys
    monkeypatch.setattr(index, "write_keys", lambda *a: within.append(spark.conf.get(index.CLEANUP)) or fences(*a))
    before = spark.conf.get(index.CLEANUP)
    lists = baseline.build_projections(wide, PointSpec(2, 10, ("note",)))
    assert "note" not in lists.rows.columns and within == ["true"] and spark.conf.get(index.CLEANUP) == before
    for r in lists.rows.collect():
        assert r.z == sum(a * b for a, b in zip((r.y1, r.y2), lists.vectors[r.run]))
    assert lists.rows.count() == 400 * len(lists.vectors)


def test_turns_are_found_for_rows_that_k_others_do_not_precede(spark, monkeypatch):
    """Fewer turns are written than rows met in all lists, and no row that counts is missing."""
    pts = cloud(3000)
    rows = spark.createDataFrame([(i, *p) for i, p in enumerate(pts)], "pid long, y1 long, y2 long")
    for n in (2, 3):
        lists, written = baseline.build_projections(rows, SPEC, n), {"met": 0, "turns": 0}

        def counted(df, name="step", settle=index.settle):
            out = settle(df, name)
            if name in written:
                written[name] += out.count()
            return out

        monkeypatch.setattr(baseline, "settle", counted)
        got = {}
        for r in baseline.rankagg_knn(QS, lists, 5).orderBy("qid", "rank").collect():
            got.setdefault(r.qid, []).append((r.pid, r.score))
        assert got == {j: by_hand(pts, q, 5, lists.vectors) for j, q in enumerate(QS)}
        assert 0 < written["turns"] < 0.9 * n * written["met"]


def test_merge_joins_hold_rows_of_the_index_not_all_probes(spark):
    """The right side of a merge join is held in the heap for one key: a bucket's or block's rows, however many probes and spans ask for it."""
    rows = spark.createDataFrame([(i, *p) for i, p in enumerate(cloud(3000))], "pid long, y1 long, y2 long")
    lists, most = baseline.build_projections(rows, SPEC, 2), "spark.sql.autoBroadcastJoinThreshold"
    probes = spark.range(4000).selectExpr("cast(id % 2 AS int) AS run", "id * 500 - 1000000 AS key", "id % 3 = 0 AS closed")
    spans = spark.range(50).selectExpr("id AS qid", "cast(id % 2 AS int) AS run", "id * 50 AS p_from", "id * 50 + 700 AS p_to", "3030L AS size")
    before = spark.conf.get(most)
    spark.conf.set(most, -1)
    try:
        for df, own in ((rank.ranks(probes, lists, "shuffle"), "key"), (rank.scan(spans, lists, "shuffle", by_block=True), "p_from"), (rank.key_bounds(spans, lists, "shuffle"), "_p_from")):
            nodes, joins = [df._jdf.queryExecution().sparkPlan()], []
            while nodes:
                node = nodes.pop()
                nodes += [node.children().apply(i) for i in range(node.children().size())]
                if node.nodeName() == "SortMergeJoin":
                    joins.append([own in [side.output().apply(i).name() for i in range(side.output().size())] for side in (node.left(), node.right())])
            assert joins and all(j == [True, False] for j in joins)
        zs = {run: [r.z for r in lists.rows.where(f"run = {run}").select("z").collect()] for run in (0, 1)}
        for r in rank.ranks(probes.where("key % 37 = 0"), lists, "shuffle").collect():
            assert r.rank == sum(z <= r.key if r.closed else z < r.key for z in zs[r.run])
    finally:
        spark.conf.set(most, before)
