"""Keys, shifts, metrics, grids and closed forms, against plain Python."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from curveknn.functions import box, hilbert, metric, ranges, shifts, zorder
from curveknn.functions.grid import PointSpec, check_range, to_cells, unit_scale
from curveknn.operators import theory


def test_worked_key():
    assert zorder.encode_int((2, 6), 3) == 28


@pytest.mark.parametrize("d,bits", [(1, 20), (2, 3), (2, 27), (2, 31), (3, 20), (5, 12)])
def test_encode_matches_python(spark, d, bits):
    r = random.Random(d * bits)
    rows = [tuple(r.randrange(1 << bits) for _ in range(d)) for _ in range(200)] + [(0,) * d, ((1 << bits) - 1,) * d]
    df = spark.createDataFrame(rows, ", ".join(f"y{i} long" for i in range(d)))
    cols = [F.col(f"y{i}") for i in range(d)]
    z = zorder.encode(cols, bits)
    got = df.select(*cols, z.alias("z")).withColumns({f"b{i}": c for i, c in enumerate(zorder.decode(F.col("z"), d, bits))}).collect()
    for row in got:
        cells = tuple(row[f"y{i}"] for i in range(d))
        assert row.z == zorder.encode_int(cells, bits)
        assert tuple(row[f"b{i}"] for i in range(d)) == cells


def test_words_order_as_the_whole_key(spark):
    d, bits = 10, 18
    r = random.Random(4)
    rows = [tuple(r.randrange(1 << bits) for _ in range(d)) for _ in range(300)]
    df = spark.createDataFrame([(i, *x) for i, x in enumerate(rows)], "i long, " + ", ".join(f"y{j} long" for j in range(d)))
    got = [x.i for x in df.withColumn("z", zorder.key([F.col(f"y{j}") for j in range(d)], bits)).orderBy("z", "i").collect()]
    assert got == sorted(range(300), key=lambda i: (zorder.encode_int(rows[i], bits), i))


@given(st.lists(st.integers(0, 2**20 - 1), min_size=2, max_size=4), st.integers(0, 3), st.integers(1, 1000))
@settings(max_examples=100, deadline=None)
def test_key_grows_with_each_axis(cells, axis, by):
    axis %= len(cells)
    more = list(cells)
    more[axis] += by
    assert zorder.encode_int(more, 22) > zorder.encode_int(cells, 22)


@given(st.data())
@settings(max_examples=100, deadline=None)
def test_rows_of_a_box_lie_between_its_corner_keys(data):
    d = data.draw(st.integers(1, 6))
    lo = [data.draw(st.integers(0, 1000)) for _ in range(d)]
    hi = [x + data.draw(st.integers(0, 500)) for x in lo]
    inside = [data.draw(st.integers(a, b)) for a, b in zip(lo, hi)]
    assert zorder.encode_int(lo, 11) <= zorder.encode_int(inside, 11) <= zorder.encode_int(hi, 11)


def test_shifts():
    a = shifts.make(3, 10, 4)
    assert a == shifts.make(3, 10, 4) and a[0] == (0, 0, 0) and len(a) == 5
    assert all(0 <= x < 1024 for v in a for x in v)
    assert shifts.diagonal(2, 9) == [(0, 0), (170, 170), (341, 341)]


def test_root_up_is_exact(spark):
    r = random.Random(1)
    values = [0, 1, 2, 3, 4, 5] + [x * x + e for x in (r.randrange(1, 2**31) for _ in range(100)) for e in (-1, 0, 1)]
    from math import isqrt

    got = spark.createDataFrame([(v,) for v in values], "v long").select("v", metric.root_up(F.col("v")).alias("r")).collect()
    for row in got:
        assert row.r == (isqrt(row.v - 1) + 1 if row.v else 0)


def test_hilbert_is_a_curve(spark):
    bits = 4
    cells = np.array([(x, y) for x in range(16) for y in range(16)])
    keys = hilbert.keys(cells, bits)
    assert sorted(keys.tolist()) == list(range(256))
    path = cells[np.argsort(keys)]
    assert (np.abs(np.diff(path, axis=0)).sum(axis=1) == 1).all()
    df = spark.createDataFrame([tuple(map(int, c)) for c in cells], "x long, y long")
    rows = df.select("x", "y", hilbert.column([F.col("x"), F.col("y")], bits).alias("h")).orderBy("h").collect()
    assert [r.h for r in rows] == list(range(256))
    assert all(abs(a.x - b.x) + abs(a.y - b.y) == 1 for a, b in zip(rows, rows[1:]))
    cube = np.array([(x, y, z) for x in range(4) for y in range(4) for z in range(4)])
    walk = cube[np.argsort(hilbert.keys(cube, 2))]
    assert (np.abs(np.diff(walk, axis=0)).sum(axis=1) == 1).all()


def test_grid(spark):
    df = spark.createDataFrame([(1, 2.0, 3.0), (2, 4.0, None)], "id long, a double, b double")
    assert to_cells(df, "id", [F.col("a"), F.col("b")], on_null="drop").count() == 1
    with pytest.raises(Exception, match="null coordinate"):
        to_cells(df, "id", [F.col("a"), F.col("b")]).collect()
    assert [r.a for r in unit_scale(df, ["a"], 4).orderBy("id").collect()] == [0, 15]
    with pytest.raises(ValueError, match="do not fit"):
        check_range(to_cells(df, "id", [F.col("a")]), PointSpec(1, 2))


def test_corners_clamp(spark):
    spec = PointSpec(2, 4)
    q = spark.createDataFrame([(0, 1, 15, 3), (1, 1, 15, None)], "qid long, x1 long, x2 long, r long")
    lo, hi = box.corners(spec, [F.lit(0), F.lit(15)], F.col("r"))
    rows = q.select("qid", *[c.alias(n) for c, n in zip(lo + hi, ("a", "b", "c", "d"))]).orderBy("qid").collect()
    assert tuple(rows[0])[1:] == (0, 27, 4, 31) and tuple(rows[1])[1:] == (0, 0, 31, 31)


def test_levels_sum_and_simulation():
    for d in (1, 2, 4):
        for m in ("retoss", "nested"):
            assert abs(sum(theory.level_prob(j, d, m) for j in range(1, 60)) - 1) < 1e-9
        assert all(theory.level_prob(j, d) <= theory.level_bound(j, d) + 1e-12 for j in range(1, 12))
    assert abs(theory.expected_inflation(2) - 5.60) < 0.01
    rng = np.random.default_rng(3)
    side, n, bits = 1 << 8, 200_000, 26
    lo = rng.integers(0, 1 << bits, (n, 2))
    top = np.bitwise_xor(lo, lo + side).max(axis=1)
    level = np.ceil(np.log2(top + 1)).astype(int) - 8
    for j in (2, 3, 4):
        assert abs((level == j).mean() - theory.level_prob(j, 2, "nested")) < 0.01


def test_page_costs_move_as_stated():
    assert theory.pages_knn(10**9, 100, 100, 10) > theory.pages_knn(10**6, 100, 100, 10)
    assert theory.pages_knn(10**6, 100, 100, 10, runs=3) == 3 * theory.pages_knn(10**6, 100, 100, 10)
    assert theory.pages_join_per_row(100, 10**6, 100, 100, 10) > theory.pages_join_paper(100, 10**6, 100, 100, 10)


@given(st.data())
@settings(max_examples=60, deadline=None)
def test_split_ranges_hold_the_box_and_lie_in_its_interval(data):
    d, bits = data.draw(st.integers(1, 3)), 4
    lo = [data.draw(st.integers(0, 15)) for _ in range(d)]
    hi = [data.draw(st.integers(x, 15)) for x in lo]
    most = data.draw(st.integers(1, 9))
    got = ranges.split_box(lo, hi, bits, most)
    assert 1 <= len(got) <= most and got[0][0] >= zorder.encode_int(lo, bits) and got[-1][1] <= zorder.encode_int(hi, bits)
    import itertools

    for cell in itertools.product(*[range(a, b + 1) for a, b in zip(lo, hi)]):
        assert any(a <= zorder.encode_int(cell, bits) <= b for a, b in got)


def test_split_in_sql(spark):
    ranges.register(spark)
    got = [tuple(r) for r in spark.sql("SELECT * FROM split_box(array(1L, 1L), array(2L, 2L), 2, 4)").collect()]
    assert got == ranges.split_box([1, 1], [2, 2], 2, 4)
