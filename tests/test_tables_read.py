"""Worked examples and closed forms are held against a given table, which Spark reads."""

import pytest

from curveknn.plans.queries import QUERIES


@pytest.mark.parametrize("name", ["q_zorder_example", "q_theory_levels"])
def test_reads_a_given_table(spark, sf, name):
    assert any(f.startswith(f"file:{sf}/") or f.startswith(f"file://{sf}/") for f in QUERIES[name](spark, sf).inputFiles())


def test_nested_law_is_what_boxes_show(spark, sf):
    for r in QUERIES["q_theory_levels"](spark, sf.replace("0.001", "0.1")).where("model = 'nested' AND level <= 5 AND d <= 2").collect():
        assert abs(r.p - r.observed) < 0.06
