"""Registered queries against their SQL on the smallest tables, and the contract's shape."""

import pytest
from conftest import same_rows

import __spark_entry__ as entry
from curveknn.plans.oracles import ORACLES
from curveknn.plans.queries import QUERIES
from curveknn.plans.workloads import SCHEMA, WORKLOADS, report, summary

SOME = """q_zorder_example q_zorder_orders q_zorder_wide q_grid_unit_scale q_shift_apply q_index_positions q_successor q_neighbourhood q_curve_knn_orders q_curve_knn_part_ties q_curve_knn_customer
q_curve_knn_emb4 q_curve_knn_where q_curve_knn_sql q_exact_knn_events q_exact_knn_emb2 q_certificate_flags q_best_run q_curve_knn_join_self q_within_join q_knn_where_json q_knn_pair_predicate q_after_upsert
q_stream_insert_knn q_rankagg_majority q_rankagg_threshold q_ring_knn q_ring_knn_join q_exact_join_pair q_knn_docs_quality q_knn_where_widen q_insert_into_empty q_hilbert_knn q_exact_knn_emb10 q_rollup_report q_exact_knn_join_filtered q_ratio_summary q_false_positives q_theory_levels q_bench_cube""".split()


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, sf, duck, name):
    same_rows(QUERIES[name](spark, sf).toPandas(), duck.sql(ORACLES[name]).df())


def test_contract(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert set(ORACLES) <= set(QUERIES)
    assert entry.entry(spark).count() > 0


def test_a_workload(spark, sf):
    rows = WORKLOADS["W5"](spark, sf, factors=(1, 4), sets=None)
    assert rows.columns == [c.split()[0] for c in SCHEMA.split(", ")]
    means = {(r.dataset, r.param): r.mean_ratio for r in summary(rows).collect()}
    assert all(means[d, "gamma=4k"] <= means[d, "gamma=1k"] + 1e-12 for d, _ in means)
    assert report(rows).count() > 0
