"""Queries of the engine against DuckDB on the smallest tables."""

import pytest

from private_series import workloads

PICK = ["series_user_day_hour", "series_part_cumulative", "assign_nearest", "assign_top3", "cluster_totals", "inertia_growth", "kmeans_3_iterations", "perturbed_kmeans_g", "perturbed_kmeans_g_sma", "churn_iteration_25", "smooth_circular", "w10_bounds", "gossip_sum_churn", "gossip_deferred_3_rounds", "gossip_open_3_rounds", "sealed_sum_by_partition", "grid_check", "noise_uniqueness", "sealed_sum_sql", "centroid_shift", "cluster_labels", "series_left_out", "late_participants", "protocol_churn", "rel_rollup", "rel_asof", "rel_udaf", "rel_lag_lead", "rel_decimal", "series_last_value", "sink_formats", "stream_hourly", "stream_sliding", "stream_resends"]


@pytest.mark.parametrize("name", PICK)
def test_same(name, same):
    same(workloads.queries()[name], workloads.oracle_sql()[name], 4)


def test_every_oracle_has_its_query():
    assert set(workloads.oracle_sql()) <= set(workloads.queries())


def test_sealed_sum_of_all_customers(same):
    same(workloads.queries()["sealed_sum_all"], workloads.oracle_sql()["sealed_sum_all"], 4)


#: Queries that once made up their input.
READ = ["budget_g", "budget_gf", "budget_uf", "budget_uniform", "collusion_exposure", "ledger_running", "noise_share_moments", "noise_with_surplus", "rel_udtf", "w10_bounds"]


@pytest.mark.parametrize("name", READ)
def test_reads_its_table(name, spark, same):
    query, sql = workloads.queries()[name], workloads.oracle_sql().get(name)
    small, large = (sorted(map(str, query(spark, f"/root/testdata/{sf}").collect())) for sf in ("sf0.001", "sf0.01"))
    assert small != large
    if sql:
        same(query, sql)


def test_totals_of_shares_are_those_of_the_shares(spark):
    from private_series.core import noise

    people = spark.range(50).withColumnRenamed("id", "participant_id")
    a, b = noise.totals_of_shares(people, 50, 2.0, 6, seed=3).first(), noise.laplace_from_shares(noise.noise_shares(people, 50, 2.0, 6, seed=3), 6).first()
    assert a["owners"] == b["owners"] == 50 and list(a["noise"]) == pytest.approx(list(b["noise"]))
