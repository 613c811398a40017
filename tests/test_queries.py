"""Queries against their SQL on the tables; the driver compares all of them, these are one of each kind."""

import pytest

from waypoint import queries as q
from waypoint import surface

NAMES = ["normalise_orders", "focal_sum_orders", "ellipse_range_lineitem", "grid_directory_orders", "segment_nn_orders", "edges_nn_focal_orders", "knn_join_customer", "greedy_reach_a400_events", "split_segments_a300_orders", "exact_autonomy_a300_orders", "stops_by_diversion_k3_part", "stops_by_focal_sum_k5_orders", "exact_stops_walk_k3_part", "exact_stops_distinct_k3_supplier", "route_pipeline_autonomy", "top_routes_supplier", "weighted_points_customer", "embedding_ellipse"]


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(compare, name):
    compare(q.QUERIES[name], q.ORACLES[name])


@pytest.mark.parametrize("name", [n for n in surface.QUERIES if n in surface.ORACLES])
def test_surface_equals_sql(compare, name):
    compare(surface.QUERIES[name], surface.ORACLES[name])


def test_entry_without_the_corpus_part(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(q.QUERIES) <= set(e.queries()) and set(q.ORACLES) <= set(e.oracle_sql())


def test_plan_text_reads_its_table(spark):
    """The query's own plan reads the table whose plan it judges."""
    from waypoint import surface

    plan = surface.op_plan_text(spark, "/root/testdata/sf0.001")
    assert plan.collect() == [(True, True)] and any(f.endswith("orders.parquet") for f in plan.inputFiles())


def test_distance_matrix_is_dealt_to_all_cores(spark):
    from waypoint import queries

    rows = queries.distance_matrix_supplier(spark, "/root/testdata/sf0.01")
    assert rows.rdd.getNumPartitions() >= spark.sparkContext.defaultParallelism
