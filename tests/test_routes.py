"""The Spark side: batches, engines, tiles, plans, edge cases."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from waypoint.functions import geometry as g
from waypoint.operators import framework as w
from waypoint.operators import kernels
from waypoint.operators import nearest as nn
from waypoint.plans import scan
from waypoint.plans.tiles import build_tiles, read_index
from waypoint.sources.points import POINTS, REQUESTS, endpoints, load_points, requests_over

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def orders(spark):
    return load_points(spark, SF, "orders").cache()


@pytest.fixture(scope="module")
def ends(orders):
    return endpoints(orders, [3000.0]).cache()


@pytest.mark.parametrize("method", ["greedy_reach", "split_segments", "best"])
def test_autonomy_routes_keep_their_promises(orders, ends, method):
    summary, routes = w.find_routes(build_tiles(orders, "grid"), requests_over(ends, [500.0, 700.0], method=method))
    rows = {r["request_id"]: r for r in summary.collect()}
    assert len(rows) == 20
    found = {}
    for r in routes.orderBy("request_id", "seq").collect():
        found.setdefault(r["request_id"], []).append(r)
    for i, path in found.items():
        a = rows[i]["autonomy"]
        assert all(r["hop"] <= a for r in path) and len({r["point_id"] for r in path}) == len(path)
        assert path[-1]["cum"] == pytest.approx(rows[i]["l_exact"])
        assert math.dist((path[0]["x"], path[0]["y"]), (path[-1]["x"], path[-1]["y"])) <= rows[i]["l_exact"] <= rows[i]["l_initial"] + 1e-9
    longer = {i // 100: [] for i in rows}
    for i in sorted(rows):
        longer[i // 100].append(rows[i]["l_exact"])
    assert all(b <= a + 1e-9 for a, b in longer.values() if a is not None)


def test_engines_tiles_and_bounds_agree(orders, ends):
    asked = requests_over(ends.where("pair in (2, 5)"), [600.0], method="greedy_reach")
    want = None
    for method, options in (("grid", {}), ("slab", {}), ("curve", {}), ("grid", {"engine": "rounds"}), ("grid", {"prune": False})):
        got = {r["request_id"]: round(r["l_exact"], 6) for r in w.find_routes(build_tiles(orders, method), asked, **options)[0].collect()}
        assert want is None or got == want
        want = got


@pytest.mark.parametrize(("method", "autonomy", "stops"), [("greedy_reach", 900.0, None), ("split_segments", 1500.0, None), ("stops_by_diversion", None, 2), ("stops_by_focal_sum", None, 3), ("stops_by_detour", None, 2), ("chord_nearest", None, 5), ("chord_nearest_rank", None, 5)])
def test_step_one_in_rounds_is_the_kernels(orders, ends, method, autonomy, stops):
    asked = requests_over(ends.where("pair in (1, 4, 7)"), [autonomy] if autonomy else [], [stops] if stops else [], method).drop("pair", "target")
    index = build_tiles(orders, "slab")
    rows = [{r["request_id"]: (r["status"], [p["id"] for p in r["route"]], None if r["length"] is None else round(r["length"], 6), r["nn_calls"], r["method"]) for r in w.initial_routes(index, asked, budget=8, engine=e).collect()} for e in ("local", "rounds")]
    assert rows[0] == rows[1] and len(rows[0]) == 3


def test_infeasible_in_rounds(spark):
    island = [(i, 100.0 * i, 0.0) for i in range(5)] + [(100 + i, 9000.0 - 100.0 * i, 0.0) for i in range(5)]
    points = spark.createDataFrame(island, POINTS)
    asked = spark.createDataFrame([(1, 0.0, 0.0, 0, 9000.0, 0.0, 100, 150.0, None, m) for m in ("greedy_reach",)] + [(2, 0.0, 0.0, 0, 450.0, 0.0, None, 150.0, None, "greedy_reach"), (3, 0.0, 0.0, 0, 9000.0, 0.0, 100, 150.0, None, "split_segments")], REQUESTS)
    for options in ({"engine": "rounds"}, {}):
        assert {r["request_id"]: r["status"] for r in w.initial_routes(build_tiles(points, "grid"), asked, **options).collect()} == {1: "infeasible", 2: "found", 3: "infeasible"}


def test_distinct_stops_in_rounds(spark):
    """The best walk goes to and fro between two near points; the best route of distinct ones does not."""
    points = spark.createDataFrame([(1, 5.0, 0.0), (2, 5.1, 0.0), (3, 5.0, 6.0)], POINTS)
    asked = spark.createDataFrame([(0, 0.0, 0.0, None, 10.0, 0.0, None, None, 3, "stops_by_diversion")], REQUESTS)
    bounds = spark.createDataFrame([(0, 25.0)], "request_id long, length double")
    got = w.exact_routes(build_tiles(points, "grid", cell=2.0), asked, bounds, "forbid", "rounds").first()
    near = kernels.Near(np.array([1, 2, 3]), np.array([5.0, 5.1, 5.0]), np.array([0.0, 0.0, 6.0]))
    assert got["length"] == pytest.approx(kernels.exhaustive_stops(near, 0.0, 0.0, 10.0, 0.0, 3)[1]) and len({p["id"] for p in got["route"]}) == 3


def test_batch_search_is_the_single_one(spark, orders):
    index = build_tiles(orders, "slab")
    legs = [(0, 2000.0, 2000.0, 5000.0, 5000.0), (1, 5000.0, 5000.0, 8000.0, 2500.0)]
    edges = spark.createDataFrame(legs, "pos int, ax double, ay double, bx double, by double")
    for key in ("distance", "focal_sum"):
        plain = nn.nearest_to_edges(orders, edges, key, [1, 5]).collect()
        assert nn.nearest_to_edges(index, edges, key, [1, 5]).collect() == plain
        assert [r[:4] for r in nn.nearest_per_edge(index, edges, key, [1, 5]).collect()] == [r[:4] for r in plain]
        asked = spark.createDataFrame([(9, key, [dict(zip(("pos", "ax", "ay", "bx", "by"), leg, strict=True)) for leg in legs], [1, 5], None, None, None)], "request_id long, kind string, legs array<struct<pos:int,ax:double,ay:double,bx:double,by:double>>, used array<long>, cx double, cy double, radius double")
        assert [(r["pos"], r["id"], r["key"]) for r in nn.nearest_batch(index, asked).collect()] == [(r["pos"], r["id"], r["key"]) for r in plain]


def test_stops_engines_agree(orders, ends):
    asked = requests_over(ends.where("pair in (1, 5)"), stops=[3], method="stops_by_focal_sum")
    local = w.find_routes(orders, asked)[0].select("request_id", F.round("l_exact", 6)).collect()
    rounds = w.find_routes(orders, asked, engine="rounds")[0].select("request_id", F.round("l_exact", 6)).collect()
    assert sorted(local) == sorted(rounds)


def test_edge_cases(spark):
    points = spark.createDataFrame([(1, 5.0, 0.0), (2, 5.0, 0.0)], POINTS)
    rows = [
        (1, 0.0, 0.0, None, 3.0, 0.0, None, 4.0, None, "greedy_reach"),
        (2, 0.0, 0.0, None, 0.0, 0.0, None, 1.0, None, "split_segments"),
        (3, 0.0, 0.0, None, 10.0, 0.0, None, None, 0, "stops_by_diversion"),
        (4, 0.0, 0.0, None, 10.0, 0.0, None, None, 5, "stops_by_diversion"),
        (5, 0.0, 0.0, None, 10.0, 0.0, None, 1.0, None, "greedy_reach"),
        (6, 0.0, 0.0, None, 10.0, 0.0, None, None, 2, "stops_by_focal_sum"),
    ]
    summary, routes = w.find_routes(points, spark.createDataFrame(rows, REQUESTS))
    status = {r["request_id"]: r["status"] for r in summary.collect()}
    assert status == {1: "direct", 2: "direct", 3: "direct", 4: "infeasible", 5: "infeasible", 6: "initial_is_optimal"}
    empty = spark.createDataFrame([], POINTS)
    assert w.find_routes(empty, spark.createDataFrame(rows[4:5], REQUESTS))[0].first()["status"] == "infeasible"
    for wrong in ((7, 0.0, 0.0, None, 1.0, 0.0, None, -1.0, None, "best"), (8, 0.0, 0.0, None, 1.0, 0.0, None, None, None, "best"), (9, 0.0, 0.0, None, 1.0, 0.0, None, None, -1, "best"), (10, 0.0, 0.0, None, 1.0, 0.0, None, float("nan"), None, "best")):
        with pytest.raises(ValueError):
            w.find_routes(points, spark.createDataFrame([wrong], REQUESTS))


def test_row_order_and_widening_change_nothing(orders, ends):
    asked = requests_over(ends.where("pair = 5"), [600.0], method="split_segments").drop("pair", "target")
    index = build_tiles(orders, "grid")
    wide = w.initial_routes(index, asked, width=20_000.0).select("length").collect()
    narrow = w.initial_routes(build_tiles(orders.orderBy(F.rand(1)), "grid"), asked, width=1.0).select("length").collect()
    assert wide == narrow


def test_nearest_by_waves_equals_one_pass(orders):
    index = build_tiles(orders, "slab")
    for one, two in ((nn.nearest(index, 4000.0, 4000.0, 7), nn.nearest(orders, 4000.0, 4000.0, 7)), (nn.nearest_to_segment(index, 0.0, 0.0, 9000.0, 9000.0, 7), nn.nearest_to_segment(orders, 0.0, 0.0, 9000.0, 9000.0, 7)), (nn.nearest_within(index, 5000.0, 5000.0, 5200.0, 5000.0, 900.0, 3), nn.nearest_within(orders, 5000.0, 5000.0, 5200.0, 5000.0, 900.0, 3))):
        assert one.select("id", "distance").collect() == two.select("id", "distance").collect()


def test_every_tile_method_keeps_all_points(orders):
    for method in ("grid", "slab", "curve"):
        index = build_tiles(orders, method)
        d = index.directory
        assert d.agg(F.sum("n")).first()[0] == 1500
        wrong = index.points.join(d, "tile").where("x < xmin or x > xmax or y < ymin or y > ymax")
        assert wrong.isEmpty()


def test_index_round_trip(orders, tmp_path):
    index = build_tiles(orders, "slab")
    index.write(str(tmp_path / "index"))
    again = read_index(orders.sparkSession, str(tmp_path / "index"))
    want = scan.ellipse_scan(index, 1000.0, 1000.0, 5000.0, 5000.0, 6000.0).select("id").collect()
    assert sorted(scan.ellipse_scan(again, 1000.0, 1000.0, 5000.0, 5000.0, 6000.0).select("id").collect()) == sorted(want)


def test_box_ranges_reach_the_scan(orders, tmp_path):
    orders.write.parquet(str(tmp_path / "p"))
    stored = orders.sparkSession.read.parquet(str(tmp_path / "p"))
    plan = scan.ellipse_scan(stored, 1000.0, 1000.0, 5000.0, 5000.0, 6000.0)._jdf.queryExecution().toString()
    assert "GreaterThanOrEqual(x," in plan and "LessThanOrEqual(x," in plan and "Exchange" not in plan.split("Physical Plan")[1]


def test_lower_bounds_hold(spark):
    rows = spark.range(2000).select(*((F.rand(i) * 10).alias(c) for i, c in enumerate(("ax", "ay", "bx", "by", "x0", "y0", "dx", "dy", "u", "v"))))
    box = rows.withColumns({"xmin": F.col("x0"), "ymin": F.col("y0"), "xmax": F.col("x0") + F.col("dx"), "ymax": F.col("y0") + F.col("dy"), "px": F.col("x0") + F.col("u") / 10 * F.col("dx"), "py": F.col("y0") + F.col("v") / 10 * F.col("dy")})
    bad = box.where((g.rect_segment_mindist("ax", "ay", "bx", "by") > g.segment_dist("px", "py", "ax", "ay", "bx", "by") + 1e-9) | (g.rect_ellipse_mindist("ax", "ay", "bx", "by") > g.focal_sum("px", "py", "ax", "ay", "bx", "by") + 1e-9))
    assert bad.isEmpty()


def test_null_and_nan_coordinates_go(spark):
    from waypoint.sources.points import normalised

    raw = spark.createDataFrame([(1, 0.0, 0.0), (2, None, 1.0), (3, float("nan"), 1.0), (4, float("inf"), 1.0), (5, 2.0, 4.0)], "id long, u double, v double")
    assert sorted(r["id"] for r in normalised(raw).collect()) == [1, 5]


def test_loading_shifts_no_times_in_utc(spark, orders):
    """Where the session's zone is UTC no time is shifted, and the places are those of any other zone; bounds computed ahead change nothing."""
    plan = lambda: load_points(spark, SF, "orders")._jdf.queryExecution().analyzed().toString()
    want = {tuple(r) for r in orders.collect()}
    assert "from_utc_timestamp" not in plan()
    assert {tuple(r) for r in load_points(spark, SF, "orders", ahead=True).collect()} == want
    spark.conf.set("spark.sql.session.timeZone", "Asia/Kolkata")
    try:
        assert "from_utc_timestamp" in plan() and {tuple(r) for r in load_points(spark, SF, "orders").collect()} == want
    finally:
        spark.conf.set("spark.sql.session.timeZone", "UTC")


def test_one_pair_takes_few_jobs_and_its_scans_leave_tiles_out(spark, orders, ends, tmp_path):
    build_tiles(orders, "grid").write(str(tmp_path / "index"))
    index, sc = read_index(spark, str(tmp_path / "index")), spark.sparkContext
    sc.setJobGroup("one pair", "")
    try:
        got = scan.endpoints_of(index, [3000.0], pair=5).collect()
        jobs = len(sc.statusTracker().getJobIdsForGroup("one pair"))
    finally:
        sc.setJobGroup("others", "")
    want = ends.where("pair = 5").select("pair", "target", "s_id", "sx", "sy", "d_id", "dx", "dy").first()
    assert [tuple(r) for r in got] == [tuple(want)] and jobs <= 10
    assert scan.endpoints_of(w.TileIndex(orders.limit(0).withColumn("tile", F.lit(0)), index.directory.limit(0)), [3000.0], pair=5).collect() == []
    asked = requests_over(scan.endpoints_of(index, [3000.0], pair=5), [600.0]).withColumn("width", F.lit(50.0))
    met = scan.corridor_tiles(index, asked.select("request_id", "sx", "sy", "dx", "dy", "width")).select("request_id", "sx", "sy", "dx", "dy", "width", "tile", "n").localCheckpoint()
    near = scan.corridor_points(index, met)
    assert "GreaterThanOrEqual(tile" in near._jdf.queryExecution().executedPlan().toString()
    few = scan.corridor_tiles(index, asked.select("request_id", "sx", "sy", "dx", "dy", "width"), few=True)
    assert sorted(r["tile"] for r in few.collect()) == sorted(r["tile"] for r in met.collect())
    on_all = orders.crossJoin(asked.select("sx", "sy", "dx", "dy")).where(g.segment_dist("x", "y", "sx", "sy", "dx", "dy") <= 50.0)
    assert sorted(r["id"] for r in near.collect()) == sorted(r["id"] for r in on_all.collect())
    assert scan.corridor_points(index, met.limit(0)).collect() == []
