"""Page counts against a plain count of boxes."""

import math

from waypoint.operators import framework
from waypoint.operators.kernels import Search
from waypoint.plans.tiles import build_tiles
from waypoint.sources.points import REQUESTS


def _grid(spark):
    from pyspark.sql import functions as F

    return spark.range(400).select("id", (F.col("id") % 20 * 500.0).alias("x"), (F.floor(F.col("id") / 20) * 500.0).alias("y"))


def test_pages_that_were_not_counted_are_null(spark):
    index = build_tiles(_grid(spark), "slab")
    asked = spark.createDataFrame([(0, 100.0, 100.0, None, 9000.0, 9000.0, None, 900.0, None, "greedy_reach")], REQUESTS)
    pages = [framework.find_routes(index, asked, exact=False, levels=b)[0].first()["pages_step1"] for b in (None, index.levels())]
    assert pages[0] is None and pages[1] > 0


def test_a_node_counts_once_per_search(spark):
    index = build_tiles(_grid(spark), "slab", page_bytes=240)
    boxes = [(r["xmin"], r["ymin"], r["xmax"], r["ymax"]) for r in index.levels(4).collect()]
    gap = lambda b, x, y: math.hypot(max(b[0] - x, 0, x - b[2]), max(b[1] - y, 0, y - b[3]))
    searches = [Search("distance", [(100.0, 100.0, 100.0, 100.0)], 700.0, (600.0, 600.0, 900.0)), Search("focal_sum", [(0.0, 0.0, 3000.0, 0.0), (3000.0, 0.0, 3000.0, 3000.0)], 3300.0)]
    rows = spark.createDataFrame([(7, framework._searches(searches))], f"request_id long, {framework._SEARCHES}")
    want = sum(gap(b, 100, 100) <= 700 and gap(b, 600, 600) <= 900 for b in boxes) + sum(min(gap(b, 0, 0) + gap(b, 3000, 0), gap(b, 3000, 0) + gap(b, 3000, 3000)) <= 3300 for b in boxes)
    assert framework.step1_pages(rows, index.levels(4)).first()["pages"] == want > 10


def test_searches_go_down_the_levels(spark):
    """No search meets all nodes, and none that it opens is lost: counts as by all boxes, without a product of both."""
    index = build_tiles(_grid(spark), "slab", page_bytes=48)
    boxes = [(r["xmin"], r["ymin"], r["xmax"], r["ymax"]) for r in index.levels(3).collect()]
    gap = lambda b, x, y: math.hypot(max(b[0] - x, 0, x - b[2]), max(b[1] - y, 0, y - b[3]))
    spots = [(i * 777.0 % 9500, i * 1234.0 % 9500, 250.0 * (i % 8)) for i in range(60)]
    rows = spark.createDataFrame([(i % 7, framework._searches([Search("distance", [(x, y, x, y)], reach)])) for i, (x, y, reach) in enumerate(spots)], f"request_id long, {framework._SEARCHES}")
    want = {}
    for i, (x, y, reach) in enumerate(spots):
        want[i % 7] = want.get(i % 7, 0) + sum(gap(b, x, y) <= reach for b in boxes)
    found = framework.step1_pages(rows, index.levels(3))
    assert {r["request_id"]: r["pages"] for r in found.collect()} == {k: n for k, n in want.items() if n}
    assert "NestedLoop" not in (plan := found._jdf.queryExecution().toString()) and "Cartesian" not in plan
