"""Measures do not depend on which engine the number of points chooses."""

import numpy as np
import pandas as pd

from waypoint.operators import framework as w
from waypoint.plans.tiles import TileIndex, build_tiles
from waypoint.session import keep
from waypoint.sources.points import POINTS, REQUESTS


def test_measures_of_both_engines(spark):
    """The engine of one task and the rounds, as a small and a large input choose them: the same calls and pages, and both take time."""
    rng = np.random.default_rng(16)
    xs, ys = rng.uniform(4000, 10_000, 300), rng.uniform(0, 10_000, 300)
    # From (0, 8000) on the way to (2000, 7600) the point nearest the aim is a dead end.
    xs, ys = np.append(xs, (650.0, 200.0, 800.0, 1400.0)), np.append(ys, (8000.0, 7350.0, 7100.0, 7300.0))
    index = build_tiles(spark.createDataFrame(pd.DataFrame({"id": np.arange(len(xs)), "x": xs, "y": ys}), POINTS), "slab", page_bytes=480)
    index = TileIndex(keep(index.points), index.directory)
    stops = ("stops_by_diversion", "stops_by_focal_sum", "stops_by_detour", "stops_by_diversion_per_edge", "chord_nearest")
    rows = [(0, 0.0, 8000.0, None, 2000.0, 7600.0, None, 700.0, None, "greedy_reach")]
    # A split, and a greedy request and a split that find no route, the split after its budget.
    rows += [(i, 6000.0, 8000.0, None, dx, 7000.0, None, a, None, m) for i, dx, a, m in ((1, 8000.0, 1500.0, "split_segments"), (3, 30_000.0, 700.0, "greedy_reach"), (4, 30_000.0, 700.0, "split_segments"))]
    rows += [(10 + i, 6000.0, 8000.0, None, 8000.0, 7000.0, None, None, 2, m) for i, m in enumerate(stops)] + [(15, 6000.0, 8000.0, None, 8000.0, 7000.0, None, None, 0, "chord_nearest")]
    asked, levels = keep(spark.createDataFrame(rows, REQUESTS)), keep(index.levels(5))
    small, large = ({r["request_id"]: r for r in w.find_routes(index, asked, levels=levels, local_points=n, budget=3)[0].collect()} for n in (10_000, 0))
    counted = ("status", "used", "nn_calls", "pages_step1", "n_stops")
    assert {i: [r[c] for c in counted] for i, r in large.items()} == {i: [r[c] for c in counted] for i, r in small.items()}
    assert [None if large[i]["l_exact"] is None else round(large[i]["l_exact"], 6) for i in small] == [None if r["l_exact"] is None else round(r["l_exact"], 6) for r in small.values()]
    assert small[0]["nn_calls"] == small[0]["n_stops"] + 1  # stepped back
    assert [small[i]["used"] for i in (1, 4)] == ["split_segments", "greedy_reach"]
    assert [small[i]["status"] for i in (3, 4)] == ["infeasible"] * 2 and small[3]["nn_calls"] > 100
    for r in (*small.values(), *large.values()):
        assert r["request_id"] == 15 or r["cpu_step1_ms"] > 0
        assert r["request_id"] in (3, 4, 15) or r["cpu_total_ms"] > r["cpu_step1_ms"]
