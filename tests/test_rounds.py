"""Reachability over linked cells, and batches whose points are many."""

import time

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from waypoint.functions import geometry as g
from waypoint.operators import framework, kernels
from waypoint.operators.rounds import reachable
from waypoint.plans import scan
from waypoint.plans.tiles import build_tiles
from waypoint.sources.points import POINTS, REQUESTS, endpoints, ends


def table(spark, xs, ys):
    return spark.createDataFrame(pd.DataFrame({"id": np.arange(len(xs)), "x": np.asarray(xs, float), "y": np.asarray(ys, float)}), POINTS)


def chain(xs, ys, s, d, a):
    """Whether hops of at most ``a`` over the points lead from s to d, one point at a time."""
    seen, todo = np.zeros(len(xs), bool), [s]
    while todo:
        px, py = todo.pop()
        if np.sqrt((px - d[0]) ** 2 + (py - d[1]) ** 2) <= a:
            return True
        fresh = np.flatnonzero(~seen & (np.sqrt((xs - px) ** 2 + (ys - py) ** 2) <= a))
        seen[fresh] = True
        todo += [(float(xs[i]), float(ys[i])) for i in fresh]
    return False


def sets():
    rng = np.random.default_rng(4)
    for n, a in ((60, 1400.0), (300, 600.0)):  # near the density at which chains break
        yield rng.uniform(0, 10_000, n), rng.uniform(0, 10_000, n), a
    # A lattice whose hops are exactly the autonomy, and one whose hops are a little longer.
    x, y = (v.ravel().astype(float) for v in np.meshgrid(np.arange(0, 10_000, 1000), np.arange(0, 10_000, 1000)))
    yield x, y, 1000.0
    yield x, y, 999.999
    # Clumps whose nearest points are almost as far apart as the autonomy: boxes of larger parts leave it open.
    clump = rng.uniform(-1, 1, (40, 2))
    clump[:2] = (-1, 0), (1, 0)
    centres = np.array([(100 + 502.0 * i, 5000.0) for i in range(19)])
    both = (centres[:, None, :] + clump[None]).reshape(-1, 2)
    yield both[:, 0], both[:, 1], 500.0
    yield both[:, 0], both[:, 1], 499.9999


@pytest.mark.parametrize("case", range(6))
def test_reachable_equals_a_walk_over_points(spark, case):
    xs, ys, a = list(sets())[case]
    rng = np.random.default_rng(case)
    ends = [(rng.uniform(0, 10_000, 2), rng.uniform(0, 10_000, 2)) for _ in range(6)] + [((xs[i], ys[i]), (xs[j], ys[j])) for i, j in rng.integers(0, len(xs), (6, 2))]
    rows = [(i, float(s[0]), float(s[1]), None, float(d[0]), float(d[1]), None, a, None, "greedy_reach") for i, (s, d) in enumerate(ends)]
    got = {r["request_id"]: r["feasible"] for r in reachable(build_tiles(table(spark, xs, ys), "grid"), spark.createDataFrame(rows, REQUESTS)).collect()}
    assert got == {i: chain(xs, ys, s, d, a) for i, (s, d) in enumerate(ends)}


def test_reachable_does_not_pair_points(spark):
    """60,000 points of one neighbourhood: nearly four thousand million pairs."""
    rng = np.random.default_rng(9)
    xs, ys = rng.uniform(0, 1500, 60_000), rng.uniform(0, 1500, 60_000)
    rows = [(0, 0.0, 0.0, None, 1500.0, 1500.0, None, 600.0, None, "greedy_reach"), (1, 0.0, 0.0, None, 9000.0, 9000.0, None, 600.0, None, "greedy_reach")]
    began = time.perf_counter()
    got = {r["request_id"]: r["feasible"] for r in reachable(build_tiles(table(spark, xs, ys), "grid"), spark.createDataFrame(rows, REQUESTS)).collect()}
    assert got == {0: True, 1: False}
    assert time.perf_counter() - began < 60


def test_a_corridor_is_told_by_its_points_not_by_its_tiles(spark, monkeypatch):
    """Wide tiles hold many more points than the corridor through them, which one task can hold."""
    rng = np.random.default_rng(5)
    index = build_tiles(table(spark, rng.uniform(0, 10_000, 40_000), rng.uniform(0, 10_000, 40_000)), "grid", cell=2000.0)
    rows = [(i, 1000.0, 5000.0, None, 4000.0, 5000.0 + i, None, 400.0, None, m) for i, m in enumerate(framework.AUTONOMY_METHODS)]
    asked = spark.createDataFrame(rows, REQUESTS)
    want = sorted(map(tuple, framework.initial_routes(index, asked, engine="local").select("request_id", "status", "length", "route").collect()))
    monkeypatch.setattr(framework, "_in_rounds", lambda *a: pytest.fail("went to the rounds"))
    got = framework.initial_routes(index, asked, local_points=5000)
    assert sorted(map(tuple, got.select("request_id", "status", "length", "route").collect())) == want


def test_exact_stops_of_many_points_are_bounded_by_few():
    """Hop tables of 60,000 points would take over ten thousand million distances; the answer is that of the few points it can be made of."""
    rng = np.random.default_rng(6)
    near = kernels.Near(np.arange(60_000), rng.uniform(0, 3000, 60_000), rng.uniform(-150, 150, 60_000))
    began = time.perf_counter()
    found, length = kernels.exact_stops(near, 0.0, 0.0, 3000.0, 0.0, 4, 3015.0)
    assert time.perf_counter() - began < 10
    few = np.flatnonzero(kernels.distance(near.x, near.y, 0, 0) + kernels.distance(near.x, near.y, 3000, 0) <= length * (1 + 1e-12))
    again = kernels._exact_stops(kernels.Near(near.ids[few], near.x[few], near.y[few]), 0.0, 0.0, 3000.0, 0.0, 4, 3015.0, "forbid")
    assert len(set(found)) == 4 and again[1] == length


def test_ascending_is_a_sort_by_key_and_id():
    rng = np.random.default_rng(7)
    key, ids = rng.integers(0, 40, 3000).astype(float), rng.permutation(3000)
    assert list(kernels.ascending(key, ids, 5)) == np.lexsort((ids, key)).tolist()


def test_boxes_lose_no_tile_of_a_region(spark):
    rng = np.random.default_rng(8)
    index = build_tiles(table(spark, rng.uniform(0, 10_000, 3000), rng.uniform(0, 10_000, 3000)), "grid", cell=200.0)
    ends = rng.uniform(0, 10_000, (12, 4))
    ends[0, 2:], ends[1, 2], ends[2, 3] = ends[0, :2], ends[1, 0], ends[2, 1]  # no chord, and chords along an axis
    over = [1.0, 1.0 + 1e-9, 1.02, 1.5]
    rows = [(i, *map(float, e), float(np.hypot(e[0] - e[2], e[1] - e[3]) * over[i % 4]), [0.0, 7.0, 300.0][i % 3]) for i, e in enumerate(ends)]
    asked = spark.createDataFrame(rows, "request_id long, sx double, sy double, dx double, dy double, length double, width double")
    for met, test in (
        (scan.ellipse_nodes(index.directory, asked, F.col("length")), g.rect_ellipse_mindist("sx", "sy", "dx", "dy") <= F.col("length")),
        (scan.corridor_tiles(index, asked), g.rect_segment_mindist("sx", "sy", "dx", "dy") <= F.col("width")),
    ):
        want = index.directory.crossJoin(asked).where(test).select("request_id", "tile").collect()
        assert sorted(met.select("request_id", "tile").collect()) == sorted(want) and want


def test_alike_requests_share_the_least_bound(spark):
    rng = np.random.default_rng(10)
    index = build_tiles(table(spark, rng.uniform(0, 10_000, 4000), rng.uniform(0, 10_000, 4000)), "grid")
    rows = [(i, 1000.0, 5000.0, None, 4000.0, 5000.0, None, 500.0, None, m) for i, m in enumerate(framework.AUTONOMY_METHODS)]
    asked = spark.createDataFrame(rows, REQUESTS)
    bounds = framework.initial_routes(index, asked).select("request_id", "length")
    for engine in ("local", "rounds"):
        both = framework.exact_routes(index, asked.drop("method"), bounds, engine=engine)
        alone = [framework.exact_routes(index, asked.drop("method").where(F.col("request_id") == i), bounds, engine=engine) for i in (0, 1)]
        of = lambda rows: sorted((r["request_id"], r["better"], round(r["length"], 9), r["survivors"]) for r in rows)
        assert of(both.collect()) == of([r for a in alone for r in a.collect()])


def test_ends_are_looked_for_on_rings(spark, monkeypatch):
    """The ends of a walk over all points, found among a few of the points that all starts times all points are."""
    rng = np.random.default_rng(11)
    xs, ys = np.tile(rng.uniform(0, 10_000, 5000), 4), np.tile(rng.uniform(0, 10_000, 5000), 4)  # four points to a place
    points, targets, pairs, met = table(spark, xs, ys), [500.0, 3000.0, 20_000.0], 7, []
    want = []
    for pair in range(pairs):
        s = (len(xs) - 1) * pair // pairs
        off = np.sqrt((xs - xs[s]) ** 2 + (ys - ys[s]) ** 2)
        want += [(pair, t, s, xs[s], ys[s], d := int(np.argmin(np.abs(off - t))), xs[d], ys[d]) for t in targets]
    assert sorted(map(tuple, endpoints(points, targets, pairs).collect())) == want
    monkeypatch.setattr(scan, "ends", lambda rows: met.append(rows.count()) or ends(rows))
    for index in (build_tiles(points, "slab"), build_tiles(points, "grid", cell=200.0)):
        assert sorted(map(tuple, scan.endpoints_of(index, targets, pairs).collect())) == want
        assert tuple(scan.endpoints_of(index, targets, pairs, pair=2).where("target = 3000").first()) == want[7]
    assert max(met) < len(xs) * len(targets) * pairs / 5


def test_few_boxes_come_to_the_distance_from_a_chord(spark, monkeypatch):
    """Plain tests leave little beside what a slanting corridor meets, and lose none of it."""
    rng = np.random.default_rng(12)
    index = build_tiles(table(spark, rng.uniform(0, 10_000, 20_000), rng.uniform(0, 10_000, 20_000)), "grid", cell=200.0)
    asked = spark.createDataFrame([(0, 500.0, 700.0, 9000.0, 8000.0, 30.0), (1, 9000.0, 1000.0, 2000.0, 8000.0, 0.0), (2, 5000.0, 5000.0, 5000.0, 5000.0, 90.0)], "request_id long, sx double, sy double, dx double, dy double, width double")
    left, keep = [], scan.keep
    monkeypatch.setattr(scan, "keep", lambda rows: left.append((kept := keep(rows)).count()) or kept)
    got = sorted(map(tuple, scan.corridor_tiles(index, asked).select("request_id", "tile").collect()))
    want = index.directory.crossJoin(asked).where(g.rect_segment_mindist("sx", "sy", "dx", "dy") <= F.col("width")).select("request_id", "tile")
    assert got == sorted(map(tuple, want.collect())) and len(got) <= left[0] < 1.2 * len(got)
