"""The in-task searches against the worked fixtures and exhaustive search."""

import time

import numpy as np
import pytest

from waypoint.operators import kernels as k


def near(points):
    return k.Near(np.array([p[0] for p in points], np.int64), np.array([p[1] for p in points], float), np.array([p[2] for p in points], float))


def length(n, s, d, stops):
    return k.length_of([s, *((n.x[i], n.y[i]) for i in stops), d])


def ids(n, stops):
    return [int(n.ids[i]) for i in stops]


X1 = [(1, 3.6, 1.5), (2, 7, 1.6), (3, 2.4, -0.1), (4, 6, -0.1)]
X2 = [(1, 5, 0.5), (2, 6, -0.8), (3, 7.5, 1.0), (4, 2.5, 0.95)]
X3 = [(1, 5, 0), (2, 5.1, 0), (3, 5, 6), (4, 5, -6)]
X4 = [(1, 1, 0.05), (2, 0.5, 0.2), (3, 4, 0.05), (4, 7, 0.05)]
X5 = [(1, 3.2, -1.2), (2, 1.5, 3), (3, 4, 5), (4, 7.5, 4.2), (5, 9, 1.5)]
X6 = [(1, 7.9, 4.9), (2, 4.9, 1.6), (3, 0, 4), (4, 4.7, 4.6), (5, 3.7, 4.6), (6, 2.7, 4.8)]
X8 = [(1, 2, 0), (2, 2, 0), (3, 1, 0), (4, 3, 0)]


def test_greedy_misses_the_best_route():
    n = near(X1)
    g = k.greedy_reach(n, 0, 0, 9, 0, 4)
    assert ids(n, g.stops) == [1, 2] and length(n, (0, 0), (9, 0), g.stops) == pytest.approx(9.862719965)
    s = k.split_segments(n, 0, 0, 9, 0, 4)
    assert ids(n, s.stops) == [3, 4] and s.nn_calls == 2
    found, best, _ = k.exact_autonomy(n, 0, 0, 9, 0, 4)
    assert ids(n, found) == [3, 4] and best == pytest.approx(9.003748634)


def test_chord_baseline_and_insertions():
    n = near(X2)
    lengths = [length(n, (0, 0), (10, 0), k.chord_nearest(n, 0, 0, 10, 0, 3, o).stops) for o in ("rank", "projection")]
    assert lengths == pytest.approx([18.138105966, 10.933930541])
    for key in ("diversion", "focal_sum"):
        stops = k.insert_stops(n, 0, 0, 10, 0, 3, key).stops
        assert ids(n, stops) == [4, 1, 3] and length(n, (0, 0), (10, 0), stops) == pytest.approx(10.456685144)


def test_walks_and_distinct_stops():
    n = near(X3)
    assert k.exact_stops(n, 0, 0, 10, 0, 4, repeats="allow")[1] == pytest.approx(10.2)
    found, best = k.exact_stops(n, 0, 0, 10, 0, 4)
    assert sorted(ids(n, found)) == [1, 2, 3, 4] and best == pytest.approx(27.721332627)  # the middle two tie
    stops = k.insert_stops(n, 0, 0, 10, 0, 4, "diversion").stops
    assert ids(n, stops) == [3, 1, 4, 2] and length(n, (0, 0), (10, 0), stops) == pytest.approx(30.711082951)


def test_short_leg_bias_of_the_focal_sum():
    n = near(X4)
    assert length(n, (0, 0), (10, 0), k.insert_stops(n, 0, 0, 10, 0, 3, "diversion").stops) == pytest.approx(10.001665857)
    assert ids(n, k.insert_stops(n, 0, 0, 10, 0, 3, "focal_sum").stops) == [2, 1, 3]


def test_backtracking_and_infeasible():
    n = near(X5)
    g, s = k.greedy_reach(n, 0, 0, 10, 0, 3.7), k.split_segments(n, 0, 0, 10, 0, 3.7)
    assert ids(n, g.stops) == ids(n, s.stops) == [2, 3, 4, 5] and (g.nn_calls, s.nn_calls) == (5, 85)
    assert k.exact_autonomy(n, 0, 0, 10, 0, 3.7)[1] == pytest.approx(15.037393379)
    assert k.greedy_reach(n, 0, 0, 10, 0, 3.0).status == "infeasible"
    out = k.split_segments(n, 0, 0, 10, 0, 3.0)
    assert out.status == "infeasible" and out.nn_calls == 325
    assert k.split_segments(n, 0, 0, 10, 0, 3.0, budget=50).status == "budget_exhausted"


def test_split_is_not_optimal():
    n = near(X6)
    assert length(n, (0, 3), (10, 3), k.split_segments(n, 0, 3, 10, 3, 3.7).stops) == pytest.approx(11.881821658)
    found, best, _ = k.exact_autonomy(n, 0, 3, 10, 3, 3.7)
    assert ids(n, found) == [6, 4, 1] and best == pytest.approx(11.300963460)


def test_duplicates_and_collinear_points():
    n = near(X8)
    assert k.exact_stops(n, 0, 0, 4, 0, 2)[1] == pytest.approx(4)
    assert len(k.greedy_reach(n, 0, 0, 4, 0, 1).stops) == 3 and len(k.split_segments(n, 0, 0, 4, 0, 1).stops) == 4


@pytest.mark.parametrize("seed", range(40))
def test_against_exhaustive_search(seed):
    rng = np.random.default_rng(seed)
    n = near([(i, *rng.uniform(0, 10, 2)) for i in range(7)])
    s, d = (0.0, 5.0), (10.0, 5.0)
    a = float(rng.uniform(2.5, 5))
    want, best = k.exhaustive_autonomy(n, *s, *d, a)
    g, p = k.greedy_reach(n, *s, *d, a), k.split_segments(n, *s, *d, a, budget=100_000)
    assert (g.status == "infeasible") == (p.status == "infeasible") == (want is None)
    if want is not None:
        for out in (g, p):
            path = [s, *((n.x[i], n.y[i]) for i in out.stops), d]
            assert all(k.distance(*u, *v) <= a for u, v in zip(path, path[1:], strict=False)) and len(set(out.stops)) == len(out.stops)
            bound = k.length_of(path)
            found, l, _ = k.exact_autonomy(n, *s, *d, a, bound * (1 + 1e-9))
            assert min(l, bound) == pytest.approx(best)
            # No point of any route as short lies outside the ellipse.
            inside = k.distance(n.x, n.y, *s) + k.distance(n.x, n.y, *d) <= bound * (1 + 1e-12)
            assert all(inside[i] for i in found or [])
    last = 0.0
    for stops in (1, 2, 3, 4):
        _, want_l = k.exhaustive_stops(n, *s, *d, stops)
        found, l = k.exact_stops(n, *s, *d, stops)
        assert l == pytest.approx(want_l) and len(set(found)) == stops and l >= last - 1e-9
        assert k.exact_stops(n, *d, *s, stops)[1] == pytest.approx(l)
        assert k.exact_stops(n, *s, *d, stops, repeats="allow")[1] <= l + 1e-9
        for key in ("diversion", "focal_sum", "detour"):
            assert length(n, s, d, k.insert_stops(n, *s, *d, stops, key).stops) >= l - 1e-9
        last = l


def test_per_edge_gives_the_same_route_for_more_calls():
    rng = np.random.default_rng(3)
    n = near([(i, *rng.uniform(0, 10, 2)) for i in range(40)])
    one, many = k.insert_stops(n, 0, 5, 10, 5, 5, "diversion"), k.insert_stops(n, 0, 5, 10, 5, 5, "diversion", per_edge=True)
    assert one.stops == many.stops and (one.nn_calls, many.nn_calls) == (5, 15)


def test_no_points_and_too_many_stops():
    n = near([])
    assert k.greedy_reach(n, 0, 0, 9, 0, 4).status == "infeasible"
    assert k.split_segments(n, 0, 0, 9, 0, 4).status == "infeasible"
    assert k.insert_stops(n, 0, 0, 9, 0, 1, "diversion").status == "infeasible"
    assert k.exact_stops(n, 0, 0, 9, 0, 0) == ([], 9.0) and k.exact_stops(n, 0, 0, 9, 0, 2)[0] is None


def test_exact_autonomy_searches_places_not_their_copies():
    """Sixty copies of a place are one node: the same route by least ids, and no more points expanded."""
    rng = np.random.default_rng(7)
    x, y = rng.uniform(0, 10, 80), rng.uniform(0, 10, 80)
    one = k.exact_autonomy(k.Near(np.arange(80), x, y), 0.0, 0.0, 10.0, 10.0, 3.0)
    many = k.Near(np.arange(80 * 60), np.tile(x, 60), np.tile(y, 60))
    found, length, expanded = k.exact_autonomy(many, 0.0, 0.0, 10.0, 10.0, 3.0)
    assert one[0] and [int(many.ids[i]) for i in found] == one[0] and (length, expanded) == one[1:]


def test_bands_give_the_order_of_a_sort():
    rng = np.random.default_rng(15)
    lattice = [v.ravel().astype(float) for v in np.meshgrid(np.arange(0, 10_000, 500), np.arange(0, 10_000, 500))]
    for x, y in ((rng.uniform(0, 1e4, 900), rng.uniform(0, 1e4, 900)), lattice, (np.full(50, 5.0), np.full(50, 7.0)), (rng.uniform(0, 1e4, 200), np.full(200, 5000.0)), (np.zeros(0), np.zeros(0))):
        n = k.Near(rng.permutation(len(x)), x, y)
        for s, d in (((0.0, 0.0), (9000.0, 7000.0)), ((5.0, 7.0), (5.0, 7.0))):
            for leg in (*rng.uniform(-5000, 15_000, (4, 4)).tolist(), (*s, *d), (3.0, 3.0, 3.0, 3.0)):
                got = list(k.Bands(n, *s, *d).ascending(*leg))
                key = k.segment_distance(n.x, n.y, *leg)
                assert got == [(key[i], i) for i in np.lexsort((n.ids, key))]


def test_a_split_looks_only_at_what_lies_near_its_leg():
    """1,400 nearest points among 180,000, sixty to a place: a key of every point for each took 12 seconds."""
    rng = np.random.default_rng(1)
    x, y = (np.repeat(v, 60) for v in (rng.uniform(0, 3000, 3000), rng.uniform(-55, 55, 3000)))
    n = k.Near(np.arange(len(x)), x, y)
    began = time.process_time()
    out = k.split_segments(n, 0.0, 0.0, 3000.0, 0.0, 200.0)
    assert out.status == "found" and out.nn_calls > 1000
    assert time.process_time() - began < 4
