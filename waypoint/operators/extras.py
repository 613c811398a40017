"""Extensions: the best K routes, points with a worth of their own, and a tighter bound from a sample."""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import geometry as g
from ..plans.tiles import broadcastable
from . import kernels


def best_stop_routes(near: kernels.Near, sx, sy, dx, dy, k: int, count: int, gain: np.ndarray | None = None) -> list[tuple[float, list[int]]]:
    """The ``count`` cheapest simple routes with ``k`` stops; cost is the length less the stops' gains.

    Depth first over simple prefixes. What is left costs at least the straight way to the destination
    less the largest gains of as many stops, so a prefix that cannot beat the count-th cost is cut.
    """
    gain = np.zeros(len(near.ids)) if gain is None else gain
    most = np.append(0.0, np.cumsum(np.sort(gain)[::-1][:k]))
    rest = kernels.distance(near.x, near.y, dx, dy)
    heap: list[tuple[float, tuple[int, ...], list[int]]] = []

    def worst() -> float:
        return -heap[0][0] if len(heap) == count else kernels.INF

    def extend(prefix: list[int], x: float, y: float, cost: float) -> None:
        left = k - len(prefix)
        hop = kernels.distance(near.x, near.y, x, y)
        reached = cost + hop - gain
        least = reached + rest - most[left - 1]
        for p in np.lexsort((near.ids, least)):
            if least[p] > worst():
                break
            if p in prefix:
                continue
            now = [*prefix, int(p)]
            if left == 1:
                item = (-float(reached[p] + rest[p]), tuple(-int(near.ids[i]) for i in now), now)
                (heapq.heappush if len(heap) < count else heapq.heappushpop)(heap, item)
            else:
                extend(now, float(near.x[p]), float(near.y[p]), float(reached[p]))

    if k and len(near.ids) >= k:
        extend([], sx, sy, 0.0)
    return [(-c, route) for c, _, route in sorted(heap, reverse=True)]


def best_autonomy_routes(near: kernels.Near, sx, sy, dx, dy, a: float, count: int, bound: float = kernels.INF) -> list[tuple[float, list[int]]]:
    """The ``count`` shortest simple routes with hops of at most ``a`` and length at most ``bound``.

    Prefixes leave the heap by length so far plus straight distance to go, so finished routes come in order.
    """
    rest = kernels.distance(near.x, near.y, dx, dy)
    heap: list[tuple[float, tuple[int, ...], tuple[int, ...], float, bool]] = [(float(kernels.distance(sx, sy, dx, dy)), (), (), 0.0, False)]
    out: list[tuple[float, list[int]]] = []
    while heap and len(out) < count:
        least, _, path, g_, done = heapq.heappop(heap)
        if done:
            out.append((g_, list(path)))
            continue
        x, y = (sx, sy) if not path else (float(near.x[path[-1]]), float(near.y[path[-1]]))
        last = float(kernels.distance(x, y, dx, dy))
        ids = lambda p: tuple(int(near.ids[i]) for i in p)
        if last <= a and g_ + last <= bound:
            heapq.heappush(heap, (g_ + last, ids(path), path, g_ + last, True))
        hop = kernels.distance(near.x, near.y, x, y)
        for p in np.flatnonzero((hop <= a) & (g_ + hop + rest <= bound)).tolist():
            if p not in path:
                heapq.heappush(heap, (float(g_ + hop[p] + rest[p]), ids((*path, p)), (*path, p), float(g_ + hop[p]), False))
    return out


def refuelled_route(near: kernels.Near, sx, sy, dx, dy, a: float, boost: np.ndarray, bound: float = kernels.INF) -> tuple[list[int] | None, float]:
    """The shortest route where a hop from a point may be longer than ``a`` by what that point adds.

    A route without refuelling is one with it, so the plain heuristics' lengths still bound the ellipse.
    """
    found, length, _ = kernels.exact_autonomy(near, sx, sy, dx, dy, a, bound, True, boost)
    return found, length


def top_routes(survivors: DataFrame, requests: DataFrame, count: int, gain: str | None = None) -> DataFrame:
    """``request_id, rank, cost, route`` (ids) of each request's ``count`` cheapest routes with ``stops`` stops, or shortest ones with its ``autonomy``.

    ``survivors(request_id, id, x, y)`` must hold every point of an ellipse as long as the count-th
    known length (plus, with gains, the sum of the ``stops`` largest gains), else routes could be lost.
    """

    def run(key, asked: pd.DataFrame, own: pd.DataFrame) -> pd.DataFrame:
        out = []
        for r in asked.itertuples(index=False):
            order = np.lexsort((own["y"], own["x"], own["id"]))
            own = own.iloc[order].reset_index(drop=True)
            near = kernels.Near(own["id"].to_numpy(np.int64), own["x"].to_numpy(float), own["y"].to_numpy(float))
            worth = own["gain"].to_numpy(float) if gain else None
            if not pd.isna(r.autonomy):
                found = best_autonomy_routes(near, r.sx, r.sy, r.dx, r.dy, r.autonomy, count)
            else:
                found = best_stop_routes(near, r.sx, r.sy, r.dx, r.dy, int(r.stops), count, worth)
            out += [(r.request_id, i + 1, cost, [int(near.ids[p]) for p in route]) for i, (cost, route) in enumerate(found)]
        return pd.DataFrame(out, columns=["request_id", "rank", "cost", "route"])

    worth = F.col(gain).cast("double") if gain else F.lit(0.0)
    own = survivors.select(F.col("request_id").alias("of_request"), "id", "x", "y", worth.alias("gain"))
    return requests.groupBy("request_id").cogroup(own.groupBy("of_request")).applyInPandas(run, "request_id long, rank int, cost double, route array<long>")


def nth_insertion_bound(points: DataFrame, requests: DataFrame, count: int) -> DataFrame:
    """A valid length for the count-th best one-stop route of each request: ``request_id, length``.

    The ``count`` least focal sums are the ``count`` best one-stop routes themselves.
    """
    rows = points.crossJoin(broadcastable(requests.select("request_id", "sx", "sy", "dx", "dy"))).select("request_id", "id", g.focal_sum("x", "y", "sx", "sy", "dx", "dy").alias("length"))
    rank = F.row_number().over(Window.partitionBy("request_id").orderBy("length", "id"))
    return rows.withColumn("rank", rank).where(F.col("rank") <= count).groupBy("request_id").agg(F.max("length").alias("length"))


def tighten_bound(points: DataFrame, requests: DataFrame, bounds: DataFrame, parts: int = 16) -> DataFrame:
    """A shorter valid bound ``request_id, length`` from an exact search on a hash sample of the ellipses.

    A route over a sample is a route, so its length bounds the optimum; use it before the whole search
    where the ellipses are large.
    """
    from .framework import as_index, exact_routes

    sample = points.where(F.pmod(F.xxhash64("id"), F.lit(parts)) == 0)
    found = exact_routes(as_index(sample), requests, bounds)
    return bounds.join(found.where("better").select("request_id", F.col("length").alias("short")), "request_id", "left").select("request_id", F.least("length", "short").alias("length"))
