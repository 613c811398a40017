"""The experiment workloads: which requests, which methods, which measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .measures import averaged, with_pages
from .operators.framework import find_routes
from .plans.scan import endpoints_of
from .plans.tiles import stored_index
from .session import keep
from .sources.points import requests_over

AUTONOMIES, DISTANCES, STOPS = (200.0, 300.0, 400.0, 500.0, 600.0), (1000.0, 2000.0, 3000.0, 4000.0, 5000.0), (3, 4, 5, 6, 7)
_AUTONOMY, _STOPS = ("greedy_reach", "split_segments"), ("stops_by_diversion", "stops_by_focal_sum")

#: name -> (parameter that moves, autonomies, stops, distances, methods)
SWEEPS = {
    "autonomy": ("autonomy", AUTONOMIES, (), (3000.0,), _AUTONOMY),
    "autonomy_distance": ("target", (300.0,), (), DISTANCES, _AUTONOMY),
    "stops": ("stops", (), STOPS, (3000.0,), (*_STOPS, "chord_nearest")),
    "stops_distance": ("target", (), (5,), DISTANCES, _STOPS),
    "infeasible": ("autonomy", (200.0,), (), (3000.0,), _AUTONOMY),
    "per_edge": ("stops", (), STOPS, (3000.0,), ("stops_by_diversion", "stops_by_diversion_per_edge")),
    "size_autonomy": ("autonomy", (300.0,), (), (3000.0,), _AUTONOMY),
    "size_stops": ("stops", (), (5,), (3000.0,), _STOPS),
}


def run_sweep(spark: SparkSession, sf_dir: str, points: str, sweep: str, pairs: int = 10, repeats: str = "forbid", pages: bool = True, exact: bool = True) -> DataFrame:
    """One summary row per request: all pairs, values and methods of a sweep in one batch.

    ``pages=False`` leaves the page counts null, ``exact=False`` the exact routes and what is measured
    against them.
    """
    _, autonomies, stops, targets, methods = SWEEPS[sweep]
    index = stored_index(spark, sf_dir, points, "slab")
    ends = keep(endpoints_of(index, list(targets), pairs))
    requests = None
    for i, method in enumerate(methods):
        own = requests_over(ends, list(autonomies), list(stops), method).withColumn("request_id", F.col("request_id") * 16 + i)
        requests = own if requests is None else requests.unionByName(own)
    requests = keep(requests)
    levels = index.levels() if pages else None
    summary, _ = find_routes(index, requests, levels=levels, repeats=repeats, exact=exact)
    if pages:
        summary = with_pages(keep(summary), index, requests, levels)
    return keep(summary.join(requests.select("request_id", "pair", "target"), "request_id"))


def report(spark: SparkSession, sf_dir: str, points: str, sweep: str, pairs: int = 10, **options) -> DataFrame:
    """Averages per method asked for and value of the parameter that moves; ``fallbacks`` counts requests that another method answered."""
    moves = SWEEPS[sweep][0]
    rows = run_sweep(spark, sf_dir, points, sweep, pairs, **options)
    return averaged(rows.withColumn("value", F.col(moves).cast("double")), "method", "value")


def size_report(spark: SparkSession, sf_dir: str, sweep: str, sets: tuple[str, ...] = ("orders", "lineitem")) -> DataFrame:
    """The effect of the number of points: the same sweep on a smaller and a larger set."""
    rows = None
    for name in sets:
        n = stored_index(spark, sf_dir, name, "slab").directory.agg(F.sum("n").alias("points"))
        own = report(spark, sf_dir, name, sweep).crossJoin(F.broadcast(n)).withColumn("points_of", F.lit(name))
        rows = own if rows is None else rows.unionByName(own)
    return rows
