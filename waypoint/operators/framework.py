"""Three steps for a batch of requests: a quick valid route, the ellipse its length leaves, the exact route in it.

All requests go through each step together; their state is in columns, never in driver variables. Step 1
runs in one task per request on a corridor of points and reports whether the corridor was wide enough;
the few requests for which it was not come again with twice the width. Step 2 is a join with the tile
directory. Step 3 runs in one task where the survivors are few enough, else in distributed rounds.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import geometry as g
from ..measures import step1_pages
from ..plans.scan import SLACK, are_few, corridor_join, corridor_points, corridor_tiles, ellipse_nodes, points_near
from ..plans.tiles import TileIndex, broadcastable, build_tiles
from ..session import keep
from ..sources.points import SIDE
from . import kernels
from .nearest import in_blocks
from .rounds import _SEARCH, autonomy_rounds, greedy_rounds, insertion_rounds, reach, stops_rounds

#: Requests with more points than this, in a corridor or an ellipse, go to the distributed engine, with the same answers.
LOCAL_POINTS = 200_000
_EVERYTHING = 2 * SIDE
#: Points that a first corridor wider than the spacing asks for should hold at most, if they lie evenly.
_FIRST_POINTS = 20_000

AUTONOMY_METHODS = ("greedy_reach", "split_segments")
STOPS_METHODS = ("stops_by_diversion", "stops_by_focal_sum", "stops_by_detour", "stops_by_diversion_per_edge", "chord_nearest", "chord_nearest_rank")

_ROUTE = "route array<struct<id:long,x:double,y:double>>"
_SEARCHES = f"searches array<{_SEARCH}>"
_INITIAL = f"request_id long, status string, {_ROUTE}, length double, nn_calls long, {_SEARCHES}, need double, cpu_ms double"
_EXACT = f"request_id long, better boolean, {_ROUTE}, length double, survivors long, cpu_ms double"


def as_index(source: TileIndex | DataFrame, cell: float = 500.0) -> TileIndex:
    return source if isinstance(source, TileIndex) else build_tiles(source, "grid", cell=cell)


def check_requests(requests: DataFrame) -> DataFrame:
    """Requests must have exactly one of ``autonomy`` (positive, finite) and ``stops`` (not negative)."""
    autonomy, stops = F.col("autonomy"), F.col("stops")
    wrong = (autonomy.isNull() == stops.isNull()) | (autonomy <= 0) | F.isnan(autonomy) | (autonomy == float("inf")) | (stops < 0)
    bad = requests.where(wrong).limit(1).collect()
    if bad:
        raise ValueError(f"request {bad[0]['request_id']} needs a positive autonomy or a number of stops of at least 0, not both")
    return requests


def _near(points: pd.DataFrame) -> kernels.Near:
    return kernels.Near(points["id"].to_numpy(np.int64), points["x"].to_numpy(float), points["y"].to_numpy(float))


def _searches(found: list[kernels.Search]) -> list[dict]:
    circle = lambda f: (None, None, None) if f.circle is None else map(float, f.circle)
    return [{"kind": f.kind, "legs": [dict(zip(("ax", "ay", "bx", "by"), map(float, leg), strict=True)) for leg in f.legs], "reach": float(f.reach), **dict(zip(("cx", "cy", "radius"), circle(f), strict=True))} for f in found]


def _stops(near: kernels.Near, picked: list[int]) -> list[dict]:
    return [{"id": int(near.ids[i]), "x": float(near.x[i]), "y": float(near.y[i])} for i in picked]


def _solve_initial(near: kernels.Near, r, budget: int) -> tuple[kernels.Answer, float]:
    sx, sy, dx, dy = r.sx, r.sy, r.dx, r.dy
    if not pd.isna(r.autonomy):
        near = near.without(*(i for i in (r.s_id, r.d_id) if not pd.isna(i)))
        if kernels.distance(sx, sy, dx, dy) <= r.autonomy:
            answer = kernels.Answer("direct")
        elif r.method == "split_segments":
            answer = kernels.split_segments(near, sx, sy, dx, dy, r.autonomy, budget)
        else:
            answer = kernels.greedy_reach(near, sx, sy, dx, dy, r.autonomy)
    else:
        k = int(r.stops)
        near = near.without(*(i for i in (r.s_id, r.d_id) if not pd.isna(i)))
        if k == 0:
            answer = kernels.Answer("direct")
        elif r.method.startswith("chord_nearest"):
            answer = kernels.chord_nearest(near, sx, sy, dx, dy, k, "rank" if r.method.endswith("rank") else "projection")
        else:
            key = {"stops_by_focal_sum": "focal_sum", "stops_by_detour": "detour"}.get(r.method, "diversion")
            answer = kernels.insert_stops(near, sx, sy, dx, dy, k, key, r.method.endswith("per_edge"))
    path = [(sx, sy), *((float(near.x[i]), float(near.y[i])) for i in answer.stops), (dx, dy)]
    answer.stops = _stops(near, answer.stops)
    return answer, kernels.length_of(path)


def _per_request(requests: DataFrame, points: DataFrame, solve: Callable, schema: str) -> DataFrame:
    """One call per request with its own points; a request without any is called too."""

    def run(key, asked: pd.DataFrame, own: pd.DataFrame) -> pd.DataFrame:
        rows = [solve(r, own) for r in asked.itertuples(index=False)]
        return pd.DataFrame(rows, columns=names)

    names = [part.strip().split(" ")[0] for part in schema.replace(_ROUTE, "route x").replace(_SEARCHES, "searches x").split(",")]
    # By number, or the few bytes of requests with much work would be put into a task or two.
    dealt = requests.sparkSession.sparkContext.defaultParallelism * 4
    own = points.select(F.col("request_id").alias("of_request"), "id", "x", "y").repartition(dealt, "of_request")
    return requests.repartition(dealt, "request_id").groupBy("request_id").cogroup(own.groupBy("of_request")).applyInPandas(run, schema)


def _aims(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for block in in_blocks(batches):
        for _, own in block.groupby("request_id", sort=False):
            began = time.process_time()
            px, py, dx, dy, a = (own[c].to_numpy(float) for c in ("x", "y", "dx", "dy", "autonomy"))
            whole = kernels.distance(px, py, dx, dy)
            found = own[["request_id", "x", "y", "autonomy"]].assign(ox=px + (dx - px) * a / whole, oy=py + (dy - py) * a / whole, cpu_ms=0.0)
            found.iloc[0, -1] = (time.process_time() - began) * 1000
            yield found


def _infeasible(requests: DataFrame, stuck: list[DataFrame]) -> tuple[DataFrame, DataFrame]:
    """What ``greedy_reach`` answers where no route exists, and its searches: it takes each point that can be reached once and looks around it."""
    places = requests.select("request_id", F.col("sx").alias("x"), F.col("sy").alias("y"))
    for x in stuck:
        places = places.unionByName(x.select("request_id", "x", "y"))
    asked = places.join(broadcastable(requests.select("request_id", "dx", "dy", "autonomy")), "request_id")
    aims = keep(asked.mapInPandas(_aims, "request_id long, x double, y double, autonomy double, ox double, oy double, cpu_ms double"))
    leg = F.array(F.struct(F.col("ox").alias("ax"), F.col("oy").alias("ay"), F.col("ox").alias("bx"), F.col("oy").alias("by")))
    search = F.struct(F.lit("distance").alias("kind"), leg.alias("legs"), (2 * F.col("autonomy")).alias("reach"), F.col("x").alias("cx"), F.col("y").alias("cy"), F.col("autonomy").alias("radius"))
    spent = aims.groupBy("request_id").agg((F.count("*") - 1).alias("nn_calls"), F.sum("cpu_ms").alias("cpu_ms"))
    none = F.expr("cast(array() as array<struct<id:long,x:double,y:double>>)")
    rows = spent.select("request_id", F.lit("infeasible").alias("status"), none.alias("route"), F.lit(None).cast("double").alias("length"), "nn_calls", F.expr(f"cast(array() as array<{_SEARCH}>)").alias("searches"), F.lit(0.0).alias("need"), "cpu_ms")
    return rows, aims.select("request_id", search.alias("q"))


def _in_rounds(index: TileIndex, requests: DataFrame, budget: int) -> tuple[DataFrame, list[DataFrame]]:
    """Step 1 of requests whose points no task should hold, and searches ``(request_id, q)`` that are too many for an array.

    Requests that are infeasible for ``greedy_reach`` are told by reachability, which also says what it would have tried.
    """
    requests = keep(requests)
    out, others = [], []
    autonomy = requests.where("autonomy is not null")
    if not autonomy.isEmpty():
        greedy = autonomy.where("method <> 'split_segments'")
        possible, stuck = reach(index, greedy)
        possible = keep(possible)
        if stuck:
            rows, searches = _infeasible(greedy.join(possible.where("not feasible").select("request_id"), "request_id", "left_semi"), stuck)
            out.append(rows)
            others.append(searches)
        out.append(greedy_rounds(index, greedy.join(possible.where("feasible").select("request_id"), "request_id", "left_semi")))
        out.append(insertion_rounds(index, autonomy.where("method = 'split_segments'"), budget))
    stops = requests.where("stops is not null")
    if not stops.isEmpty():
        chord = stops.where(F.col("method").startswith("chord_nearest"))
        out.append(insertion_rounds(index, stops.where(~F.col("method").startswith("chord_nearest"))))
        out.append(_chords(index, chord))
    whole = out[0]
    for x in out[1:]:
        whole = whole.unionByName(x)
    return keep(whole), others


def _nearest_to_chords(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for block in in_blocks(batches):
        for _, own in block.groupby("request_id", sort=False):
            r, began = own.iloc[0], time.process_time()
            near = _near(own)
            found = kernels.chord_nearest(near, r.sx, r.sy, r.dx, r.dy, min(int(r.stops), len(own)), "rank").stops
            x, y = near.x[found], near.y[found]
            off, along = kernels.segment_distance(x, y, r.sx, r.sy, r.dx, r.dy), (x - r.sx) * (r.dx - r.sx) + (y - r.sy) * (r.dy - r.sy)
            spent = np.zeros(len(found))
            spent[:1] = (time.process_time() - began) * 1000
            yield pd.DataFrame({"request_id": int(r.request_id), "stops": int(r.stops), "method": r.method, "id": near.ids[found], "x": x, "y": y, "off": off, "along": along, "cpu_ms": spent})


def _chords(index: TileIndex, requests: DataFrame) -> DataFrame:
    """``chord_nearest`` by one ranked join per width, until the k-th point lies within it."""
    done, pending = [], keep(requests.select([c for c in requests.columns if c != "width"]).withColumn("width", F.lit(SIDE / 100)))
    rank = F.row_number().over(Window.partitionBy("request_id").orderBy("off", "id"))
    while not pending.isEmpty():
        own = F.col("id").eqNullSafe(F.col("s_id")) | F.col("id").eqNullSafe(F.col("d_id"))
        met = corridor_join(index, pending).where(~own & (F.col("stops") > 0)).select("request_id", "stops", "method", "sx", "sy", "dx", "dy", "id", "x", "y")
        met = keep(met.mapInPandas(_nearest_to_chords, "request_id long, stops int, method string, id long, x double, y double, off double, along double, cpu_ms double"))
        near = met.withColumn("rank", rank).where(F.col("rank") <= F.col("stops"))
        place = F.when(F.col("method").endswith("rank"), F.col("rank").cast("double")).otherwise(F.col("along"))
        found = keep(near.groupBy("request_id").agg(F.sort_array(F.collect_list(F.struct(place.alias("place"), "id", "x", "y"))).alias("p"), F.max("off").alias("reach")))
        both = pending.join(found, "request_id", "left").join(met.groupBy("request_id").agg(F.sum("cpu_ms").alias("cpu_ms")), "request_id", "left")
        full = (F.coalesce(F.size("p"), F.lit(0)) >= F.col("stops")) | (F.col("stops") == 0)
        final = full | (F.col("width") >= _EVERYTHING)
        route = F.coalesce(F.transform("p", lambda q: F.struct(q["id"].alias("id"), q["x"].alias("x"), q["y"].alias("y"))), F.expr("cast(array() as array<struct<id:long,x:double,y:double>>)"))
        legs = F.array(F.struct(F.col("sx").alias("ax"), F.col("sy").alias("ay"), F.col("dx").alias("bx"), F.col("dy").alias("by")))
        none = F.lit(None).cast("double")
        search = F.array(F.struct(F.lit("distance").alias("kind"), legs.alias("legs"), F.coalesce("reach", F.lit(0.0)).alias("reach"), none.alias("cx"), none.alias("cy"), none.alias("radius")))
        rows = both.where(final).withColumn("route", F.when(full, route).otherwise(F.slice(route, 1, 0)))
        path = F.concat(F.array(F.struct(F.col("sx").alias("x"), F.col("sy").alias("y"))), F.transform("route", lambda q: F.struct(q["x"].alias("x"), q["y"].alias("y"))), F.array(F.struct(F.col("dx").alias("x"), F.col("dy").alias("y"))))
        made = F.when(full & (F.col("stops") > 0), 1).otherwise(0)
        status = F.when(F.col("stops") == 0, "direct").when(full, "found").otherwise("infeasible")
        done.append(rows.select("request_id", status.alias("status"), "route", F.when(full, g.route_length(path)).alias("length"), made.cast("long").alias("nn_calls"), F.slice(search, F.lit(1), made.cast("int")).alias("searches"), F.lit(0.0).alias("need"), F.coalesce("cpu_ms", F.lit(0.0)).alias("cpu_ms")))
        pending = keep(both.where(~final).select(pending.columns).withColumn("width", F.least(F.col("width") * 4, F.lit(_EVERYTHING))))
    whole = done[0] if done else None
    for x in done[1:]:
        whole = whole.unionByName(x)
    return whole if whole is not None else requests.sparkSession.createDataFrame([], _INITIAL)


def initial_routes(index: TileIndex, requests: DataFrame, budget: int = 2000, width: float | None = None, engine: str = "auto", local_points: int = LOCAL_POINTS, others: list[DataFrame] | None = None) -> DataFrame:
    """Step 1: ``request_id, status, route, length, nn_calls, searches, need, cpu_ms, method``.

    Status: ``direct``, ``found`` or ``infeasible``. A split search that spends its budget proves
    nothing; such requests are answered by ``greedy_reach``, which ``method`` then says, and the calls,
    searches and time already spent count. ``engine``: ``local``, ``rounds``, or ``auto``, by points; status,
    route, calls and searches do not depend on it. ``cpu_ms`` is the processor's time for looking at points. An infeasible
    request's searches in rounds, one for each point in reach, are put into ``others`` as ``(request_id, q)``.
    """
    spark = requests.sparkSession
    total, tiles = index.directory.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*")).first()
    base = 2 * (8 * SIDE * SIDE / max(1, total)) ** 0.5 if width is None else width
    # Half the autonomy is wide enough for sparse points; among dense ones so wide a corridor holds far more than a search needs.
    chord = g.dist("sx", "sy", "dx", "dy")
    dense = _FIRST_POINTS * SIDE * SIDE / max(1, total) / (2 * (chord + base))
    ahead = F.coalesce(F.least(F.col("autonomy") / 2, dense), F.lit(0.0))
    none = F.expr(f"cast(array() as array<{_SEARCH}>)")
    pending = check_requests(requests).withColumn("width", F.least(F.lit(_EVERYTHING), F.greatest(F.lit(base), ahead)))
    pending = keep(pending.withColumns({"spent_calls": F.lit(0).cast("long"), "spent_searches": none, "spent_ms": F.lit(0.0)}))
    few = are_few(pending, tiles)
    parts = []

    def solve(r, own: pd.DataFrame):
        began = time.process_time()
        answer, length = _solve_initial(_near(own), r, budget)
        found = answer.status in ("direct", "found")
        spent = (time.process_time() - began) * 1000
        return r.request_id, answer.status, answer.stops if found else [], length if found else None, answer.nn_calls, _searches(answer.searches), min(answer.need, 1e300), spent

    def settled(answers: DataFrame, asked: DataFrame) -> DataFrame:
        rows = answers.join(asked.select("request_id", "method", "spent_calls", "spent_searches", "spent_ms"), "request_id")
        return rows.select("request_id", "status", "route", "length", (F.col("nn_calls") + F.col("spent_calls")).alias("nn_calls"), F.concat("spent_searches", "searches").alias("searches"), "need", (F.col("cpu_ms") + F.col("spent_ms")).alias("cpu_ms"), "method")

    plain = [c for c in requests.columns]
    at = ("request_id", "sx", "sy", "dx", "dy", "width")
    while True:
        met = None
        if engine == "rounds":
            wide = pending
            pending = pending.limit(0)
        else:
            met = keep(corridor_tiles(index, pending.select(*at), few).select(*at, "tile", "n"))
            wide = None
        if engine == "auto" and (met.groupBy("request_id").agg(F.sum("n").alias("inside")).agg(F.max("inside")).first()[0] or 0) > local_points:
            # What a corridor holds at most, from the directory; where that is too many, what it holds.
            sized = keep(pending.join(met.groupBy("request_id").agg(F.sum("n").alias("inside")), "request_id", "left"))
            many = sized.where(F.col("inside") > local_points)
            if not many.isEmpty():
                held = corridor_points(index, met.join(many.select("request_id"), "request_id", "left_semi")).groupBy("request_id").agg(F.count("*").alias("held"))
                sized = keep(sized.join(held, "request_id", "left").withColumn("inside", F.when(F.col("inside") > local_points, F.coalesce("held", F.lit(0))).otherwise(F.col("inside"))).drop("held"))
            wide = sized.where(F.col("inside") > local_points).drop("inside")
            pending = sized.where(F.coalesce(F.col("inside"), F.lit(0)) <= local_points).drop("inside")
            wide = None if wide.isEmpty() else wide
            met = met if wide is None else keep(met.join(pending.select("request_id"), "request_id", "left_semi"))
        answers, asked = [], []
        if wide is not None:
            rows, more = _in_rounds(index, wide.select(plain), budget)
            answers.append(rows.withColumn("final", F.lit(True)))
            if others is not None:
                others += more
            asked.append(wide)
        if engine != "rounds":
            answers.append(_per_request(pending, corridor_points(index, met), solve, _INITIAL).withColumn("final", F.lit(False)))
            asked.append(pending)
        answers, asked = (x[0] if len(x) == 1 else x[0].unionByName(x[1]) for x in (answers, asked))
        answers = keep(answers)
        judged = answers.join(asked, "request_id")
        everything = F.col("final") | (F.col("width") >= _EVERYTHING)
        spent = (F.col("status") == "budget_exhausted") & everything
        # A failure is final only if the corridor held all points.
        sure = everything | (F.col("status").isin("direct", "found") & (F.col("need") <= F.col("width")))
        if judged.where(~sure | spent).isEmpty():
            parts.append(settled(answers.drop("final"), asked))
            break
        done = judged.where(sure & ~spent)
        parts.append(settled(answers.drop("final").join(done.select("request_id"), "request_id", "left_semi"), asked))
        again = judged.where(~sure).select(pending.columns).withColumn("width", F.least(F.lit(_EVERYTHING), F.col("width") * F.when(F.col("width") > SIDE / 4, 8).otherwise(2)))
        over = judged.where(spent).withColumns({"spent_calls": F.col("spent_calls") + F.col("nn_calls"), "spent_searches": F.concat("spent_searches", "searches"), "spent_ms": F.col("spent_ms") + F.col("cpu_ms"), "method": F.lit("greedy_reach")})
        pending = keep(again.unionByName(over.select(pending.columns)))
    whole = parts[0]
    for x in parts[1:]:
        whole = whole.unionByName(x)
    return keep(whole)


def exact_routes(index: TileIndex, requests: DataFrame, bounds: DataFrame, repeats: str = "forbid", engine: str = "auto", prune: bool = True, use_remainder: bool = True, local_points: int = LOCAL_POINTS) -> DataFrame:
    """Steps 2 and 3 for requests with a bound ``(request_id, length)``: ``request_id, better, route, length, survivors, cpu_ms``.

    ``better`` is false where the bound route is already the shortest. ``prune=False`` searches all
    points without a bound, to show that the ellipse loses nothing.
    """
    spark = requests.sparkSession
    bounded = requests.join(bounds.select("request_id", "length"), "request_id").where("length is not null")
    # Requests alike but for their method have one optimum, so the least of their bounds serves all; a little more than it, to find its own route.
    alike = Window.partitionBy("sx", "sy", "s_id", "dx", "dy", "d_id", "autonomy", "stops")
    least = F.min("length").over(alike)
    goal = F.when(least < F.col("length"), least * (1 + SLACK)).otherwise(F.col("length"))
    region = keep(bounded.withColumn("goal", goal) if prune else bounded.withColumns({"length": F.lit(4 * _EVERYTHING), "goal": F.lit(4 * _EVERYTHING)}))
    own = (F.col("id").eqNullSafe(F.col("s_id"))) | (F.col("id").eqNullSafe(F.col("d_id")))
    at = ("request_id", "sx", "sy", "s_id", "dx", "dy", "d_id", "length", "goal")
    few = are_few(region, index.directory.count())
    tiles = keep(ellipse_nodes(index.directory, region.select(*at), F.col("length") * (1 + SLACK), few).select(*at, "tile", "n"))
    sums = g.focal_sum("x", "y", "sx", "sy", "dx", "dy")
    met = points_near(index, tiles, sums <= F.col("length") * (1 + SLACK)).where(~own)
    inside = sums <= F.col("goal") * (1 + SLACK)
    counts = met.groupBy("request_id").agg(F.count("*").alias("survivors"), F.count_if(inside).alias("fetched"))
    sized = keep(region.join(counts, "request_id", "left").fillna(0, ["survivors", "fetched"]))
    far = F.col("fetched") > local_points if engine == "auto" else F.lit(engine == "rounds")
    survivors = points_near(index, tiles, inside).where(~own).select("request_id", "id", "x", "y")

    def solve(r, points: pd.DataFrame):
        began = time.process_time()
        near = _near(points)
        if not pd.isna(r.autonomy):
            found, length, _ = kernels.exact_autonomy(near, r.sx, r.sy, r.dx, r.dy, r.autonomy, r.goal if prune else kernels.INF, use_remainder)
        else:
            found, length = kernels.exact_stops(near, r.sx, r.sy, r.dx, r.dy, int(r.stops), r.goal if prune else kernels.INF, repeats)
        better = found is not None and length < r.length
        return r.request_id, bool(better) if prune else found is not None, _stops(near, found) if found is not None else [], float(length) if found is not None else r.length, int(r.survivors), (time.process_time() - began) * 1000

    near_requests = sized.where(~far)
    local = _per_request(near_requests, survivors.join(near_requests.select("request_id"), "request_id", "left_semi"), solve, _EXACT)
    if engine == "local" or engine == "auto" and sized.where(far).isEmpty():
        return keep(local)
    wide = sized.where(far)
    survivors = keep(survivors.join(wide.select("request_id"), "request_id", "left_semi"))
    asked = wide.withColumn("length", F.col("goal"))
    rounds = autonomy_rounds(survivors, asked.where("autonomy is not null")).unionByName(stops_rounds(survivors, asked.where("stops is not null"), repeats))
    rounds = rounds.join(wide.select("request_id", F.col("length").alias("own")), "request_id").withColumn("better", F.col("better") & (F.col("length") < F.col("own")))
    return keep(local.unionByName(rounds.select("request_id", "better", "route", F.least("length", "own").alias("length"), "survivors", "cpu_ms")))


def find_routes(source: TileIndex | DataFrame, requests: DataFrame, exact: bool = True, repeats: str = "forbid", engine: str = "auto", prune: bool = True, levels: DataFrame | None = None, budget: int = 2000, local_points: int = LOCAL_POINTS) -> tuple[DataFrame, DataFrame]:
    """All three steps: the summary, one row per request, and the final routes.

    A request whose method is ``best`` runs both heuristics of its problem and keeps the shorter route as
    bound, which is as sound as either. ``exact=False`` stops after step 1. ``method`` is the one asked
    for, ``used`` the one that answered. Pages of step 1 are counted on the index nodes ``levels``, and
    are null without them.
    """
    index = as_index(source)
    columns = [c for c in requests.columns if c in ("request_id", "sx", "sy", "s_id", "dx", "dy", "d_id", "autonomy", "stops", "method")]
    requests = keep(requests.select(columns))
    pair = F.when(F.col("autonomy").isNotNull(), F.array(*map(F.lit, AUTONOMY_METHODS))).otherwise(F.array(F.lit("stops_by_diversion"), F.lit("stops_by_focal_sum")))
    tried = requests.withColumn("tried", F.explode(F.when(F.col("method") == "best", pair).otherwise(F.array("method"))))
    single = tried.select(*(c for c in columns if c != "method"), F.col("tried").alias("method"))
    both = single.withColumn("own", F.col("request_id")).withColumn("request_id", F.col("request_id") * 2 + F.when(F.col("method").isin(AUTONOMY_METHODS[1], "stops_by_focal_sum"), 1).otherwise(0))
    others: list[DataFrame] = []
    first = initial_routes(index, both.select(*columns), budget, engine=engine, local_points=local_points, others=others)
    if levels is not None:
        first = first.join(step1_pages(first, levels, others), "request_id", "left").fillna(0, ["pages"])
    else:
        first = first.withColumn("pages", F.lit(None).cast("long"))
    first = first.drop("searches", "need").withColumnRenamed("method", "used").join(both.select("request_id", "own"), "request_id")
    best = first.groupBy("own").agg(F.min_by(F.struct("status", "route", "length", "used"), F.struct(F.coalesce("length", F.lit(float("inf"))), "request_id")).alias("m"), F.sum("nn_calls").alias("nn_calls"), F.sum("pages").alias("pages"), F.sum("cpu_ms").alias("cpu_step1_ms"))
    initial = keep(best.select(F.col("own").alias("request_id"), "m.status", "m.used", F.col("m.route").alias("stops_initial"), F.col("m.length").alias("l_initial"), "nn_calls", "pages", "cpu_step1_ms").join(requests.select("request_id", "method"), "request_id"))
    asked = requests.drop("method")
    if exact:
        solvable = initial.where("status <> 'infeasible'").select("request_id", F.col("l_initial").alias("length"))
        better = exact_routes(index, asked, solvable, repeats, engine, prune, local_points=local_points).select("request_id", "better", F.col("route").alias("stops_exact"), F.col("length").alias("l_exact"), F.col("survivors").alias("n_survivors"), F.col("cpu_ms").alias("cpu_step3_ms"))
    else:
        better = initial.select("request_id", F.lit(False).alias("better"), F.col("stops_initial").alias("stops_exact"), F.lit(None).cast("double").alias("l_exact"), F.lit(None).cast("long").alias("n_survivors"), F.lit(0.0).alias("cpu_step3_ms"))
    total = index.directory.agg(F.sum("n").alias("n_all"))
    s = initial.join(better, "request_id", "left").join(asked, "request_id").crossJoin(F.broadcast(total))
    status = F.when(F.col("status").isin("direct", "infeasible"), F.col("status")).when(F.lit(exact) & ~F.col("better"), "initial_is_optimal").otherwise("found")
    stops = F.when(F.col("better") & F.lit(exact), F.col("stops_exact")).otherwise(F.col("stops_initial"))
    summary = s.select(
        "request_id", status.alias("status"), "method", "used", "autonomy", "stops", "l_initial", F.when(F.col("better"), F.col("l_exact")).otherwise(F.when(F.lit(exact), F.col("l_initial"))).alias("l_exact"),
        "n_survivors", (100 * (1 - F.col("n_survivors") / F.col("n_all"))).alias("prune_pct"), F.size(stops).alias("n_stops"), "nn_calls", F.col("pages").alias("pages_step1"), "cpu_step1_ms", (F.col("cpu_step1_ms") + F.coalesce("cpu_step3_ms", F.lit(0.0))).alias("cpu_total_ms"),
    ).withColumn("deviation_pct", F.when(F.col("l_exact") > 0, 100 * (F.col("l_initial") / F.col("l_exact") - 1)).when(F.col("l_exact") == 0, F.lit(0.0)))
    routes = route_rows(s.where("status <> 'infeasible'").select("request_id", "sx", "sy", "s_id", "dx", "dy", "d_id", stops.alias("route")))
    return summary, routes


def find_route(source: TileIndex | DataFrame, s: tuple[float, float], d: tuple[float, float], autonomy: float | None = None, stops: int | None = None, initial: str = "best", **options) -> tuple[DataFrame, DataFrame]:
    """One request through ``find_routes``."""
    points = source.points if isinstance(source, TileIndex) else source
    row = (0, float(s[0]), float(s[1]), None, float(d[0]), float(d[1]), None, None if autonomy is None else float(autonomy), stops, initial)
    from ..sources.points import REQUESTS

    return find_routes(source, points.sparkSession.createDataFrame([row], REQUESTS), **options)


def route_rows(routes: DataFrame) -> DataFrame:
    """``request_id, seq, point_id, x, y, hop, cum`` from a request's ends and its array ``route`` of stops."""
    end = lambda i, x, y: F.array(F.struct(F.col(i).cast("long").alias("id"), F.col(x).alias("x"), F.col(y).alias("y")))
    whole = F.concat(end("s_id", "sx", "sy"), F.col("route"), end("d_id", "dx", "dy"))
    hop = lambda p, i: F.when(i == 0, F.lit(0.0)).otherwise(g.dist(p["x"], p["y"], F.get(F.col("path"), i - 1)["x"], F.get(F.col("path"), i - 1)["y"]))
    rows = routes.select("request_id", whole.alias("path")).withColumn("hops", F.transform("path", hop))
    at = rows.select("request_id", "hops", F.posexplode("path").alias("seq", "p"))
    cum = F.aggregate(F.slice("hops", F.lit(1), F.col("seq") + 1), F.lit(0.0), lambda s, v: s + v)
    return at.select("request_id", "seq", F.col("p.id").alias("point_id"), F.col("p.x").alias("x"), F.col("p.y").alias("y"), F.get("hops", F.col("seq")).alias("hop"), cum.alias("cum"))
