"""All searches in distributed rounds, for requests with more points than one task should hold.

Step 1: each round answers the next nearest-neighbour search of every pending request through the tile
directory. Reachability: a frontier of grid cells spreads over links of cells, which proves a request
infeasible without a task that holds all points. Exact autonomy: labels (length so far, point before) spread from the
points that improved last. Exact stops: one blocked min-plus step per hop, blocks of grid cells cut by
their lower bounds; distinct stops by remembering visits only to points at which a best walk returned.
"""

from __future__ import annotations

import functools
import time

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import geometry as g
from ..plans.tiles import TileIndex, broadcastable
from ..session import keep
from . import kernels
from .nearest import nearest_batch

_STOP = "array<struct<id:long,x:double,y:double>>"
_AROUND = [(i, j) for i in (-1, 0, 1) for j in (-1, 0, 1)]
#: Rounds after which label parts are put together; survivors per grid cell of a min-plus step.
COMPACT_EVERY, CELL_POINTS = 4, 512


def _union(parts: list[DataFrame]) -> DataFrame:
    return functools.reduce(DataFrame.unionByName, parts)


def _none() -> Column:
    return F.expr(f"cast(array() as {_STOP})")


def _length(path: Column) -> Column:
    """Length of an array of structs (x, y), hop after hop."""
    return g.route_length(path)


# Step 1 -----------------------------------------------------------------------------------------


def reachable(index: TileIndex, requests: DataFrame) -> DataFrame:
    """``request_id, feasible`` of autonomy requests: whether some chain of hops leads to the destination."""
    return reach(index, requests)[0]


def reach(index: TileIndex, requests: DataFrame) -> tuple[DataFrame, list[DataFrame]]:
    """``reachable``, and the points ``(request_id, id, x, y)`` that chains of hops lead to in requests that are not feasible.

    All points of a square cell of half the autonomy reach each other, so the spread goes over cells, and no
    cell's points are paired. Two cells are linked if some points of theirs are within the autonomy, which the
    boxes of parts of cells tell; parts whose boxes leave it open are cut again, as long as a request needs them.
    The ends' own points may count as stops here: a chain through an end has a part that needs no end.
    """
    asked = keep(requests.select("request_id", "sx", "sy", "s_id", "dx", "dy", "d_id", "autonomy"))
    out, stuck = [], []
    for a in [r["autonomy"] for r in asked.select("autonomy").distinct().collect()]:  # one grid per value
        own = asked.where(F.col("autonomy") == a)
        side = a / 2 * (1 + 1e-9)  # points two cells apart are farther than the autonomy in spite of rounding
        cell = [F.floor(F.col(v) / side).alias(f"c{v}") for v in "xy"]
        points = index.points.select("id", "x", "y", *cell)
        near = lambda x, y: g.rect_point_mindist(x, y) <= a  # noqa: E731, B023
        tiles = index.directory.join(broadcastable(own), near("sx", "sy") | near("dx", "dy")).select("tile", *own.columns)
        met = index.points.join(broadcastable(tiles), "tile").where(~F.col("id").eqNullSafe(F.col("s_id")) & ~F.col("id").eqNullSafe(F.col("d_id")))
        met = met.withColumns({"first": g.dist("x", "y", "sx", "sy") <= a, "last": g.dist("x", "y", "dx", "dy") <= a}).where("first or last")
        ends = keep(met.groupBy("request_id", *cell).agg(F.max("first").alias("first"), F.max("last").alias("last")))
        pending = keep(own.where(g.dist("sx", "sy", "dx", "dy") > a).select("request_id"))
        out.append(own.join(pending, "request_id", "left_anti").select("request_id", F.lit(True).alias("feasible")))
        reached, goal = keep(ends.where("first").select("request_id", "cx", "cy")), ends.where("last").select("request_id", "cx", "cy")
        level, links, open_ = 0, None, None
        while not pending.isEmpty():
            level += 1
            sure, open_ = _cell_links(points, a, side, level, open_)
            links = sure if links is None else keep(links.unionByName(sure))
            reached, met_goal, pending = _spread(reached, goal, pending, links)
            out.append(met_goal.select("request_id", F.lit(True).alias("feasible")))
            if pending.isEmpty() or level > _PARTS:
                break
            open_ = keep(open_.join(links, ["cx", "cy", "ox", "oy"], "left_anti"))
            if open_.isEmpty():
                break
        out.append(pending.select("request_id", F.lit(False).alias("feasible")))
        if not pending.isEmpty():
            lost = points.join(broadcastable(reached.join(pending, "request_id", "left_semi").distinct()), ["cx", "cy"]).join(broadcastable(own.select("request_id", "s_id", "d_id")), "request_id")
            stuck.append(lost.where(~F.col("id").eqNullSafe(F.col("s_id")) & ~F.col("id").eqNullSafe(F.col("d_id"))).select("request_id", "id", "x", "y"))
    return _union(out) if out else asked.select("request_id", F.lit(True).alias("feasible")), stuck


#: Times that a cell's side is cut into four; after that, parts are single places.
_PARTS = 12


def _cell_links(points: DataFrame, a: float, side: float, level: int, open_: DataFrame | None) -> tuple[DataFrame, DataFrame]:
    """Linked cells ``(cx, cy, ox, oy)``, both ways, and the pairs of parts ``(cx, cy, px, py, ox, oy, qx, qy)`` whose boxes leave it open."""

    def part(v: str, at: int) -> Column:
        return F.lit(0.0) if at == 0 else F.floor(F.col(v) / (side / 4**at)).cast("double") if at <= _PARTS else F.col(v)

    if open_ is None:
        cells = keep(points.select("cx", "cy").distinct())
        ahead = F.explode(F.array(*(F.struct((F.col("cx") + i).alias("ox"), (F.col("cy") + j).alias("oy")) for i in range(-2, 3) for j in range(-2, 3) if (i, j) > (0, 0))))
        open_ = cells.select("cx", "cy", ahead.alias("o")).select("cx", "cy", "o.*").join(cells.select(F.col("cx").alias("ox"), F.col("cy").alias("oy")), ["ox", "oy"])
        open_ = keep(open_.withColumns({c: F.lit(0.0) for c in ("px", "py", "qx", "qy")}))
    else:
        ends = open_.select("cx", "cy").union(open_.select("ox", "oy")).distinct()
        points = points.join(ends, ["cx", "cy"], "left_semi")
    parts = points.groupBy("cx", "cy", part("x", level - 1).alias("px"), part("y", level - 1).alias("py"), part("x", level).alias("nx"), part("y", level).alias("ny"))
    boxes = keep(parts.agg(F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1")))
    others = boxes.select(*(F.col(c).alias(f"o_{c}") for c in ("x0", "x1", "y0", "y1")), F.col("cx").alias("ox"), F.col("cy").alias("oy"), F.col("px").alias("qx"), F.col("py").alias("qy"), F.col("nx").alias("mx"), F.col("ny").alias("my"))
    pairs = open_.join(boxes, ["cx", "cy", "px", "py"]).join(others, ["ox", "oy", "qx", "qy"])
    gap = lambda v: F.greatest(F.col(f"o_{v}0") - F.col(f"{v}1"), F.col(f"{v}0") - F.col(f"o_{v}1"), F.lit(0.0))
    most = lambda v: F.greatest(F.col(f"o_{v}1") - F.col(f"{v}0"), F.col(f"{v}1") - F.col(f"o_{v}0"))
    within = lambda of: F.sqrt(of("x") * of("x") + of("y") * of("y")) <= a
    sure = pairs.where(within(most)).select("cx", "cy", "ox", "oy").distinct()
    left = pairs.where(within(gap) & ~within(most)).select("cx", "cy", F.col("nx").alias("px"), F.col("ny").alias("py"), "ox", "oy", F.col("mx").alias("qx"), F.col("my").alias("qy"))
    return keep(sure.union(sure.select("ox", "oy", "cx", "cy"))), left


def _spread(reached: DataFrame, goal: DataFrame, pending: DataFrame, links: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Cells that pending requests reach over the links, requests that met their goal, and those that did not."""
    parts, frontier, asked = [reached], reached, pending
    while True:
        pending = keep(pending.join(frontier.join(goal, ["request_id", "cx", "cy"], "left_semi"), "request_id", "left_anti"))
        step = frontier.join(pending, "request_id", "left_semi").join(links, ["cx", "cy"]).select("request_id", F.col("ox").alias("cx"), F.col("oy").alias("cy")).distinct()
        frontier = keep(step.join(_union(parts), ["request_id", "cx", "cy"], "left_anti"))
        if frontier.isEmpty():
            return keep(_union(parts).join(pending, "request_id", "left_semi")), asked.join(pending, "request_id", "left_anti"), pending
        parts = [*parts, frontier] if len(parts) < COMPACT_EVERY else [keep(_union([*parts, frontier]))]


_SEARCH = "struct<kind:string,legs:array<struct<ax:double,ay:double,bx:double,by:double>>,reach:double,cx:double,cy:double,radius:double>"


def _state(requests: DataFrame) -> DataFrame:
    own = F.filter(F.array("s_id", "d_id"), lambda i: i.isNotNull())
    return keep(requests.withColumns({"route": _none(), "used": own, "status": F.lit("pending"), "nn_calls": F.lit(0).cast("long"), "cpu_ms": F.lit(0.0), "searches": F.expr(f"cast(array() as array<{_SEARCH}>)")}))


def _legs(route: Column) -> Column:
    """The legs of source, stops, destination as an array of (pos, ax, ay, bx, by)."""
    ends = lambda x, y: F.array(F.struct(F.lit(-1).cast("long").alias("id"), F.col(x).alias("x"), F.col(y).alias("y")))
    path = F.concat(ends("sx", "sy"), route, ends("dx", "dy"))
    return F.transform(F.sequence(F.lit(0), F.size(route)), lambda i: F.struct(i.alias("pos"), F.get(path, i)["x"].alias("ax"), F.get(path, i)["y"].alias("ay"), F.get(path, i + 1)["x"].alias("bx"), F.get(path, i + 1)["y"].alias("by")))


def _asked(kind: Column, legs: Column, reach: Column, cx: Column, cy: Column, radius: Column) -> Column:
    plain = F.transform(legs, lambda e: F.struct(e["ax"].alias("ax"), e["ay"].alias("ay"), e["bx"].alias("bx"), e["by"].alias("by")))
    return F.array(F.struct(kind.alias("kind"), plain.alias("legs"), reach.alias("reach"), cx.alias("cx"), cy.alias("cy"), radius.alias("radius")))


def _finished(state: DataFrame) -> DataFrame:
    ends = lambda x, y: F.array(F.struct(F.col(x).alias("x"), F.col(y).alias("y")))
    path = F.concat(ends("sx", "sy"), F.transform("route", lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y"))), ends("dx", "dy"))
    found = F.col("status").isin("direct", "found")
    return state.select("request_id", "status", F.when(found, F.col("route")).otherwise(_none()).alias("route"), F.when(found, _length(path)).alias("length"), "nn_calls", "searches", F.lit(0.0).alias("need"), "cpu_ms")


def aim(px: str | Column, py: str | Column) -> tuple[Column, Column]:
    """The place that is the autonomy ahead of (px, py) on the way to the destination, by the kernel's formula."""
    px, py = (F.col(v) if isinstance(v, str) else v for v in (px, py))
    left = g.dist(px, py, "dx", "dy")
    return px + (F.col("dx") - px) * F.col("autonomy") / left, py + (F.col("dy") - py) * F.col("autonomy") / left


def greedy_rounds(index: TileIndex, requests: DataFrame) -> DataFrame:
    """``greedy_reach`` of all requests, one hop or step back of each per round.

    ``open``: for the source and each stop, the place of its search among ``searches``. A search goes on where
    a step back leads to it again, as in the kernel; it is no new one.
    """
    state, done = _state(requests).withColumn("open", F.expr("cast(array() as array<int>)")), []
    none = F.lit(None).cast("double")
    while True:
        last = F.when(F.size("route") > 0, F.element_at("route", -1))
        px, py = F.coalesce(last["x"], F.col("sx")), F.coalesce(last["y"], F.col("sy"))
        state = state.withColumns({"px": px, "py": py}).withColumn("left", g.dist("px", "py", "dx", "dy"))
        state = keep(state.withColumn("status", F.when(F.col("left") <= F.col("autonomy"), F.when(F.size("route") > 0, "found").otherwise("direct")).otherwise(F.col("status"))))
        done.append(_finished(state.where("status <> 'pending'")))
        state = state.where("status = 'pending'")
        if state.isEmpty():
            return keep(_union(done))
        ox, oy = aim("px", "py")
        aimed = state.withColumns({"ox": ox, "oy": oy})
        legs = F.array(F.struct(F.lit(0).alias("pos"), F.col("ox").alias("ax"), F.col("oy").alias("ay"), F.col("ox").alias("bx"), F.col("oy").alias("by")))
        aimed = keep(aimed.withColumn("legs", legs))
        best = nearest_batch(index, aimed.select("request_id", F.lit("distance").alias("kind"), "legs", "used", F.col("px").alias("cx"), F.col("py").alias("cy"), F.col("autonomy").alias("radius"))).withColumnRenamed("cpu_ms", "own_ms")
        step = aimed.join(best, "request_id", "left")
        hit = F.col("id").isNotNull()
        asked = _asked(F.lit("distance"), F.col("legs"), F.coalesce("key", 2 * F.col("autonomy")), F.col("px"), F.col("py"), F.col("autonomy"))
        again = F.size("open") > F.size("route")
        at = F.when(again, F.element_at("open", -1)).otherwise(F.size("searches"))
        searches = F.concat(F.slice("searches", F.lit(1), at), asked, F.slice("searches", at + 2, F.size("searches")))
        open_ = F.when(~hit, F.slice("open", F.lit(1), F.size("route"))).when(again, F.col("open")).otherwise(F.concat("open", F.array(F.size("searches"))))
        # Nothing left in reach: one step back; back at the source, no route exists.
        back = F.when(F.size("route") > 0, F.slice("route", F.lit(1), F.greatest(F.size("route") - 1, F.lit(0)))).otherwise(F.col("route"))
        state = step.select(
            *requests.columns, F.when(hit, F.concat("route", F.array(F.struct("id", "x", "y")))).otherwise(back).alias("route"), F.when(hit, F.concat("used", F.array("id"))).otherwise(F.col("used")).alias("used"),
            F.when(~hit & (F.size("route") == 0), "infeasible").otherwise(F.lit("pending")).alias("status"), (F.col("nn_calls") + hit.cast("long")).alias("nn_calls"), (F.col("cpu_ms") + F.coalesce("own_ms", F.lit(0.0))).alias("cpu_ms"), searches.alias("searches"), open_.alias("open"),
        )
        state = state.withColumns({"px": none, "py": none})
        ended = keep(state)
        done.append(_finished(ended.where("status <> 'pending'")))
        state = ended.where("status = 'pending'").drop("px", "py")


def insertion_rounds(index: TileIndex, requests: DataFrame, budget: int = 2000) -> DataFrame:
    """``split_segments`` (autonomy) and the insertion heuristics (stops) of all requests, one inserted stop of each per round.

    The leftmost leg longer than the autonomy is split, which is the order of the recursion as long as
    points are left to take; a request that takes ``budget`` stops, or all points, ends as ``budget_exhausted``.
    """
    state, done = _state(requests), []
    none = F.lit(None).cast("double")
    while True:
        state = state.withColumn("legs", _legs(F.col("route")))
        long = F.filter("legs", lambda e: g.dist(e["ax"], e["ay"], e["bx"], e["by"]) > F.col("autonomy"))
        mine = F.when(F.col("autonomy").isNotNull(), F.slice(long, 1, 1)).otherwise(F.when(F.size("route") < F.col("stops"), F.col("legs")).otherwise(F.slice("legs", 1, 0)))
        state = keep(state.withColumn("legs", mine))
        over = (F.size("legs") == 0) & (F.col("status") == "pending")
        status = F.when(over, F.when(F.size("route") > 0, "found").otherwise("direct")).when((F.col("status") == "pending") & (F.col("nn_calls") >= budget), "budget_exhausted").otherwise(F.col("status"))
        # The search that the budget leaves no call for has been begun.
        begun = F.when((status == "budget_exhausted") & (F.col("status") == "pending"), F.concat("searches", _asked(F.lit("distance"), F.col("legs"), F.lit(0.0), none, none, none))).otherwise(F.col("searches"))
        state = state.withColumns({"status": status, "searches": begun})
        done.append(_finished(state.where("status <> 'pending'")))
        state = state.where("status = 'pending'")
        if state.isEmpty():
            return keep(_union(done))
        kind = F.when(F.col("method") == "stops_by_focal_sum", "focal_sum").when(F.col("method") == "stops_by_detour", "detour").otherwise(F.lit("distance"))
        best = _per_leg(index, state.select("request_id", "method", kind.alias("kind"), "legs", "used", none.alias("cx"), none.alias("cy"), none.alias("radius"))).withColumnRenamed("cpu_ms", "own_ms")
        step = state.withColumn("kind", kind).join(best, "request_id", "left")
        hit = F.col("id").isNotNull()
        stop = F.array(F.struct("id", "x", "y"))
        put = F.concat(F.slice("route", F.lit(1), F.col("pos")), stop, F.slice("route", F.col("pos") + 1, F.size("route")))
        # A detour search must reach as far as the largest focal sum that its detour allows.
        widest = F.col("key") + F.array_max(F.transform("legs", lambda e: g.dist(e["ax"], e["ay"], e["bx"], e["by"])))
        reach = F.coalesce(F.when(F.col("kind") == "detour", widest).otherwise(F.col("key")), F.lit(1e300))
        asked = _asked(F.when(F.col("kind") == "detour", "focal_sum").otherwise(F.col("kind")), F.col("legs"), reach, none, none, none)
        # One walk per leg: a search of each, as far as the leg's own nearest point.
        walks = F.flatten(F.transform(F.arrays_zip("legs", "reaches"), lambda w: _asked(F.col("kind"), F.array(w["legs"]), w["reaches"], none, none, none)))
        apart = F.col("method").endswith("per_edge")
        asked, each = F.when(apart & F.col("reaches").isNotNull(), walks).otherwise(asked), F.when(apart, F.size("legs")).otherwise(F.lit(1))
        state = keep(step.select(
            *requests.columns, F.when(hit, put).otherwise(F.col("route")).alias("route"), F.when(hit, F.concat("used", F.array("id"))).otherwise(F.col("used")).alias("used"),
            F.when(hit, "pending").when(F.col("stops").isNull(), "budget_exhausted").otherwise(F.lit("infeasible")).alias("status"), F.when(hit | F.col("stops").isNull(), F.col("nn_calls") + each).otherwise(F.lit(0)).cast("long").alias("nn_calls"), (F.col("cpu_ms") + F.coalesce("own_ms", F.lit(0.0))).alias("cpu_ms"), F.when(hit | F.col("stops").isNull(), F.concat("searches", asked)).otherwise(F.slice("searches", 1, 0)).alias("searches"),
        ))


def _per_leg(index: TileIndex, searches: DataFrame) -> DataFrame:
    """``nearest_batch``, and how far each leg's own search reached (``reaches``) for methods that walk the index once per leg."""
    apart = F.col("method").endswith("per_edge")
    many = searches.where(apart)
    whole = nearest_batch(index, searches.where(~apart).drop("method")).withColumn("reaches", F.lit(None).cast("array<double>"))
    if many.isEmpty():
        return whole
    legs = many.select("request_id", "kind", F.explode("legs").alias("e"), "used", "cx", "cy", "radius")
    legs = keep(legs.select(F.monotonically_increasing_id().alias("search"), "request_id", "kind", F.array("e").alias("legs"), "used", "cx", "cy", "radius"))
    own = nearest_batch(index, legs.drop("request_id").withColumnRenamed("search", "request_id")).withColumnRenamed("request_id", "search").join(legs.select("search", "request_id"), "search")
    reaches = F.transform(F.sort_array(F.collect_list(F.struct("pos", "key"))), lambda r: r["key"])
    best = own.groupBy("request_id").agg(F.min(F.struct("key", "detour", "pos", "id", "x", "y")).alias("m"), F.sum("cpu_ms").alias("cpu_ms"), reaches.alias("reaches"))
    return whole.unionByName(best.select("request_id", "m.*", "cpu_ms", "reaches"))


# Exact autonomy ---------------------------------------------------------------------------------


def autonomy_rounds(survivors: DataFrame, requests: DataFrame) -> DataFrame:
    """``requests(request_id, sx, sy, dx, dy, autonomy, length, survivors)``; the same optimum as the local engine."""
    asked = keep(requests.select("request_id", "sx", "sy", "dx", "dy", "autonomy", "length", "survivors"))
    cell = lambda v: F.floor(F.col(v) / F.col("autonomy"))
    nodes = survivors.join(broadcastable(asked.select("request_id", "dx", "dy", "autonomy")), "request_id").select("request_id", "id", "x", "y", "autonomy", g.dist("x", "y", "dx", "dy").alias("rest"), cell("x").alias("cx"), cell("y").alias("cy"))
    nodes = keep(nodes.repartition("request_id", "cx", "cy"))
    parts: list[DataFrame] = []
    spent: list[DataFrame] = []
    bounds = keep(asked.select("request_id", "length", F.lit(None).cast("long").alias("last")))
    frontier = asked.select("request_id", F.lit(-1).cast("long").alias("id"), F.col("sx").alias("x"), F.col("sy").alias("y"), F.lit(0.0).alias("g"), "autonomy")
    cells = F.explode(F.array(*(F.struct((cell("fx") + i).alias("cx"), (cell("fy") + j).alias("cy")) for i, j in _AROUND)))

    def labels() -> DataFrame:
        """The latest label of each point."""
        whole = parts[0] if len(parts) == 1 else _union(parts).groupBy("request_id", "id").agg(F.min(F.struct("g", "parent", "x", "y", "rest", "autonomy")).alias("m")).select("request_id", "id", "m.*")
        return whole

    while True:
        spread = frontier.select("request_id", F.col("id").alias("parent"), F.col("x").alias("fx"), F.col("y").alias("fy"), "g", "autonomy").withColumn("c", cells).drop("autonomy")
        spread = keep(spread.select("request_id", "parent", "fx", "fy", "g", "c.cx", "c.cy"))
        around = nodes.join(broadcastable(spread.select("request_id", "cx", "cy").distinct()), ["request_id", "cx", "cy"], "left_semi").join(broadcastable(bounds.select("request_id", "length")), "request_id")
        met = keep(around.groupBy("request_id", "cx", "cy").cogroup(spread.groupBy("request_id", "cx", "cy")).applyInPandas(_hops_within, "request_id long, id long, g double, parent long, x double, y double, rest double, autonomy double, cpu_ms double"))
        spent.append(met.where("id is null").groupBy("request_id").agg(F.sum("cpu_ms").alias("cpu_ms")))
        reached = met.where("id is not null").drop("cpu_ms")
        if parts:
            old = _union(parts).groupBy("request_id", "id").agg(F.min("g").alias("old"))
            reached = reached.join(old, ["request_id", "id"], "left").where("old is null or g < old").drop("old")
        improved = keep(reached)
        if improved.isEmpty():
            break
        parts.append(improved)
        if len(parts) > COMPACT_EVERY:
            parts = [keep(labels())]
        ends = improved.where(F.col("rest") <= F.col("autonomy")).groupBy("request_id").agg(F.min(F.struct((F.col("g") + F.col("rest")).alias("l"), "id")).alias("m"))
        bounds = keep(bounds.join(ends, "request_id", "left").select("request_id", F.least("length", "m.l").alias("length"), F.when(F.col("m.l") < F.col("length"), F.col("m.id")).otherwise(F.col("last")).alias("last")))
        frontier = improved.select("request_id", "id", "x", "y", "g", "autonomy")
    # Walk the parents back, all requests at once, one step per stop.
    routes = bounds.select("request_id", "length", "last", _none().alias("route"))
    known = keep(labels().select("request_id", F.col("id").alias("last"), "x", "y", "parent")) if parts else None
    while known is not None:
        step = routes.join(known, ["request_id", "last"], "left")
        stop = F.array(F.struct(F.col("last").alias("id"), "x", "y"))
        routes = keep(step.select("request_id", "length", F.when(F.col("x").isNotNull(), F.concat(stop, F.col("route"))).otherwise(F.col("route")).alias("route"), F.when(F.col("parent") >= 0, F.col("parent")).alias("last")))
        if routes.where("last is not null").isEmpty():
            break
    out = routes.join(asked.select("request_id", "survivors"), "request_id").join(_spent(spent), "request_id", "left")
    return out.select("request_id", (F.size("route") > 0).alias("better"), "route", "length", "survivors", F.coalesce("cpu_ms", F.lit(0.0)).alias("cpu_ms"))


def _spent(parts: list[DataFrame]) -> DataFrame:
    """The processor's time of each request, of all rounds."""
    return _union(parts).groupBy("request_id").agg(F.sum("cpu_ms").alias("cpu_ms"))


def _hops_within(key, own: pd.DataFrame, labels: pd.DataFrame) -> pd.DataFrame:
    """Points of a cell that labels in reach lead to within the bound; a row without a point has the time."""
    names = ["request_id", "id", "g", "parent", "x", "y", "rest", "autonomy", "cpu_ms"]
    if own.empty or labels.empty:
        return pd.DataFrame({c: pd.Series(dtype="Int64" if c in ("request_id", "id", "parent") else float) for c in names})
    began = time.process_time()
    own = own.sort_values(["id", "x", "y"], ignore_index=True)  # the order of Near
    near, parent, length = kernels.Near(*(own[c].to_numpy() for c in ("id", "x", "y"))), labels["parent"].to_numpy(np.int64), own["length"].iloc[0]
    best, of = kernels.least_hops(near, *(labels[c].to_numpy(float) for c in ("fx", "fy", "g")), parent, float(own["autonomy"].iloc[0]))
    use = best + own["rest"].to_numpy() < length
    found = own[use].assign(g=best[use], parent=parent[of[use]], cpu_ms=0.0)
    spent = (time.process_time() - began) * 1000
    return pd.concat([found[names].astype(object), pd.DataFrame([[int(key[0]), *[None] * 7, spent]], columns=names, dtype=object)], ignore_index=True)


# Exact stops ------------------------------------------------------------------------------------


def _box_gap(a: str, b: str) -> Column:
    """Least distance of two boxes (xmin.. with prefixes)."""
    gap = lambda lo, hi: F.greatest(F.col(f"{b}_{lo}") - F.col(f"{a}_{hi}"), F.col(f"{a}_{lo}") - F.col(f"{b}_{hi}"), F.lit(0.0))
    x, y = gap("x0", "x1"), gap("y0", "y1")
    return F.sqrt(x * x + y * y)


def _boxes(rows: DataFrame, prefix: str, *extra: Column) -> DataFrame:
    return rows.groupBy("request_id", "cell").agg(F.min("x").alias(f"{prefix}_x0"), F.max("x").alias(f"{prefix}_x1"), F.min("y").alias(f"{prefix}_y0"), F.max("y").alias(f"{prefix}_y1"), *extra).withColumnRenamed("cell", f"{prefix}_cell")


def _walks(nodes: DataFrame, asked: DataFrame, most: int) -> DataFrame:
    """``request_id, length, route`` of the best walk of exactly k stops that does not return to critical points.

    ``nodes(request_id, id, x, y, rest, length, k, cell, critical)``. A label is kept per point and set of
    critical points visited.
    """
    slack = F.col("length") * (1 + 1e-12)
    none = F.expr("cast(array() as array<long>)")
    seen = lambda visited: F.when(F.array_contains("critical", F.col("id")), F.array_sort(F.concat(visited, F.array("id")))).otherwise(visited)
    own = _boxes(nodes, "d", F.min("rest").alias("d_rest"))
    start = nodes.join(broadcastable(asked.select("request_id", "sx", "sy")), "request_id").withColumn("g", g.dist("x", "y", "sx", "sy")).where(F.col("g") + F.col("rest") <= slack)
    fields = ["request_id", "id", "x", "y", "rest", "k", "length", "cell", "g", "visited"]
    none_before = [F.lit(None).cast("long").alias("before"), none.alias("before_visited")]
    hops = [keep(start.withColumn("visited", seen(none)).select(*fields, *none_before))]
    spent = [asked.select("request_id", F.lit(0.0).alias("cpu_ms"))]
    for hop in range(1, most):
        left = hops[-1].where(F.col("k") > hop)
        # Cells meet only where the least label, the gap and the least remainder stay within the bound.
        from_cells = _boxes(left, "s", F.min("g").alias("s_g"), F.first("length").alias("length"))
        meets = keep(from_cells.join(own, "request_id").where(F.col("s_g") + _box_gap("s", "d") + F.col("d_rest") <= slack).select("request_id", "s_cell", "d_cell"))
        source = left.select("request_id", F.col("cell").alias("s_cell"), F.col("id").alias("before"), F.col("x").alias("fx"), F.col("y").alias("fy"), F.col("g").alias("fg"), F.col("visited").alias("before_visited"))
        labels = source.join(meets, ["request_id", "s_cell"]).drop("s_cell").withColumnsRenamed({"request_id": "of_request", "d_cell": "of_cell"})
        own_cells = nodes.join(broadcastable(meets.select("request_id", F.col("d_cell").alias("cell")).distinct()), ["request_id", "cell"], "left_semi")
        stepped = own_cells.groupBy("request_id", "cell").cogroup(labels.groupBy("of_request", "of_cell")).applyInPandas(_hops_on, "request_id long, id long, x double, y double, rest double, k int, length double, cell string, g double, before long, before_visited array<long>, critical array<long>, cpu_ms double")
        stepped = keep(stepped)
        spent.append(stepped.where("id is null").select("request_id", "cpu_ms"))
        hops.append(keep(stepped.where("id is not null").withColumn("visited", seen(F.col("before_visited"))).select(*fields, "before", "before_visited")))
    ended = _union([h.where(F.col("k") == i + 1) for i, h in enumerate(hops)]).groupBy("request_id", "k").agg(F.min(F.struct((F.col("g") + F.col("rest")).alias("l"), "id", "visited")).alias("m"))
    routes = keep(ended.select("request_id", "k", F.col("m.l").alias("l"), F.col("m.id").alias("last"), F.col("m.visited").alias("last_visited"), _none().alias("route")))
    for i in range(most - 1, -1, -1):
        at = hops[i].select("request_id", F.col("id").alias("last"), F.col("visited").alias("last_visited"), "x", "y", "before", "before_visited")
        step = routes.where(F.col("k") > i).join(at, ["request_id", "last", "last_visited"])
        step = step.select("request_id", "k", "l", F.col("before").alias("next"), F.col("before_visited").alias("last_visited"), F.concat(F.array(F.struct(F.col("last").alias("id"), "x", "y")), "route").alias("route")).withColumnRenamed("next", "last")
        routes = keep(step.unionByName(routes.where(F.col("k") <= i)))
    return _spent(spent).join(routes.select("request_id", "l", "route"), "request_id", "left")


def _hops_on(key, own: pd.DataFrame, labels: pd.DataFrame) -> pd.DataFrame:
    """Points of a cell that the best label of each set of visits leads to within the bound; a row without a point has the time."""
    names = ["request_id", "id", "x", "y", "rest", "k", "length", "cell", "g", "before", "before_visited", "critical", "cpu_ms"]
    spent = {"request_id": [int(key[0])], **{c: [None] for c in names[1:-1]}}
    if own.empty or labels.empty:
        return pd.DataFrame({**spent, "cpu_ms": [0.0]})[names]
    began = time.process_time()
    own = own.sort_values(["id", "x", "y"], ignore_index=True)
    near, slack = kernels.Near(*(own[c].to_numpy() for c in ("id", "x", "y"))), own["length"].iloc[0] * (1 + 1e-12)
    out = []
    for visited, mine in labels.groupby(labels["before_visited"].map(tuple), sort=False):
        before = mine["before"].to_numpy(np.int64)
        best, of = kernels.least_hops(near, *(mine[c].to_numpy(float) for c in ("fx", "fy", "fg")), before)
        use = (best + own["rest"].to_numpy() <= slack) & ~np.isin(near.ids, visited)
        out.append(own[use].assign(g=best[use], before=before[of[use]], before_visited=[list(visited)] * int(use.sum()), cpu_ms=0.0))
    whole = pd.concat(out)[names].astype({c: object for c in names})
    spent["cpu_ms"] = [(time.process_time() - began) * 1000]
    return pd.concat([whole, pd.DataFrame(spent, dtype=object)], ignore_index=True)


def stops_rounds(survivors: DataFrame, requests: DataFrame, repeats: str = "allow") -> DataFrame:
    """The best walk of exactly k stops, or with ``repeats="forbid"`` the best route of distinct ones; both exact.

    For distinct stops the walk is solved again with the points at which it returned as critical ones,
    whose visits labels remember, until it returns to none. Each time the set grows, so it ends.
    """
    asked = keep(requests.select("request_id", "sx", "sy", "dx", "dy", F.col("stops").alias("k"), "length", "survivors"))
    most = asked.agg(F.max("k")).first()[0] or 0
    if not most:
        return asked.select("request_id", F.lit(False).alias("better"), _none().alias("route"), "length", "survivors", F.lit(0.0).alias("cpu_ms"))
    sized = survivors.groupBy("request_id").agg(F.count("*").alias("n"), (F.max("x") - F.min("x")).alias("w"), (F.max("y") - F.min("y")).alias("h"))
    side = F.greatest(F.sqrt(F.col("w") * F.col("h") * CELL_POINTS / F.col("n")), F.greatest("w", "h") * CELL_POINTS / F.col("n"), F.lit(1e-9))
    cell = F.concat_ws(",", F.floor(F.col("x") / F.col("side")), F.floor(F.col("y") / F.col("side")))
    placed = survivors.join(broadcastable(asked), "request_id").join(broadcastable(sized.select("request_id", side.alias("side"))), "request_id")
    nodes = keep(placed.select("request_id", "id", "x", "y", g.dist("x", "y", "dx", "dy").alias("rest"), "length", "k", cell.alias("cell")))
    critical = asked.select("request_id", F.expr("cast(array() as array<long>)").alias("critical"))
    done, spent = [], []
    while True:
        critical = keep(critical)
        found = keep(_walks(nodes.join(broadcastable(critical), "request_id"), asked.join(critical, "request_id", "left_semi"), most).join(asked.select("request_id", "length"), "request_id"))
        ids = F.transform("route", lambda p: p["id"])
        again = F.array_distinct(F.filter(ids, lambda i: F.size(F.filter(ids, lambda j: j == i)) > 1))
        # A walk no better than the bound leaves the bound as the answer, whatever it returns to.
        spent.append(found.select("request_id", "cpu_ms"))
        returned = found.where((F.lit(repeats == "forbid")) & (F.col("l") < F.col("length"))).withColumn("again", again).where(F.size("again") > 0).select("request_id", "again")
        done.append(found.where("l is not null").drop("cpu_ms").join(returned, "request_id", "left_anti"))
        critical = critical.join(returned, "request_id").select("request_id", F.array_union("critical", "again").alias("critical"))
        if returned.isEmpty():
            break
    out = asked.join(_union(done).select("request_id", "l", "route"), "request_id", "left").join(_spent(spent), "request_id", "left")
    better = F.coalesce(F.col("l") < F.col("length"), F.lit(False))
    return out.select("request_id", better.alias("better"), F.coalesce("route", _none()).alias("route"), F.coalesce("l", "length").alias("length"), "survivors", F.coalesce("cpu_ms", F.lit(0.0)).alias("cpu_ms"))
