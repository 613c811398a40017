"""Nearest-neighbour operators as DataFrames: of a point, within a circle, of a segment, of a set of legs.

Single queries over a tile index read tiles in waves by their lower bound and stop when the next bound
exceeds the k-th distance. Without an index, the same answer comes from one top-k pass. Batches of
searches go through the directory twice: once for a distance within which some point must lie, once for
the tiles that are not beyond it.
"""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import geometry as g
from ..plans.tiles import TileIndex, broadcastable
from ..session import keep
from . import kernels

WAVE = 4
#: Legs of a route that are written into the plan, and tiles that are read by a filter on the scan.
MOST_LEGS, MOST_TILES = 256, 2048


def _excluding(points: DataFrame, exclude) -> DataFrame:
    exclude = [e for e in exclude if e is not None]
    return points.where(~F.col("id").isin(exclude)) if exclude else points


def _top(points: DataFrame, key: Column, k: int) -> DataFrame:
    return points.select("id", "x", "y", key.alias("distance")).orderBy("distance", "id").limit(k)


def _by_waves(index: TileIndex, tile_bound: Column, top, k: int, exclude, tile_filter: Column | None = None, point_filter: Column | None = None) -> DataFrame:
    """Tiles in order of their bound, a few at first and ever more, until the k-th distance is below all others.

    Each wave brings only bounds and the k best rows of ``top`` to the driver: k and the wave are small and stated.
    """
    bounds = index.directory if tile_filter is None else index.directory.where(tile_filter)
    bounds = bounds.select("tile", "n", tile_bound.alias("bound"))
    take = WAVE
    while True:
        head = bounds.orderBy("bound", "tile").limit(take + 1).collect()
        use, rest = head[:take], head[take:]
        points = _excluding(index.points.where(F.col("tile").isin([r["tile"] for r in use])), exclude)
        if point_filter is not None:
            points = points.where(point_filter)
        done = top(points)
        if not rest:
            return done
        found = done.collect()
        if len(found) == k and found[-1]["distance"] < rest[0]["bound"]:
            return points.sparkSession.createDataFrame(found, done.schema)
        take *= 4
        if take > 1024:
            points = _excluding(index.points, exclude)
            return top(points if point_filter is None else points.where(point_filter))


def nearest(source: TileIndex | DataFrame, px: float, py: float, k: int = 1, exclude=()) -> DataFrame:
    """The ``k`` points nearest to p: ``id, x, y, distance``, ties to smaller ids."""
    key = g.dist("x", "y", px, py)
    if isinstance(source, TileIndex):
        return _by_waves(source, g.rect_point_mindist(px, py), lambda p: _top(p, key, k), k, exclude)
    return _top(_excluding(source, exclude), key, k)


def nearest_within(source: TileIndex | DataFrame, px: float, py: float, cx: float, cy: float, radius: float, k: int = 1, exclude=()) -> DataFrame:
    """The nearest to p among the points within ``radius`` of c: tiles are cut by c and ordered by p."""
    key, inside = g.dist("x", "y", px, py), g.dist("x", "y", cx, cy) <= radius
    if isinstance(source, TileIndex):
        return _by_waves(source, g.rect_point_mindist(px, py), lambda p: _top(p, key, k), k, exclude, g.rect_point_mindist(cx, cy) <= radius, inside)
    return _top(_excluding(source, exclude).where(inside), key, k)


def nearest_to_segment(source: TileIndex | DataFrame, ax: float, ay: float, bx: float, by: float, k: int = 1, exclude=()) -> DataFrame:
    key = g.segment_dist("x", "y", ax, ay, bx, by)
    if isinstance(source, TileIndex):
        return _by_waves(source, g.rect_segment_mindist(ax, ay, bx, by), lambda p: _top(p, key, k), k, exclude)
    return _top(_excluding(source, exclude), key, k)


def nearest_after(points: DataFrame, key: Column, distance: float, last_id: int, k: int = 1) -> DataFrame:
    """Incremental search as paging: the next ``k`` after (distance, id) in order of the key."""
    after = points.withColumn("__key", key).where((F.col("__key") > distance) | ((F.col("__key") == distance) & (F.col("id") > last_id))).drop("__key")
    return _top(after, key, k)


def best_leg(legs: Column, key: str | Column) -> Column:
    """Of an array of legs (pos, ax, ay, bx, by), the least (key, detour, pos) for the point (x, y)."""

    def of(e: Column) -> Column:
        at = ("x", "y", e["ax"], e["ay"], e["bx"], e["by"])
        near, sums = g.segment_dist(*at), g.focal_sum(*at)
        values = {"distance": near, "focal_sum": sums, "detour": g.detour(*at)}
        value = values[key] if isinstance(key, str) else F.when(key == "distance", near).when(key == "focal_sum", sums).otherwise(values["detour"])
        return F.struct(value.alias("key"), g.detour(*at).alias("detour"), e["pos"].alias("pos"))

    return F.array_min(F.transform(legs, of))


def _nearest_leg(points: DataFrame, legs: Column, key: str) -> DataFrame:
    best = points.select(best_leg(legs, key).alias("b"), "id", "x", "y")
    found = best.agg(F.min(F.struct("b.key", "b.detour", "b.pos", "id", "x", "y")).alias("m")).where("m is not null")
    return found.select("m.pos", "m.id", "m.x", "m.y", "m.key", F.col("m.key").alias("distance"))


def nearest_to_edges(source: TileIndex | DataFrame, edges: DataFrame, key: str = "distance", exclude=()) -> DataFrame:
    """The point and leg with the least key over all legs ``edges(pos, ax, ay, bx, by)`` of a route: one row.

    One traversal serves all legs: tiles come in order of their least bound to any leg. Ties go by key,
    detour, place of the leg, id. Without an index it is one pass; ``min`` of a struct combines map-side.
    """
    rows = edges.orderBy("pos").limit(MOST_LEGS + 1).collect()
    if len(rows) > MOST_LEGS:
        raise ValueError(f"a route of more than {MOST_LEGS} legs")
    if not rows:
        return _nearest_leg(_excluding(source.points if isinstance(source, TileIndex) else source, exclude).limit(0), F.array(F.struct(*(F.lit(0.0).alias(c) for c in ("pos", "ax", "ay", "bx", "by")))), key).drop("distance")
    legs = F.array(*(F.struct(F.lit(r["pos"]).alias("pos"), *(F.lit(r[c]).alias(c) for c in ("ax", "ay", "bx", "by"))) for r in rows))
    if not isinstance(source, TileIndex):
        return _nearest_leg(_excluding(source, exclude), legs, key).drop("distance")
    bound = g.rect_edges_mindist(legs) if key == "distance" else g.rect_focal_mindist(legs)
    return _by_waves(source, bound, lambda p: _nearest_leg(p, legs, key), 1, exclude).drop("distance")


def nearest_per_edge(source: TileIndex | DataFrame, edges: DataFrame, key: str = "distance", exclude=()) -> DataFrame:
    """The same by one search per leg and the least of their answers: the baseline that walks the index once per leg."""
    found = None
    for e in edges.orderBy("pos").collect():
        one = edges.sparkSession.createDataFrame([e], edges.schema)
        mine = nearest_to_edges(source, one, key, exclude).join(F.broadcast(one), "pos").select(F.struct("key", g.detour("x", "y", "ax", "ay", "bx", "by").alias("detour"), "pos", "id", "x", "y").alias("m"))
        found = mine if found is None else found.union(mine)
    return found.agg(F.min("m").alias("m")).where("m is not null").select("m.pos", "m.id", "m.x", "m.y", "m.key")


def in_blocks(batches: Iterator[pd.DataFrame], most: int = 1 << 16) -> Iterator[pd.DataFrame]:
    """Batches put together until they have ``most`` rows."""
    held, n = [], 0
    for b in batches:
        held, n = [*held, b], n + len(b)
        if n >= most:
            yield pd.concat(held)
            held, n = [], 0
    if n:
        yield pd.concat(held)


def _best_of_blocks(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for block in in_blocks(batches):
        out = []
        for request, own in block.groupby("request_id", sort=False):
            legs, kind = np.asarray(own["legs"].iloc[0], float).reshape(-1, 5), own["kind"].iloc[0]
            ids, x, y = own["id"].to_numpy(np.int64), own["x"].to_numpy(float), own["y"].to_numpy(float)
            began = time.process_time()
            near, best = kernels.Near(ids, x, y), None
            for pos, *leg in legs.tolist():
                key, detour, i = kernels.nearest_to_leg(near, *leg, kind)
                mine = (key, detour, int(pos), int(near.ids[i]), float(near.x[i]), float(near.y[i]))
                best = mine if best is None or mine < best else best
            out.append((request, *best, (time.process_time() - began) * 1000))
        yield pd.DataFrame(out, columns=["request_id", "key", "detour", "pos", "id", "x", "y", "cpu_ms"])


def nearest_batch(index: TileIndex, searches: DataFrame) -> DataFrame:
    """The best point of each search: ``request_id, key, detour, pos, id, x, y, cpu_ms``; a search without any has no row.

    ``cpu_ms`` is the processor's time for looking at the points, as the engine of one task counts it.

    ``searches(request_id, kind, legs, used, cx, cy, radius)``: ``kind`` is distance or focal_sum over an
    array of legs (pos, ax, ay, bx, by), or detour; ids in ``used`` are out; only points within ``radius``
    of c count unless it is null.
    """
    by_kind = lambda near, sums, extra: F.when(F.col("kind") == "distance", near).when(F.col("kind") == "focal_sum", sums).otherwise(extra)
    leg = lambda e: g.dist(e["ax"], e["ay"], e["bx"], e["by"])
    extra = F.array_min(F.transform("legs", lambda e: g.rect_point_mindist(e["ax"], e["ay"]) + g.rect_point_mindist(e["bx"], e["by"]) - leg(e)))
    bound = by_kind(g.rect_edges_mindist(F.col("legs")), g.rect_focal_mindist(F.col("legs")), extra)

    def corner(x: str, y: str) -> Column:
        at = lambda e: (x, y, e["ax"], e["ay"], e["bx"], e["by"])
        return F.transform("legs", lambda e: by_kind(g.segment_dist(*at(e)), g.focal_sum(*at(e)), g.detour(*at(e))))

    # All keys are convex, so no point of a box is farther from a leg than one of its corners.
    corners = F.arrays_zip(*(corner(x, y).alias(f"c{i}") for i, (x, y) in enumerate((x, y) for x in ("xmin", "xmax") for y in ("ymin", "ymax"))))
    farthest = F.array_min(F.transform(corners, lambda z: F.greatest(*(z[f"c{i}"] for i in range(4)))))
    whole_box = F.greatest(*(g.dist(x, y, "cx", "cy") for x in ("xmin", "xmax") for y in ("ymin", "ymax"))) <= F.col("radius")
    sure = (F.col("n") > F.size("used")) & (F.col("radius").isNull() | whole_box)
    searches = keep(searches)
    met = index.directory.crossJoin(broadcastable(searches)).where(F.col("radius").isNull() | (g.rect_point_mindist("cx", "cy") <= F.col("radius")))
    reach = met.groupBy("request_id").agg(F.min(F.when(sure, farthest)).alias("reach"))
    wanted = met.select("request_id", "tile", bound.alias("bound")).join(broadcastable(reach), "request_id").where(F.col("reach").isNull() | (F.col("bound") <= F.col("reach") + 1e-9))
    wanted = keep(wanted.select("request_id", "tile"))
    tiles = [r["tile"] for r in wanted.select("tile").distinct().limit(MOST_TILES + 1).collect()]
    points = index.points.where(F.col("tile").isin(tiles)) if len(tiles) <= MOST_TILES else index.points
    rows = points.join(broadcastable(wanted), "tile").join(broadcastable(searches), "request_id")
    rows = rows.where(~F.array_contains("used", F.col("id")) & (F.col("radius").isNull() | (g.dist("x", "y", "cx", "cy") <= F.col("radius"))))
    flat = F.flatten(F.transform("legs", lambda e: F.array(e["pos"].cast("double"), e["ax"], e["ay"], e["bx"], e["by"])))
    best = rows.select("request_id", "kind", flat.alias("legs"), "id", "x", "y").mapInPandas(_best_of_blocks, "request_id long, key double, detour double, pos int, id long, x double, y double, cpu_ms double")
    return best.groupBy("request_id").agg(F.min(F.struct("key", "detour", "pos", "id", "x", "y")).alias("m"), F.sum("cpu_ms").alias("cpu_ms")).select("request_id", "m.*", "cpu_ms")


def knn_join(queries: DataFrame, points: DataFrame, k: int, cell: float) -> DataFrame:
    """``k`` nearest points of each query ``(qid, qx, qy)``: a point meets queries of its own cell and the eight around.

    A query whose k-th distance exceeds the cell (or that found fewer) comes again with cells four times
    as wide, until they hold everything; such queries are few when the cell fits the density.
    """
    near = lambda size: F.explode(F.flatten(F.transform(F.sequence(F.lit(-1), F.lit(1)), lambda i: F.transform(F.sequence(F.lit(-1), F.lit(1)), lambda j: F.struct((F.floor(F.col("qx") / size) + i).alias("cx"), (F.floor(F.col("qy") / size) + j).alias("cy"))))))
    both = points.select("x", "y").union(queries.select("qx", "qy")).agg(F.max("x") - F.min("x"), F.max("y") - F.min("y")).first()
    extent = max(v or 0.0 for v in both)
    pending, done = keep(queries.select("qid", "qx", "qy")), None
    rank = F.row_number().over(Window.partitionBy("qid").orderBy("distance", "id"))
    while True:
        spread = pending.withColumn("c", near(cell)).select("qid", "qx", "qy", F.col("c.cx").alias("cx"), F.col("c.cy").alias("cy"))
        gridded = points.select("id", "x", "y", F.floor(F.col("x") / cell).alias("cx"), F.floor(F.col("y") / cell).alias("cy"))
        found = gridded.join(spread, ["cx", "cy"]).select("qid", "id", g.dist("x", "y", "qx", "qy").alias("distance")).withColumn("rank", rank).where(F.col("rank") <= k)
        if cell > extent:
            last = found
            break
        found = keep(found)
        sure = found.where(F.col("distance") <= cell).groupBy("qid").agg(F.count("*").alias("n")).where(F.col("n") >= k).select("qid")
        part = found.join(sure, "qid", "left_semi")
        done = part if done is None else done.unionByName(part)
        pending = keep(pending.join(sure, "qid", "left_anti"))
        if pending.isEmpty():
            last = None
            break
        cell *= 4
    whole = last if done is None else done if last is None else done.unionByName(last)
    return whole.select("qid", F.col("rank").cast("int").alias("rank"), "id", "distance")
