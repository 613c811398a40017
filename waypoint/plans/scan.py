"""Range retrieval: ellipse, circle and corridor, for one region or a batch of requests.

Two filters before the exact one: tiles by their boxes, and plain ranges on x and y that reach the
Parquet scan. Catalyst cannot derive either from a sum of square roots.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import geometry as g
from ..session import keep
from ..sources.points import endpoints, ends, starts
from .tiles import BROADCAST_BYTES, TileIndex, broadcastable

#: The fetched ellipse is this much longer, so that rounding cannot lose the bound route's own points.
SLACK = 1e-12


def _box_literals(df: DataFrame, box: Column) -> tuple[float, float, float, float]:
    row = df.sparkSession.range(1).select(box.alias("b")).first()["b"]
    return row["xmin"], row["ymin"], row["xmax"], row["ymax"]


def box_of(points: DataFrame, sx: float, sy: float, dx: float, dy: float, length: float) -> tuple[float, float, float, float]:
    """The box around an ellipse, as numbers that a scan can be filtered by."""
    pad = 1e-9 * max(1.0, abs(length))
    x0, y0, x1, y1 = _box_literals(points, g.ellipse_box(sx, sy, dx, dy, length))
    return x0 - pad, y0 - pad, x1 + pad, y1 + pad


def _near_box(x0: float, y0: float, x1: float, y1: float) -> Column:
    return F.col("x").between(x0, x1) & F.col("y").between(y0, y1)


def _from_tiles(index: TileIndex, tile_test: Column) -> DataFrame:
    tiles = index.directory.where(tile_test).select("tile")
    return index.points.join(broadcastable(tiles), "tile", "left_semi")


def ellipse_scan(source: TileIndex | DataFrame, sx: float, sy: float, dx: float, dy: float, length: float, slack: float = SLACK) -> DataFrame:
    """Points whose distances to both ends sum to at most ``length``; a plain DataFrame is scanned in full."""
    long = length * (1 + slack)
    x0, y0, x1, y1 = _box_literals(source.points if isinstance(source, TileIndex) else source, g.ellipse_box(sx, sy, dx, dy, long))
    pad = 1e-9 * max(1.0, abs(long))
    points = _from_tiles(source, g.rect_ellipse_mindist(sx, sy, dx, dy) <= long) if isinstance(source, TileIndex) else source
    return points.where(_near_box(x0 - pad, y0 - pad, x1 + pad, y1 + pad)).where(g.focal_sum("x", "y", sx, sy, dx, dy) <= long)


def circle_scan(source: TileIndex | DataFrame, cx: float, cy: float, radius: float) -> DataFrame:
    points = _from_tiles(source, g.rect_point_mindist(cx, cy) <= radius) if isinstance(source, TileIndex) else source
    return points.where(_near_box(cx - radius, cy - radius, cx + radius, cy + radius)).where(g.dist("x", "y", cx, cy) <= radius)


def corridor_scan(source: TileIndex | DataFrame, ax: float, ay: float, bx: float, by: float, width: float) -> DataFrame:
    points = _from_tiles(source, g.rect_segment_mindist(ax, ay, bx, by) <= width) if isinstance(source, TileIndex) else source
    box = (min(ax, bx) - width, min(ay, by) - width, max(ax, bx) + width, max(ay, by) + width)
    return points.where(_near_box(*box)).where(g.segment_dist("x", "y", ax, ay, bx, by) <= width)


#: Nodes of an index, and requests, that together are few enough for one core.
FEW_NODES, FEW_REQUESTS = 2048, 8


def _tiles_met(nodes: DataFrame, requests: DataFrame, half_x: Column, half_y: Column, tile_test: Column, few: bool = False) -> DataFrame:
    """Requests beside the index nodes that meet them. Boxes around the requests, given by their half sides, spare most pairs the test.

    ``few``: the caller counted at most ``FEW_NODES`` and ``FEW_REQUESTS``, so nothing is dealt or counted again.
    """
    mid = lambda v: (F.col(f"s{v}") + F.col(f"d{v}")) / 2
    sides = {f"box_{v}{i}": mid(v) + (2 * i - 1) * half for v, half in (("x", half_x), ("y", half_y)) for i in (0, 1)}
    apart = (F.col("xmin") > F.col("box_x1")) | (F.col("xmax") < F.col("box_x0")) | (F.col("ymin") > F.col("box_y1")) | (F.col("ymax") < F.col("box_y0"))
    if few:
        return nodes.join(F.broadcast(requests.withColumns(sides)), ~apart & tile_test).drop(*sides)
    dealt = nodes.repartition(nodes.sparkSession.sparkContext.defaultParallelism * 2)
    return dealt.join(broadcastable(requests.withColumns(sides)), ~apart & tile_test).drop(*sides)


def are_few(requests: DataFrame, nodes: int) -> bool:
    return nodes <= FEW_NODES and requests.limit(FEW_REQUESTS + 1).count() <= FEW_REQUESTS


def corridor_tiles(index: TileIndex, requests: DataFrame, few: bool = False) -> DataFrame:
    """Tiles within ``width`` of each request's chord, the request's columns beside the directory's.

    The distance of a box and a segment makes a method too long for the JVM to compile, so pairs that plain
    tests leave are written before it (unless there are ``few`` of both).
    """
    half = lambda v: F.abs(F.col(f"s{v}") - F.col(f"d{v}")) / 2 + F.col("width") * (1 + 1e-9) + 1e-6
    rough = _tiles_met(index.directory, requests, half("x"), half("y"), ~g.rect_beside_line("sx", "sy", "dx", "dy", "width"), few)
    rough = rough if few else keep(rough)
    return rough.where(g.rect_segment_mindist("sx", "sy", "dx", "dy") <= F.col("width"))


def ellipse_nodes(nodes: DataFrame, requests: DataFrame, length: Column, few: bool = False) -> DataFrame:
    """Index nodes that each request's ellipse may meet. A box beyond half the length from the chord's middle, on either axis, is too far from both ends."""
    half = length / 2 * (1 + 1e-9) + 1e-6
    return _tiles_met(nodes, requests, half, half, g.rect_ellipse_mindist("sx", "sy", "dx", "dy") <= length, few)


def _points_met(index: TileIndex, met: DataFrame, point_test: Column) -> DataFrame:
    return index.points.join(met.drop("xmin", "ymin", "xmax", "ymax", "n"), "tile").where(point_test)


def points_near(index: TileIndex, met: DataFrame, point_test: Column) -> DataFrame:
    """The points of kept tiles ``met``; the points stay where they are if the tiles are few.

    The range of the tiles' numbers is a plain filter, so that the scan leaves out pages of other tiles.
    """
    rows, low, high = met.agg(F.count("*"), F.min("tile"), F.max("tile")).first()
    side = met.drop("n")
    side = F.broadcast(side) if rows * side._jdf.schema().defaultSize() <= BROADCAST_BYTES else side
    return index.points.where(F.col("tile").between(F.lit(low).cast("long"), F.lit(high).cast("long"))).join(side, "tile").where(point_test)


def ellipse_join(index: TileIndex, requests: DataFrame, slack: float = SLACK) -> DataFrame:
    """Survivors of each request ``(request_id, sx, sy, dx, dy, length)``, the request's columns beside the points'."""
    long = F.col("length") * (1 + slack)
    return _points_met(index, ellipse_nodes(index.directory, requests, long), g.focal_sum("x", "y", "sx", "sy", "dx", "dy") <= long)


def corridor_join(index: TileIndex, requests: DataFrame) -> DataFrame:
    """Points within ``width`` of each request's chord."""
    return _points_met(index, corridor_tiles(index, requests), _in_corridor())


def _in_corridor() -> Column:
    return g.segment_dist("x", "y", "sx", "sy", "dx", "dy") <= F.col("width")


def corridor_points(index: TileIndex, met: DataFrame) -> DataFrame:
    """The same from ``corridor_tiles`` that were kept."""
    return points_near(index, met, _in_corridor())


def endpoints_of(index: TileIndex, targets: list[float], pairs: int = 10, pair: int | None = None) -> DataFrame:
    """``endpoints`` of an index (or one pair's): only tiles on the ring around a start can hold its end.

    The distances of a box's points lie between its nearest and its farthest place, so some point is as near
    the target as the least of the boxes' worst cases, and boxes whose best case is worse than that are out.
    """
    if pair is not None:
        return _single_ends(index, targets, pairs, pair)
    asked = keep(starts(index.points.select("id", "x", "y"), targets, pairs))
    low, high = g.rect_point_mindist("sx", "sy"), F.greatest(*(g.dist(x, y, "sx", "sy") for x in ("xmin", "xmax") for y in ("ymin", "ymax")))
    best, worst = F.greatest(low - F.col("target"), F.col("target") - high, F.lit(0.0)), F.greatest(F.abs(low - F.col("target")), F.abs(high - F.col("target")))
    boxes = index.directory.repartition(asked.sparkSession.sparkContext.defaultParallelism * 2)
    reach = boxes.crossJoin(broadcastable(asked)).groupBy("pair", "target").agg(F.min(worst).alias("reach"))
    asked = keep(asked.join(broadcastable(reach), ["pair", "target"]))
    tiles = keep(boxes.crossJoin(broadcastable(asked)).where(best <= F.col("reach") + 1e-6).select("tile", *asked.columns).drop("reach"))
    return ends(keep(index.points.select("id", "x", "y", "tile").join(broadcastable(tiles), "tile").drop("tile")))


def _single_ends(index: TileIndex, targets: list[float], pairs: int, pair: int) -> DataFrame:
    """One pair of ``endpoints_of``. Its start and ends are single places, so they are numbers in plain passes instead of joins."""
    points, spark = index.points.select("id", "x", "y"), index.points.sparkSession
    place = F.struct("id", "x", "y")
    lo, hi = points.agg(F.min("id"), F.max("id")).first()
    s = None if lo is None else points.where(F.col("id") >= lo + (hi - lo) * pair // pairs).agg(F.min(place)).first()[0]
    rows = []
    for target in map(float, targets if s is not None else []):
        low, high = g.rect_point_mindist(s["x"], s["y"]), F.greatest(*(g.dist(x, y, s["x"], s["y"]) for x in ("xmin", "xmax") for y in ("ymin", "ymax")))
        reach = index.directory.agg(F.min(F.greatest(F.abs(low - target), F.abs(high - target)))).first()[0] + 1e-6
        off, out = F.abs(g.dist("x", "y", s["x"], s["y"]) - target), target + reach
        ring = points.where(_near_box(s["x"] - out, s["y"] - out, s["x"] + out, s["y"] + out)).where(off <= reach)
        d = ring.agg(F.min(F.struct(off.alias("off"), "id", "x", "y"))).first()[0]
        values = {"pair": pair, "target": target, "s_id": s["id"], "sx": s["x"], "sy": s["y"], "d_id": d["id"], "dx": d["x"], "dy": d["y"]}
        rows.append(F.struct(*(F.lit(v).cast("long" if isinstance(v, int) else "double").alias(k) for k, v in values.items())))
    if not rows:
        return endpoints(points, targets, pairs).limit(0)
    return spark.range(0, 1, 1, 1).select(F.explode(F.array(*rows)).alias("e")).select("e.*")
