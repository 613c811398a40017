"""Planar (and vector) geometry in Column expressions. All in double, only ``sqrt(dx*dx + dy*dy)``."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def _c(v) -> Column:
    return v if isinstance(v, Column) else F.col(v) if isinstance(v, str) else F.lit(float(v))


def dist(ax, ay, bx, by) -> Column:
    dx, dy = _c(ax) - _c(bx), _c(ay) - _c(by)
    return F.sqrt(dx * dx + dy * dy)


def dist_nd(a, b) -> Column:
    """Distance of two arrays of equal length."""
    squares = F.zip_with(_c(a), _c(b), lambda p, q: (p.cast("double") - q.cast("double")) * (p.cast("double") - q.cast("double")))
    return F.sqrt(F.aggregate(squares, F.lit(0.0), lambda s, v: s + v))


def projection(px, py, ax, ay, bx, by) -> Column:
    """Where on the segment a-b the nearest point to p lies, 0 at a and 1 at b; 0 if it has no length."""
    px, py, ax, ay, bx, by = map(_c, (px, py, ax, ay, bx, by))
    vx, vy = bx - ax, by - ay
    square = vx * vx + vy * vy
    t = ((px - ax) * vx + (py - ay) * vy) / F.when(square != 0, square)
    return F.coalesce(F.least(F.lit(1.0), F.greatest(F.lit(0.0), t)), F.lit(0.0))


def segment_dist(px, py, ax, ay, bx, by) -> Column:
    ax, ay, bx, by = map(_c, (ax, ay, bx, by))
    t = projection(px, py, ax, ay, bx, by)
    return dist(px, py, ax + t * (bx - ax), ay + t * (by - ay))


def focal_sum(px, py, ax, ay, bx, by) -> Column:
    return dist(px, py, ax, ay) + dist(px, py, bx, by)


def detour(px, py, ax, ay, bx, by) -> Column:
    return focal_sum(px, py, ax, ay, bx, by) - dist(ax, ay, bx, by)


def ideal_point(px, py, dx, dy, a) -> Column:
    """The point ``a`` ahead of p on the way to d, as a struct (x, y)."""
    px, py, dx, dy, a = map(_c, (px, py, dx, dy, a))
    whole = dist(px, py, dx, dy)
    return F.struct((px + (dx - px) * a / whole).alias("x"), (py + (dy - py) * a / whole).alias("y"))


def in_ellipse(px, py, sx, sy, dx, dy, length, slack: float = 0.0) -> Column:
    return focal_sum(px, py, sx, sy, dx, dy) <= _c(length) * (1 + slack)


def ellipse_box(sx, sy, dx, dy, length) -> Column:
    """The tight box around the ellipse with foci s, d: a struct (xmin, ymin, xmax, ymax)."""
    sx, sy, dx, dy, length = map(_c, (sx, sy, dx, dy, length))
    vx, vy = dx - sx, dy - sy
    square = vx * vx + vy * vy
    across = F.greatest(length * length - square, F.lit(0.0))
    safe = F.when(square != 0, square)
    # Half axes A = length / 2 and B = sqrt(across) / 2; the box's half sides from the chord's direction.
    half_x = F.sqrt(F.coalesce(length * length * vx * vx / safe + across * vy * vy / safe, length * length)) / 2
    half_y = F.sqrt(F.coalesce(length * length * vy * vy / safe + across * vx * vx / safe, length * length)) / 2
    mx, my = (sx + dx) / 2, (sy + dy) / 2
    return F.struct((mx - half_x).alias("xmin"), (my - half_y).alias("ymin"), (mx + half_x).alias("xmax"), (my + half_y).alias("ymax"))


def in_box(px, py, box: Column) -> Column:
    """Plain ranges, which reach the Parquet scan where the bounds are literals."""
    px, py = _c(px), _c(py)
    return (px >= box["xmin"]) & (px <= box["xmax"]) & (py >= box["ymin"]) & (py <= box["ymax"])


_BOX = ("xmin", "ymin", "xmax", "ymax")


def rect_point_mindist(px, py, rect=_BOX) -> Column:
    x0, y0, x1, y1 = map(_c, rect)
    px, py = _c(px), _c(py)
    dx = F.greatest(x0 - px, F.lit(0.0), px - x1)
    dy = F.greatest(y0 - py, F.lit(0.0), py - y1)
    return F.sqrt(dx * dx + dy * dy)


def rect_segment_mindist(ax, ay, bx, by, rect=_BOX) -> Column:
    """0 where they meet, else the least of end-to-box and corner-to-segment distances."""
    x0, y0, x1, y1 = map(_c, rect)
    ax, ay, bx, by = map(_c, (ax, ay, bx, by))

    def span(p, v, lo, hi):
        t0, t1 = (lo - p) / F.when(v != 0, v), (hi - p) / F.when(v != 0, v)
        inside = F.when((p >= lo) & (p <= hi), F.lit(1.0)).otherwise(F.lit(-1.0))
        return F.coalesce(F.least(t0, t1), F.lit(0.0)), F.coalesce(F.greatest(t0, t1), inside)

    lx, hx = span(ax, bx - ax, x0, x1)
    ly, hy = span(ay, by - ay, y0, y1)
    meets = F.greatest(lx, ly, F.lit(0.0)) <= F.least(hx, hy, F.lit(1.0))
    corners = [segment_dist(x, y, ax, ay, bx, by) for x in (x0, x1) for y in (y0, y1)]
    ends = [rect_point_mindist(ax, ay, rect), rect_point_mindist(bx, by, rect)]
    return F.when(meets, F.lit(0.0)).otherwise(F.least(*ends, *corners))


def rect_beside_line(ax, ay, bx, by, reach, rect=_BOX) -> Column:
    """Whether a box is farther than ``reach`` from the line through a and b, hence from the segment; a few products, with a margin for rounding."""
    x0, y0, x1, y1 = map(_c, rect)
    ax, ay, bx, by = map(_c, (ax, ay, bx, by))
    vx, vy = bx - ax, by - ay
    across = F.abs(((x0 + x1) / 2 - ax) * vy - ((y0 + y1) / 2 - ay) * vx)
    return across > (_c(reach) * (1 + 1e-9) + 1e-6) * F.sqrt(vx * vx + vy * vy) + (x1 - x0) / 2 * F.abs(vy) + (y1 - y0) / 2 * F.abs(vx) + 1e-6


def rect_edges_mindist(edges: Column, rect=_BOX) -> Column:
    """Least distance of a box to any of the segments in an array of structs (ax, ay, bx, by)."""
    return F.array_min(F.transform(edges, lambda e: rect_segment_mindist(e["ax"], e["ay"], e["bx"], e["by"], rect)))


def rect_focal_mindist(edges: Column, rect=_BOX) -> Column:
    """Least sum of a box's distances to both ends of any segment."""
    return F.array_min(F.transform(edges, lambda e: rect_point_mindist(e["ax"], e["ay"], rect) + rect_point_mindist(e["bx"], e["by"], rect)))


def rect_ellipse_mindist(sx, sy, dx, dy, rect=_BOX) -> Column:
    return rect_point_mindist(sx, sy, rect) + rect_point_mindist(dx, dy, rect)


def route_length(points: Column) -> Column:
    """Sum of the hops of an array of structs (x, y), first to last."""
    hops = F.zip_with(F.slice(points, F.lit(1), F.size(points) - 1), F.slice(points, F.lit(2), F.size(points) - 1), lambda p, q: dist(p["x"], p["y"], q["x"], q["y"]))
    return F.when(F.size(points) > 1, F.aggregate(hops, F.lit(0.0), lambda s, v: s + v)).otherwise(F.lit(0.0))


def register_sql(spark: SparkSession) -> None:
    """The same as SQL functions ``way_*`` of the session; Catalyst inlines their bodies."""
    args = "ax DOUBLE, ay DOUBLE, bx DOUBLE, by DOUBLE"
    six = f"px DOUBLE, py DOUBLE, {args}"
    bodies = {
        f"way_dist({args})": "sqrt((ax - bx) * (ax - bx) + (ay - by) * (ay - by))",
        f"way_focal_sum({six})": "way_dist(px, py, ax, ay) + way_dist(px, py, bx, by)",
        f"way_projection({six})": "coalesce(least(1D, greatest(0D, ((px - ax) * (bx - ax) + (py - ay) * (by - ay)) / nullif((bx - ax) * (bx - ax) + (by - ay) * (by - ay), 0D))), 0D)",
        f"way_segment_dist({six})": "way_dist(px, py, ax + way_projection(px, py, ax, ay, bx, by) * (bx - ax), ay + way_projection(px, py, ax, ay, bx, by) * (by - ay))",
        f"way_in_ellipse({six}, l DOUBLE)": "way_focal_sum(px, py, ax, ay, bx, by) <= l",
    }
    for head, body in bodies.items():
        kind = "BOOLEAN" if "in_ellipse" in head else "DOUBLE"
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS {kind} RETURN {body}")
