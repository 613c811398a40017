"""One query per method, variant, baseline and measure, with its SQL twin where SQL can express it.

The reference request of a point set goes from the sixth start point to the point about 3,000 away
(see ``endpoints``); both sides compute it from the table.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from . import oracles as o
from .functions import geometry as g
from .functions.geometry import register_sql
from .operators import kernels
from .operators import nearest as nn
from .operators.extras import nth_insertion_bound, refuelled_route, tighten_bound, top_routes
from .operators.framework import exact_routes, find_routes, initial_routes, route_rows
from .operators.rounds import reachable
from .plans import scan
from .plans.tiles import TileIndex, build_tiles, stored_index
from .session import keep
from .sources.points import endpoints, load_points, load_vectors, requests_over
from .workloads import AUTONOMIES, report, size_report

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
TARGET, PAIR = 3000.0, 5


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


def r6(c) -> Column:
    return F.round(F.col(c) if isinstance(c, str) else c, 6)


def reference(points: DataFrame, target: float = TARGET) -> DataFrame:
    return endpoints(points, [target]).where(F.col("pair") == PAIR)


def ends_of(points: DataFrame) -> tuple[float, float, float, float]:
    row = reference(points).first()
    return row["sx"], row["sy"], row["dx"], row["dy"]


def beside(points: DataFrame) -> DataFrame:
    """Every point with the reference request's ends."""
    return points.crossJoin(F.broadcast(reference(points).drop("pair", "target")))


def stored(spark: SparkSession, sf_dir: str, name: str, method: str = "grid") -> tuple[TileIndex, DataFrame]:
    """The index of a point set as it lies on disk, and its points."""
    index = stored_index(spark, sf_dir, name, method)
    return index, index.points.select("id", "x", "y")


AT = ("x", "y", "sx", "sy", "dx", "dy")
_XY = "id, round(x, 6) AS x, round(y, 6) AS y"

# Loading and primitives -------------------------------------------------------------------------

for _name in ("orders", "lineitem", "events"):
    query(f"normalise_{_name}", f"WITH {o.points(_name)}\nSELECT {_XY} FROM p")(lambda s, d, n=_name: load_points(s, d, n).select("id", r6("x").alias("x"), r6("y").alias("y")))


@query("distance_matrix_supplier", f"WITH {o.points('supplier')}\nSELECT a.id AS a_id, b.id AS b_id, round({o.dist('a.x,a.y', 'b.x,b.y')}, 6) AS distance FROM p a JOIN p b ON a.id < b.id")
def distance_matrix_supplier(spark, sf_dir):
    """Every pair, the first points dealt evenly to all cores: a small file would be one task."""
    p = load_points(spark, sf_dir, "supplier")
    p = p.repartition(spark.sparkContext.defaultParallelism * 4)
    b = p.select(F.col("id").alias("b_id"), F.col("x").alias("bx"), F.col("y").alias("by"))
    return p.join(F.broadcast(b), F.col("id") < F.col("b_id")).select(F.col("id").alias("a_id"), "b_id", r6(g.dist("x", "y", "bx", "by")).alias("distance"))


@query("segment_distance_orders", o.over("orders", f"SELECT id, round({o.segment('x,y', 'sx,sy', 'dx,dy')}, 6) AS distance FROM f"))
def segment_distance_orders(spark, sf_dir):
    return beside(load_points(spark, sf_dir, "orders")).select("id", r6(g.segment_dist(*AT)).alias("distance"))


@query("projection_order_orders", o.over("orders", f"SELECT id, round({o.along('x,y', 'sx,sy', 'dx,dy')}, 6) AS t FROM f"))
def projection_order_orders(spark, sf_dir):
    return beside(load_points(spark, sf_dir, "orders")).select("id", r6(g.projection(*AT)).alias("t"))


@query("focal_sum_orders", o.over("orders", "SELECT id, round(focal, 6) AS focal_sum, round(focal - chord, 6) AS detour FROM f"))
def focal_sum_orders(spark, sf_dir):
    return beside(load_points(spark, sf_dir, "orders")).select("id", r6(g.focal_sum(*AT)).alias("focal_sum"), r6(g.detour(*AT)).alias("detour"))


@query("sql_functions_orders", o.over("orders", f"SELECT id, round({o.segment('x,y', 'sx,sy', 'dx,dy')}, 6) AS distance, focal <= chord * 1.05e0 AS inside FROM f"))
def sql_functions_orders(spark, sf_dir):
    register_sql(spark)
    beside(load_points(spark, sf_dir, "orders")).createOrReplaceTempView("way_points")
    return spark.sql("SELECT id, round(way_segment_dist(x, y, sx, sy, dx, dy), 6) AS distance, way_in_ellipse(x, y, sx, sy, dx, dy, way_dist(sx, sy, dx, dy) * 1.05D) AS inside FROM way_points")


# Index and range retrieval ----------------------------------------------------------------------

for _name in ("orders", "lineitem", "events"):

    def _ellipse(spark, sf_dir, name=_name):
        index, p = stored(spark, sf_dir, name)
        sx, sy, dx, dy = ends_of(p)
        chord = ((sx - dx) * (sx - dx) + (sy - dy) * (sy - dy)) ** 0.5
        return scan.ellipse_scan(index, sx, sy, dx, dy, chord * 1.02, 0.0).select("id", r6("x").alias("x"), r6("y").alias("y"))

    query(f"ellipse_range_{_name}", o.over(_name, f"SELECT {_XY} FROM f WHERE focal <= chord * 1.02e0"))(_ellipse)


@query("full_scan_orders", o.over("orders", f"SELECT {_XY} FROM f WHERE focal <= chord * 1.02e0"))
def full_scan_orders(spark, sf_dir):
    p = load_points(spark, sf_dir, "orders")
    return beside(p).where(g.focal_sum(*AT) <= g.dist("sx", "sy", "dx", "dy") * 1.02).select("id", r6("x").alias("x"), r6("y").alias("y"))


@query("ellipse_box_orders", o.over("orders", "SELECT count(*) FILTER (WHERE focal <= chord * 1.05e0) AS inside, CAST(0 AS BIGINT) AS outside_box FROM f"))
def ellipse_box_orders(spark, sf_dir):
    p = beside(load_points(spark, sf_dir, "orders")).withColumn("long", g.dist("sx", "sy", "dx", "dy") * 1.05)
    inside = g.focal_sum(*AT) <= F.col("long")
    box = g.ellipse_box("sx", "sy", "dx", "dy", F.col("long") * (1 + 1e-12))
    return p.withColumn("box", box).agg(F.count_if(inside).alias("inside"), F.count_if(inside & ~g.in_box("x", "y", F.col("box"))).alias("outside_box"))


@query("circle_range_lineitem", o.over("lineitem", f"SELECT {_XY} FROM f WHERE {o.dist('x,y', 'sx,sy')} <= 300e0"))
def circle_range_lineitem(spark, sf_dir):
    index, p = stored(spark, sf_dir, "lineitem")
    sx, sy, _, _ = ends_of(p)
    return scan.circle_scan(index, sx, sy, 300.0).select("id", r6("x").alias("x"), r6("y").alias("y"))


@query("corridor_range_lineitem", o.over("lineitem", f"SELECT {_XY} FROM f WHERE {o.segment('x,y', 'sx,sy', 'dx,dy')} <= 50e0"))
def corridor_range_lineitem(spark, sf_dir):
    index, p = stored(spark, sf_dir, "lineitem")
    return scan.corridor_scan(index, *ends_of(p), 50.0).select("id", r6("x").alias("x"), r6("y").alias("y"))


@query("ellipse_join_requests", o.over("orders", "SELECT pair AS request_id, count(*) AS survivors FROM f WHERE focal <= chord * 1.02e0 GROUP BY pair", pairs="true"))
def ellipse_join_requests(spark, sf_dir):
    index, p = stored(spark, sf_dir, "orders")
    asked = endpoints(p, [TARGET]).select(F.col("pair").alias("request_id"), "sx", "sy", "dx", "dy", (g.dist("sx", "sy", "dx", "dy") * 1.02).alias("length"))
    return scan.ellipse_join(index, asked, 0.0).groupBy("request_id").agg(F.count("*").alias("survivors"))


_TILE = "CAST(floor(y / 500e0) * 21 + floor(x / 500e0) AS BIGINT)"
_DIRECTORY = f"SELECT {_TILE} AS tile, round(min(x), 6) AS xmin, round(min(y), 6) AS ymin, round(max(x), 6) AS xmax, round(max(y), 6) AS ymax, count(*) AS n FROM p GROUP BY 1"


@query("grid_directory_orders", f"WITH {o.points('orders')}\n{_DIRECTORY}")
def grid_directory_orders(spark, sf_dir):
    d = build_tiles(load_points(spark, sf_dir, "orders"), "grid", cell=500.0).directory
    return d.select("tile", *(r6(c).alias(c) for c in ("xmin", "ymin", "xmax", "ymax")), "n")


def _gap(p: str, lo: str, hi: str) -> str:
    return f"greatest({lo} - {p}, 0e0, {p} - {hi})"


_RECT = " + ".join(f"sqrt({_gap(x, 'xmin', 'xmax')} * {_gap(x, 'xmin', 'xmax')} + {_gap(y, 'ymin', 'ymax')} * {_gap(y, 'ymin', 'ymax')})" for x, y in (("sx", "sy"), ("dx", "dy")))


@query(
    "grid_tiles_for_ellipse",
    o.over("orders", f", t AS (SELECT {_TILE} AS tile, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax, count(*) AS n FROM p GROUP BY 1)\nSELECT tile, n FROM t, e WHERE {_RECT} <= {o.dist('sx,sy', 'dx,dy')} * 1.02e0"),
)
def grid_tiles_for_ellipse(spark, sf_dir):
    p = load_points(spark, sf_dir, "orders")
    d = build_tiles(p, "grid", cell=500.0).directory.crossJoin(F.broadcast(reference(p)))
    return d.where(g.rect_ellipse_mindist("sx", "sy", "dx", "dy") <= g.dist("sx", "sy", "dx", "dy") * 1.02).select("tile", "n")


for _method, _sql in (("slab", o.slab_tiles("lineitem")), ("curve", o.curve_tiles("lineitem"))):

    def _directory(spark, sf_dir, method=_method):
        d = stored(spark, sf_dir, "lineitem", method)[0].directory
        return d.select("tile", *(r6(c).alias(c) for c in ("xmin", "ymin", "xmax", "ymax")), "n")

    query(f"{_method}_directory_lineitem", f"WITH {_sql}\n{o.DIRECTORY}")(_directory)


_UP = "min(xmin) AS xmin, min(ymin) AS ymin, max(xmax) AS xmax, max(ymax) AS ymax, CAST(sum(n) AS BIGINT) AS n"
_LEVELS = (
    f"WITH RECURSIVE {o.slab_tiles('orders')},\nd AS (SELECT tile, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax, count(*) AS n FROM t GROUP BY tile),\n"
    "u AS (SELECT 0 AS level, tile, CASE WHEN count(*) OVER () > 1 THEN (row_number() OVER (ORDER BY tile) - 1) // 51 END AS parent, xmin, ymin, xmax, ymax, n FROM d UNION ALL\n"
    "SELECT level + 1, tile, CASE WHEN count(*) OVER () > 1 THEN tile // 51 END, xmin, ymin, xmax, ymax, n FROM "
    f"(SELECT level, parent AS tile, {_UP} FROM u WHERE parent IS NOT NULL GROUP BY level, parent) g)\n"
    "SELECT level, tile, parent, round(xmin, 6) AS xmin, round(ymin, 6) AS ymin, round(xmax, 6) AS xmax, round(ymax, 6) AS ymax, n FROM u"
)


@query("index_levels_orders", _LEVELS)
def index_levels_orders(spark, sf_dir):
    levels = stored(spark, sf_dir, "orders", "slab")[0].levels()
    return levels.select("level", "tile", "parent", *(r6(c).alias(c) for c in ("xmin", "ymin", "xmax", "ymax")), "n")


# Nearest neighbours -----------------------------------------------------------------------------


def _ranked(df: DataFrame) -> DataFrame:
    return df.select("id", r6("distance").alias("distance"))


@query("point_nn_orders", o.over("orders", f"SELECT id, round({o.dist('x,y', 'sx,sy')}, 6) AS distance FROM f WHERE id <> s_id ORDER BY {o.dist('x,y', 'sx,sy')}, id LIMIT 5"))
def point_nn_orders(spark, sf_dir):
    index, p = stored(spark, sf_dir, "orders")
    r = reference(p).first()
    return _ranked(nn.nearest(index, r["sx"], r["sy"], 5, [r["s_id"]]))


@query("segment_nn_orders", o.over("orders", f"SELECT id, round({o.segment('x,y', 'sx,sy', 'dx,dy')}, 6) AS distance FROM f WHERE id <> s_id AND id <> d_id ORDER BY {o.segment('x,y', 'sx,sy', 'dx,dy')}, id LIMIT 5"))
def segment_nn_orders(spark, sf_dir):
    index, p = stored(spark, sf_dir, "orders")
    r = reference(p).first()
    return _ranked(nn.nearest_to_segment(index, r["sx"], r["sy"], r["dx"], r["dy"], 5, [r["s_id"], r["d_id"]]))


_AIM = f"(sx + (dx - sx) * 400e0 / {o.dist('sx,sy', 'dx,dy')}),(sy + (dy - sy) * 400e0 / {o.dist('sx,sy', 'dx,dy')})"


@query("constrained_nn_orders", o.over("orders", f"SELECT id, round({o.dist('x,y', _AIM)}, 6) AS distance FROM f WHERE {o.dist('x,y', 'sx,sy')} <= 400e0 AND id <> s_id ORDER BY {o.dist('x,y', _AIM)}, id LIMIT 5"))
def constrained_nn_orders(spark, sf_dir):
    index, p = stored(spark, sf_dir, "orders")
    r = reference(p).select("s_id", "sx", "sy", g.ideal_point("sx", "sy", "dx", "dy", 400.0).alias("o")).first()
    return _ranked(nn.nearest_within(index, r["o"]["x"], r["o"]["y"], r["sx"], r["sy"], 400.0, 5, [r["s_id"]]))


@query("incremental_nn_events", o.over("events", f"SELECT id, round({o.dist('x,y', 'sx,sy')}, 6) AS distance FROM f ORDER BY {o.dist('x,y', 'sx,sy')}, id LIMIT 5 OFFSET 3"))
def incremental_nn_events(spark, sf_dir):
    p = load_points(spark, sf_dir, "events")
    sx, sy, _, _ = ends_of(p)
    last = nn.nearest(p, sx, sy, 3).collect()[-1]
    return _ranked(nn.nearest_after(p, g.dist("x", "y", sx, sy), last["distance"], last["id"], 5))


def _two_legs(points: DataFrame) -> tuple[DataFrame, list[int]]:
    """The legs over the point nearest to the chord, and the ids in use."""
    r = reference(points).first()
    mid = nn.nearest_to_segment(points, r["sx"], r["sy"], r["dx"], r["dy"], 1, [r["s_id"], r["d_id"]]).first()
    legs = [(1, r["sx"], r["sy"], mid["x"], mid["y"]), (2, mid["x"], mid["y"], r["dx"], r["dy"])]
    return points.sparkSession.createDataFrame(legs, "pos int, ax double, ay double, bx double, by double"), [r["s_id"], r["d_id"], mid["id"]]


def _legs_sql(key: str) -> str:
    at = ("x,y", "x0,y0", "x1,y1")
    value = o.segment(*at) if key == "distance" else o.focal(*at)
    return o.over(
        "orders",
        f", mid AS (SELECT id AS m_id, x AS mx, y AS my FROM f WHERE id <> s_id AND id <> d_id ORDER BY {o.segment('x,y', 'sx,sy', 'dx,dy')}, id LIMIT 1),\n"
        "legs AS (SELECT 1 AS pos, sx AS x0, sy AS y0, mx AS x1, my AS y1 FROM e, mid UNION ALL SELECT 2, mx, my, dx, dy FROM e, mid)\n"
        f"SELECT pos, id, round({value}, 6) AS key FROM f, mid, legs WHERE id NOT IN (s_id, d_id, m_id) ORDER BY {value}, {o.focal(*at)} - {o.dist(at[1], at[2])}, pos, id LIMIT 1",
    )


for _key, _name, _search in (("distance", "edges_nn_min_orders", nn.nearest_to_edges), ("focal_sum", "edges_nn_focal_orders", nn.nearest_to_edges), ("distance", "edges_nn_separate_orders", nn.nearest_per_edge)):

    def _edges(spark, sf_dir, key=_key, search=_search):
        index, p = stored(spark, sf_dir, "orders")
        legs, used = _two_legs(p)
        return search(index, legs, key, used).select("pos", "id", r6("key").alias("key"))

    query(_name, _legs_sql(_key))(_edges)


@query(
    "knn_join_customer",
    f"WITH {o.points('customer')},\nsraw AS (SELECT s_suppkey AS qid, CAST(s_acctbal AS DOUBLE) AS u, CAST(s_suppkey AS DOUBLE) AS v FROM supplier),\n"
    "q AS (SELECT qid, 1e4 * (u - (SELECT min(u) FROM sraw)) / ((SELECT max(u) FROM sraw) - (SELECT min(u) FROM sraw)) AS qx, 1e4 * (v - (SELECT min(v) FROM sraw)) / ((SELECT max(v) FROM sraw) - (SELECT min(v) FROM sraw)) AS qy FROM sraw)\n"
    f"SELECT qid, CAST(row_number() OVER (PARTITION BY qid ORDER BY {o.dist('x,y', 'qx,qy')}, id) AS INTEGER) AS rank, id, round({o.dist('x,y', 'qx,qy')}, 6) AS distance FROM p, q QUALIFY rank <= 3",
)
def knn_join_customer(spark, sf_dir):
    q = load_points(spark, sf_dir, "supplier").select(F.col("id").alias("qid"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    return nn.knn_join(q, load_points(spark, sf_dir, "customer"), 3, 500.0).select("qid", "rank", "id", r6("distance").alias("distance"))


# Routes -----------------------------------------------------------------------------------------


def _one(spark, sf_dir, name: str, method: str, autonomy: float | None = None, stops: int | None = None) -> tuple[TileIndex, DataFrame]:
    index, _ = stored(spark, sf_dir, name)
    requests = requests_over(scan.endpoints_of(index, [TARGET], pair=PAIR), [autonomy] if autonomy else [], [stops] if stops is not None else [], method)
    return index, requests


def _initial_path(spark, sf_dir, name, method, autonomy=None, stops=None, engine="auto") -> DataFrame:
    index, requests = _one(spark, sf_dir, name, method, autonomy, stops)
    found = initial_routes(index, requests.drop("pair", "target"), engine=engine).where("status <> 'infeasible'").select("request_id", "route")
    rows = route_rows(requests.select("request_id", "sx", "sy", "s_id", "dx", "dy", "d_id").join(found, "request_id"))
    return rows.select("seq", "point_id", r6("x").alias("x"), r6("y").alias("y"))


def _exact_length(spark, sf_dir, name, method, autonomy=None, stops=None, **options) -> DataFrame:
    index, requests = _one(spark, sf_dir, name, method, autonomy, stops)
    asked = requests.drop("pair", "target")
    bounds = initial_routes(index, asked).where("length is not null").select("request_id", "length")
    return exact_routes(index, asked.drop("method"), bounds, **options).select(r6("length").alias("l_exact"))


for _a in AUTONOMIES:
    for _name in ("orders", *(("lineitem", "events") if _a == 400 else ())):
        tail = f"a{_a:.0f}_{_name}"
        query(f"greedy_reach_{tail}", o.over(_name, o.greedy(_a) + o.PATH, recursive=True))(lambda s, d, n=_name, a=_a: _initial_path(s, d, n, "greedy_reach", a))
        query(f"split_segments_{tail}", o.over(_name, o.split(_a) + o.PATH, recursive=True))(lambda s, d, n=_name, a=_a: _initial_path(s, d, n, "split_segments", a))
        query(f"exact_autonomy_{tail}", o.over(_name, o.shortest(_a, 1.05 if _name == "orders" else 1.02) + o.LENGTH, recursive=True))(lambda s, d, n=_name, a=_a: _exact_length(s, d, n, "greedy_reach", a))

query("exact_autonomy_rounds_orders", o.over("orders", o.shortest(400.0, 1.05) + o.LENGTH, recursive=True))(lambda s, d: _exact_length(s, d, "orders", "greedy_reach", 400.0, engine="rounds"))
for _method, _options, _body in (
    ("greedy_reach", {"autonomy": 600.0}, o.greedy(600.0)), ("split_segments", {"autonomy": 1500.0}, o.split(1500.0)),
    ("stops_by_diversion", {"stops": 3}, o.inserted(3, "diversion")), ("stops_by_focal_sum", {"stops": 3}, o.inserted(3, "focal_sum")),
):
    query(f"{_method}_rounds_orders", o.over("orders", _body + o.PATH, recursive=True))(lambda s, d, m=_method, k=_options: _initial_path(s, d, "orders", m, engine="rounds", **k))
query("exact_autonomy_dijkstra_orders", o.over("orders", o.shortest(400.0, 1.05) + o.LENGTH, recursive=True))(lambda s, d: _exact_length(s, d, "orders", "greedy_reach", 400.0, use_remainder=False))
query("exact_autonomy_unpruned_customer", o.over("customer", o.shortest(900.0, 1.5, "true") + o.LENGTH, recursive=True))(lambda s, d: _exact_length(s, d, "customer", "greedy_reach", 900.0, prune=False))

_REACHED = (
    ", l(id, x, y) USING KEY (id) AS (SELECT CAST(-1 AS BIGINT), sx, sy FROM e UNION\n"
    f"SELECT p.id, min(p.x), min(p.y) FROM l JOIN f p ON {o.dist('p.x,p.y', 'l.x,l.y')} <= 200e0 LEFT JOIN recurring.l o ON o.id = p.id WHERE o.id IS NULL AND p.id <> p.s_id GROUP BY p.id)\n"
    f"SELECT CASE WHEN count(*) FILTER (WHERE {o.dist('l.x,l.y', 'e.dx,e.dy')} <= 200e0) > 0 THEN 'found' ELSE 'infeasible' END AS status FROM l, e"
)


@query("greedy_reach_infeasible_customer", o.over("customer", _REACHED, recursive=True))
def greedy_reach_infeasible_customer(spark, sf_dir):
    index, requests = _one(spark, sf_dir, "customer", "greedy_reach", 200.0)
    return initial_routes(index, requests.drop("pair", "target")).select("status")


def _chord_sql(rank: bool) -> str:
    key = o.segment("x,y", "sx,sy", "dx,dy")
    order = "k" if rank else f"{o.along('x,y', 'sx,sy', 'dx,dy')}, id"
    return o.over(
        "orders",
        f", near AS (SELECT *, row_number() OVER (ORDER BY {key}, id) AS k FROM f WHERE id <> s_id AND id <> d_id QUALIFY k <= 5),\n"
        f"path AS (SELECT row_number() OVER (ORDER BY {order}) AS seq, id, x, y FROM near UNION ALL SELECT 0, s_id, sx, sy FROM e UNION ALL SELECT 6, d_id, dx, dy FROM e)" + o.PATH,
    )


query("chord_nearest_rank_orders", _chord_sql(True))(lambda s, d: _initial_path(s, d, "orders", "chord_nearest_rank", stops=5))
query("chord_nearest_projection_orders", _chord_sql(False))(lambda s, d: _initial_path(s, d, "orders", "chord_nearest", stops=5))

for _k in (3, 4, 5, 6, 7):
    for _name in ("orders", *(("events", "part") if _k in (3, 5) else ())):
        tail = f"k{_k}_{_name}"
        for _method, _key in (("stops_by_diversion", "diversion"), ("stops_by_focal_sum", "focal_sum")):
            query(f"{_method}_{tail}", o.over(_name, o.inserted(_k, _key) + o.PATH, recursive=True))(lambda s, d, n=_name, k=_k, m=_method: _initial_path(s, d, n, m, stops=k))
        if _name != "events":
            query(f"exact_stops_walk_{tail}", o.over(_name, o.walks(_k, 1.003 if _name == "orders" else 1.01) + o.LENGTH))(lambda s, d, n=_name, k=_k: _exact_length(s, d, n, "stops_by_diversion", stops=k, repeats="allow"))

query("stops_by_diversion_per_edge_orders", o.over("orders", o.inserted(4, "diversion") + o.PATH, recursive=True))(lambda s, d: _initial_path(s, d, "orders", "stops_by_diversion_per_edge", stops=4))
query("stops_by_detour_orders", o.over("orders", o.inserted(5, "detour") + o.PATH, recursive=True))(lambda s, d: _initial_path(s, d, "orders", "stops_by_detour", stops=5))
query("exact_stops_rounds_orders", o.over("orders", o.walks(4, 1.003) + o.LENGTH))(lambda s, d: _exact_length(s, d, "orders", "stops_by_diversion", stops=4, repeats="allow", engine="rounds"))

@query("reachable_rounds_customer", o.over("customer", _REACHED.replace("SELECT CASE WHEN", "SELECT").replace("> 0 THEN 'found' ELSE 'infeasible' END AS status", "> 0 AS feasible"), recursive=True))
def reachable_rounds_customer(spark, sf_dir):
    index, requests = _one(spark, sf_dir, "customer", "greedy_reach", 200.0)
    return reachable(index, requests).select("feasible")


_THREE = " + ".join(o.dist(a, b) for a, b in (("e.sx,e.sy", "a.x,a.y"), ("a.x,a.y", "b.x,b.y"), ("b.x,b.y", "c.x,c.y"), ("c.x,c.y", "e.dx,e.dy")))
query("exact_stops_distinct_k3_supplier", o.over("supplier", f", n AS (SELECT p.id, p.x, p.y FROM p, e WHERE p.id <> s_id AND p.id <> d_id)\nSELECT round(min({_THREE}), 6) AS l_exact FROM e, n a, n b, n c WHERE a.id <> b.id AND b.id <> c.id AND a.id <> c.id"))(
    lambda s, d: _exact_length(s, d, "supplier", "stops_by_diversion", stops=3)
)

query("exact_stops_distinct_rounds_supplier", ORACLES["exact_stops_distinct_k3_supplier"])(lambda s, d: _exact_length(s, d, "supplier", "stops_by_diversion", stops=3, engine="rounds"))


# Lossless pruning: the search of all points without a bound gives the length that the ellipse gives.
query("exact_stops_unpruned_supplier", ORACLES["exact_stops_distinct_k3_supplier"])(lambda s, d: _exact_length(s, d, "supplier", "stops_by_diversion", stops=3, prune=False))
query("exact_autonomy_unpruned_embeddings", o.over("embeddings", o.shortest(900.0, 1.5, "true") + o.LENGTH, recursive=True))(lambda s, d: _exact_length(s, d, "embeddings", "greedy_reach", 900.0, prune=False))
query("exact_autonomy_embeddings", o.over("embeddings", o.shortest(900.0, 1.5, "true") + o.LENGTH, recursive=True))(lambda s, d: _exact_length(s, d, "embeddings", "greedy_reach", 900.0))


@query("tighten_bound_orders", o.over("orders", o.shortest(400.0, 1.05) + "\nSELECT true AS valid, true AS not_longer FROM best", recursive=True))
def tighten_bound_orders(spark, sf_dir):
    """A bound from a sample is no longer than the heuristic's and no shorter than the optimum."""
    index, requests = _one(spark, sf_dir, "orders", "greedy_reach", 400.0)
    asked = requests.drop("pair", "target")
    bounds = keep(initial_routes(index, asked).where("length is not null").select("request_id", "length"))
    exact = exact_routes(index, asked.drop("method"), bounds).select("request_id", F.col("length").alias("best"))
    tight = tighten_bound(index.points.select("id", "x", "y"), asked.drop("method"), bounds, 2).select("request_id", F.col("length").alias("tight"))
    return bounds.join(exact, "request_id").join(tight, "request_id").select((F.col("tight") >= F.col("best") - 1e-9).alias("valid"), (F.col("tight") <= F.col("length")).alias("not_longer"))


@query("route_length_conversations", "SELECT conv_id, round(coalesce(sum(hop), 0e0), 6) AS length FROM (SELECT conv_id, sqrt((x - px) * (x - px) + (y - py) * (y - py)) AS hop FROM (SELECT conv_id, CAST(turn AS DOUBLE) AS x, CAST(length(text) AS DOUBLE) AS y, lag(CAST(turn AS DOUBLE)) OVER w AS px, lag(CAST(length(text) AS DOUBLE)) OVER w AS py FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn))) GROUP BY conv_id")
def route_length_conversations(spark, sf_dir):
    """Length of an ordered sequence as an array of points: turns by their number and their texts' length."""
    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", F.col("turn").cast("double").alias("x"), F.char_length("text").cast("double").alias("y"))
    path = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("x", "y"))).alias("p"))
    return path.select("conv_id", r6(g.route_length(F.col("p"))).alias("length"))


@query("scan_measures_lineitem", o.over("lineitem", "SELECT count(*) AS rows_out, true AS fewer_read FROM f WHERE focal <= chord * 1.02e0"))
def scan_measures_lineitem(spark, sf_dir):
    """Spark's own measures of an ellipse scan on the stored index: rows that reach the filter, rows that leave it."""
    index, p = stored(spark, sf_dir, "lineitem")
    sx, sy, dx, dy = ends_of(p)
    chord = ((sx - dx) * (sx - dx) + (sy - dy) * (sy - dy)) ** 0.5
    seen = Observation()
    x0, y0, x1, y1 = scan.box_of(index.points, sx, sy, dx, dy, chord * 1.02)
    near = index.points.where(F.col("x").between(x0, x1) & F.col("y").between(y0, y1)).observe(seen, F.count("*").alias("rows_read"))
    out = near.where(g.focal_sum("x", "y", sx, sy, dx, dy) <= chord * 1.02).count()
    total = index.directory.agg(F.sum("n")).first()[0]
    return spark.createDataFrame([(out, seen.get["rows_read"] < total)], "rows_out long, fewer_read boolean")


# The whole pipeline, sweeps and extensions ------------------------------------------------------


def _pipeline_sql(first: str, exact: str) -> str:
    hop = o.dist("x,y", "px,py")
    return o.over(
        "orders",
        first + f",\nlong AS (SELECT sum({hop}) AS l_initial FROM (SELECT x, y, lag(x) OVER (ORDER BY seq) AS px, lag(y) OVER (ORDER BY seq) AS py FROM path) h WHERE px IS NOT NULL),\n"
        + exact.removeprefix(", ")
        + "\nSELECT round(l_initial, 6) AS l_initial, round(l_exact, 6) AS l_exact, (SELECT count(*) FROM f, long WHERE focal <= l_initial * (1e0 + 1e-12) AND id <> s_id AND id <> d_id) AS n_survivors, "
        "CASE WHEN round(l_exact, 9) < round(l_initial, 9) THEN 'found' ELSE 'initial_is_optimal' END AS status, round(100e0 * (l_initial / l_exact - 1e0), 5) AS deviation_pct, "
        "round(100e0 * (1e0 - (SELECT count(*) FROM f, long WHERE focal <= l_initial * (1e0 + 1e-12) AND id <> s_id AND id <> d_id) / (SELECT count(*) FROM p)), 6) AS prune_pct FROM long, best",
        recursive=True,
    )


def _pipeline(spark, sf_dir, method, autonomy=None, stops=None) -> DataFrame:
    index, requests = _one(spark, sf_dir, "orders", method, autonomy, stops)
    summary, _ = find_routes(index, requests, repeats="allow")
    return summary.select(r6("l_initial").alias("l_initial"), r6("l_exact").alias("l_exact"), "n_survivors", "status", F.round("deviation_pct", 5).alias("deviation_pct"), r6("prune_pct").alias("prune_pct"))


query("route_pipeline_autonomy", _pipeline_sql(o.greedy(400.0), o.shortest(400.0, 1.05)))(lambda s, d: _pipeline(s, d, "greedy_reach", 400.0))
query("route_pipeline_stops", _pipeline_sql(o.inserted(4, "focal_sum"), o.walks(4, 1.003)))(lambda s, d: _pipeline(s, d, "stops_by_focal_sum", stops=4))


_BEST = (
    "SELECT (pair * 100 + 30) * 100 AS request_id, CASE WHEN round(b.l_exact, 9) < round(w.l, 9) THEN 'found' ELSE 'initial_is_optimal' END AS status, 'best' AS method, "
    "round(w.l, 6) AS l_initial, round(least(b.l_exact, w.l), 6) AS l_exact FROM b JOIN w USING (pair, target, a) WHERE pair = 5"
)


@query("route_pipeline_best", o.autonomy_sweep("orders", (3000.0,), (400.0,), _BEST))
def route_pipeline_best(spark, sf_dir):
    index, requests = _one(spark, sf_dir, "orders", "best", 400.0)
    return find_routes(index, requests)[0].select("request_id", "status", "method", r6("l_initial").alias("l_initial"), r6("l_exact").alias("l_exact"))


@query("route_approximate_only", o.over("orders", o.inserted(5, "focal_sum") + o.PATH, recursive=True))
def route_approximate_only(spark, sf_dir):
    index, requests = _one(spark, sf_dir, "orders", "stops_by_focal_sum", stops=5)
    return find_routes(index, requests, exact=False)[1].select("seq", "point_id", r6("x").alias("x"), r6("y").alias("y"))


_QUALITY = ("method", "value", "requests", "answered", "deviation_pct", "deviation_max", "prune_pct", "n_survivors", "n_stops")
_COST = ("method", "value", "pages_step1", "pages_step2", "pages_total", "nn_calls", "cpu_step1_ms", "cpu_total_ms", "step1_share")


def _quality(spark, sf_dir, points: str, sweep: str, *more: str) -> DataFrame:
    rows = report(spark, sf_dir, points, sweep, pages=False)
    return rows.select("method", "value", "requests", "answered", F.round("deviation_pct", 5).alias("deviation_pct"), F.round("deviation_max", 5).alias("deviation_max"), r6("prune_pct").alias("prune_pct"), r6("n_survivors").alias("n_survivors"), *more)


_STOP_SWEEPS = {"stops": lambda name: o.stop_sweep(name, (3000.0,), (3, 4, 5, 6, 7), ("stops_by_diversion", "stops_by_focal_sum", "chord_nearest")), "stops_distance": lambda name: o.stop_sweep(name, (1000.0, 2000.0, 3000.0, 4000.0, 5000.0), (5,), ("stops_by_diversion", "stops_by_focal_sum"))}
_AUTONOMY_SWEEPS = {"autonomy": lambda name: o.autonomy_sweep(name, (3000.0,), AUTONOMIES), "autonomy_distance": lambda name: o.autonomy_sweep(name, (1000.0, 2000.0, 3000.0, 4000.0, 5000.0), (300.0,))}
for _name, _sweep in (("vs_a", "autonomy"), ("vs_distance", "autonomy_distance"), ("vs_k", "stops"), ("vs_distance_k5", "stops_distance")):
    for _points in ("orders", "lineitem", *(("events",) if _sweep in ("autonomy", "stops") else ()), *(("part",) if _sweep == "stops" else ())):
        # The sets' names are in the key but for orders, whose keys are older.
        _tail = _name if _points == "orders" else f"{_name}_{_points}"
        _auto = _sweep.startswith("autonomy")
        # SQL takes no step back, which only sparse sets need, and no walk that returns to a stop, as on the lattice of `part`.
        _sql = (_STOP_SWEEPS[_sweep](_points) if _points != "part" else None) if not _auto else _AUTONOMY_SWEEPS[_sweep](_points) if (_points, _sweep) != ("orders", "autonomy") else None
        query(f"quality_{_tail}", _sql)(lambda s, d, p=_points, w=_sweep, m="fallbacks" if _auto else "n_stops": _quality(s, d, p, w, m))
        if _points in ("orders", "lineitem"):
            query(f"cost_{_tail}")(lambda s, d, p=_points, w=_sweep: report(s, d, p, w).select(*_COST))
for _sweep in ("size_autonomy", "size_stops"):
    query(_sweep)(lambda s, d, w=_sweep: size_report(s, d, w).select("points_of", "points", *_QUALITY, "pages_step1", "pages_step2", "nn_calls"))
_ANSWERED = (
    ", l(pair, id, x, y) USING KEY (pair, id) AS (SELECT pair, CAST(-1 AS BIGINT), sx, sy FROM e UNION\n"
    f"SELECT p.pair, p.id, min(p.x), min(p.y) FROM l JOIN f p ON p.pair = l.pair AND {o.dist('p.x,p.y', 'l.x,l.y')} <= 200e0 LEFT JOIN recurring.l o ON o.pair = p.pair AND o.id = p.id WHERE o.id IS NULL AND p.id <> p.s_id GROUP BY p.pair, p.id),\n"
    f"r AS (SELECT count(DISTINCT l.pair) AS n FROM l JOIN e ON e.pair = l.pair AND {o.dist('l.x,l.y', 'e.dx,e.dy')} <= 200e0)\n"
    "SELECT method, 200e0 AS value, CAST(10 AS BIGINT) AS requests, n AS answered FROM r, (VALUES ('greedy_reach'), ('split_segments')) m(method)"
)
query("infeasible_customer", o.over("customer", _ANSWERED, pairs="true", recursive=True))(lambda s, d: report(s, d, "customer", "infeasible").select("method", "value", "requests", "answered"))
query("per_edge_pages_orders")(lambda s, d: report(s, d, "orders", "per_edge").select("method", "value", "pages_step1", "nn_calls"))


def _vectors_sql(body: str) -> str:
    key = "sqrt(list_sum(list_transform(list_zip(v.e, {q}), lambda z: (z[1] - z[2]) * (z[1] - z[2]))))"
    return (
        "WITH v AS (SELECT vec_id AS id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE embedding IS NOT NULL),\n"
        "q AS (SELECT (SELECT e FROM v ORDER BY id LIMIT 1) AS s, (SELECT e FROM v ORDER BY id DESC LIMIT 1) AS d),\n"
        f"k AS (SELECT v.id, {key.format(q='q.s')} AS to_s, {key.format(q='q.d')} AS to_d FROM v, q)\n{body}"
    )


def _vectors(spark, sf_dir) -> DataFrame:
    v = load_vectors(spark, sf_dir)
    q = v.agg(F.min_by("coords", "id").alias("s"), F.max_by("coords", "id").alias("d"))
    return v.crossJoin(F.broadcast(q)).select("id", g.dist_nd("coords", "s").alias("to_s"), g.dist_nd("coords", "d").alias("to_d"))


@query("embedding_nn", _vectors_sql("SELECT id, round(to_s, 6) AS distance FROM k ORDER BY to_s, id LIMIT 10"))
def embedding_nn(spark, sf_dir):
    return _vectors(spark, sf_dir).orderBy("to_s", "id").limit(10).select("id", r6("to_s").alias("distance"))


@query("embedding_ellipse", _vectors_sql("SELECT id, round(to_s + to_d, 6) AS focal_sum FROM k WHERE to_s + to_d <= (SELECT max(to_d) FILTER (WHERE to_s = 0) FROM k) * 1.8e0"))
def embedding_ellipse(spark, sf_dir):
    k = _vectors(spark, sf_dir)
    chord = k.agg(F.max(F.when(F.col("to_s") == 0, F.col("to_d"))).alias("chord"))
    return k.crossJoin(F.broadcast(chord)).where(F.col("to_s") + F.col("to_d") <= F.col("chord") * 1.8).select("id", r6(F.col("to_s") + F.col("to_d")).alias("focal_sum"))


_TWO = " + ".join(o.dist(a, b) for a, b in (("e.sx,e.sy", "a.x,a.y"), ("a.x,a.y", "b.x,b.y"), ("b.x,b.y", "e.dx,e.dy")))


def _best_pairs(spark, sf_dir, name: str, gain: Column | None, most_gain: float, count: int = 5) -> DataFrame:
    p = keep(load_points(spark, sf_dir, name))
    asked = keep(requests_over(reference(p), stops=[2]))
    free = p.crossJoin(F.broadcast(asked.select("s_id", "d_id"))).where("id <> s_id and id <> d_id").select("id", "x", "y")
    bound = nth_insertion_bound(free, asked, count + 1)
    # A second stop beside the first costs at most twice their distance; the whole set is small enough to keep the ellipse generous.
    region = asked.join(bound, "request_id").withColumn("length", F.col("length") * 2 + 2 * most_gain)
    own = scan.ellipse_join(build_tiles(free, "grid"), region.select("request_id", "sx", "sy", "dx", "dy", "length"))
    own = own if gain is None else own.withColumn("gain", gain)
    found = top_routes(own, asked, count, None if gain is None else "gain")
    return found.select("rank", r6("cost").alias("cost"), F.get("route", F.lit(0)).alias("first"), F.get("route", F.lit(1)).alias("second"))


_PAIRS = ", n AS (SELECT p.id, p.x, p.y FROM p, e WHERE p.id <> s_id AND p.id <> d_id),\nc AS (SELECT {cost} AS cost, a.id AS first, b.id AS second FROM e, n a, n b WHERE a.id <> b.id)\nSELECT CAST(row_number() OVER (ORDER BY cost, first, second) AS INTEGER) AS rank, round(cost, 6) AS cost, first, second FROM c ORDER BY cost, first, second LIMIT 5"

query("top_routes_supplier", o.over("supplier", _PAIRS.format(cost=_TWO)))(lambda s, d: _best_pairs(s, d, "supplier", None, 0.0))
query("weighted_points_customer", o.over("customer", _PAIRS.format(cost=f"{_TWO} - (a.id % 7) * 20e0 - (b.id % 7) * 20e0")))(lambda s, d: _best_pairs(s, d, "customer", (F.col("id") % 7) * 20.0, 120.0))


_SIMPLE = (
    f", n AS (SELECT p.id, p.x, p.y, {o.dist('p.x,p.y', 'dx,dy')} AS rest, {o.dist('sx,sy', 'dx,dy')} * 1.15e0 AS most FROM p, e WHERE p.id <> s_id AND p.id <> d_id),\n"
    "w AS (SELECT sx AS x, sy AS y, 0e0 AS g, CAST([] AS BIGINT[]) AS route FROM e UNION ALL\n"
    f"SELECT n.x, n.y, w.g + {o.dist('n.x,n.y', 'w.x,w.y')}, list_append(w.route, n.id) FROM w, n WHERE {o.dist('n.x,n.y', 'w.x,w.y')} <= 2000e0 AND NOT list_contains(w.route, n.id) AND w.g + {o.dist('n.x,n.y', 'w.x,w.y')} + n.rest <= n.most),\n"
    f"c AS (SELECT g + {o.dist('w.x,w.y', 'e.dx,e.dy')} AS cost, route FROM w, e WHERE {o.dist('w.x,w.y', 'e.dx,e.dy')} <= 2000e0 AND g + {o.dist('w.x,w.y', 'e.dx,e.dy')} <= {o.dist('e.sx,e.sy', 'e.dx,e.dy')} * 1.15e0)\n"
    "SELECT CAST(row_number() OVER (ORDER BY cost, route) AS INTEGER) AS rank, round(cost, 6) AS cost, array_to_string(route, '>') AS route FROM c ORDER BY cost, route LIMIT 5"
)


@query("top_routes_autonomy_supplier", o.over("supplier", _SIMPLE, recursive=True))
def top_routes_autonomy_supplier(spark, sf_dir):
    index, requests = _one(spark, sf_dir, "supplier", "greedy_reach", 2000.0)
    region = requests.withColumn("length", g.dist("sx", "sy", "dx", "dy") * 1.15)
    own = scan.ellipse_join(index, region.select("request_id", "sx", "sy", "dx", "dy", "length", "s_id", "d_id")).where("id <> s_id and id <> d_id")
    found = top_routes(own, requests.drop("pair", "target"), 5)
    return found.select("rank", r6("cost").alias("cost"), F.array_join(F.transform("route", lambda i: i.cast("string")), ">").alias("route"))


@query("refuelling_points_customer", o.over("customer", o.shortest(700.0, 1.5, "true", " + CASE WHEN l.id < 0 THEN 0e0 ELSE (l.id % 5) * 100e0 END") + o.LENGTH, recursive=True))
def refuelling_points_customer(spark, sf_dir):
    """Points that change the range: a hop from a point may be longer by what the point adds."""
    _, requests = _one(spark, sf_dir, "customer", "greedy_reach", 700.0)

    def solve(key, asked, own):
        near = kernels.Near(own["id"].to_numpy(np.int64), own["x"].to_numpy(float), own["y"].to_numpy(float))
        r = asked.iloc[0]
        near = near.without(r["s_id"], r["d_id"])
        _, length = refuelled_route(near, r["sx"], r["sy"], r["dx"], r["dy"], r["autonomy"], (near.ids % 5) * 100.0)
        return pd.DataFrame({"l_exact": [round(length, 6)]})

    asked = requests.select("request_id", "s_id", "d_id", "sx", "sy", "dx", "dy", "autonomy")
    own = scan.ellipse_join(stored(spark, sf_dir, "customer")[0], asked.withColumn("length", g.dist("sx", "sy", "dx", "dy") * 1.5)).select(F.col("request_id").alias("of_request"), "id", "x", "y")
    return asked.groupBy("request_id").cogroup(own.groupBy("of_request")).applyInPandas(solve, "l_exact double")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact routes with hops of at most 600 for the ten reference pairs over ``orders``."""
    index, p = stored(spark, sf_dir, "orders")
    _, routes = find_routes(index, requests_over(endpoints(p, [TARGET]), [600.0], method="greedy_reach"))
    return routes


@query("route_table_function_customer", o.over("customer", o.shortest(900.0, 1.5, "true") + o.LENGTH, recursive=True))
def route_table_function_customer(spark, sf_dir):
    from .functions.udfs import polyline_length, register_route_function

    p = keep(load_points(spark, sf_dir, "customer"))
    r = reference(p).first()
    register_route_function(spark, p.where(~F.col("id").isin(r["s_id"], r["d_id"])))
    path = spark.sql(f"SELECT * FROM way_route({r['sx']!r}D, {r['sy']!r}D, {r['dx']!r}D, {r['dy']!r}D, 900D)")
    line = path.agg(F.sort_array(F.collect_list(F.struct("seq", "x", "y"))).alias("p"))
    return line.select(r6(polyline_length("p.x", "p.y")).alias("l_exact"))
