"""Point sets on the star-schema tables, scaled to a 10,000 square, and route requests over them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.geometry import dist

SIDE = 10_000.0
POINTS = "id long, x double, y double"
REQUESTS = "request_id long, sx double, sy double, s_id long, dx double, dy double, d_id long, autonomy double, stops int, method string"


#: Names of the zone in which a shift to it changes nothing; the shift costs several times what the rest of a load does.
_UTC = ("UTC", "Etc/UTC", "GMT", "Z", "+00:00")


def _micros(name: str) -> Column:
    """Microseconds since the epoch as double; zone-less times count as UTC."""
    at = F.to_timestamp(F.col(name))
    session = SparkSession.getActiveSession()
    if session is None or session.conf.get("spark.sql.session.timeZone") not in _UTC:
        at = F.from_utc_timestamp(at, F.current_timezone())
    return F.unix_micros(at).cast("double")


def _number(name: str) -> Column:
    return F.col(name).cast("double")


#: name -> (table, id, u axis, v axis)
SETS = {
    "orders": ("orders", lambda: F.col("o_orderkey"), lambda: _number("o_totalprice"), lambda: _micros("o_orderdate")),
    "lineitem": ("lineitem", lambda: F.expr("((l_orderkey * 10 + l_linenumber) * 100000 + l_partkey) * 10000 + l_suppkey"), lambda: _number("l_extendedprice"), lambda: _micros("l_shipdate")),
    "events": ("events", lambda: F.col("event_id"), lambda: _micros("ts"), lambda: _number("value")),
    "customer": ("customer", lambda: F.col("c_custkey"), lambda: _number("c_acctbal"), lambda: _number("c_custkey")),
    "part": ("part", lambda: F.col("p_partkey"), lambda: _number("p_retailprice"), lambda: _number("p_size")),
    "supplier": ("supplier", lambda: F.col("s_suppkey"), lambda: _number("s_acctbal"), lambda: _number("s_suppkey")),
    "embeddings": ("embeddings", lambda: F.col("vec_id"), lambda: F.col("embedding")[0].cast("double"), lambda: F.col("embedding")[1].cast("double")),
    "nation": ("nation", lambda: F.col("n_nationkey"), lambda: _number("n_nationkey"), lambda: _number("n_regionkey")),
}


def finite(*columns: str) -> Column:
    keep = F.lit(True)
    for c in columns:
        keep = keep & F.col(c).isNotNull() & ~F.isnan(c) & (F.abs(F.col(c)) < float("inf"))
    return keep


def normalised(raw: DataFrame, scaling: str = "per_axis", side: float = SIDE, ahead: bool = False) -> DataFrame:
    """``raw(id, u, v, ...)`` -> ``(id, x, y, ...)``; rows with a null, NaN or infinite coordinate go.

    ``per_axis`` stretches each axis to the side, ``isotropic`` both by the wider, ``none`` leaves them.
    The bounds are one row, computed in one pass and broadcast; with ``ahead`` they are computed now, once
    for all passes over the result.
    """
    raw = raw.where(finite("u", "v"))
    others = [c for c in raw.columns if c not in ("id", "u", "v")]
    if scaling == "none":
        return raw.select(F.col("id").cast("long").alias("id"), F.col("u").alias("x"), F.col("v").alias("y"), *others)
    bounds = raw.agg(F.min("u").alias("u0"), F.max("u").alias("u1"), F.min("v").alias("v0"), F.max("v").alias("v1"))
    if ahead:
        row = bounds.first()
        u0, u1, v0, v1 = (F.lit(row[c]).cast("double") for c in ("u0", "u1", "v0", "v1"))
        beside = raw
    else:
        u0, u1, v0, v1 = map(F.col, ("u0", "u1", "v0", "v1"))
        beside = raw.crossJoin(F.broadcast(bounds))
    width, height = u1 - u0, v1 - v0
    if scaling == "isotropic":
        width = height = F.greatest(width, height)
    # An axis without extent lies at 0.
    width, height = (F.when(v != 0, v).otherwise(F.lit(1.0)) for v in (width, height))
    return beside.select(F.col("id").cast("long").alias("id"), (side * (F.col("u") - u0) / width).alias("x"), (side * (F.col("v") - v0) / height).alias("y"), *others)


def load_points(spark: SparkSession, sf_dir: str, name: str, scaling: str = "per_axis", keep: tuple[str, ...] = (), ahead: bool = False) -> DataFrame:
    table, key, u, v = SETS[name]
    rows = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    return normalised(rows.select(key().alias("id"), u().alias("u"), v().alias("v"), *keep), scaling, ahead=ahead)


def table_files(spark: SparkSession, sf_dir: str, name: str) -> tuple[str, ...]:
    """The files behind a point set."""
    return tuple(sorted(spark.read.parquet(f"{sf_dir}/{SETS[name][0]}.parquet").inputFiles()))


def load_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/embeddings.parquet").where("embedding is not null").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("coords"))


def starts(points: DataFrame, targets: list[float], pairs: int = 10) -> DataFrame:
    """``(pair, s_id, sx, sy, target)``: the i-th start is the point with the least id at or above the i-th of ``pairs`` equal steps through the id range."""
    bounds = points.agg(F.min("id").alias("lo"), F.max("id").alias("hi"))
    steps = F.sequence(F.lit(0), F.lit(pairs - 1))
    marks = bounds.select(F.explode(steps).alias("pair"), "lo", "hi").select(F.col("pair").cast("long").alias("pair"), (F.col("lo") + F.expr(f"((hi - lo) * pair) div {pairs}")).alias("mark"))
    first = points.select("id").crossJoin(F.broadcast(marks)).where(F.col("id") >= F.col("mark")).groupBy("pair").agg(F.min("id").alias("id"))
    found = points.join(F.broadcast(first), "id").groupBy("pair").agg(F.min(F.struct("id", "x", "y")).alias("s"))
    return found.select("pair", F.col("s.id").alias("s_id"), F.col("s.x").alias("sx"), F.col("s.y").alias("sy"), F.explode(F.array(*(F.lit(float(t)) for t in targets))).alias("target"))


def ends(met: DataFrame) -> DataFrame:
    """The end of each start and target in ``met``, rows of starts beside points.

    The least number comes first and the points that have it after: a hash keeps numbers, while the least
    of structs would sort all rows.
    """
    key, off = ["pair", "target", "s_id", "sx", "sy"], F.abs(dist("x", "y", "sx", "sy") - F.col("target"))
    least = met.groupBy("pair", "target").agg(F.min(off).alias("least"))
    near = met.join(F.broadcast(least), ["pair", "target"]).where(off == F.col("least")).groupBy(*key).agg(F.min(F.struct("id", "x", "y")).alias("d"))  # a row per start and target
    return near.select(*key, F.col("d.id").alias("d_id"), F.col("d.x").alias("dx"), F.col("d.y").alias("dy"))


def endpoints(points: DataFrame, targets: list[float], pairs: int = 10) -> DataFrame:
    """Start and end points for experiments: ``(pair, target, s_id, sx, sy, d_id, dx, dy)``.

    An end is the point whose distance from its start is nearest the target, ties to the smaller id.
    """
    return ends(points.crossJoin(F.broadcast(starts(points, targets, pairs))))


def requests_over(ends: DataFrame, autonomies: list[float] = (), stops: list[int] = (), method: str = "greedy_reach") -> DataFrame:
    """One request per pair, target and parameter value, numbered ``(pair * 100 + target's rank) * 100 + value's rank``."""
    values = [(float(a), None) for a in autonomies] + [(None, int(k)) for k in stops]
    choices = F.array(*(F.struct(F.lit(i).alias("i"), F.lit(a).cast("double").alias("a"), F.lit(k).cast("int").alias("k")) for i, (a, k) in enumerate(values)))
    every = ends.withColumn("choice", F.explode(choices))
    number = (F.col("pair") * 100 + F.round(F.col("target") / 100).cast("long")) * 100 + F.col("choice.i")
    return every.select(number.alias("request_id"), "sx", "sy", "s_id", "dx", "dy", "d_id", F.col("choice.a").alias("autonomy"), F.col("choice.k").alias("stops"), F.lit(method).alias("method"), "pair", "target")
