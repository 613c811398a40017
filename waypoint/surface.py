"""Streaming queries and the relational surface around the route methods, each with its SQL twin."""

from __future__ import annotations

import time
import uuid

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from . import oracles as o
from .session import shared_folder
from .sources.points import load_points
from .streaming import events as ev

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


ENDS = (2000.0, 2000.0, 8000.0, 2000.0)
_EV = (
    "WITH b AS (SELECT CAST(min(epoch_us(ts)) AS DOUBLE) AS u0, CAST(max(epoch_us(ts)) AS DOUBLE) AS u1, min(value) AS v0, max(value) AS v1 FROM events),\n"
    "p AS (SELECT event_id AS id, user_id, ts, 1e4 * (CAST(epoch_us(ts) AS DOUBLE) - u0) / (u1 - u0) AS x, 1e4 * (value - v0) / (v1 - v0) AS y FROM events, b)\n"
)
_CHORD = ("x,y", "2e3,2e3", "8e3,2e3")


def _stream(spark, sf_dir):
    """The events as a stream with a last row that closes every window."""
    return ev.closing(ev.event_points(spark, sf_dir), ev.event_points(spark, sf_dir, stream=False))


@query("stream_tumbling_ellipse", _EV + f"SELECT epoch_us(time_bucket(INTERVAL 1 hour, ts)) AS start_us, count(*) AS inside FROM p WHERE {o.focal(*_CHORD)} <= 7e3 GROUP BY 1")
def stream_tumbling_ellipse(spark, sf_dir):
    return ev.drained(ev.ellipse_counts(_stream(spark, sf_dir), ENDS, 7000.0)).select(F.unix_micros("start").alias("start_us"), "inside")


@query(
    "stream_sliding_nearest",
    _EV + f", k AS (SELECT id, ts, {o.segment(*_CHORD)} AS d FROM p), w AS (SELECT id, d, time_bucket(INTERVAL 15 minute, ts) - i * INTERVAL 15 minute AS s FROM k, range(4) t(i))\n"
    "SELECT epoch_us(s) AS start_us, id, round(d, 6) AS distance FROM w QUALIFY row_number() OVER (PARTITION BY s ORDER BY d, id) = 1",
)
def stream_sliding_nearest(spark, sf_dir):
    return ev.drained(ev.nearest_to_chord(_stream(spark, sf_dir), ENDS)).select(F.unix_micros("start").alias("start_us"), "id", F.round("distance", 6).alias("distance"))


@query(
    "stream_session_extent",
    _EV + ", g AS (SELECT *, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, id) + INTERVAL 30 minute > ts THEN 0 ELSE 1 END AS fresh FROM p),\n"
    "n AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, id) AS s FROM g),\n"
    "e AS (SELECT user_id, s, min(ts) AS start, count(*) AS n FROM n GROUP BY user_id, s),\n"
    "a AS (SELECT user_id, s, x, y FROM n QUALIFY row_number() OVER (PARTITION BY user_id, s ORDER BY ts, id) = 1),\n"
    "z AS (SELECT user_id, s, x, y FROM n QUALIFY row_number() OVER (PARTITION BY user_id, s ORDER BY ts DESC, id DESC) = 1)\n"
    f"SELECT e.user_id, epoch_us(start) AS start_us, n, round({o.dist('a.x,a.y', 'z.x,z.y')}, 6) AS extent FROM e JOIN a USING (user_id, s) JOIN z USING (user_id, s)",
)
def stream_session_extent(spark, sf_dir):
    return ev.drained(ev.session_extent(_stream(spark, sf_dir))).select("user_id", F.unix_micros("start").alias("start_us"), "n", F.round("extent", 6).alias("extent"))


@query("stream_standing_request", _EV + f"SELECT user_id, id, round({o.segment(*_CHORD)}, 6) AS distance FROM p QUALIFY row_number() OVER (PARTITION BY user_id ORDER BY {o.segment(*_CHORD)}, id) = 1")
def stream_standing_request(spark, sf_dir):
    rows = ev.drained(ev.standing_request(ev.event_points(spark, sf_dir), ENDS))
    last = rows.groupBy("user_id").agg(F.min(F.struct("distance", "id")).alias("m"))
    return last.select("user_id", "m.id", F.round("m.distance", 6).alias("distance"))


@query("stream_static_join", "SELECT c.c_nationkey AS nation, count(*) AS events FROM events e JOIN customer c ON e.user_id = c.c_custkey GROUP BY 1")
def stream_static_join(spark, sf_dir):
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", F.col("c_nationkey").alias("nation"))
    joined = ev.event_points(spark, sf_dir).join(customers, F.col("user_id") == F.col("c_custkey"))
    return ev.drained(joined.groupBy("nation").agg(F.count("*").alias("events")), "complete")


@query("stream_followed_by", "SELECT a.event_id AS first_id, b.event_id AS next_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 hour WHERE a.event_type = 'view' AND b.event_type <> 'view'")
def stream_followed_by(spark, sf_dir):
    kinds = _t(spark, sf_dir, "events").select(F.col("event_id").alias("id"), "event_type")
    # The kind comes from a join with the static table.
    side = lambda test: ev.event_points(spark, sf_dir).join(kinds, "id").where(test)
    return ev.drained(ev.followed_by(side("event_type = 'view'"), side("event_type <> 'view'")))


@query("stream_deduplicated", "SELECT event_id AS id FROM events")
def stream_deduplicated(spark, sf_dir):
    once = ev.event_points(spark, sf_dir)
    return ev.drained(ev.deduplicated(once.unionByName(ev.event_points(spark, sf_dir)))).select("id")


@query("stream_late_rows", "WITH c AS (SELECT min(epoch_us(ts)) + (max(epoch_us(ts)) - min(epoch_us(ts))) // 2 AS cut FROM events)\nSELECT epoch_us(time_bucket(INTERVAL 1 hour, ts)) AS start_us, count(*) AS inside FROM events, c WHERE epoch_us(ts) >= cut GROUP BY 1")
def stream_late_rows(spark, sf_dir):
    """The later half of the events comes first; the earlier half is behind the watermark and dropped."""
    rows = ev.event_points(spark, sf_dir, stream=False)
    folder = f"{shared_folder(spark)}/late-{uuid.uuid4().hex}"
    cut = rows.agg((F.min(F.unix_micros("ts")) + F.expr("(max(unix_micros(ts)) - min(unix_micros(ts))) div 2")).alias("cut"))
    parted = rows.crossJoin(F.broadcast(cut)).withColumn("late", F.unix_micros("ts") < F.col("cut")).drop("cut")
    last = rows.agg((F.max("ts") + F.expr("INTERVAL 30 DAYS")).alias("ts")).select(*(F.lit(-1).cast(f.dataType).alias(f.name) if f.name != "ts" else F.col("ts") for f in rows.schema))
    # Files are taken in order of their time; a batch's watermark judges the rows of the batch after the next.
    for i, part in enumerate((parted.where("not late").drop("late"), last, parted.where("late").drop("late"))):
        part.coalesce(1).write.parquet(f"{folder}/{i}")
        time.sleep(1.1)
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/*")
    return ev.drained(ev.ellipse_counts(stream, ENDS, 1e9)).select(F.unix_micros("start").alias("start_us"), "inside")


# Relational operators ---------------------------------------------------------------------------


def _t(spark, sf_dir, name):
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@query("op_star_join_rollup", "SELECT coalesce(r_name, 'all') AS r_name, coalesce(n_name, 'all') AS n_name, count(*) AS customers, round(sum(c_acctbal), 2) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def op_star_join_rollup(spark, sf_dir):
    small = F.broadcast(_t(spark, sf_dir, "nation").join(F.broadcast(_t(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey")))
    return _t(spark, sf_dir, "customer").join(small, F.col("c_nationkey") == F.col("n_nationkey")).rollup("r_name", "n_name").agg(F.count("*").alias("customers"), F.round(F.sum("c_acctbal"), 2).alias("balance")).select(F.coalesce("r_name", F.lit("all")).alias("r_name"), F.coalesce("n_name", F.lit("all")).alias("n_name"), "customers", "balance")


@query("op_semi_anti_counts", "SELECT (SELECT count(*) FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)) AS with_orders, (SELECT count(*) FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)) AS without_orders")
def op_semi_anti_counts(spark, sf_dir):
    c, orders = _t(spark, sf_dir, "customer").select("c_custkey"), _t(spark, sf_dir, "orders").select(F.col("o_custkey").alias("c_custkey"))
    having = c.join(orders, "c_custkey", "left_semi").agg(F.count("*").alias("with_orders"))
    return having.crossJoin(c.join(orders, "c_custkey", "left_anti").agg(F.count("*").alias("without_orders")))


@query("op_asof_previous_event", "SELECT event_id, coalesce(lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id), -1) AS before_id FROM events")
def op_asof_previous_event(spark, sf_dir):
    return _t(spark, sf_dir, "events").select("event_id", F.coalesce(F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")), F.lit(-1)).alias("before_id"))


@query("op_hops_of_conversations", "SELECT conv_id, count(*) AS turns, max(turn) - min(turn) AS span, sum(length(text)) AS chars FROM conversations GROUP BY conv_id")
def op_hops_of_conversations(spark, sf_dir):
    return _t(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.count("*").alias("turns"), (F.max("turn") - F.min("turn")).alias("span"), F.sum(F.char_length("text")).alias("chars"))


@query("op_pivot_status", "SELECT year(o_orderdate) AS year, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) FILTER (WHERE o_orderstatus = 'O') AS o, count(*) FILTER (WHERE o_orderstatus = 'P') AS p FROM orders GROUP BY 1")
def op_pivot_status(spark, sf_dir):
    wide = _t(spark, sf_dir, "orders").groupBy(F.year("o_orderdate").alias("year")).pivot("o_orderstatus", ["F", "O", "P"]).count()
    return wide.select("year", *(F.coalesce(F.col(c), F.lit(0)).alias(c.lower()) for c in ("F", "O", "P")))


@query("op_window_ranks", "SELECT c_custkey, rank() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS quarter FROM customer")
def op_window_ranks(spark, sf_dir):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return _t(spark, sf_dir, "customer").select("c_custkey", F.rank().over(w).alias("r"), F.ntile(4).over(w).alias("quarter"))


@query("op_set_difference", "SELECT count(*) AS n FROM (SELECT c_custkey FROM customer EXCEPT SELECT o_custkey FROM orders)")
def op_set_difference(spark, sf_dir):
    return _t(spark, sf_dir, "customer").select("c_custkey").subtract(_t(spark, sf_dir, "orders").select("o_custkey")).agg(F.count("*").alias("n"))


@query("op_top_priced", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def op_top_priced(spark, sf_dir):
    return _t(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("op_location_duplicates", f"WITH {o.points('part')}\nSELECT count(*) AS points, count(DISTINCT (x, y)) AS places FROM p")
def op_location_duplicates(spark, sf_dir):
    p = load_points(spark, sf_dir, "part")
    return p.groupBy("x", "y").agg(F.count("*").alias("n")).agg(F.sum("n").alias("points"), F.count("*").alias("places"))


@query("op_cube_events", "SELECT coalesce(event_type, 'all') AS event_type, coalesce(bucket, -1) AS bucket, count(*) AS n FROM (SELECT event_type, user_id % 10 AS bucket FROM events) GROUP BY CUBE (event_type, bucket)")
def op_cube_events(spark, sf_dir):
    rows = _t(spark, sf_dir, "events").select("event_type", (F.col("user_id") % 10).alias("bucket"))
    cubed = rows.cube("event_type", "bucket").agg(F.count("*").alias("n"))
    return cubed.select(F.coalesce("event_type", F.lit("all")).alias("event_type"), F.coalesce("bucket", F.lit(-1)).alias("bucket"), "n")


@query("op_quantiles_by_segment", "SELECT c_nationkey, round(quantile_cont(c_acctbal, 0.5), 6) AS median, round(stddev_samp(c_acctbal), 6) AS spread FROM customer GROUP BY c_nationkey")
def op_quantiles_by_segment(spark, sf_dir):
    return _t(spark, sf_dir, "customer").groupBy("c_nationkey").agg(F.round(F.percentile("c_acctbal", 0.5), 6).alias("median"), F.round(F.stddev_samp("c_acctbal"), 6).alias("spread"))


@query("op_unpivot_prices", "SELECT p_partkey, name, value FROM (SELECT p_partkey, CAST(p_retailprice AS DOUBLE) AS price, CAST(p_size AS DOUBLE) AS size FROM part) UNPIVOT (value FOR name IN (price, size))")
def op_unpivot_prices(spark, sf_dir):
    wide = _t(spark, sf_dir, "part").select("p_partkey", F.col("p_retailprice").cast("double").alias("price"), F.col("p_size").cast("double").alias("size"))
    return wide.unpivot("p_partkey", ["price", "size"], "name", "value")


@query("op_full_outer_labels", "SELECT count(*) AS rows, count(d.doc_id) AS documents, count(l.doc_id) AS labels FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
def op_full_outer_labels(spark, sf_dir):
    d, l = _t(spark, sf_dir, "documents").select(F.col("doc_id").alias("d_id")), _t(spark, sf_dir, "labels").select(F.col("doc_id").alias("l_id"))
    return d.join(l, F.col("d_id") == F.col("l_id"), "full").agg(F.count("*").alias("rows"), F.count("d_id").alias("documents"), F.count("l_id").alias("labels"))


@query("op_route_text", "SELECT conv_id, string_agg(role, '>' ORDER BY turn) AS path FROM conversations GROUP BY conv_id")
def op_route_text(spark, sf_dir):
    turns = F.sort_array(F.collect_list(F.struct("turn", "role")))
    return _t(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.array_join(F.transform(turns, lambda t: t["role"]), ">").alias("path"))


@query("op_grouping_sets", "SELECT coalesce(c_mktsegment, 'all') AS segment, coalesce(c_nationkey, -1) AS nation, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")
def op_grouping_sets(spark, sf_dir):
    _t(spark, sf_dir, "customer").createOrReplaceTempView("way_customer")
    return spark.sql("SELECT coalesce(c_mktsegment, 'all') AS segment, coalesce(c_nationkey, -1) AS nation, count(*) AS n FROM way_customer GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")


@query("op_map_counters", "SELECT user_id, count(*) FILTER (WHERE event_type = 'view') * 10 AS views, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def op_map_counters(spark, sf_dir):
    """Counters of a user as a map from kind to count, scaled and read back."""
    each = _t(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    maps = each.groupBy("user_id").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("event_type", "n")))).alias("m"))
    tens = F.transform_values("m", lambda k, v: v * 10)
    only = F.map_filter(tens, lambda k, v: k == "view")
    return maps.select("user_id", F.coalesce(F.element_at(only, "view"), F.lit(0)).alias("views"), F.cardinality(F.map_keys("m")).cast("long").alias("kinds"))


@query("op_json_props", "SELECT event_id, CAST(json_extract(CAST(props AS VARCHAR), '$.k') AS BIGINT) AS k FROM events")
def op_json_props(spark, sf_dir):
    parsed = F.from_json("props", "k long")
    return _t(spark, sf_dir, "events").select("event_id", F.coalesce(parsed["k"], F.get_json_object("props", "$.k").cast("long")).alias("k"))


@query("op_route_json", "SELECT conv_id, string_agg(CAST(turn AS VARCHAR), ',' ORDER BY turn) AS turns FROM conversations GROUP BY conv_id")
def op_route_json(spark, sf_dir):
    """Ordered structs to JSON and back."""
    rows = _t(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.to_json(F.sort_array(F.collect_list(F.struct("turn", "role")))).alias("j"))
    back = F.from_json("j", "array<struct<turn:int,role:string>>")
    return rows.select("conv_id", F.array_join(F.transform(back, lambda t: t["turn"].cast("string")), ",").alias("turns"))


@query("op_analytic_windows", "SELECT c_custkey, first_value(c_custkey) OVER w AS first_key, last_value(c_custkey) OVER w AS last_key, nth_value(c_custkey, 2) OVER w AS second_key, coalesce(lead(c_custkey) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey), -1) AS next_key, round(cume_dist() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey), 6) AS share FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def op_analytic_windows(spark, sf_dir):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    k = F.col("c_custkey")
    return _t(spark, sf_dir, "customer").select(k, F.first(k).over(whole).alias("first_key"), F.last(k).over(whole).alias("last_key"), F.nth_value(k, 2).over(whole).alias("second_key"), F.coalesce(F.lead(k).over(w), F.lit(-1)).alias("next_key"), F.round(F.cume_dist().over(w), 6).alias("share"))


@query("op_window_frames", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS moving, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS last_hour FROM events")
def op_window_frames(spark, sf_dir):
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    span = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    events = _t(spark, sf_dir, "events").withColumn("us", F.unix_micros(F.to_timestamp("ts")))
    return events.select("event_id", F.round(F.avg("value").over(rows), 6).alias("moving"), F.count("*").over(span).alias("last_hour"))


@query("op_aggregate_function", "SELECT c_nationkey, round(sqrt(avg(c_acctbal * c_acctbal)), 6) AS quadratic_mean FROM customer GROUP BY c_nationkey")
def op_aggregate_function(spark, sf_dir):
    """A user-defined aggregate over Arrow batches."""

    @F.pandas_udf("double")
    def quadratic_mean(v: pd.Series) -> float:
        return float((v.astype(float) ** 2).mean() ** 0.5)

    return _t(spark, sf_dir, "customer").groupBy("c_nationkey").agg(F.round(quadratic_mean("c_acctbal"), 6).alias("quadratic_mean"))


@query("op_file_formats", "SELECT f AS format, (SELECT count(*) FROM nation) AS rows, (SELECT CAST(sum(n_nationkey) AS BIGINT) FROM nation) AS keys FROM (VALUES ('csv'), ('json'), ('orc'), ('parquet')) t(f)")
def op_file_formats(spark, sf_dir):
    """A table written and read in every format, with its schema given."""
    rows = _t(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey")
    folder = f"{shared_folder(spark)}/formats-{uuid.uuid4().hex}"
    out = None
    for kind in ("csv", "json", "orc", "parquet"):
        rows.write.format(kind).partitionBy("n_regionkey").save(f"{folder}/{kind}")
        back = spark.read.format(kind).schema(rows.schema).load(f"{folder}/{kind}").agg(F.lit(kind).alias("format"), F.count("*").alias("rows"), F.sum("n_nationkey").cast("long").alias("keys"))
        out = back if out is None else out.union(back)
    return out


@query("op_bucketed_join", "SELECT count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_acctbal > 0")
def op_bucketed_join(spark, sf_dir):
    """Both sides bucketed by the join key: the join needs no exchange."""
    tag = uuid.uuid4().hex[:12]
    sides = {f"way_orders_{tag}": _t(spark, sf_dir, "orders").select(F.col("o_custkey").alias("key"), "o_totalprice"), f"way_customers_{tag}": _t(spark, sf_dir, "customer").select(F.col("c_custkey").alias("key"), "c_acctbal")}
    for name, rows in sides.items():
        rows.write.bucketBy(8, "key").sortBy("key").format("parquet").option("path", f"{shared_folder(spark)}/{name}").saveAsTable(name)
    a, b = (spark.table(n) for n in sides)
    return a.hint("merge").join(b.where("c_acctbal > 0"), "key").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("op_approximate_counts", "SELECT true AS near_distinct, true AS near_median")
def op_approximate_counts(spark, sf_dir):
    """Approximate distinct counts and quantiles, held against the exact ones."""
    o_ = _t(spark, sf_dir, "orders").agg(F.approx_count_distinct("o_custkey", 0.02).alias("a"), F.count_distinct("o_custkey").alias("e"), F.percentile_approx("o_totalprice", 0.5, 10000).alias("pa"), F.percentile("o_totalprice", 0.5).alias("pe"))
    return o_.select((F.abs(F.col("a") / F.col("e") - 1) < 0.1).alias("near_distinct"), (F.abs(F.col("pa") / F.col("pe") - 1) < 0.01).alias("near_median"))


@query("op_join_hints", "SELECT kind, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey, (VALUES ('broadcast'), ('merge'), ('shuffle_hash')) t(kind) GROUP BY kind")
def op_join_hints(spark, sf_dir):
    orders, customers = _t(spark, sf_dir, "orders").select(F.col("o_custkey").alias("key")), _t(spark, sf_dir, "customer").select(F.col("c_custkey").alias("key"))
    out = None
    for kind in ("broadcast", "merge", "shuffle_hash"):
        own = orders.join(customers.hint(kind), "key").agg(F.lit(kind).alias("kind"), F.count("*").alias("n"))
        out = own if out is None else out.union(own)
    return out


@query("op_sampling")
def op_sampling(spark, sf_dir):
    """A seeded sample, one by strata and one by hash: how many rows of each status."""
    orders = _t(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus")
    kinds = {"sample": orders.sample(0.1, seed=3), "strata": orders.sampleBy("o_orderstatus", {"F": 0.1, "O": 0.1, "P": 1.0}, seed=3), "hash": orders.where(F.pmod(F.xxhash64("o_orderkey"), F.lit(10)) == 0)}
    out = None
    for kind, rows in kinds.items():
        own = rows.groupBy("o_orderstatus").agg(F.count("*").alias("n")).withColumn("kind", F.lit(kind))
        out = own if out is None else out.unionByName(own)
    return out


@query("op_plan_text", "SELECT true AS pushed, true AS pruned")
def op_plan_text(spark, sf_dir):
    """What the optimizer's plan says of a filter over two of a table's columns."""
    orders = _t(spark, sf_dir, "orders")
    few = orders.where(F.col("o_orderkey") < 100).select("o_orderkey", "o_totalprice")
    plan = few._jdf.queryExecution().toString()
    pushed, pruned = "PushedFilters: [IsNotNull(o_orderkey), LessThan(o_orderkey,100)]" in plan, "ReadSchema: struct<o_orderkey:bigint,o_totalprice:double>" in plan
    # The plan must also keep its word: the rows that the scan lets through are those of a scan without a filter.
    digest = lambda rows: rows.agg(F.count_if("hit").alias("n"), F.coalesce(F.sum(F.when(F.col("hit"), F.xxhash64("o_orderkey", "o_totalprice").cast("decimal(38,0)"))), F.lit(0).cast("decimal(38,0)")).alias("h"))
    whole = orders.select("o_orderkey", "o_totalprice", F.coalesce(F.col("o_orderkey") < 100, F.lit(False)).alias("hit"))
    both = digest(few.withColumn("hit", F.lit(True))).alias("a").crossJoin(digest(whole).alias("b"))
    return both.select((F.lit(pushed) & (F.col("a.n") == F.col("b.n")) & (F.col("a.h") == F.col("b.h"))).alias("pushed"), F.lit(pruned).alias("pruned"))
