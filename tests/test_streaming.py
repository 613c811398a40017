"""Streams against their static plans, and the micro-batch entry points."""

from pyspark.sql import functions as F

from waypoint.operators.extras import tighten_bound
from waypoint.operators.framework import exact_routes, find_routes, initial_routes
from waypoint.plans.scan import ellipse_join
from waypoint.plans.tiles import build_tiles, read_index
from waypoint.sources.points import endpoints, load_points, requests_over
from waypoint.streaming import events as ev

SF = "/root/testdata/sf0.001"
ENDS = (2000.0, 2000.0, 8000.0, 2000.0)


def test_requests_arriving_as_a_stream_are_answered(spark, tmp_path):
    points = load_points(spark, SF, "orders").cache()
    asked = requests_over(endpoints(points, [3000.0]), [700.0]).drop("pair", "target")
    asked.repartition(1).write.parquet(str(tmp_path / "asked"))
    stream = spark.readStream.schema(asked.schema).parquet(str(tmp_path / "asked"))
    index = build_tiles(points, "grid")
    running = ev.answer_requests(stream, lambda rows: find_routes(index, rows)[0], lambda rows, n: rows.write.parquet(str(tmp_path / f"out/{n}"))).option("checkpointLocation", str(tmp_path / "c")).start()
    running.awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out/*")).select("request_id", F.round("l_exact", 6)).collect()
    assert sorted(got) == sorted(find_routes(index, asked)[0].select("request_id", F.round("l_exact", 6)).collect())


def test_points_arriving_as_a_stream_extend_the_index(spark, tmp_path):
    points = load_points(spark, SF, "orders")
    points.repartition(3).write.parquet(str(tmp_path / "points"))
    stream = spark.readStream.schema(points.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "points"))
    ev.extend_index(stream, str(tmp_path / "index")).option("checkpointLocation", str(tmp_path / "c")).start().awaitTermination()
    stored = spark.read.parquet(str(tmp_path / "index/points"))
    assert sorted(r["id"] for r in stored.collect()) == sorted(r["id"] for r in points.collect())
    assert spark.read.parquet(str(tmp_path / "index/directory")).agg(F.sum("n")).first()[0] == stored.count()
    # Tiles that several batches filled are one tile: no point comes twice out of a join.
    index = read_index(spark, str(tmp_path / "index"))
    asked = spark.createDataFrame([(1, 1000.0, 1000.0, 9000.0, 9000.0, 20_000.0)], "request_id long, sx double, sy double, dx double, dy double, length double")
    met = ellipse_join(index, asked)
    assert met.count() == met.select("id").distinct().count() == ellipse_join(build_tiles(points, "grid"), asked).count() > 100


def test_late_rows_are_dropped(spark, tmp_path):
    rows = lambda day, i: spark.sql(f"SELECT {i}L AS id, 1L AS user_id, timestamp'2024-01-{day:02d} 00:00:00' AS ts, 5000D AS x, 2000D AS y")
    for n, (day, i) in enumerate(((1, 1), (10, 2), (11, 3), (2, 4), (20, 5))):
        rows(day, i).coalesce(1).write.parquet(str(tmp_path / f"in/{n}"))
    stream = spark.readStream.schema(rows(1, 1).schema).option("maxFilesPerTrigger", 1).option("latestFirst", False).parquet(str(tmp_path / "in/*"))
    counted = ev.drained(ev.ellipse_counts(stream, ENDS, 7000.0, "1 day")).collect()
    assert {r["start"].day for r in counted} == {1, 10, 11}  # the row of day 2 came after the watermark


def test_tightened_bounds_are_valid(spark):
    points = load_points(spark, SF, "orders").cache()
    asked = requests_over(endpoints(points, [3000.0]), [700.0]).drop("pair", "target")
    index = build_tiles(points, "grid")
    bounds = initial_routes(index, asked).where("length is not null").select("request_id", "length").cache()
    tight = {r["request_id"]: r["length"] for r in tighten_bound(points, asked, bounds, 2).collect()}
    best = {r["request_id"]: r["length"] for r in exact_routes(index, asked, bounds).collect()}
    assert tight.keys() == best.keys() and all(best[i] <= tight[i] + 1e-9 for i in best)
    assert all(tight[r["request_id"]] <= r["length"] for r in bounds.collect())
