"""Tiles: points packed by place, with a directory of bounding boxes that stands for the index.

The directory has one row per tile (and, with ``levels``, per inner node) and is kept when an index is
built, so nothing computes it again. Whatever is broadcast from it goes through ``broadcastable``.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import keep, shared_folder
from ..sources.points import SIDE, load_points, table_files

#: Bytes of an entry in a leaf and in an inner node, for the page counts.
LEAF_ENTRY, INNER_ENTRY = 24, 40
#: Bytes of a side that may be broadcast, by its schema's default size of a row.
BROADCAST_BYTES = 64 << 20


def broadcastable(df: DataFrame, most: int = BROADCAST_BYTES) -> DataFrame:
    """``df`` marked for broadcast if its rows are few enough for ``most`` bytes (counted no further than that); else left to a shuffled join."""
    rows = most // max(1, df._jdf.schema().defaultSize())
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def numbered(rows: DataFrame, *order: str) -> DataFrame:
    """``rows`` with ``place``: 0, 1, 2, ... in this order. Ranges are sorted side by side; the driver adds up one count per range."""
    dealt = rows.repartitionByRange(*order).sortWithinPartitions(*order)
    dealt = keep(dealt.withColumn("range", F.spark_partition_id()).withColumn("own", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))))
    before, offsets = 0, []
    for r in dealt.groupBy("range").agg(F.count("*").alias("n")).orderBy("range").collect():
        offsets.append((r["range"], before))
        before += r["n"]
    start = rows.sparkSession.createDataFrame(offsets, "range int, before long")
    return dealt.join(F.broadcast(start), "range").withColumn("place", F.col("own") + F.col("before")).drop("range", "own", "before")  # a row per partition


@dataclass
class TileIndex:
    points: DataFrame  # id, x, y, tile
    directory: DataFrame  # tile, xmin, ymin, xmax, ymax, n

    def levels(self, fanout: int = 2048 // INNER_ENTRY) -> DataFrame:
        """``level, tile, parent, xmin, ymin, xmax, ymax, n``: leaves at 0, groups of ``fanout`` in tile order above, up to one root."""
        level = self.directory.select(F.lit(0).alias("level"), "tile", "xmin", "ymin", "xmax", "ymax", "n")
        level = numbered(level, "tile")
        out, depth, count = [], 0, level.count()
        while True:
            here = level.withColumn("parent", F.expr(f"place div {fanout}") if count > 1 else F.lit(None).cast("long"))
            out.append(here.select("level", "tile", "parent", "xmin", "ymin", "xmax", "ymax", "n"))
            if count <= 1:
                break
            depth += 1
            level = here.groupBy("parent").agg(*_box(), F.sum("n").alias("n"))
            level = keep(level.select(F.lit(depth).alias("level"), F.col("parent").alias("tile"), F.col("parent").alias("place"), "xmin", "ymin", "xmax", "ymax", "n"))
            count = -(-count // fanout)
        whole = out[0]
        for x in out[1:]:
            whole = whole.unionByName(x)
        return whole

    def write(self, folder: str) -> None:
        """Points in ranges of tiles, sorted by tile and place, so that row-group statistics are the boxes; the directory beside them."""
        _write_points(self.points.repartitionByRange("tile", "x").sortWithinPartitions("tile", "x", "y"), folder)
        self.directory.write.mode("overwrite").parquet(f"{folder}/directory")


def _write_points(ordered: DataFrame, folder: str) -> None:
    ordered.write.mode("overwrite").option("parquet.block.size", 32 << 20).parquet(f"{folder}/points")


def read_index(spark: SparkSession, folder: str) -> TileIndex:
    """An index on disk. Several directory rows of a tile (of batches that were added) are taken together."""
    return TileIndex(spark.read.parquet(f"{folder}/points"), merged_directory(spark.read.parquet(f"{folder}/directory")))


_stored: dict[tuple, str] = {}


def stored_index(spark: SparkSession, sf_dir: str, name: str, method: str = "grid") -> TileIndex:
    """The index of a point set, written to the shared folder when it is first asked for and read from there.

    It is found again by the application, the path, the set, the method and the table's files.
    """
    key = (spark.sparkContext.applicationId, sf_dir, name, method, table_files(spark, sf_dir, name))
    if key not in _stored:
        folder = f"{shared_folder(spark)}/index-{name}-{method}-{hashlib.sha256(repr(key).encode()).hexdigest()[:16]}"
        placed = _placed(load_points(spark, sf_dir, name, ahead=True), method)
        # Slabs and runs come in the order of their tiles. The directory is made from what was written, not from the table again.
        _write_points(placed.repartitionByRange("tile", "x").sortWithinPartitions("tile", "x", "y") if method == "grid" else placed, folder)
        directory_of(spark.read.parquet(f"{folder}/points")).write.mode("overwrite").parquet(f"{folder}/directory")
        _stored[key] = folder
    folder = _stored[key]
    return TileIndex(spark.read.parquet(f"{folder}/points"), spark.read.parquet(f"{folder}/directory"))  # a row per tile, as written above


def _box() -> list[Column]:
    return [F.min("xmin").alias("xmin"), F.min("ymin").alias("ymin"), F.max("xmax").alias("xmax"), F.max("ymax").alias("ymax")]


def merged_directory(rows: DataFrame) -> DataFrame:
    return rows.groupBy("tile").agg(*_box(), F.sum("n").alias("n"))


def directory_of(points: DataFrame) -> DataFrame:
    return points.groupBy("tile").agg(F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.max("x").alias("xmax"), F.max("y").alias("ymax"), F.count("*").alias("n"))


def grid_tile(x: Column, y: Column, cell: float) -> Column:
    """Row-major number of a square cell; the workspace is ``SIDE`` wide."""
    across = int(SIDE // cell) + 1
    return (F.floor(y / cell) * across + F.floor(x / cell)).cast("long")


def curve_key(x: Column, y: Column, bits: int = 16) -> Column:
    """Z-order: the bits of both scaled coordinates taken in turn."""
    scale = float((1 << bits) - 1) / SIDE
    qx, qy = F.floor(x * scale).cast("long"), F.floor(y * scale).cast("long")
    key = F.lit(0).cast("long")
    for b in range(bits):
        key = key.bitwiseOR(F.shiftleft(F.shiftright(qx, b).bitwiseAND(F.lit(1)), 2 * b)).bitwiseOR(F.shiftleft(F.shiftright(qy, b).bitwiseAND(F.lit(1)), 2 * b + 1))
    return key


def build_tiles(points: DataFrame, method: str = "slab", page_bytes: int = 2048, cell: float | None = None) -> TileIndex:
    """Pack ``points(id, x, y)``.

    ``slab``: slabs of equal counts by x, then runs of a page's points by y in each. ``curve``: runs of a
    page's points along the Z-order. ``grid``: square cells. Every point goes to exactly one tile, ties by
    id; no number of slabs, runs or cells is bounded.
    """
    placed = _placed(points, method, page_bytes, cell)
    return TileIndex(placed, keep(directory_of(placed)))


def _placed(points: DataFrame, method: str, page_bytes: int = 2048, cell: float | None = None) -> DataFrame:
    """``points`` with their ``tile``; slabs and runs in the order of tiles, partition by partition."""
    per_tile = max(1, page_bytes // LEAF_ENTRY)
    if method == "grid":
        return points.withColumn("tile", grid_tile(F.col("x"), F.col("y"), cell or 500.0))
    if method == "curve":
        keyed = points.withColumn("key", curve_key(F.col("x"), F.col("y")))
        return numbered(keyed, "key", "id", "x", "y").withColumn("tile", F.expr(f"place div {per_tile}")).drop("key", "place")
    ranked = numbered(points, "x", "id", "y")
    n = ranked.agg(F.max("place")).first()[0]
    n = 0 if n is None else n + 1
    slabs = max(1, round((n / per_tile) ** 0.5))
    per_slab = max(1, -(-n // slabs))
    runs = -(-per_slab // per_tile)
    slabbed = numbered(ranked.withColumn("slab", F.expr(f"place div {per_slab}")).drop("place"), "slab", "y", "id", "x")
    # A slab's first place is known, since all but the last are full.
    return slabbed.withColumn("tile", F.expr(f"slab * {runs} + (place - slab * {per_slab}) div {per_tile}")).drop("slab", "place")
