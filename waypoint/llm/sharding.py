"""Sharding by sampled splitters: near-equal bytes in every shard, equal texts side by side.

Records are ordered by a 64-bit key: leading bits from the text's hash, so copies are neighbours,
trailing bits from the id's hash, so that even a group of copies larger than a shard can be cut. A
size-weighted sample of keys gives quantile boundaries; ranges that still come out overfull are
subdivided by a sample of their own. With the exact bytes of each range and running sums within it,
every record knows the bytes that stand before it, and so its shard.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .scratch import Scratch

SHARDS = 16
LEAST_RANGES, MOST_RANGES = 256, 4096
ROWS_PER_RANGE = 1_000_000
SAMPLES_PER_RANGE = 16
OVERFULL = 2.0
_ID_BITS = 20


def order_key(text: Column, doc_id: Column) -> Column:
    low = (1 << _ID_BITS) - 1
    return F.xxhash64(text).bitwiseAND(F.lit(~low)).bitwiseOR(F.xxhash64(doc_id).bitwiseAND(F.lit(low)))


def _weighted_sample(rows: DataFrame, count: int) -> np.ndarray:
    """Keys drawn with chances in proportion to size; the draw is a function of the row, so it can be repeated."""
    uniform = (F.pmod(F.xxhash64(F.lit("draw"), "key", "doc_id"), F.lit(1 << 52)) + 1) / float((1 << 52) + 1)
    drawn = rows.select("key", (-F.log(uniform) / F.col("size")).alias("wait")).orderBy("wait", "key").limit(count)
    return np.sort(drawn.select("key").toPandas()["key"].to_numpy(np.int64))


def _quantiles(sample: np.ndarray, parts: int) -> np.ndarray:
    if parts < 2 or not len(sample):
        return np.zeros(0, np.int64)
    return np.unique(sample[(np.arange(1, parts) * len(sample)) // parts])


def _ranged(rows: DataFrame, splitters: np.ndarray) -> DataFrame:
    """Adds ``range``, the number of splitters not above the key."""

    @F.pandas_udf("int")
    def range_of(keys: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(splitters, keys.to_numpy(np.int64), "right").astype(np.int32))

    return rows.withColumn("range", range_of("key"))


def _range_sizes(ranged: DataFrame) -> pd.DataFrame:
    """Bytes and rows of each range: at most ``2 * MOST_RANGES + 1`` rows come to the driver, whatever the data."""
    return ranged.groupBy("range").agg(F.sum("size").alias("bytes"), F.count("*").alias("rows")).orderBy("range").toPandas()


def sharded(docs: DataFrame, shards: int = SHARDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, size, text_crc32, shard, slot, key`` of every row.

    ``size`` is the text's UTF-8 bytes (null: none) plus 1. The bytes before a record, in key order,
    decide its shard, so shard sizes differ by no more than about one record. ``slot`` counts from 0
    in each shard. Null ids, repeated rows and ids are ordinary records; other columns are ignored;
    an empty table gives an empty result.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "sharding")
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).alias("doc_id"), (F.octet_length(text).cast("long") + 1).alias("size"), F.crc32(text).alias("text_crc32"), order_key(text, F.col(id_col)).alias("key"))
    rows = scratch.keep(rows, "records")

    total = rows.agg(F.sum("size").alias("bytes"), F.count("*").alias("n")).first()
    ranges = min(MOST_RANGES, max(LEAST_RANGES, total["n"] // ROWS_PER_RANGE))
    splitters = _quantiles(_weighted_sample(rows, ranges * SAMPLES_PER_RANGE), ranges)
    ranged = _ranged(rows, splitters)
    sizes = _range_sizes(ranged)
    mean = (total["bytes"] or 0) / ranges
    over = sizes[(sizes["bytes"] > OVERFULL * mean) & (sizes["rows"] > 1)]
    if len(over):
        sample = _weighted_sample(ranged.where(F.col("range").isin(over["range"].tolist())), ranges * SAMPLES_PER_RANGE)
        own = np.searchsorted(splitters, sample, "right")
        more = [_quantiles(sample[own == r], int(-(-b // mean))) for r, b in zip(over["range"], over["bytes"], strict=True)]
        splitters = np.unique(np.concatenate([splitters, *more]))
        ranged = _ranged(rows, splitters)
        sizes = _range_sizes(ranged)

    starts = spark.createDataFrame(
        pd.DataFrame({"range": sizes["range"].astype("int32"), "bytes_before": (sizes["bytes"].cumsum() - sizes["bytes"]).astype("int64"), "rows_before": (sizes["rows"].cumsum() - sizes["rows"]).astype("int64")}), "range int, bytes_before long, rows_before long"
    )
    inside = Window.partitionBy("range").orderBy("key", "doc_id", "text_crc32", "size")
    placed = ranged.withColumn("row", F.row_number().over(inside) - 1).withColumn("before", F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size"))
    placed = placed.join(F.broadcast(starts), "range")
    at = F.col("bytes_before") + F.col("before")
    placed = placed.select("doc_id", "size", "text_crc32", "key", F.least(F.lit(shards - 1), F.floor((at + F.col("size") / 2) * shards / (total["bytes"] or 1))).cast("int").alias("shard"), (F.col("rows_before") + F.col("row")).alias("place"))
    placed = scratch.keep(placed, "placed")
    first = placed.groupBy("shard").agg(F.min("place").alias("first"))
    return placed.join(F.broadcast(first), "shard").select("doc_id", "size", "text_crc32", "shard", (F.col("place") - F.col("first")).cast("long").alias("slot"), "key")


def write_shards(docs: DataFrame, folder: str, shards: int = SHARDS, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Write whole records into ``folder/shard=N``; each record finds its shard from the shards' first (key, id) alone."""
    first = sharded(docs, shards, id_col, text_col).groupBy("shard").agg(F.min(F.struct("key", "doc_id")).alias("low")).orderBy("shard").collect()
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    own = F.struct(order_key(text, F.col(id_col)).alias("key"), F.col(id_col).alias("doc_id"))
    low = [(r["shard"], F.struct(F.lit(r["low"]["key"]).alias("key"), F.lit(r["low"]["doc_id"]).cast(docs.schema[id_col].dataType).alias("doc_id"))) for r in first]
    shard = F.lit(low[0][0] if low else 0)
    for number, bound in low[1:]:
        shard = F.when(own >= bound, F.lit(number)).otherwise(shard)
    docs.withColumn("shard", shard).repartition("shard", F.pmod(F.xxhash64(id_col), F.lit(64))).write.partitionBy("shard").parquet(folder)


def op5_sampled_splitters(spark, sf_dir: str) -> DataFrame:
    placed = sharded(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
