"""Connected components of a table of links by alternating star steps, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch


def _toward_least(edges: DataFrame, larger_only: bool) -> DataFrame:
    """Every node tells its neighbours (larger ones, or all not larger and itself) their least common node."""
    if larger_only:
        both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    else:
        both = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    told = both.join(least, "u")
    if larger_only:
        pairs = told.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        pairs = told.select(F.col("v").alias("u"), F.col("m").alias("v")).union(told.select("u", F.col("m").alias("v")))
    return pairs.where("u <> v").distinct()


def components(links: DataFrame, scratch: Scratch, rounds: int | None = None) -> DataFrame:
    """``links(u, v)`` of any orderable node type -> ``(node, component)``, the least node reachable; nodes with links only.

    Each double step at least halves the depth of every tree, so the number of rounds is logarithmic.
    An empty table of links gives an empty result. With ``rounds``, it stops after so many: equal
    components are then connected, but one component may still go by several names.
    """
    edges = scratch.keep(links.where("u <> v").select("u", "v").distinct(), "edges")
    before, done = None, 0
    while True:
        after = scratch.keep(_toward_least(_toward_least(edges, True), False), "edges")
        done += 1
        if done == rounds:
            edges = after
            break
        state = after.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        scratch.drop(edges)
        edges = after
        if state == before:
            break
        before = state
    named = edges.select(F.col("u").alias("node"), F.col("v").alias("component")).union(edges.select(F.col("v").alias("node"), F.col("v").alias("component")))
    return named.groupBy("node").agg(F.min("component").alias("component"))
