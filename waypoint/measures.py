"""Cost and accuracy measures of the experiments, per request and averaged."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions import geometry as g
from .plans.scan import ellipse_nodes
from .plans.tiles import TileIndex, broadcastable
from .session import keep

#: Measures averaged over the endpoint pairs of a setting.
AVERAGED = ("deviation_pct", "prune_pct", "n_survivors", "n_stops", "nn_calls", "pages_step1", "pages_step2", "pages_total", "cpu_step1_ms", "cpu_total_ms", "step1_share")

#: Share of a reach within which a node's children are looked at though the node itself is beyond it.
MARGIN = 1e-9


def step1_pages(initial: DataFrame, levels: DataFrame, others: Sequence[DataFrame] = ()) -> DataFrame:
    """``request_id, pages``: index nodes opened by the searches of step 1, each node once per search.

    A best-first search opens a node if its bound is not beyond the search's reach; one traversal serves
    all legs of a search. The searches go down the levels together: only children of nodes that are not
    beyond the reach (and a margin for rounding) are looked at, so work follows the pages that are opened.
    ``others``: searches ``(request_id, q)`` of requests that made too many for an array.
    """
    dealt = initial.sparkSession.sparkContext.defaultParallelism * 4
    number = F.monotonically_increasing_id().alias("search")
    made = initial.select("request_id", F.explode("searches").alias("q"))
    for x in others:
        made = made.unionByName(x)
    asked = keep(made.select("request_id", number, "q.*"))
    # A node is opened if it is for any leg, and a leg needs no node whose parent is beyond its own reach. So legs go down apart, in plain columns.
    asked = keep(asked.withColumn("leg", F.explode("legs")).select("request_id", "search", "kind", "reach", "cx", "cy", "radius", "leg.*").repartition(dealt))
    ends = g.rect_point_mindist("ax", "ay"), g.rect_point_mindist("bx", "by")
    within = lambda part, whole: part <= F.col(whole) + MARGIN * (1 + F.abs(whole))
    gap = lambda v: F.greatest(F.col(f"{v}min") - F.greatest(f"a{v}", f"b{v}"), F.least(f"a{v}", f"b{v}") - F.col(f"{v}max"), F.lit(0.0))
    # The leg's own box is no farther than the leg, and for most nodes that says enough.
    near_box = within(F.sqrt(gap("x") * gap("x") + gap("y") * gap("y")), "reach")
    counts = None
    open_ = asked.withColumn("node", F.lit(None).cast("long"))
    for level in range(levels.agg(F.max("level")).first()[0] or 0, -1, -1):
        nodes = levels.where(F.col("level") == level).select("tile", F.col("parent").alias("node"), "xmin", "ymin", "xmax", "ymax")
        same = F.col("a.node").eqNullSafe(F.col("b.node")) if counts is None else F.col("a.node") == F.col("b.node")
        met = open_.alias("a").join(broadcastable(nodes).alias("b"), same).drop("node")
        # Written before the distances, whose method is too long for the JVM to compile.
        met = keep(met.where(near_box & ((F.col("kind") != "distance") | ~g.rect_beside_line("ax", "ay", "bx", "by", "reach"))))
        met = met.withColumn("near", F.when(F.col("radius").isNotNull(), g.rect_point_mindist("cx", "cy")).otherwise(F.lit(0.0))).where(F.col("radius").isNull() | within(F.col("near"), "radius"))
        bound = F.when(F.col("kind") == "distance", g.rect_segment_mindist("ax", "ay", "bx", "by")).otherwise(ends[0] + ends[1])
        met = met.withColumn("bound", bound).where(within(F.col("bound"), "reach"))
        opened = (F.col("radius").isNull() | (F.col("near") <= F.col("radius"))) & (F.col("bound") <= F.col("reach"))
        open_ = keep(met.select(*asked.columns, F.col("tile").alias("node"), opened.alias("opened")))
        own = open_.where("opened").select("request_id", "search", "node").distinct().groupBy("request_id").agg(F.count("*").alias("pages"))
        counts = own if counts is None else counts.unionByName(own)
        open_ = open_.drop("opened")
    return counts.groupBy("request_id").agg(F.sum("pages").alias("pages"))


def with_pages(summary: DataFrame, index: TileIndex, requests: DataFrame, levels: DataFrame | None = None) -> DataFrame:
    """Adds the index nodes of the elliptical range search (all levels) and of both steps."""
    asked = requests.select("request_id", "sx", "sy", "dx", "dy").join(summary.select("request_id", "l_initial"), "request_id")
    nodes = (index.levels() if levels is None else levels).select("xmin", "ymin", "xmax", "ymax")
    opened = ellipse_nodes(nodes, asked.where("l_initial is not null"), F.col("l_initial")).groupBy("request_id").agg(F.count("*").alias("pages_step2"))
    whole = summary.join(opened, "request_id", "left").fillna(0, ["pages_step2"])
    return whole.withColumn("pages_total", F.col("pages_step1") + F.col("pages_step2")).withColumn("step1_share", F.try_divide("cpu_step1_ms", "cpu_total_ms"))


def averaged(summary: DataFrame, *by: str) -> DataFrame:
    """Means over the requests of each setting, with how many were answered and the spread of the deviation."""
    found = [c for c in AVERAGED if c in summary.columns]
    return summary.groupBy(*by).agg(F.count("*").alias("requests"), F.count("l_initial").alias("answered"), F.count_if(F.col("used") != F.col("method")).alias("fallbacks"), *(F.avg(c).alias(c) for c in found), F.stddev("deviation_pct").alias("deviation_stddev"), F.max("deviation_pct").alias("deviation_max"))
