"""The corpus pipeline: toxicity, line dedup, n-gram Jaccard join, packing.

Each stage takes (spark, docs, sf_dir) and works on all that the stage before it kept. ``run`` applies
them to ``documents``; between stages the rows are written as Parquet in the shared folder and read
again, so a lost executor costs at most one stage. All stages but the last give the columns of
``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from waypoint.llm import lines, ngram_join, packing, toxicity
from waypoint.llm.scratch import Scratch
from waypoint.session import ship

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity model rejects go; the rest stay as they are."""
    ship(spark)
    model = toxicity.trained(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    kept = toxicity.scored(docs.select(*COLUMNS), model, COLUMNS, with_text=True)
    return kept.where(F.col("score") < 0.5).select(*COLUMNS)


def drop_common_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines common to several documents stay in one of them; ``n_chars`` follows the text."""
    done = lines.dedup_lines(docs.select(*COLUMNS))
    return done.select("row.doc_id", F.col("kept").alias("text"), "row.lang", "row.source", F.when(F.col("n_dropped") > 0, F.char_length("kept").cast("long")).otherwise(F.col("row.n_chars")).alias("n_chars"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents, the one with the least id stays."""
    ship(spark)
    groups = ngram_join.jaccard_components(docs)
    others = groups.where("component_id < doc_id").select("doc_id").distinct()
    return docs.select(*COLUMNS).join(others, "doc_id", "left_anti").select(*COLUMNS)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents left, packed beside their lexical neighbours."""
    ship(spark)
    return packing.lexical_packing(docs)


STAGES = [("toxicity", drop_toxic), ("line dedup", drop_common_lines), ("n-gram Jaccard join", drop_near_copies), ("packing", pack)]

#: SQL can express neither the trained model nor the tokenizer; the tests compare each stage with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = scratch.keep(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
