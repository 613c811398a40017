"""Line dedup over levelled, sorted runs of line hashes, in DataFrame operations only.

A line's key is the line without white space at its ends, A-Z lower-cased. Each batch of documents is
reduced to one row per key. A merge anti-join against the runs finds the keys that no run holds; only
these become a sorted run of level 0, so every key lies in exactly one run. Keys that are known add to
a log of counts and largest ids. When a level has more than ``FANOUT`` runs, they and the log's rows on
their keys are compacted into one run of the next level. Runs and log together say, per key, how many
documents have it and the largest id.
"""

from __future__ import annotations

import functools

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .scratch import Scratch

LEAST_CHARS = 20
LEAST_DOCS = 3
FANOUT = 2
#: Batches at least, and bytes of text to one.
BATCHES, BATCH_BYTES = 4, 1 << 40

_WHITE = " \t\n\x0b\x0c\r"
_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
_KEY = ["h1", "h2"]


def line_key(line: Column) -> Column:
    bare = F.trim(line, F.lit(_WHITE))
    return F.when(F.octet_length(bare) == F.char_length(bare), F.lower(bare)).otherwise(F.translate(bare, _UPPER, _UPPER.lower()))


def line_rows(docs: DataFrame, least_chars: int = LEAST_CHARS) -> DataFrame:
    """``(doc_id, text_hash, place, h1, h2)`` of every line of ``docs(doc_id, text)`` whose key is long enough."""
    lines = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), F.posexplode(F.split("text", "\n")).alias("place", "line"))
    # A key is never longer than its line, so short lines need no key.
    keyed = lines.where(F.octet_length("line") >= least_chars).select("doc_id", "text_hash", "place", line_key(F.col("line")).alias("key")).where(F.char_length("key") >= least_chars)
    return keyed.select("doc_id", "text_hash", "place", F.xxhash64("key").alias("h1"), F.hash("key").alias("h2"))


class LineRuns:
    """The levelled runs ``(h1, h2, n_docs, last_id)``, each sorted by hash, every key in one of them, and the log of later counts."""

    def __init__(self, spark: SparkSession, scratch: Scratch | None = None, fanout: int = FANOUT):
        self.scratch = scratch or Scratch(spark, "line-runs")
        self.fanout = fanout
        self.levels: list[list[DataFrame]] = []
        self.log: list[DataFrame] = []
        self.retired: list[DataFrame] = []

    def _sorted(self, rows: DataFrame) -> DataFrame:
        return self.scratch.keep(rows.select(*_KEY, "n_docs", "last_id").sortWithinPartitions(*_KEY), "run")

    @staticmethod
    def _union(parts: list[DataFrame]) -> DataFrame | None:
        return functools.reduce(DataFrame.unionByName, parts) if parts else None

    def keys(self) -> DataFrame | None:
        """Every key seen so far, once."""
        return self._union([r.select(*_KEY) for level in self.levels for r in level])

    def add(self, rows: DataFrame) -> DataFrame:
        """Take in ``line_rows`` of documents that no earlier batch held, and give the run of its new keys."""
        for r in self.retired:
            self.scratch.drop(r)
        self.retired = []
        batch = rows.select("doc_id", *_KEY).distinct().groupBy(*_KEY).agg(F.count("*").alias("n_docs"), F.max("doc_id").alias("last_id"))
        known = self.keys()
        if known is None:
            run = self._sorted(batch)
        else:
            batch = self.scratch.keep(batch, "batch")
            run = self._sorted(batch.join(known, _KEY, "left_anti"))
            self.log.append(self.scratch.keep(batch.join(run.select(*_KEY), _KEY, "left_anti"), "log"))
            self.retired.append(batch)
        self._place(run, 0)
        return run

    def _place(self, run: DataFrame, level: int) -> None:
        while len(self.levels) <= level:
            self.levels.append([])
        self.levels[level].append(run)
        if len(self.levels[level]) > self.fanout:
            old, log = self.levels[level], self._union(self.log)
            whole = self._union(old)
            merged = self._sorted(self._counted(whole, log))
            if log is not None:
                rest = self.scratch.keep(log.join(merged.select(*_KEY), _KEY, "left_anti"), "log")
                self.retired += self.log
                self.log = [rest]
            self.levels[level] = []
            self.retired += old  # removed with the next batch: the newest run was just given out
            self._place(merged, level + 1)

    @staticmethod
    def _counted(runs: DataFrame, log: DataFrame | None) -> DataFrame:
        """The runs' rows with what the log adds to their keys."""
        if log is None:
            return runs
        later = log.groupBy(*_KEY).agg(F.sum("n_docs").alias("more"), F.max("last_id").alias("later_id"))
        return runs.join(later, _KEY, "left").select(*_KEY, (F.col("n_docs") + F.coalesce("more", F.lit(0))).alias("n_docs"), F.greatest("last_id", "later_id").alias("last_id"))

    def counts(self) -> DataFrame:
        """``(h1, h2, n_docs, last_id)`` of every key."""
        return self._counted(self._union([r for level in self.levels for r in level]), self._union(self.log))


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least_chars: int = LEAST_CHARS, least_docs: int = LEAST_DOCS, batches: int | None = None) -> DataFrame:
    """Drop every line whose key has ``least_chars`` code points and lies in ``least_docs`` documents, save in the largest id holding it.

    Gives ``row`` (a struct of all input columns), ``kept`` (the lines left, joined; null for a null
    text), ``n_lines`` and ``n_dropped``, one row per input row. A null or empty text is one empty line.
    Documents are told apart by id: repeated ids count once, and each of their rows is treated alike.
    Ids may be of any type with an order. Rows with a null id are not counted and lose nothing. Column
    names of the input cannot clash with the operator's. Work is in proportion to the lines, also within
    one very long text.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "line-dedup")
    whole = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    if batches is None:
        size = whole.agg(F.sum(F.octet_length("text"))).first()[0] or 0
        batches = max(BATCHES, -(-size // BATCH_BYTES))
    rows = line_rows(whole.where("doc_id is not null and text is not null").select("doc_id", "text"), least_chars)
    rows = scratch.keep(rows.withColumn("batch", F.pmod(F.xxhash64("doc_id"), F.lit(batches)).cast("int")), "lines")

    runs = LineRuns(spark, scratch)
    for b in range(batches):
        runs.add(rows.where(F.col("batch") == b))
    dropped = runs.counts().where(F.col("n_docs") >= least_docs).select(*_KEY, "last_id")
    places = rows.join(dropped, _KEY).where("doc_id <> last_id").groupBy("doc_id", "text_hash").agg(F.collect_set("place").alias("places"))

    # The lines are cut below the join, where no later expression can cut them again.
    cut = whole.select("row", "doc_id", F.xxhash64("text").alias("text_hash"), F.split("text", "\n").alias("lines"))
    found = cut.join(places.withColumnsRenamed({"doc_id": "own_id", "text_hash": "own_hash"}), (F.col("doc_id") == F.col("own_id")) & (F.col("text_hash") == F.col("own_hash")), "left")
    stay = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), F.col("places"))
    kept = F.when(F.col("places").isNull(), F.array_join("lines", "\n")).otherwise(F.array_join(F.transform(stay, lambda i: F.get("lines", i)), "\n"))
    n_dropped = F.when(F.col("places").isNull(), F.lit(0)).otherwise(F.size("places")).cast("long")
    return found.select("row", kept.alias("kept"), F.when(F.col("lines").isNull(), F.lit(1)).otherwise(F.size("lines")).cast("long").alias("n_lines"), n_dropped.alias("n_dropped"))


def op9_line_dedup(spark, sf_dir: str) -> DataFrame:
    done = dedup_lines(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return done.select("row.doc_id", "n_lines", "n_dropped", F.sha2(F.coalesce("kept", F.lit("")), 256).alias("kept_sha256"))


ORACLE = """
WITH lines AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS place FROM documents),
keyed AS (SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM lines),
common AS (SELECT key, max(doc_id) AS last_id FROM keyed WHERE length(key) >= 20 GROUP BY key HAVING count(DISTINCT doc_id) >= 3),
marked AS (SELECT k.doc_id, k.line, k.place, c.key IS NOT NULL AND k.doc_id <> c.last_id AS dropped FROM keyed k LEFT JOIN common c ON k.key = c.key)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE dropped) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY place) FILTER (WHERE NOT dropped), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
