"""Sequences for training: packing by lexical retrieval, and best-fit-decreasing packing with binary output.

Both deal the encoded documents out to shards of bounded size and work in one task per shard: best-fit
packing by a hash of the row, lexical packing by a lexical key (see ``retrieval.py``).
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import retrieval, worker
from .bpe import encoded, vocabulary_file
from .scratch import Scratch

WINDOW = 2048
END = 1
#: Bytes of text to a shard, so under a million tokens: memory of one task, independent of the input.
SHARD_BYTES = 3_000_000
_SEQUENCES = 1 << 32


def _sharded(docs: DataFrame, id_col: str, text_col: str, path: str | None) -> DataFrame:
    """``(shard, doc_id, ids)`` of every row."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    size = rows.agg(F.sum(F.octet_length("text")).alias("b"), F.count("*").alias("n")).first()
    shards = max(1, -(-((size["b"] or 0) + 8 * size["n"]) // SHARD_BYTES))
    rows = rows.withColumn("shard", F.pmod(F.xxhash64("doc_id", "text"), F.lit(shards)).cast("int"))
    return encoded(rows, ["shard", "doc_id"], vocabulary_file(path), special_as_text=False).groupBy("shard")


def _documents(table: pa.Table, window_end: int) -> tuple[pa.Table, list[np.ndarray]]:
    """The shard's rows in an order of their own content, and their ids with the end mark."""
    ids = table.column("ids").to_pylist()
    keys = table.column("doc_id").to_pylist()
    order = sorted(range(len(ids)), key=lambda i: (keys[i] is not None, keys[i] if keys[i] is not None else 0, ids[i]))
    end = np.array([window_end], np.uint16)
    return table.select(["shard", "doc_id"]).take(pa.array(order)), [np.concatenate([np.frombuffer(ids[i], np.uint16), end]) for i in order]


def retrieval_order(parts: list[np.ndarray], window: int) -> list[int]:
    """The order in which documents of one shard, given as ids, fill one stream of windows."""
    column = pa.array([p.astype(np.uint16).tobytes() for p in parts], pa.binary())
    _, term, _, lens = retrieval.entries(column)
    corpus = retrieval.Corpus(np.bincount(term, minlength=retrieval.TERMS), len(parts), float(lens.mean()))
    index = retrieval.Index(column, corpus)
    return np.argsort(retrieval.streams(lens, 1, window, index.best)[1], kind="stable").tolist()


def _cuts(total: int, window: int) -> np.ndarray:
    """Ends of the sequences over a shard's stream: whole windows, then powers of two, which need no padding."""
    ends = list(range(window, total + 1, window))
    at = total // window * window
    while at < total:
        at += 1 << ((total - at).bit_length() - 1)
        ends.append(at)
    return np.array(ends, np.int64)


_PIECES = "doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
_ENCODED = "doc_id {kind}, h long, ids binary, bytes int, centre int, triple long, term int, n long"


def _lexical_key(rows: DataFrame, vocabulary: str, size: int) -> retrieval.LexicalKey:
    """Centres fitted on the rows with the ``SAMPLE`` least hashes."""
    most = rows.select("h").distinct().orderBy("h").limit(retrieval.SAMPLE).agg(F.max("h")).first()[0]
    sample = rows.where(F.col("h") <= (most or 0)).select("h", "text").dropDuplicates(["h"])
    ids = encoded(sample, ["h"], vocabulary, special_as_text=False).select("ids", "h").toArrow().sort_by("h")["ids"].combine_chunks()
    centres = min(retrieval.CENTRES, -(-size // SHARD_BYTES))
    return retrieval.LexicalKey(ids if isinstance(ids, pa.Array) else pa.concat_arrays(ids.chunks or [pa.array([], pa.binary())]), centres)


def _keyed(rows: DataFrame, vocabulary: str, key: retrieval.LexicalKey) -> DataFrame:
    """``(doc_id, h, ids, centre, triple)`` of all rows, and rows ``(term, n)``: how many documents of a task hold a term."""
    kind = rows.schema["doc_id"].dataType.simpleString()
    shared = rows.sparkSession.sparkContext.broadcast(key)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("bpe")
        names = ["doc_id", "h", "ids", "bytes", "centre", "triple", "term", "n"]
        df, id_type = np.zeros(retrieval.TERMS, np.int64), None
        for b in batches:
            id_type = b.column(0).type
            found = retrieval.entries(b.column(2))
            df += np.bincount(found[1], minlength=retrieval.TERMS)
            centre, triple = shared.value.of(b.column(2), found)
            # About the bytes of the text, and some for the row.
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array((found[3] * 4 + 8).astype(np.int32)), pa.array(centre), pa.array(triple), pa.nulls(b.num_rows, pa.int32()), pa.nulls(b.num_rows, pa.int64())], names)
        held = np.flatnonzero(df)
        if len(held):
            none = lambda kind: pa.nulls(len(held), kind)
            yield pa.RecordBatch.from_arrays([none(id_type), none(pa.int64()), none(pa.binary()), none(pa.int32()), none(pa.int32()), none(pa.int64()), pa.array(held.astype(np.int32)), pa.array(df[held])], names)

    return encoded(rows, ["doc_id", "h"], vocabulary, special_as_text=False, then=run, schema=_ENCODED.format(kind=kind))


def lexical_packing(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, window: int = WINDOW, end: int = END, with_ids: bool = False) -> DataFrame:
    """Pack every document into sequences of at most ``window`` ids beside lexically near documents.

    One row per piece: ``doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset`` (and
    ``ids``, 16-bit numbers, if asked for). Documents are cut at window ends only; a stream's last ids
    fill sequences of powers of two, so nothing is padded. A null or empty text is its end mark alone.
    The text of a special token is that token, as the library reads it. Repeated rows are packed each;
    null ids are kept; other columns are ignored; an empty table gives an empty result. Neighbours are
    looked for in the document's shard (see ``retrieval``), with all its distinct ids and until none is
    left.
    """
    spark = docs.sparkSession
    kind = docs.schema[id_col].dataType.simpleString()
    vocabulary = vocabulary_file(path)
    scratch = Scratch(spark, "packing")
    text = F.col(text_col).cast("string")
    rows = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(F.col(id_col), text).alias("h"), text.alias("text"))
    size = rows.agg(F.sum(F.octet_length("text")).alias("b"), F.count("*").alias("n")).first()
    size = (size["b"] or 0) + 8 * size["n"]
    whole = scratch.keep(_keyed(rows, vocabulary, _lexical_key(rows, vocabulary, size)), "ids")
    known = whole.where("term is null")
    total = known.agg(F.count("*").alias("n"), F.sum((F.col("bytes") - 8) / 4).alias("ids")).first()
    df = np.zeros(retrieval.TERMS, np.int64)
    for r in whole.where("term is not null").groupBy("term").agg(F.sum("n").alias("n")).collect():  # a row per id of the vocabulary
        df[r["term"]] = r["n"]
    corpus = spark.sparkContext.broadcast(retrieval.Corpus(df, total["n"], float(total["ids"] or 1) / max(1, total["n"])))

    # A centre with more bytes than a shard is divided by triples; what is still too large, by the rows' hashes.
    centres = known.groupBy("centre").agg(F.ceil(F.sum("bytes") / SHARD_BYTES).alias("shards"))
    placed = known.join(F.broadcast(centres), "centre").withColumn("part", F.pmod("triple", "shards").cast("int"))  # at most CENTRES rows
    over = placed.groupBy("centre", "part").agg(F.ceil(F.sum("bytes") / (2 * SHARD_BYTES)).alias("pieces")).where("pieces > 1")
    placed = placed.join(over, ["centre", "part"], "left").withColumn("piece", F.pmod("h", F.coalesce("pieces", F.lit(1))).cast("int"))

    def run(table: pa.Table) -> pa.Table:
        worker.enter("packing")
        table = table.sort_by([("h", "ascending"), ("ids", "ascending")])
        ids = table["ids"].combine_chunks()
        ids = ids if isinstance(ids, pa.Array) else pa.concat_arrays(ids.chunks)
        first = table.select(["centre", "part", "piece"]).slice(0, 1).to_pylist()[0]
        # 10 bits of the centre, 21 of its part, 10 of the piece, then streams and sequences.
        shard = (first["centre"] << 31 | first["part"] << 10 | first["piece"]) << 22
        out: dict[str, list] = {c: [] for c in ("which", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids")}
        sequence = shard
        for stream in retrieval.packing_order(ids, corpus.value, window):
            parts = [np.append(np.frombuffer(ids[i].as_buffer(), np.uint16), np.uint16(end)) for i in stream.tolist()]
            cuts = _cuts(sum(map(len, parts)), window)
            at = lo = 0
            for i, part in zip(stream.tolist(), parts, strict=True):
                done = 0
                while done < len(part):
                    some = part[done : done + int(cuts[lo]) - at]
                    for c, v in (("which", i), ("start", done), ("length", len(some)), ("ids_crc32", zlib.crc32(some.astype("<u4").tobytes())), ("doc_tokens", len(part)), ("sequence_id", sequence + lo), ("offset", at - (int(cuts[lo - 1]) if lo else 0))):
                        out[c].append(v)
                    if with_ids:
                        out["ids"].append(some.tobytes())
                    done += len(some)
                    at += len(some)
                    lo += at == cuts[lo]
            sequence += len(cuts)
        names = ["start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
        columns = [table["doc_id"].take(pa.array(out["which"], pa.int64())), *(pa.array(out[c], pa.int64()) for c in names)]
        return pa.table(columns + [pa.array(out["ids"], pa.binary())] * with_ids, ["doc_id", *names] + ["ids"] * with_ids)

    return placed.select("centre", "part", "piece", "h", "doc_id", "ids").groupBy("centre", "part", "piece").applyInArrow(run, _PIECES.format(kind=kind) + ", ids binary" * with_ids)


def op6_lexical_packing(spark, sf_dir: str) -> DataFrame:
    return lexical_packing(spark.read.parquet(f"{sf_dir}/documents.parquet"))


class CapacityTree:
    """Free room of open sequences: a tree over the values 0..window that says where any are left."""

    def __init__(self, window: int):
        self.size = 1 << window.bit_length()
        self.some = [0] * (2 * self.size)
        self.open: list[list[int]] = [[] for _ in range(self.size)]

    def add(self, room: int, sequence: int) -> None:
        self.open[room].append(sequence)
        at = room + self.size
        while at:
            self.some[at] += 1
            at >>= 1

    def tightest(self, need: int) -> tuple[int, int] | None:
        """Take the open sequence with the least room of at least ``need``."""
        at = need + self.size
        if not self.some[at]:
            while at > 1 and (at & 1 or not self.some[at + 1]):
                at >>= 1
            if at <= 1:
                return None
            at += 1
            while at < self.size:
                at = 2 * at if self.some[2 * at] else 2 * at + 1
        room = at - self.size
        while at:
            self.some[at] -= 1
            at >>= 1
        return room, self.open[room].pop()


def best_fit_decreasing(lengths: list[int], window: int) -> list[list[tuple[int, int, int]]]:
    """Sequences of ``(item, start, length)``: overlong items are cut into whole windows and a rest, rests go where they fit tightest."""
    out: list[list[tuple[int, int, int]]] = []
    rests: list[tuple[int, int, int]] = []
    for i, n in enumerate(lengths):
        cut = n // window * window
        out += [[(i, s, window)] for s in range(0, cut, window)]
        if n > cut:
            rests.append((n - cut, i, cut))
    tree = CapacityTree(window)
    for n, i, s in sorted(rests, key=lambda r: (-r[0], r[1])):
        found = tree.tightest(n)
        if found is None:
            room, at = window, len(out)
            out.append([])
        else:
            room, at = found
        out[at].append((i, s, n))
        if room > n:
            tree.add(room - n, at)
    return out


def packed_matrices(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, window: int = WINDOW, end: int = END, with_positions: bool = True) -> DataFrame:
    """Best-fit-decreasing packing as binary training rows, one per sequence.

    ``sequence_id``; ``input_ids``: ``window`` little-endian 32-bit ids, zero beyond the last segment;
    ``cu_seqlens``: cumulative segment lengths from 0; ``position_ids`` (if asked for): 32-bit places
    that start again at 0 with each segment; ``doc_ids, starts, doc_tokens``: whose segment, its first
    id in the document, the document's length. Every id of every document, and its end mark, lies in
    exactly one segment. A null or empty text is its end mark alone; repeated rows are packed each;
    null ids stay null; other columns are ignored; an empty table gives an empty result. The text of a
    special token is that token, as the library reads it.
    """
    kind = docs.schema[id_col].dataType.simpleString()

    def run(table: pa.Table) -> pa.Table:
        worker.enter("packing")
        rows, parts = _documents(table, end)
        sequences = best_fit_decreasing([len(p) for p in parts], window)
        matrix = np.zeros((len(sequences), window), "<u4")
        cumulative, segments = [], []
        for row, segs in zip(matrix, sequences, strict=True):
            at, ends = 0, [0]
            for i, s, n in segs:
                row[at : at + n] = parts[i][s : s + n]
                at += n
                ends.append(at)
            cumulative.append(ends)
            segments += segs
        of = np.array([i for i, _, _ in segments], np.int64)
        bounds = pa.array(np.cumsum([0, *map(len, sequences)]).astype(np.int32))
        lists = lambda values: pa.ListArray.from_arrays(bounds, values)
        doc_ids = rows.column("doc_id").take(pa.array(of)).combine_chunks()
        out = {
            "sequence_id": pa.array(np.arange(len(sequences)) + rows.column("shard")[0].as_py() * _SEQUENCES),
            "input_ids": pa.array([r.tobytes() for r in matrix], pa.binary()),
            "cu_seqlens": pa.array(cumulative, pa.list_(pa.int32())),
            "doc_ids": lists(doc_ids.chunk(0) if isinstance(doc_ids, pa.ChunkedArray) else doc_ids),
            "starts": lists(pa.array([s for _, s, _ in segments], pa.int64())),
            "doc_tokens": lists(pa.array(np.array([len(p) for p in parts], np.int64)[of])),
        }
        if with_positions:
            out["position_ids"] = pa.array([position_resets(c, window).tobytes() for c in cumulative], pa.binary())
        return pa.table(out)

    schema = f"sequence_id long, input_ids binary, cu_seqlens array<int>, doc_ids array<{kind}>, starts array<long>, doc_tokens array<long>" + ", position_ids binary" * with_positions
    return _sharded(docs, id_col, text_col, path).applyInArrow(run, schema)


def position_resets(cumulative: list[int], window: int) -> np.ndarray:
    """Places within each segment, 0 in the padding."""
    out = np.zeros(window, "<i4")
    for a, b in zip(cumulative, cumulative[1:], strict=False):
        out[a:b] = np.arange(b - a)
    return out


def write_matrices(packed: DataFrame, folder: str) -> None:
    """Write packed rows as Parquet files of fixed-size binary matrices; a shard's sequences lie together, in order."""
    packed.write.mode("errorifexists").option("compression", "zstd").parquet(folder)


def op8_token_matrices(spark, sf_dir: str) -> DataFrame:
    """One row per segment of the matrices on disk, read back from their binary form: its ids' and its positions' checksums."""
    folder = Scratch(spark, "matrices").path("packed")
    write_matrices(packed_matrices(spark.read.parquet(f"{sf_dir}/documents.parquet")), folder)
    packed = spark.read.parquet(folder)
    segment = F.posexplode(F.arrays_zip("doc_ids", "starts", "doc_tokens")).alias("segment", "s")
    at = packed.select("sequence_id", "input_ids", "position_ids", "cu_seqlens", segment).withColumns({"offset": F.get("cu_seqlens", F.col("segment")), "stop": F.get("cu_seqlens", F.col("segment") + 1)})
    part = lambda c: F.substring(c, F.col("offset") * 4 + 1, (F.col("stop") - F.col("offset")) * 4)
    return at.select(
        F.col("s.doc_ids").alias("doc_id"), F.col("s.starts").alias("start"), (F.col("stop") - F.col("offset")).cast("long").alias("length"), F.crc32(part("input_ids")).alias("ids_crc32"),
        F.col("s.doc_tokens").alias("doc_tokens"), "sequence_id", F.col("offset").cast("long").alias("offset"), F.col("segment").cast("long").alias("segment"), F.crc32(part("position_ids")).alias("positions_crc32"),
    )
