"""Document fingerprints: one-permutation MinHash with optimal densification and packed low bits.

Every shingle is hashed once; leading bits choose a bin, the least value of each bin stays. An empty
bin takes the value of a full one, found by hashing (bin, attempt) until a full bin is hit, the same
for all texts. ``BITS`` low bits of each value are packed; the share of equal bins is corrected for
those that agree by chance.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import worker
from .scratch import Scratch
from .words import mix, shingles_of

BINS = 512
BITS = 4
#: Text bytes per range of neighbouring documents, and the most ranges (a shuffle's partitions); rows stream through a range.
RANGE_BYTES = 16_000_000
MOST_RANGES = 100_000
_ROWS = 256
_FULL = np.uint64((1 << 64) - 1)
_SHIFT = np.uint64(64 - BINS.bit_length() + 1)
_tries: list[np.ndarray] = []


def _probes() -> np.ndarray:
    """Bins to look at for each empty bin, attempt after attempt."""
    if not _tries:
        with np.errstate(over="ignore"):
            seed = np.arange(4096, dtype=np.uint64)[:, None] * np.uint64(0x9E3779B97F4A7C15) + np.arange(BINS, dtype=np.uint64)[None, :] + np.uint64(1)
            _tries.append((mix(seed) % np.uint64(BINS)).astype(np.int32))
    return _tries[0]


def bin_minima(hashes: np.ndarray) -> np.ndarray:
    """The densified minima of a nonempty set of hashes (repeats do no harm)."""
    least = np.full(BINS, _FULL)
    np.minimum.at(least, (hashes >> _SHIFT).astype(np.int64), hashes << np.uint64(BINS.bit_length() - 1))
    full = least != _FULL
    empty = np.flatnonzero(~full)
    source = np.arange(BINS)
    low = 0
    for high in (32, 512, 4096):
        if not len(empty):
            break
        at = _probes()[low:high, empty]
        hit = full[at]
        found = hit.any(axis=0)
        source[empty[found]] = at[hit.argmax(axis=0)[found], np.flatnonzero(found)]
        empty, low = empty[~found], high
    if len(empty):
        filled = np.flatnonzero(full)
        source[empty] = filled[np.searchsorted(filled, empty) % len(filled)]
    return least[source]


_OWN = np.arange(1, BINS + 1, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95)


def packed_bits(minima: np.ndarray) -> np.ndarray:
    """Low bits of each bin's value hashed with the bin, so bins that borrowed one value agree by chance independently."""
    return (mix(minima ^ _OWN) & np.uint64((1 << BITS) - 1)).astype(np.uint8)


def likeness(a: np.ndarray | None, b: np.ndarray | None) -> float:
    """Estimated Jaccard similarity, 0 to 1. Two empty sets are alike, an empty and a full one are not."""
    if a is None or b is None:
        return float(a is None and b is None)
    chance = 1.0 / (1 << BITS)
    return float(min(1.0, max(0.0, (np.count_nonzero(a == b) / BINS - chance) / (1 - chance))))


def written(bits: np.ndarray | None) -> str:
    """The fingerprint as hex digits, two bins to a byte; an empty set's is the empty string."""
    return _packed(bits).hex()


def _packed(bits: np.ndarray | None) -> bytes:
    return b"" if bits is None else (bits[0::2] << 4 | bits[1::2]).astype(np.uint8).tobytes()


def read(fingerprint: str) -> np.ndarray | None:
    if not fingerprint:
        return None
    raw = np.frombuffer(bytes.fromhex(fingerprint), np.uint8)
    return np.column_stack([raw >> 4, raw & 15]).ravel()


def bits_of(texts: list[str]) -> list[np.ndarray | None]:
    hashes, each = shingles_of(pa.array(texts, pa.large_string()))
    ends = np.cumsum(each)
    return [packed_bits(bin_minima(hashes[e - n : e])) if n else None for e, n in zip(ends.tolist(), each.tolist(), strict=True)]


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, fingerprint)`` of every row; null, empty and white texts have the empty fingerprint."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("words")
        for b in batches:
            for lo in range(0, b.num_rows, _ROWS):
                some = b.slice(lo, _ROWS)
                yield pa.RecordBatch.from_arrays([some.column(0), pa.array([written(x) for x in bits_of(some.column(1).to_pylist())], pa.string())], ["doc_id", "fingerprint"])

    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, fingerprint string")


_LIKENESS = "doc_id {kind}, n_chars long, edited_sha256 binary, fingerprint binary, edited_fingerprint binary, near_edited double, near_next double"


def _likened(ids: pa.Array, pairs: list[tuple[str, np.ndarray | None, str, np.ndarray | None]]) -> pa.RecordBatch:
    """Result rows of texts with their fingerprints, each beside the next text with its own; hexadecimal columns as their bytes."""
    changed = [x[: len(x) - len(x) // 2] + y[: len(x) // 2] for x, _, y, _ in pairs]
    bits = bits_of(changed)
    columns = [
        ids,
        pa.array([len(x) for x, _, _, _ in pairs], pa.int64()),
        pa.array([hashlib.sha256(c.encode()).digest() for c in changed], pa.binary()),
        pa.array([_packed(a) for _, a, _, _ in pairs], pa.binary()),
        pa.array([_packed(e) for e in bits], pa.binary()),
        pa.array([likeness(a, e) for (_, a, _, _), e in zip(pairs, bits, strict=True)], pa.float64()),
        pa.array([likeness(a, b) for _, a, _, b in pairs], pa.float64()),
    ]
    return pa.RecordBatch.from_arrays(columns, ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"])


def edited_likeness(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of every text and of its edited text, whose last half comes from the next document.

    Next is by descending id (null ids last, equal ids by the texts' hash); after the last comes the
    first. Gives ``doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited,
    near_next``, one row per input row. Ids may be of any type with an order. A null text is an empty
    one. Repeated rows are each other's next. Other columns are ignored. An empty table gives an empty
    result.

    Rows are dealt out by ranges of (id, hash) and stream through them; only the first and last text of
    each range are written, and joined across the ranges afterwards.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "fingerprints")
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("h"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    size = docs.select(F.sum(F.octet_length(F.col(text_col).cast("string")))).first()[0] or 0
    order = [F.desc_nulls_last("doc_id"), F.desc("h")]
    dealt = rows.repartitionByRange(min(MOST_RANGES, max(1, -(-size // RANGE_BYTES))), *order).sortWithinPartitions(*order).select("doc_id", "text")
    schema = _LIKENESS.format(kind=kind)
    spare = ["end", "range", "text"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("words")
        own_range = TaskContext.get().partitionId()
        held = None  # the last row seen, whose next one is still to come

        def bound(end: int, row) -> pa.RecordBatch:
            none = [pa.nulls(1, t) for t in (pa.int64(), pa.binary(), pa.binary(), pa.binary(), pa.float64(), pa.float64())]
            columns = [row[0], *none, pa.array([end], pa.int32()), pa.array([own_range], pa.int32()), pa.array([row[1]], pa.string())]
            return pa.RecordBatch.from_arrays(columns, [*names, *spare])

        names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
        for b in batches:
            for lo in range(0, b.num_rows, _ROWS):
                some = b.slice(lo, _ROWS)
                texts = some.column(1).to_pylist()
                bits = bits_of(texts)
                if held is None:
                    yield bound(0, (some.column(0).slice(0, 1), texts[0]))
                    ids, pairs = some.column(0).slice(0, len(texts) - 1), []
                else:
                    ids, pairs = pa.concat_arrays([held[0], some.column(0).slice(0, len(texts) - 1)]), [(held[1], held[2], texts[0], bits[0])]
                pairs += list(zip(texts, bits, texts[1:], bits[1:], strict=False))
                held = some.column(0).slice(len(texts) - 1), texts[-1], bits[-1]
                if pairs:
                    done = _likened(ids, pairs)
                    none = [pa.nulls(len(pairs), t) for t in (pa.int32(), pa.int32(), pa.string())]
                    yield pa.RecordBatch.from_arrays([*done.columns, *none], [*done.schema.names, *spare])
        if held is not None:
            yield bound(1, held)

    done = scratch.keep(dealt.mapInArrow(run, schema + ", end int, range int, text string"), "ranges")
    # One number per range that holds rows, so MOST_RANGES at most.
    ranges = [r["range"] for r in done.where("end = 0").select("range").orderBy("range").collect()]
    follows = spark.createDataFrame(list(zip(ranges, ranges[1:] + ranges[:1], strict=True)), "range int, next_range int")
    first = done.where("end = 0").select(F.col("range").alias("next_range"), F.col("text").alias("next_text"))
    last = done.where("end = 1").select("doc_id", "text", "range").join(F.broadcast(follows), "range").join(first, "next_range")

    def stitch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("words")
        for b in batches:
            texts, nexts = b.column(1).to_pylist(), b.column(2).to_pylist()
            yield _likened(b.column(0), list(zip(texts, bits_of(texts), nexts, bits_of(nexts), strict=True)))

    stitched = last.select("doc_id", "text", "next_text").mapInArrow(stitch, schema)
    whole = done.where("end is null").drop(*spare).unionByName(stitched)
    return whole.withColumns({c: F.lower(F.hex(c)) for c in ("edited_sha256", "fingerprint", "edited_fingerprint")})


def op7_one_permutation_minhash(spark, sf_dir: str) -> DataFrame:
    return edited_likeness(spark.read.parquet(f"{sf_dir}/documents.parquet"))
