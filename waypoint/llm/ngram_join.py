"""N-gram Jaccard join: the sparse product of the document-by-shingle matrix with its transpose, in two blocked steps.

Rows of the matrix are classes of documents with equal shingle sets, columns are shingles in one fixed
order, frequent ones last. A row's leading ``n - ceil(share * n) + 1`` columns must meet those of any row
that reaches the similarity, and where two rows first meet, the columns behind that place bound their
overlap.

1. Blocks of columns: the entries of the leading columns are dealt out by column. Inside a task, pairs of
   rows in a column are dropped by their sizes and by that bound; what is left is given as a spanning
   forest, never as pairs. Rows connected by these forests make a block of rows. Chains of passages can
   make a block too large for a task; its columns are gone through again with parity sketches of the whole
   rows, of one bit an item: bits that differ are items that differ, which bounds the overlap much closer.
2. Blocks of rows: the whole rows of a block meet in one task, which sums the overlaps of a few rows with
   all others at a time and joins those that reach the similarity. Pairs already connected need no product.

Rows in different blocks share no link, so nothing is lost. A block still too large (of very many near
copies) is split in parts: drawn rows are multiplied with all parts first, then the rows outside the largest group found are
streamed past every part.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import worker
from .graph import components
from .scratch import Scratch
from .words import mix, shingle_sets

PERCENT = 80
#: Columns held by many rows that are put last in the order; a fixed bound on what is broadcast.
FREQUENT = 1 << 19
FREQUENT_FROM = 16
_KEEP_PER_TASK = 1 << 19
#: Entries worked on at once in a block of columns, items of a block of rows that one task holds, cells of a product at once.
ENTRIES, BLOCK_ITEMS, CELLS = 400_000, 1 << 20, 1 << 22
#: Rows of a column above which they are compared one with all others, not all at once.
WIDE = 256
#: Drawn rows and turns of a block that is split.
DRAWN, TURNS = 64, 2
#: Rows that are broadcast to select documents; more are joined by a shuffle.
BROADCAST_ROWS = 200_000


def _least_overlap(n: np.ndarray | int, percent: int):
    return (percent * n + 99) // 100


def _needed(nu: np.ndarray, nv: np.ndarray, percent: int) -> np.ndarray:
    """The overlap that sets of these sizes need."""
    return -(-percent * (nu + nv) // (100 + percent))


def _named(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.col(text_col).cast("string")
    return df.select(F.col(id_col).alias("doc_id"), F.xxhash64(text).alias("text_hash"), text.alias("text"))


def node_of(hashes: np.ndarray) -> int:
    """64-bit name of a shingle set (signed); equal sets have equal names."""
    with np.errstate(over="ignore"):
        total = mix(hashes ^ np.uint64(0xD6E8FEB86659FD93)).sum(dtype=np.uint64) + np.uint64(len(hashes))
    return int(mix(np.array([total], np.uint64)).view(np.int64)[0])


def labels_of(u: np.ndarray, v: np.ndarray, n: int) -> np.ndarray:
    """The least member of each component of a graph over 0..n-1."""
    label = np.arange(n)
    while len(u):
        a, b = label[u], label[v]
        apart = a != b
        u, v, a, b = u[apart], v[apart], a[apart], b[apart]
        np.minimum.at(label, np.maximum(a, b), np.minimum(a, b))
        while not np.array_equal(label, up := label[label]):
            label = up
    return label


# Step 1 -----------------------------------------------------------------------------------------


def _counted(keys: np.ndarray, counts: np.ndarray, found: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """A task's table of frequent shingles with some sets more; when it is full, the rarest go."""
    k, c = np.unique(np.concatenate(found), return_counts=True)
    more = c > 1 if len(keys) + len(k) > _KEEP_PER_TASK else np.ones(len(k), bool)
    both, back = np.unique(np.concatenate([keys, k[more]]), return_inverse=True)
    sums = np.bincount(back, np.concatenate([counts, c[more]]), len(both)).astype(np.int64)
    if len(both) > _KEEP_PER_TASK:
        top = np.sort(np.argpartition(-sums, _KEEP_PER_TASK)[:_KEEP_PER_TASK])
        both, sums = both[top], sums[top]
    return both, sums


def surveyed(docs: DataFrame) -> DataFrame:
    """One pass over the texts: rows ``(doc_id, text_hash, n_shingles, node)`` of the documents, and rows ``(h, c)`` of frequent shingles.

    An empty set has no node. Frequencies are those of a task's most frequent shingles: they decide
    only the order of columns, never which pairs are found.
    """
    kind = docs.schema["doc_id"].dataType

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("words")
        keys, counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        names = ["doc_id", "text_hash", "n_shingles", "node", "h", "c"]
        id_type = None
        for b in batches:
            id_type = b.column(0).type
            n, nodes = np.zeros(b.num_rows, np.int64), np.zeros(b.num_rows, np.int64)
            found: list[np.ndarray] = []
            held = 0

            for i, u in shingle_sets(b.column(2)):
                n[i] = len(u)
                if len(u):
                    nodes[i] = node_of(u)
                    found.append(u)
                    held += len(u)
                    if held >= ENTRIES:
                        keys, counts = _counted(keys, counts, found)
                        found, held = [], 0
            if found:
                keys, counts = _counted(keys, counts, found)
            none = pa.nulls(b.num_rows, pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(n), pa.array(nodes, mask=n == 0), none, none], names)
        top = counts >= 2
        if top.sum() > FREQUENT:
            top = np.argpartition(-counts, FREQUENT)[:FREQUENT]
        keys, counts = keys[top], counts[top]
        if len(keys):
            none = pa.nulls(len(keys), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.nulls(len(keys), id_type), none, none, none, pa.array(keys.view(np.int64)), pa.array(counts)], names)

    return docs.mapInArrow(run, f"doc_id {kind.simpleString()}, text_hash long, n_shingles long, node long, h long, c long")


def _frequent(survey: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Up to ``FREQUENT`` shingles that many rows hold, sorted, and about how many."""
    rows = survey.where("h is not null").groupBy("h").agg(F.sum("c").alias("c")).where(F.col("c") >= FREQUENT_FROM)
    table = rows.orderBy(F.desc("c"), "h").limit(FREQUENT).toArrow()
    keys, counts = table["h"].to_numpy().view(np.uint64), table["c"].to_numpy()
    order = np.argsort(keys)
    return keys[order], counts[order]


def _twins(h: np.ndarray, node: np.ndarray, size: np.ndarray, rest: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of rows alike in column, size and place (neighbours in sorted order), which stay, and links of those that go to one that stays."""
    alike = np.append(False, (h[1:] == h[:-1]) & (size[1:] == size[:-1]) & (rest[1:] == rest[:-1])) if len(h) else np.zeros(0, bool)
    goes = alike & (rest >= _needed(size, size, percent))
    first = np.maximum.accumulate(np.where(alike, 0, np.arange(len(h)))) if len(h) else np.zeros(0, np.int64)
    return ~goes, node[goes], node[first[goes]]


def _forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the graph with these named edges, as stars."""
    names, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    label = labels_of(at[: len(a)], at[len(a) :], len(names))
    own = np.flatnonzero(label != np.arange(len(names)))
    return names[own], names[label[own]]


_ENTRY = "h long, node long, place long, sketch binary"
#: Mark instead of a place: a row's sketch. An entry with a place has in this field the names of twins that stand in the same column and place.
_SKETCHED = -2


def _entry_batch(h: np.ndarray, node: np.ndarray, place: np.ndarray, sketch: pa.Array | None = None) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(h), pa.array(node), pa.array(place), pa.nulls(len(h), pa.binary()) if sketch is None else sketch], ["h", "node", "place", "sketch"])


def _packed(names: np.ndarray, counts: np.ndarray) -> pa.Array:
    """So many of the names for each entry, as bytes; null for none."""
    ends = np.cumsum(counts)
    flat = names.tobytes()
    return pa.array([flat[8 * (e - n) : 8 * e] if n else None for e, n in zip(ends.tolist(), counts.tolist(), strict=True)], pa.binary())


def _unpacked(h: np.ndarray, node: np.ndarray, place: np.ndarray, twins: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The entries with those of their twins."""
    own = np.flatnonzero([t is not None for t in twins])
    if not len(own):
        return h, node, place
    names = np.frombuffer(b"".join(twins[own].tolist()), np.int64)
    of = np.repeat(own, [len(t) // 8 for t in twins[own]])
    return np.append(h, h[of]), np.append(node, names), np.append(place, place[of])


def sketch_of(items: np.ndarray) -> bytes:
    """The parity of the items on each of so many bits as there are items, rounded up to a power of two (64 at least)."""
    bits = max(64, 1 << (len(items) - 1).bit_length())
    return np.packbits((np.bincount((items >> np.uint64(20)).astype(np.int64) & (bits - 1), minlength=bits) & 1).astype(bool)).tobytes()


class Sketches:
    """Sketches of some rows, each at its own width and folded to half of it, so rows whose sizes fit can be compared."""

    def __init__(self, raw: list[bytes]):
        widths = np.array([len(r) for r in raw])
        self.width, self.place, self.bits = widths, {}, {}
        for w in np.unique(np.concatenate([widths, np.maximum(8, widths // 2)])).tolist():
            own, twice = np.flatnonzero(widths == w), np.flatnonzero(widths == 2 * w)
            whole = np.frombuffer(b"".join(raw[i] for i in own), np.uint64).reshape(-1, w // 8)
            folded = np.frombuffer(b"".join(raw[i] for i in twice), np.uint64).reshape(-1, 2, w // 8)
            self.place[w] = np.full(len(raw), -1)
            self.place[w][np.concatenate([own, twice])] = np.arange(len(own) + len(twice))
            self.bits[w] = np.concatenate([whole, folded[:, 0] ^ folded[:, 1]])

    def apart(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """A number of items that differ between rows ``i`` and ``j`` at least."""
        out = np.zeros(len(i), np.int64)
        width = np.minimum(self.width[i], self.width[j])
        for w in np.unique(width).tolist():
            for at in np.array_split(own := np.flatnonzero(width == w), 1 + len(own) * w // (1 << 24)):
                a, b = self.place[w][i[at]], self.place[w][j[at]]
                out[at] = np.bitwise_count(self.bits[w][a] ^ self.bits[w][b]).sum(axis=1, dtype=np.int64)
        return out


def leading_entries(docs: DataFrame, shared: Broadcast, percent: int) -> DataFrame:
    """Entries ``(h, node, place)`` of the leading columns of each class, ``place`` being size << 32 | columns from here on.

    Twins met in one task are named in the entry of the first of them. The rows' sketches travel along.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("words")
        keys, counts = shared.value
        few = np.zeros(1 << 20, bool)
        few[keys & np.uint64((1 << 20) - 1)] = True
        seen: set[int] = set()
        leads, nodes, sizes, sketches = [], [], [], []

        def flush() -> Iterator[pa.RecordBatch]:
            lens = np.array([len(x) for x in leads])
            h, size = np.concatenate(leads).view(np.int64), np.repeat(np.array(sizes), lens)
            node = np.repeat(np.array(nodes, np.int64), lens)
            rest = size - (np.arange(len(h)) - np.repeat(np.cumsum(lens) - lens, lens))
            order = np.lexsort((node, rest, size, h))
            h, node, size, rest = h[order], node[order], size[order], rest[order]
            stay, twins, _ = _twins(h, node, size, rest, percent)
            yield _entry_batch(h[stay], node[stay], (size << 32 | rest)[stay], _packed(twins, np.diff(np.append(np.flatnonzero(stay), len(h))) - 1))
            own = np.array(nodes, np.int64)
            yield _entry_batch(own, own, np.full(len(own), _SKETCHED), pa.array(sketches, pa.binary()))

        held = 0
        for b in batches:
            for _, u in shingle_sets(b.column(0)):
                n = len(u)
                name = node_of(u) if n else 0
                if not n or name in seen:
                    continue
                seen.add(name)
                p = n - int(_least_overlap(n, percent)) + 1
                maybe = few[u & np.uint64((1 << 20) - 1)]
                lead = u[:p]
                if maybe.any():
                    weight = np.zeros(n, np.int64)
                    own = np.flatnonzero(maybe)
                    at = np.minimum(np.searchsorted(keys, u[own]), len(keys) - 1)
                    hit = keys[at] == u[own]
                    weight[own[hit]] = counts[at[hit]]
                    lead = u[np.argsort(weight, kind="stable")[:p]]
                leads.append(lead)
                nodes.append(name)
                sizes.append(n)
                sketches.append(sketch_of(u))
                held += p
                if held > ENTRIES // 2:
                    yield from flush()
                    leads, nodes, sizes, sketches, held = [], [], [], [], 0
        if leads:
            yield from flush()

    return docs.select("text").mapInArrow(run, _ENTRY)


_LINK = "u long, v long"


def _link_batch(u: np.ndarray, v: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.asarray(u, np.int64)), pa.array(np.asarray(v, np.int64))], ["u", "v"])


class Columns:
    """Whole columns: entries by column and place, each row once, twins apart."""

    def __init__(self, h: np.ndarray, node: np.ndarray, place: np.ndarray, percent: int, sketch: np.ndarray | None = None):
        self.percent = percent
        order = np.lexsort((node, place, h))
        h, node, place = h[order], node[order], place[order]
        again = np.append(False, (h[1:] == h[:-1]) & (node[1:] == node[:-1])) if len(h) else np.zeros(0, bool)
        order, h, node, place = order[~again], h[~again], node[~again], place[~again]
        self.h, self.node, self.size, self.rest = h, node, place >> 32, place & 0xFFFFFFFF
        self.sketch = None if sketch is None else sketch[order]

    def meetings(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs of entries of one column whose sizes and places allow the similarity, a bounded number at a time."""
        at, apart = np.arange(len(self.h)), 1
        while len(at):
            at = at[at + apart < len(self.h)]
            at = at[self.h[at] == self.h[at + apart]]
            # Sizes rise within a column, so the later row is never the smaller one.
            at = at[self.size[at] * 100 >= self.size[at + apart] * self.percent]
            meet = np.minimum(self.rest[at], self.rest[at + apart]) >= _needed(self.size[at], self.size[at + apart], self.percent)
            yield at[meet], at[meet] + apart
            apart += 1


def _column_forest(h: np.ndarray, node: np.ndarray, place: np.ndarray, percent: int) -> tuple[tuple[np.ndarray, np.ndarray], tuple[np.ndarray, ...]]:
    """Rows that can reach the similarity by where they meet in these whole columns, as a forest; and the entries in which any do."""
    pending = 0
    c = Columns(h, node, place, percent)
    stay, x, y = _twins(c.h, c.node, c.size, c.rest, percent)
    met = ~stay
    met[np.maximum.accumulate(np.where(stay, np.arange(len(stay)), 0))[met]] = True
    a, b = [x], [y]
    few = Columns(c.h[stay], c.node[stay], (c.size << 32 | c.rest)[stay], percent)
    own = np.flatnonzero(stay)
    for i, j in few.meetings():
        a.append(few.node[i])
        b.append(few.node[j])
        met[own[i]] = met[own[j]] = True
        pending += len(i)
        if pending > 4 * ENTRIES:
            x, y = _forest(np.concatenate(a), np.concatenate(b))
            a, b, pending = [x], [y], 0
    return _forest(np.concatenate(a), np.concatenate(b)), (c.h[met], c.node[met], (c.size << 32 | c.rest)[met])


def _columns_of(batches: Iterator[pa.RecordBatch], work: Callable[[list[np.ndarray]], Iterator[pa.RecordBatch]], weigh: Callable[[pa.RecordBatch], int]) -> Iterator[pa.RecordBatch]:
    """Gives ``work`` whole columns, some at a time, of batches sorted by their first field."""
    parts, held, least = [], 0, ENTRIES
    for b in batches:
        parts.append([c.to_numpy(zero_copy_only=False) for c in b.columns])
        held += weigh(b)
        if held < least:
            continue
        fields = [np.concatenate(x) for x in zip(*parts, strict=True)]
        h = fields[0]
        cut = int(np.flatnonzero(h != h[-1])[-1]) + 1 if h[0] != h[-1] else 0
        if cut:
            yield from work([f[:cut] for f in fields])
        parts = [[f[cut:] for f in fields]]
        held = held * (len(h) - cut) // len(h)
        least = max(ENTRIES, 2 * held)
    if parts:
        yield from work([np.concatenate(x) for x in zip(*parts, strict=True)])


_MEETING = "u long, v long, place long, sketch binary"


def _meeting_batch(u: np.ndarray, v: np.ndarray, place: np.ndarray | None = None, sketch: np.ndarray | None = None) -> pa.RecordBatch:
    columns = [pa.array(u), pa.array(v), pa.nulls(len(u), pa.int64()) if place is None else pa.array(place), pa.nulls(len(u), pa.binary()) if sketch is None else pa.array(sketch, pa.binary())]
    return pa.RecordBatch.from_arrays(columns, ["u", "v", "place", "sketch"])


def meetings(entries: DataFrame, percent: int) -> DataFrame:
    """Edges ``(u, v)`` without a place that connect all rows which may reach the similarity; with a place, the entries ``(h, node, place)`` that made them; with the mark of a sketch, the rows' sketches."""
    by_column = Window.partitionBy("h").orderBy("place").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    met = entries.withColumn("rows", F.count("*").over(by_column)).where("rows > 1 or sketch is not null").select("h", "node", "place", "sketch")

    def work(fields: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        h, node, place, sketch = fields
        own = place == _SKETCHED
        yield _meeting_batch(h[own], node[own], place[own], sketch[own])
        (u, v), entry = _column_forest(*_unpacked(h[~own], node[~own], place[~own], sketch[~own]), percent)
        yield _meeting_batch(u, v)
        yield _meeting_batch(*entry)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("words")
        yield from _columns_of(batches, work, lambda b: b.num_rows + (pc.sum(pc.binary_length(b.column(3).filter(pc.greater_equal(b.column(2), 0)))).as_py() or 0) // 8)

    return met.mapInArrow(run, _MEETING)


def _sketched_forest(h: np.ndarray, node: np.ndarray, place: np.ndarray, sketch: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """The forest of those meetings that the rows' sketches allow too. Rows already connected are not compared."""
    c = Columns(h, node, place, percent, sketch)
    names, first, row = np.unique(c.node, return_index=True, return_inverse=True)
    sketches = Sketches(c.sketch[first].tolist())
    size = c.size[first]
    label = np.arange(len(names))

    def join(i: np.ndarray, j: np.ndarray) -> None:
        nonlocal label
        open_ = label[i] != label[j]
        i, j = i[open_], j[open_]
        near = size[i] + size[j] - sketches.apart(i, j) >= 2 * _needed(size[i], size[j], percent)
        label = labels_of(label[i[near]], label[j[near]], len(names))[label]

    starts = np.flatnonzero(np.append(True, c.h[1:] != c.h[:-1])) if len(c.h) else np.zeros(0, np.int64)
    ends = np.append(starts[1:], len(c.h))
    wide = ends - starts > WIDE
    for s, e in zip(starts[wide].tolist(), ends[wide].tolist(), strict=True):
        rows, rest = row[s:e], c.rest[s:e]
        done = np.zeros(e - s, bool)
        while True:
            # Each row outside the component with most rows left meets all others: one component is left at the end.
            waits = np.flatnonzero(~done)
            names_, times = np.unique(label[rows[waits]], return_counts=True)
            if len(names_) < 2:
                break
            i = waits[label[rows[waits]] != names_[times.argmax()]][0]
            a, b = size[rows[i]], size[rows]
            fits = (np.minimum(a, b) * 100 >= np.maximum(a, b) * percent) & (np.minimum(rest[i], rest) >= _needed(a, b, percent))
            fits[i] = False
            other = rows[fits]
            join(np.full(len(other), rows[i]), other)
            done[i] = True
    thin = np.repeat(~wide, ends - starts)
    few = Columns(c.h[thin], row[thin], (c.size << 32 | c.rest)[thin], percent)
    for i, j in few.meetings():
        join(few.node[i], few.node[j])
    own = np.flatnonzero(label != np.arange(len(names)))
    return names[own], names[label[own]]


def sketched_meetings(entries: DataFrame, percent: int) -> DataFrame:
    """Edges ``(u, v)`` of entries ``(h, node, place, sketch)``, as ``meetings`` gives them, less those that the sketches rule out."""

    def work(fields: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        yield _link_batch(*_sketched_forest(*fields, percent))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("words")
        yield from _columns_of(batches, work, lambda b: b.num_rows + b.nbytes // 64)

    return entries.select("h", "node", "place", "sketch").repartition("h").sortWithinPartitions("h").mapInArrow(run, _LINK)


# Step 2 -----------------------------------------------------------------------------------------


class Block:
    """Whole rows of the matrix, by size, without the columns that only one of them holds."""

    def __init__(self, sets: list[np.ndarray]):
        sizes = np.array([len(s) for s in sets], np.int64)
        self.order = np.argsort(sizes, kind="stable")
        self.size = sizes[self.order]
        flat = np.concatenate([sets[i] for i in self.order])
        _, column, times = np.unique(flat, return_inverse=True, return_counts=True)
        shared = times[column] > 1
        self.column = (np.cumsum(times > 1) - 1)[column[shared]]
        self.width = int((times > 1).sum())
        row = np.repeat(np.arange(len(sets)), self.size)[shared]
        self.bounds = np.searchsorted(row, np.arange(len(sets) + 1))

    def links(self, rows: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
        """Which of ``rows`` (rising) reach the similarity with which others: sums of overlaps with all rows whose sizes fit."""
        lo = int(np.searchsorted(self.size, _least_overlap(self.size[rows[0]], percent)))
        hi = int(np.searchsorted(self.size, self.size[rows[-1]] * 100 // percent, "right"))
        own = np.zeros((len(rows), self.width + 1), np.int8)
        for i, r in enumerate(rows.tolist()):
            own[i, self.column[self.bounds[r] : self.bounds[r + 1]]] = 1
        first, last = self.bounds[lo], self.bounds[hi]
        full = np.flatnonzero(self.bounds[lo + 1 : hi + 1] > self.bounds[lo:hi])
        overlap = np.zeros((len(rows), hi - lo), np.int64)
        if len(full):
            overlap[:, full] = np.add.reduceat(own[:, self.column[first:last]], self.bounds[lo:hi][full] - first, axis=1, dtype=np.int64)
        i, j = np.nonzero((overlap * (100 + percent) >= percent * (self.size[rows][:, None] + self.size[lo:hi])) & (rows[:, None] != np.arange(lo, hi)))
        return rows[i], j + lo

    def chunk(self) -> int:
        return max(1, CELLS // max(1, len(self.column)))


def block_labels(sets: list[np.ndarray], percent: int = PERCENT) -> np.ndarray:
    """For each set, the number of the first one in its component.

    Rows are multiplied with all others until only one component has rows left that were not: every
    pair of rows in different components was then compared.
    """
    if len(sets) == 2:
        a, b = sets
        overlap = len(np.intersect1d(a, b, assume_unique=True))
        return np.array([0, 0 if overlap * (100 + percent) >= percent * (len(a) + len(b)) else 1])
    block = Block(sets)
    label, done, take = np.arange(len(sets)), np.zeros(len(sets), bool), 1
    while True:
        waits = np.bincount(label[~done], minlength=len(sets))
        open_ = np.flatnonzero(~done & (label != waits.argmax()))
        if not len(open_):
            break
        rows = open_[:take] if done.any() else open_[len(open_) // 2 :][:1]
        u, v = block.links(rows, percent)
        label = labels_of(label[u], label[v], len(sets))[label]
        done[rows] = True
        take = min(2 * take, block.chunk())
    back = np.empty(len(sets), np.int64)
    back[block.order] = label
    first = np.full(len(sets), len(sets))
    np.minimum.at(first, back, np.arange(len(sets)))
    return first[back]


def block_links(sets: list[np.ndarray], percent: int = PERCENT) -> tuple[np.ndarray, np.ndarray]:
    """Every pair of a block that reaches the similarity."""
    block = Block(sets)
    found = [block.links(np.arange(lo, min(len(sets), lo + block.chunk())), percent) for lo in range(0, len(sets), block.chunk())]
    u, v = (block.order[np.concatenate(x)] for x in zip(*found, strict=True))
    return u[u < v], v[u < v]


def _within(rows: DataFrame, percent: int, every: bool) -> DataFrame:
    """Links ``(u, v)`` inside blocks ``(block, node, text)`` that fit a task: stars of the components, or every link."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("words")
        now, sets = None, {}
        us: list[int] = []
        vs: list[int] = []

        def close() -> None:
            if len(sets) > 1:
                names, own = list(sets), list(sets.values())
                if every:
                    u, v = block_links(own, percent)
                else:
                    label = block_labels(own, percent)
                    u = np.flatnonzero(label != np.arange(len(own)))
                    v = label[u]
                us.extend(names[i] for i in u.tolist())
                vs.extend(names[i] for i in v.tolist())

        for b in batches:
            blocks, nodes = b.column(0).to_numpy(), b.column(1).to_numpy()
            for i, u in shingle_sets(b.column(2)):
                if blocks[i] != now:
                    close()
                    now, sets = blocks[i], {}
                if len(u) and node_of(u) == nodes[i]:
                    sets[int(nodes[i])] = u
            if us:
                yield _link_batch(us, vs)
                us.clear()
                vs.clear()
        close()
        if us:
            yield _link_batch(us, vs)

    return rows.select("block", "node", "text").repartition("block").sortWithinPartitions("block").mapInArrow(run, _LINK)


def _whole_sets(rows: DataFrame) -> DataFrame:
    """``(block, part, node, items)`` of rows ``(block, part, node, text)``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("words")
        for b in batches:
            nodes = b.column(2).to_numpy()
            for lo in range(0, b.num_rows, 256):
                found = [(lo + i, u) for i, u in shingle_sets(b.column(3).slice(lo, 256)) if len(u) and node_of(u) == nodes[lo + i]]
                if found:
                    at, items = pa.array([i for i, _ in found]), [u.view(np.int64) for _, u in found]
                    ends = pa.array(np.cumsum([0, *map(len, items)]).astype(np.int32))
                    yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at), b.column(2).take(at), pa.ListArray.from_arrays(ends, pa.array(np.concatenate(items)))], ["block", "part", "node", "items"])

    return rows.select("block", "part", "node", "text").mapInArrow(run, "block long, part int, node long, items array<long>").dropDuplicates(["node"])


def _past_parts(parts: DataFrame, streamed: DataFrame, percent: int) -> DataFrame:
    """Links of ``streamed`` rows, given once for each part of their block, with the rows of ``parts``; both ``(block, part, node, group, items)``.

    A task holds one part and lets the streamed rows pass; rows of one group are not compared.
    """
    both = parts.withColumn("turn", F.lit(0)).unionByName(streamed.withColumn("turn", F.lit(1)))
    dealt = both.repartition("block", "part").sortWithinPartitions("block", "part", "turn").select("block", "part", "turn", "node", "group", "items")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("words")
        now, names, groups, sets = None, [], [], []
        index = None
        for b in batches:
            us, vs = [], []
            keys = zip(*(b.column(i).to_pylist() for i in range(5)), strict=True)
            values, ends = b.column(5).flatten().to_numpy().view(np.uint64), np.cumsum([0, *(b.column(5).value_lengths().to_pylist())])
            for i, (block, part, turn, node, group) in enumerate(keys):
                items = values[ends[i] : ends[i + 1]].copy()
                if (block, part) != now:
                    now, names, groups, sets, index = (block, part), [], [], [], None
                if turn == 0:
                    names.append(node)
                    groups.append(group)
                    sets.append(items)
                    continue
                if not sets:
                    continue
                if index is None:
                    size = np.array([len(s) for s in sets])
                    flat = np.concatenate(sets)
                    order = np.argsort(flat, kind="stable")
                    index = flat[order], np.repeat(np.arange(len(sets)), size)[order], size, np.array(names), np.array(groups)
                column, row, size, own, of = index
                lo, hi = np.searchsorted(column, items), np.searchsorted(column, items, "right")
                n = hi - lo
                at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)
                overlap = np.bincount(row[at], minlength=len(size))
                hit = np.flatnonzero((overlap * (100 + percent) >= percent * (size + len(items))) & (of != group) & (own != node))
                us += [node] * len(hit)
                vs += own[hit].tolist()
            if us:
                yield _link_batch(us, vs)

    return dealt.mapInArrow(run, _LINK)


def _across_parts(rows: DataFrame, percent: int, every: bool, scratch: Scratch) -> DataFrame:
    """Links inside blocks that are too large for a task, of rows ``(block, parts, node, text)``."""
    dealt = rows.withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))
    whole = scratch.keep(_whole_sets(dealt), "large-rows")
    parts = rows.groupBy("block").agg(F.max("parts").alias("parts"))
    parts = scratch.keep(parts, "parts")

    def copies(some: DataFrame) -> DataFrame:
        return some.drop("part").join(parts, "block").withColumn("part", F.explode(F.sequence(F.lit(0), (F.col("parts") - 1).cast("int")))).select("block", "part", "node", "group", "items")

    if every:
        alone = whole.withColumn("group", F.col("node"))
        return _past_parts(alone, copies(alone), percent).select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()
    links = None
    grouped = whole.withColumn("group", F.col("node"))
    for turn in range(TURNS + 1):
        largest = grouped.groupBy("block", "group").agg(F.count("*").alias("c")).groupBy("block").agg(F.max(F.struct("c", "group")).alias("m")).select("block", F.col("m.group").alias("main"))
        outside = grouped.join(largest, "block").where("group <> main").drop("main") if turn else grouped
        if turn < TURNS:
            draw = F.row_number().over(Window.partitionBy("block").orderBy(F.xxhash64(F.lit(turn), "node"), "node"))
            outside = outside.withColumn("draw", draw).where(F.col("draw") <= DRAWN).drop("draw")
        found = scratch.keep(_past_parts(grouped, copies(outside), percent), "large-links")
        links = found if links is None else links.union(found)
        groups = scratch.keep(components(links, scratch), "large-groups")
        grouped = whole.join(groups, "node", "left").select("block", "part", "node", F.coalesce("component", "node").alias("group"), "items")
    return links


def _linked(docs: DataFrame, percent: int, every: bool, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """The documents' digests, and links between classes: enough to connect each component, or every one."""
    survey = scratch.keep(surveyed(docs), "survey")
    digests = survey.where("h is null").select("doc_id", "text_hash", "n_shingles", "node")
    shared = docs.sparkSession.sparkContext.broadcast(_frequent(survey))
    met = scratch.keep(meetings(leading_entries(docs, shared, percent), percent), "meetings")
    shared.unpersist()
    own = digests.where("node is not null").select("node", "n_shingles").groupBy("node").agg(F.first("n_shingles").alias("n"))

    def sized(edges: DataFrame, name: str) -> DataFrame:
        """``(node, block, parts)`` of rows connected by edges, and into how many parts a block's items make it."""
        blocks = components(edges, scratch).withColumnRenamed("component", "block").join(own, "node")
        return scratch.keep(blocks.join(blocks.groupBy("block").agg(F.ceil(F.sum("n") / BLOCK_ITEMS).alias("parts")), "block").select("node", "block", "parts"), name)

    blocks = sized(met.where("place is null").select("u", "v"), "blocks")
    if not (large := blocks.where("parts > 1").select("node")).isEmpty():
        entries = met.where("place >= 0").select(F.col("u").alias("h"), F.col("v").alias("node"), "place").join(large, "node", "left_semi")
        sketches = met.where(F.col("place") == _SKETCHED).select(F.col("v").alias("node"), "sketch").join(large, "node", "left_semi").dropDuplicates(["node"])
        edges = scratch.keep(sketched_meetings(entries.join(sketches, "node"), percent), "sketched")
        blocks = blocks.where("parts = 1").unionByName(sized(edges, "blocks"))
    # One document stands for each class.
    owner = digests.join(blocks, "node").groupBy("node", "block", "parts").agg(F.min(F.struct("doc_id", "text_hash")).alias("o"))
    owners = scratch.keep(owner.select("node", "block", "parts", F.col("o.doc_id").alias("own_id"), F.col("o.text_hash").alias("own_hash")), "owners")
    count = owners.agg(F.count("*").alias("n"), F.max("parts").alias("parts")).first()
    chosen = owners if count["n"] > BROADCAST_ROWS else F.broadcast(owners)
    rows = docs.join(chosen, docs["doc_id"].eqNullSafe(F.col("own_id")) & (docs["text_hash"] == F.col("own_hash"))).select("block", "parts", "node", "text")
    links = scratch.keep(_within(rows.where("parts = 1"), percent, every), "links")
    if (count["parts"] or 0) > 1:
        links = links.union(_across_parts(rows.where("parts > 1"), percent, every, scratch))
    return digests, links


def class_links(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = PERCENT) -> DataFrame:
    """Every link between classes of documents with equal sets: ``(u, v)``, ``u <> v`` class names, each once.

    With ``jaccard_components`` for the membership this is the whole join, copies unexpanded.
    """
    scratch = Scratch(docs.sparkSession, "ngram-links")
    links = _linked(_named(docs, id_col, text_col), percent, True, scratch)[1]
    return links.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()


def jaccard_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = PERCENT) -> DataFrame:
    """One row per input row: ``doc_id, n_shingles, class_id, component_id``.

    ``class_id`` names the set of shingles, ``component_id`` is the least id reachable by links (equal
    sets are linked). A null, empty or white text has an empty set, no class, and its own id as
    component. Rows with a null id get their class's component, null without one. Repeated rows and
    repeated ids each give their row. Ids may be of any type with an order. Other columns are ignored,
    whatever their names. An empty table gives an empty result.
    """
    scratch = Scratch(docs.sparkSession, "ngram-join")
    digests, links = _linked(_named(docs, id_col, text_col), percent, False, scratch)
    groups = components(links, scratch)
    named = scratch.keep(digests.join(groups, "node", "left").withColumn("group", F.coalesce("component", "node")).drop("component"), "named")
    first = named.where("group is not null").groupBy("group").agg(F.min("doc_id").alias("first_id"))
    return named.join(first, "group", "left").select("doc_id", "n_shingles", F.col("node").alias("class_id"), F.when(F.col("group").isNull(), F.col("doc_id")).otherwise(F.col("first_id")).alias("component_id"))


def op1_ngram_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return jaccard_components(spark.read.parquet(f"{sf_dir}/documents.parquet")).select("doc_id", "n_shingles", "component_id")


_WORDS = r"regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+')"
ORACLE = rf"""
WITH RECURSIVE words AS (SELECT doc_id, {_WORDS} AS w FROM documents),
sets AS (SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < {5} THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS s
         FROM (SELECT doc_id, coalesce(w, []) AS w FROM words)),
flat AS (SELECT doc_id, len(s) AS n, unnest(s) AS g FROM sets),
pairs AS (SELECT a.doc_id AS u, b.doc_id AS v FROM flat a JOIN flat b ON a.g = b.g AND a.doc_id < b.doc_id AND a.n * 100 >= b.n * 80 AND b.n * 100 >= a.n * 80
          GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))),
links AS (SELECT u, v FROM pairs UNION ALL SELECT v, u FROM pairs),
reach(root, node) AS (SELECT doc_id, doc_id FROM sets UNION SELECT r.root, l.v FROM reach r JOIN links l ON l.u = r.node WHERE l.v > r.root)
SELECT s.doc_id, CAST(len(s.s) AS BIGINT) AS n_shingles, min(r.root) AS component_id
FROM sets s JOIN reach r ON r.node = s.doc_id GROUP BY s.doc_id, len(s.s)
"""
