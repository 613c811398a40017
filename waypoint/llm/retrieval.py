"""Lexical retrieval for packing: a BM25 index over token ids in shards of lexically near documents.

A document's key has two parts. Its place among centres of weighted term vectors (fitted on a bounded
sample) brings together documents of one language and topic; the least hash of its id triples brings
together near copies, which share it as often as they share triples. Shards are cut along this key and
hold a bounded number of bytes whatever the input, so related documents meet in one shard at every size
and work grows in proportion to the input. Counts of documents per term and the mean length are those
of the whole corpus.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

K1, B = 1.2, 0.75
#: Rounds of seeds aimed at in a shard.
ROUNDS = 16
#: Documents the centres are fitted on, centres at most, numbers in a term vector.
SAMPLE, CENTRES, WIDTH = 4096, 256, 24
#: Terms in more than one of so many documents of a shard are multiplied as a matrix, the others by their lists.
COMMON = 24
#: Scores are whole numbers of such parts, so that equal documents tie whatever the order of a sum.
PARTS = 64
TERMS = 1 << 16


@dataclass
class Corpus:
    """Documents with each token id, documents, mean length."""

    df: np.ndarray
    n: int
    mean: float


def entries(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """``(row, term, times)`` of every row's distinct ids, by row and term, and the rows' lengths with the end mark."""
    ends = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
    ids = np.frombuffer(column.buffers()[2] or b"", np.uint8)[ends[0] : ends[-1]].view(np.uint16)
    lens = np.diff(ends) // 2
    kind = np.uint32 if len(column) <= TERMS else np.uint64
    key = np.sort(np.repeat(np.arange(len(column), dtype=kind) << kind(16), lens) | ids)
    first = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, np.int64)
    return (key[first] >> kind(16)).astype(np.int64), (key[first] & kind(0xFFFF)).astype(np.int64), np.diff(np.append(first, len(key))), lens + 1


def _directions() -> np.ndarray:
    """A fixed random direction of each term."""
    return np.random.Generator(np.random.PCG64(11)).standard_normal((TERMS, WIDTH), np.float32)


class LexicalKey:
    """Centres of term vectors, fitted on some documents; ``idf`` and centres are all that executors get."""

    def __init__(self, sample: pa.Array, centres: int):
        row, term, times, lens = entries(sample)
        df = np.bincount(term, minlength=TERMS)
        self.idf = np.log1p(len(sample) / (df + 1.0)).astype(np.float32)
        self.mean = float(lens.mean()) if len(lens) else 1.0
        self.centres = np.zeros((1, WIDTH), np.float32)
        self._directions: np.ndarray | None = None
        x = self.vectors(row, term, times, lens)
        x = x[np.any(x != 0, axis=1)]
        if centres > 1 and len(x):
            rng = np.random.default_rng(7)
            self.centres = x[np.sort(rng.choice(len(x), min(centres, len(x)), replace=False))].copy()
            for _ in range(8):
                near = self.nearest(x)
                for c in np.unique(near).tolist():
                    total = x[near == c].sum(0)
                    self.centres[c] = total / max(1e-9, float(np.sqrt((total**2).sum())))

    def __getstate__(self):
        return self.__dict__ | {"_directions": None}

    def vectors(self, row: np.ndarray, term: np.ndarray, times: np.ndarray, lens: np.ndarray) -> np.ndarray:
        if self._directions is None:
            self._directions = _directions()
        weight = self.idf[term] * (times * (K1 + 1) / (times + K1 * (1 - B + B * lens[row] / self.mean))).astype(np.float32)
        out = np.zeros((len(lens), WIDTH), np.float32)
        first = np.flatnonzero(np.append(True, row[1:] != row[:-1])) if len(row) else np.zeros(0, np.int64)
        ends = np.append(first, len(row))
        for lo in range(0, len(first), 128):  # so many rows at once
            a, b = ends[lo], ends[min(len(first), lo + 128)]
            out[row[first[lo : lo + 128]]] = np.add.reduceat(self._directions[term[a:b]] * weight[a:b, None], first[lo : lo + 128] - a, axis=0)
        norm = np.sqrt((out**2).sum(1, keepdims=True))
        return out / np.maximum(norm, 1e-9)

    def nearest(self, x: np.ndarray) -> np.ndarray:
        return (x @ self.centres.T).argmax(1)

    def of(self, column: pa.Array, found: tuple) -> tuple[np.ndarray, np.ndarray]:
        """Centre and least triple hash of each row of ids."""
        return self.nearest(self.vectors(*found)).astype(np.int32), least_triples(column)


def least_triples(column: pa.Array) -> np.ndarray:
    """The least hash of three ids in a row; of a row with fewer, its ids' own hash; 0 without ids."""
    ends = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
    ids = np.frombuffer(column.buffers()[2] or b"", np.uint8)[ends[0] : ends[-1]].view(np.uint16).astype(np.uint64)
    lens = np.diff(ends) // 2
    out = np.zeros(len(lens), np.uint64)
    if not len(ids):
        return out.view(np.int64)
    padded = np.concatenate([ids + np.uint64(1), np.zeros(2, np.uint64)])
    triple = padded[:-2] | padded[1:-1] << np.uint64(20) | padded[2:] << np.uint64(40)
    stop = np.cumsum(lens)
    # The last two places of a row have no triple of their own, save in rows of one or two ids.
    ends_at = np.concatenate([stop[lens > 2] - 1, stop[lens > 2] - 2])
    short = np.flatnonzero((lens > 0) & (lens < 3))
    for r in short.tolist():
        at = stop[r] - lens[r]
        triple[at : stop[r]] = padded[at] | (padded[at + 1] << np.uint64(20) if lens[r] == 2 else np.uint64(0))
    hashed = triple * np.uint64(0xD1342543DE82EF95)  # the least is told by the high bits, which depend on all others
    hashed[ends_at] = np.uint64((1 << 64) - 1)
    full = lens > 0
    out[full] = np.minimum.reduceat(hashed, (stop - lens)[full])
    return out.view(np.int64)


class Index:
    """The inverted index of one shard: a matrix of its common terms, lists of documents for the others."""

    def __init__(self, column: pa.Array, corpus: Corpus):
        row, term, times, lens = entries(column)
        self.n, self.lens = len(column), lens
        idf = np.log1p((corpus.n - corpus.df[term] + 0.5) / (corpus.df[term] + 0.5))
        weight = (idf * times * (K1 + 1) / (times + K1 * (1 - B + B * lens[row] / corpus.mean))).astype(np.float32)
        own = np.bincount(term, minlength=TERMS)
        common = np.flatnonzero(own * COMMON > self.n)
        place = np.full(TERMS, -1)
        place[common] = np.arange(len(common))
        at = place[term]
        held = at >= 0
        self.matrix = np.zeros((len(common), self.n), np.float32)
        self.matrix[at[held], row[held]] = weight[held]
        # Terms of each document, for its queries: first the common ones' rows of the matrix.
        self.terms, self.bounds, self.place = term, np.searchsorted(row, np.arange(self.n + 1)), place
        order = np.argsort(term[~held], kind="stable")
        self.list_row, self.list_weight = row[~held][order], weight[~held][order]
        self.list_at = np.concatenate([[0], np.cumsum(np.bincount(term[~held], minlength=TERMS))])

    def scores(self, seeds: np.ndarray) -> np.ndarray:
        """``PARTS`` times the BM25 score of every document for all distinct ids of each seed; 0 only where they share none."""
        wanted = np.zeros((len(seeds), len(self.matrix)), np.float32)
        rare, whose = [], []
        for i, s in enumerate(seeds.tolist()):
            own = self.terms[self.bounds[s] : self.bounds[s + 1]]
            at = self.place[own]
            wanted[i, at[at >= 0]] = 1
            rare.append(own[at < 0])
            whose.append(np.full(len(rare[-1]), i))
        out = wanted @ self.matrix
        rare, whose = np.concatenate(rare), np.concatenate(whose)
        many = self.list_at[rare + 1] - self.list_at[rare]
        if many.sum():
            place = np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many) + np.repeat(self.list_at[rare], many)
            out += np.bincount(np.repeat(whose, many) * self.n + self.list_row[place], self.list_weight[place], out.size).reshape(out.shape)
        return np.where(out > 0, np.maximum(1, np.rint(out * PARTS)), 0).astype(np.int32)

    def best(self, seeds: np.ndarray, used: np.ndarray, most: int) -> list[np.ndarray]:
        """The ``most`` best unused documents of each seed, ties to the earlier one."""
        found = []
        scores = self.scores(seeds)
        scores[:, used] = 0
        for s in scores:
            near = np.flatnonzero(s)
            if len(near) > 4 * most:
                near = near[s[near] >= np.partition(s[near], -most)[-most]]
            found.append(near[np.argsort(-s[near], kind="stable")[:most]])
        return found


def streams(lens: np.ndarray, n: int, window: int, ask: Callable[[np.ndarray, np.ndarray, int], list[np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Stream of windows, and place in it, of every document, in whose order ``lens`` stands.

    A window's seed is the document that opens it (or runs on into it). Its best unused neighbours
    follow until the window is full; a list of neighbours that ends too early is asked for again, and
    without any left, the next unused document becomes the seed.
    """
    used = np.zeros(len(lens), bool)
    stream, place = np.zeros(len(lens), np.int64), np.zeros(len(lens), np.int64)
    at, seed = np.zeros(n, np.int64), np.full(n, -1)
    following = 0
    left = len(lens)
    most = int(min(256, 8 + 3 * window * len(lens) // max(1, lens.sum())))

    def put(s: int, doc: int) -> bool:
        nonlocal left
        opened = at[s] // window
        used[doc], stream[doc], place[doc] = True, s, at[s]
        at[s] += lens[doc]
        left -= 1
        return at[s] // window != opened

    def fresh(s: int) -> None:
        nonlocal following
        while following < len(lens) and used[following]:
            following += 1
        seed[s] = following if following < len(lens) else -1
        if seed[s] >= 0:
            put(s, following)

    for s in range(n):
        fresh(s)
    while left:
        asking = np.flatnonzero(seed >= 0)
        for s, found in zip(asking, ask(seed[asking], used, most), strict=True):
            full = False
            for doc in found.tolist():
                if not used[doc] and (full := put(s, doc)):
                    seed[s] = doc
                    break
            if not full and len(found) < most:
                fresh(s)
    return stream, place


def packing_order(column: pa.Array, corpus: Corpus, window: int) -> Iterator[np.ndarray]:
    """The documents of a shard stream by stream, each in the order in which they fill its windows."""
    index = Index(column, corpus)
    n = max(1, -(-int(index.lens.sum()) // window // ROUNDS))
    stream, place = streams(index.lens, min(n, max(1, index.n)), window, index.best)
    for s in range(n):
        own = np.flatnonzero(stream == s)
        yield own[np.argsort(place[own], kind="stable")]
