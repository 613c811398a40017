"""Words and word shingles of Arrow text batches as 64-bit hashes, in numpy over the batch's own bytes.

A word is a run without ASCII white space (0x20, 0x09-0x0D), A-Z lower-cased. A shingle is five
words; a text of fewer words has one shingle, its whole sequence. All hashes are functions of the
bytes alone, so every executor and every run computes the same.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

WIDTH = 5
#: Bytes of text whose working arrays are held at once.
PIECE = 1 << 19

_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_rng = np.random.Generator(np.random.PCG64(20240917))
_PLACE = _rng.integers(1, 1 << 63, WIDTH, dtype=np.uint64) | np.uint64(1)
_SHORT = _rng.integers(1, 1 << 63, WIDTH, dtype=np.uint64)
#: Masks that keep the first n bytes of a lane of eight.
_FIRST = np.array([(1 << 8 * n) - 1 for n in range(9)], np.uint64)
#: Words of more bytes than this are hashed one by one by a cryptographic hash.
LANED = 64


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words whose every output bit depends on every input bit."""
    h = h ^ (h >> np.uint64(30))
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def text_bytes(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string column and the texts' offsets in them; a null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.large_string())
    column = column.cast(pa.large_binary())
    if column.null_count:
        column = column.fill_null(b"")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offs[0] : offs[-1]], offs - offs[0]


def pieces(column: pa.Array, most: int = PIECE) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``most`` bytes of text each, so that working arrays stay small."""
    _, offs = text_bytes(column)
    start, n = 0, len(offs) - 1
    while start < n:
        end = int(np.searchsorted(offs, offs[start] + most, "right")) - 1
        end = min(max(end, start + 1), n)
        yield start, end
        start = end


def word_spans(buf: np.ndarray, offs: np.ndarray, between: np.ndarray = _SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and each text's number of words; ``between`` says which bytes are in no word."""
    if not len(buf):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offs) - 1, np.int64)
    space = between[buf]
    full = np.diff(offs) > 0
    edge = np.empty(len(buf), bool)
    edge[0], edge[1:] = True, space[:-1]
    edge[offs[:-1][full]] = True
    starts = np.flatnonzero(edge & ~space)
    edge[-1], edge[:-1] = True, space[1:]
    edge[offs[1:][full] - 1] = True
    ends = np.flatnonzero(edge & ~space) + 1
    return starts, ends, np.diff(np.searchsorted(starts, offs))


def word_hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A hash of each word, A-Z lower-cased: its length, then lane after lane of eight bytes, each mixed in by a bijection.

    Two words that differ in a lane differ after it, and meet again by chance only.
    """
    if not len(starts):
        return np.empty(0, np.uint64)
    low = np.zeros(len(buf) + 8, np.uint8)
    np.take(_LOWER, buf, out=low[: len(buf)])
    lanes = np.lib.stride_tricks.as_strided(low[:8].view("<u8"), (len(buf) + 1,), (1,))
    size = ends - starts
    out = mix(size.astype(np.uint64) + _SHORT[0])
    own, at, left = slice(None), starts, size
    for _ in range(LANED // 8):
        out[own] = mix(out[own] ^ (lanes[at] & _FIRST[np.minimum(left, 8)]))
        more = np.flatnonzero(left > 8)
        if not len(more):
            break
        own = more if isinstance(own, slice) else own[more]
        at, left = at[more] + 8, left[more] - 8
    for i in np.flatnonzero(size > LANED).tolist():
        out[i] = np.frombuffer(hashlib.blake2b(low[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "<u8")[0]
    return out


def shingle_hashes(words: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all shingles, text after text (repeats included), and each text's number of them."""
    each = np.where(counts >= WIDTH, counts - WIDTH + 1, np.minimum(counts, 1))
    first = np.cumsum(counts) - counts
    out_first = np.cumsum(each) - each
    total = int(each.sum())
    out = np.empty(total, np.uint64)
    if len(words) >= WIDTH:
        m = len(words) - WIDTH + 1
        rolled = words[:m] * _PLACE[0]
        for j in range(1, WIDTH):
            rolled += words[j : m + j] * _PLACE[j]
        long = counts >= WIDTH
        take = np.ones(len(words), bool)
        tails = (first[long] + counts[long])[:, None] - np.arange(1, WIDTH)
        take[tails.ravel()] = False
        few = np.flatnonzero((counts > 0) & ~long)
        for n in range(WIDTH - 1):
            take[first[few][counts[few] > n] + n] = False
        put = np.ones(total, bool)
        put[out_first[few]] = False
        out[put] = mix(rolled[np.flatnonzero(take)])
    for n in range(1, WIDTH):
        own = np.flatnonzero(counts == n)
        if len(own):
            h = np.full(len(own), _SHORT[n], np.uint64)
            for j in range(n):
                h += words[first[own] + j] * _PLACE[j]
            out[out_first[own]] = mix(h)
    return out, each


def shingles_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    buf, offs = text_bytes(column)
    starts, ends, counts = word_spans(buf, offs)
    return shingle_hashes(word_hashes(buf, starts, ends), counts)


def shingle_sets(column: pa.Array) -> Iterator[tuple[int, np.ndarray]]:
    """Row number and sorted distinct shingle hashes of every text of a column."""
    for start, end in pieces(column):
        hashes, each = shingles_of(column.slice(start, end - start))
        ends = np.cumsum(each)
        for i, (to, n) in enumerate(zip(ends.tolist(), each.tolist(), strict=True)):
            yield start + i, (np.unique(hashes[to - n : to]) if n > 1 else hashes[to - n : to])
