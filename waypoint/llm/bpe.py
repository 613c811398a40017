"""Byte-level BPE with the tokenizers library over Arrow batches.

A text is cut before each single space or white-space run that the pre-token pattern always cuts at;
a piece's ids do not depend on its neighbours, so each distinct piece is encoded once per worker and
kept in a bounded table of bytes. Decoding reverses the byte table; characters whose bytes lie in
several tokens come whole again because bytes are joined before they are read as UTF-8.
"""

from __future__ import annotations

import codecs
import hashlib
import json
import os
import re
from collections.abc import Callable, Iterable, Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import worker
from .words import pieces as slices

#: Pieces kept per worker, beyond which the older half stays; words kept in an Arrow table, beyond which no more are.
KEPT, KEPT_WORDS = 60_000, 150_000
ROWS = 256
#: Bytes of text that are cut and counted at once.
COLUMN_BYTES = 6 << 20
#: White space as Unicode has it (fixed values).
_WHITE = "\t\n\x0b\x0c\r \x85\xa0  -     　"
#: Words of Latin letters with closing points come apart, as they do in the pattern; other pieces run to the next white space.
_LATIN = "A-Za-zÀ-ÖØ-öø-ÿ"
_PIECE = re.compile(f" ?[{_LATIN}]+(?=[.,]*(?:[{_WHITE}]|$))|[.,]+(?=[{_WHITE}]|$)| ?[^{_WHITE}]+|[{_WHITE}]+(?![^{_WHITE}])|[{_WHITE}]+")
_WORD = re.compile(f" [{_LATIN}]+")
#: Stands before a text's first piece; texts that hold it, or white space other than single spaces and line ends
#: between other characters, are odd (this pattern is RE2's).
_START = "\x02"
_ODD = f"[{_WHITE}][{_WHITE}]|[{_WHITE.replace(' ', '').replace(chr(10), '')}{_START}]|^[{_WHITE}]|[{_WHITE}]$|^$"


def byte_characters() -> list[str]:
    """The printable character that stands for each byte: itself if it is a visible Latin-1 one, else the next free from 256 on."""
    visible = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table, free = {b: chr(b) for b in visible}, 256
    for b in range(256):
        if b not in table:
            table[b] = chr(free)
            free += 1
    return [table[b] for b in range(256)]


def _gathered(pool: np.ndarray, start: np.ndarray, size: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The runs ``which`` of a pool one after another, and where each ends."""
    each = size[which]
    ends = np.cumsum(each, dtype=np.int32)
    at = np.repeat(start[which] - (ends - each), each)
    at += np.arange(len(at), dtype=np.int32)
    return pool[at], ends


class Codec:
    """Encoder and decoder over one vocabulary file's text."""

    def __init__(self, vocabulary: str):
        from tokenizers import Tokenizer, pre_tokenizers

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        self.library = Tokenizer.from_str(vocabulary)
        self.library.encode_special_tokens = True
        self.special = [t.content for t in self.library.get_added_tokens_decoder().values()]
        # For runs of words already written in byte characters, the same model with a cut at each line end.
        self.by_pattern, self.by_line = self.library.pre_tokenizer, pre_tokenizers.CharDelimiterSplit("\n")
        self.characters = dict(enumerate(byte_characters())) | {10: "\n"}
        back = {c: b for b, c in enumerate(byte_characters())}
        ids = json.loads(vocabulary)["model"]["vocab"]
        size = max(max(ids.values()) + 1, self.library.get_vocab_size())
        self.pieces: list[bytes] = [b""] * size
        for token, i in ids.items():
            self.pieces[i] = bytes(back[c] for c in token) if all(c in back for c in token) else token.encode()
        for i, added in self.library.get_added_tokens_decoder().items():
            self.pieces[i] = added.content.encode()
        self.lengths = np.array([len(p) for p in self.pieces], np.int64)
        self.spaced = np.array([p[:1] == b" " for p in self.pieces])
        self.names = [str(i) for i in range(size)]
        self.known: dict[str, bytes] = {}  # by match, with its space
        # Words of Latin letters, their spaces left out, and where their ids lie in a pool.
        self.words = pa.array([], pa.large_string())
        self.word_start, self.word_size, self.word_pool = np.zeros(0, np.int32), np.zeros(0, np.int32), np.zeros(0, np.uint16)
        assert size <= 1 << 16

    def _spaced(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of words of Latin letters, each with a space before it: a pool, and each word's start and number in it."""
        pools, starts, held = [], [], 0
        # The library's results take far more memory than ids, so few runs are held at once.
        for at in range(0, len(words), 10_000):
            runs = [words[lo : lo + 500] for lo in range(at, min(at + 10_000, len(words)), 500)]
            written = [(" " + "\n ".join(r)).encode().decode("latin-1").translate(self.characters) for r in runs]
            self.library.pre_tokenizer = self.by_line
            coded = self.library.encode_batch_fast(written, add_special_tokens=False)
            self.library.pre_tokenizer = self.by_pattern
            for e in coded:
                ids = np.array(e.ids, np.uint16)
                pools.append(ids)
                starts.append(np.flatnonzero(self.spaced[ids]) + held)
                held += len(ids)
        pool = np.concatenate([np.zeros(0, np.uint16), *pools])
        start = np.concatenate([np.zeros(0, np.int64), *starts]).astype(np.int32)
        assert len(start) == len(words)
        return pool, start, np.diff(np.append(start, len(pool))).astype(np.int32)

    def _learn(self, missing: Iterable[str]) -> None:
        words, alone = [], []
        for m in missing:
            (words if _WORD.fullmatch(m) else alone).append(m)
        pool, start, size = self._spaced([w[1:] for w in words])
        raw, start, size = pool.tobytes(), (start * 2).tolist(), (size * 2).tolist()
        self.known.update((w, raw[s : s + n]) for w, s, n in zip(words, start, size, strict=True))
        for lo in range(0, len(alone), 2000):
            some = alone[lo : lo + 2000]
            for m, e in zip(some, self.library.encode_batch_fast(some, add_special_tokens=False), strict=True):
                self.known[m] = np.array(e.ids, np.uint16).tobytes()

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Ids of each text as little-endian 16-bit numbers; a null is an empty text."""
        cut = [_PIECE.findall(t) if t else [] for t in texts]
        missing = set().union(*cut).difference(self.known)
        if missing:
            self._learn(missing)
        get = self.known.__getitem__
        out = [b"".join(map(get, c)) for c in cut]
        if len(self.known) > KEPT:
            self.known = dict(islice(self.known.items(), KEPT // 2))
        return out

    def _with_special(self, text: str) -> bytes:
        self.library.encode_special_tokens = False
        ids = self.library.encode(text, add_special_tokens=False).ids
        self.library.encode_special_tokens = True
        return np.array(ids, np.uint16).tobytes()

    def _bodies(self, bodies: pa.Array, often: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of distinct words of Latin letters, each with a space before it, as a pool with starts and numbers.

        While there is room, words that occur ``often`` here stay known.
        """
        at = pc.index_in(bodies, value_set=self.words)
        hit = at.is_valid().to_numpy(zero_copy_only=False)
        fresh = bodies.filter(pa.array(~hit))
        pool, start, size = self._spaced(fresh.to_pylist())
        known = at.filter(pa.array(hit)).to_numpy(zero_copy_only=False)
        starts, sizes = np.empty(len(bodies), np.int32), np.empty(len(bodies), np.int32)
        starts[hit], sizes[hit] = self.word_start[known], self.word_size[known]
        starts[~hit], sizes[~hit] = start + len(self.word_pool), size
        whole = np.concatenate([self.word_pool, pool])
        stay = np.flatnonzero(often[~hit])[: max(0, KEPT_WORDS - len(self.words))]
        if len(stay):
            picked = np.repeat(start[stay] - np.cumsum(size[stay]) + size[stay], size[stay]) + np.arange(size[stay].sum())
            self.words = pa.concat_arrays([self.words, fresh.take(pa.array(stay))])
            self.word_start = np.append(self.word_start, len(self.word_pool) + np.cumsum(size[stay]) - size[stay]).astype(np.int32)
            self.word_size = np.append(self.word_size, size[stay])
            self.word_pool = np.concatenate([self.word_pool, pool[picked]])
        return whole, starts, sizes

    def _others(self, marked: list[str]) -> list[bytes]:
        """Ids of any other pieces as ``encode_column`` cuts them: a mark at a text's start, a line end before a line's first word, else a space left out."""
        return self.encode([p[1:] if p[:1] == _START else p if p[:1] == "\n" else " " + p for p in marked])

    def _alone(self, piece: str) -> bytes:
        if piece not in self.known:
            self._learn([piece])
        return self.known[piece]

    def encode_column(self, column: pa.Array, special_as_text: bool = True) -> pa.Array:
        """The same for a string column as a binary column, with the cutting and the counting of equal pieces done in Arrow.

        Unless ``special_as_text``, texts that hold a special token's text are left to the library whole.

        It serves texts whose white space is single spaces and line ends between other characters; the
        rest go through ``encode``.
        """
        column = column.cast(pa.large_string()).fill_null("")
        odd = pc.match_substring_regex(column, _ODD).to_numpy(zero_copy_only=False)
        special = np.zeros(len(column), bool)
        for token in self.special if not special_as_text else ():
            special |= pc.match_substring(column, token).to_numpy(zero_copy_only=False)
        odd = odd | special
        plain = column.filter(pa.array(~odd))
        n = len(plain)
        pieces = pc.split_pattern(pc.replace_substring(pc.binary_join_element_wise(pa.scalar(_START, pa.large_string()), plain, pa.scalar("", pa.large_string())), "\n", " \n"), " ")
        coded = pieces.flatten().dictionary_encode()
        # Of each distinct piece: a word of Latin letters and the points that close it, which are separate matches
        # of the pattern; or else the piece as it is.
        distinct = coded.dictionary
        body = pc.utf8_rtrim(distinct, ".,")
        lettered = pc.match_substring_regex(body, f"^[{_LATIN}]+$").to_numpy(zero_copy_only=False)
        keep = pa.array(lettered)
        bodies = body.filter(keep).dictionary_encode()
        tails = pc.struct_field(pc.extract_regex(distinct.filter(keep), "(?P<tail>[.,]*)$"), "tail").dictionary_encode()
        units = [*(self._alone(t) if t else b"" for t in tails.dictionary.to_pylist()), *self._others(distinct.filter(pa.array(~lettered)).to_pylist()), b""]
        n_body, n_tail = len(bodies.dictionary), len(tails.dictionary)
        first, second = np.empty(len(distinct), np.int32), np.full(len(distinct), n_body + len(units) - 1, np.int32)
        first[lettered] = bodies.indices.to_numpy(zero_copy_only=False)
        second[lettered] = n_body + tails.indices.to_numpy(zero_copy_only=False)
        first[~lettered] = n_body + n_tail + np.arange(len(distinct) - int(lettered.sum()))
        piece = coded.indices.to_numpy(zero_copy_only=False)
        times = np.bincount(piece, minlength=len(distinct))
        often = np.bincount(first[lettered], times[lettered], n_body) > 1
        pool, start, size = self._bodies(bodies.dictionary, often)
        other = np.fromiter(map(len, units), np.int32, len(units)) // 2
        start, size = np.append(start, len(pool) + np.cumsum(other, dtype=np.int32) - other), np.append(size, other)
        pool = np.concatenate([pool, np.frombuffer(b"".join(units), np.uint16)])
        # Ids of each distinct piece, then of all pieces.
        pool, ends = _gathered(pool, start, size, np.column_stack([first, second]).ravel())
        ends = ends[1::2]
        flat, ends = _gathered(pool, np.append(0, ends[:-1]).astype(np.int32), np.diff(ends, prepend=0).astype(np.int32), piece)
        bounds = np.append(0, ends).astype(np.int64)[pieces.offsets.to_numpy() - pieces.offsets[0].as_py()] * 2
        done = pa.LargeBinaryArray.from_buffers(pa.large_binary(), n, [None, pa.py_buffer(bounds.astype(np.int64).tobytes()), pa.py_buffer(flat.tobytes())])
        if n == len(column):
            return done.cast(pa.binary())
        rest = [self._with_special(t) if own else self.encode([t])[0] for t, own in zip(column.filter(pa.array(odd)).to_pylist(), special[odd].tolist(), strict=True)]
        rest = pa.array(rest, pa.large_binary())
        place = np.empty(len(column), np.int64)
        place[~odd], place[odd] = np.arange(n), n + np.arange(len(column) - n)
        return pa.concat_arrays([done, rest]).take(pa.array(place)).cast(pa.binary())

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.pieces.__getitem__, ids))

    def decode_text(self, parts: Iterable[list[int]]) -> Iterator[str]:
        """Text of a stream of id lists; a character cut by the stream waits for its other bytes, wrong bytes become U+FFFD."""
        reader = codecs.getincrementaldecoder("utf-8")("replace")
        for ids in parts:
            yield reader.decode(self.decode(ids))
        yield reader.decode(b"", True)

    def offsets(self, text: str, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First and past-the-last character of each token; tokens that share a character both cover it."""
        raw = np.frombuffer(text.encode(), np.uint8)
        ends = np.cumsum(self.lengths[ids])
        starts = ends - self.lengths[ids]
        at = np.cumsum((raw & 0xC0) != 0x80) - 1
        return at[starts], at[ends - 1] + 1


_codecs: dict[str, Codec] = {}


def codec(vocabulary: str) -> Codec:
    """One codec per worker and vocabulary; it lives as long as the worker."""
    key = hashlib.sha256(vocabulary.encode()).hexdigest()
    if key not in _codecs:
        _codecs[key] = Codec(vocabulary)
    return _codecs[key]


worker.keeps("bpe", _codecs.clear)


def vocabulary_file(path: str | None = None) -> str:
    """Contents of the vocabulary file, read on the driver and sent along (about 1.5 MB, whatever the data)."""
    if path is None:
        from waypoint import _tokenizer_assets

        path = _tokenizer_assets.path("byte_bpe_50k.json")
    with open(path, encoding="utf-8") as f:
        return f.read()


def encoded(docs: DataFrame, carry: list[str], vocabulary: str, text_col: str = "text", special_as_text: bool = True, then: Callable | None = None, schema: str | None = None) -> DataFrame:
    """The columns ``carry`` and ``ids`` (binary, 16-bit little-endian numbers) of every row.

    ``special_as_text=False`` reads a special token's text as that token, as the library does by
    default. ``then`` goes on with the batches in the same worker and gives rows of ``schema``.
    """
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)
    rows = docs.select(*carry, F.col(text_col).cast("string").alias("__text"))
    schema = schema or ", ".join([*(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in carry), "ids binary"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("bpe")
        own = codec(shared.value)
        for b in batches:
            worker.trim()
            for lo, hi in slices(b.column(len(carry)), COLUMN_BYTES):
                some = b.slice(lo, hi - lo)
                yield pa.RecordBatch.from_arrays([*some.columns[: len(carry)], own.encode_column(some.column(len(carry)), special_as_text)], [*carry, "ids"])

    return rows.mapInArrow((lambda batches: then(run(batches))) if then else run, schema)


def tokens_with_offsets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None) -> DataFrame:
    """``(doc_id, ids, starts, ends)``: ids and character offsets of every row's tokens.

    A null or empty text has empty lists. Repeated rows give repeated rows, other columns are ignored.
    """
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary_file(path))
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))

    def run(batches):
        worker.enter("bpe")
        own = codec(shared.value)
        for b in batches:
            for lo in range(0, b.num_rows, ROWS):
                some = b.slice(lo, ROWS)
                texts = some.column(1).to_pylist()
                ids = [np.frombuffer(i, np.uint16) for i in own.encode(texts)]
                spans = [own.offsets(t, i) if t else (i, i) for t, i in zip(texts, ids, strict=True)]
                lists = [ids, [s for s, _ in spans], [e for _, e in spans]]
                yield pa.RecordBatch.from_arrays([some.column(0), *(pa.array([x.astype(np.int32) for x in one], pa.list_(pa.int32())) for one in lists)], ["doc_id", "ids", "starts", "ends"])

    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(run, f"doc_id {kind}, ids array<int>, starts array<int>, ends array<int>")


def decoded(tokens: DataFrame, carry: list[str], vocabulary: str) -> DataFrame:
    """The columns ``carry`` and ``raw``, the bytes behind the column ``ids`` of ``encoded``."""
    shared = tokens.sparkSession.sparkContext.broadcast(vocabulary)
    rows = tokens.select(*carry, "ids")

    def run(batches):
        worker.enter("bpe")
        own = codec(shared.value)
        for b in batches:
            for lo in range(0, b.num_rows, ROWS):
                some = b.slice(lo, ROWS)
                raw = [own.decode(np.frombuffer(i or b"", np.uint16).tolist()) for i in some.column(len(carry)).to_pylist()]
                yield pa.RecordBatch.from_arrays([*some.columns[: len(carry)], pa.array(raw, pa.binary())], [*carry, "raw"])

    schema = ", ".join([*(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in carry), "raw binary"])
    return rows.mapInArrow(run, schema)


def round_trip_digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None) -> DataFrame:
    """Encode and decode every text: ``doc_id, n_tokens, ids_sha256, decoded_sha256``, one row per input row.

    A null or empty text has no ids (digests of nothing). Ids may be null or repeated; other columns
    are ignored; an empty table gives an empty result.
    """
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary_file(path))
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))

    def run(batches):
        worker.enter("bpe")
        own = codec(shared.value)
        for b in batches:
            for lo, hi in slices(b.column(1), COLUMN_BYTES):
                some = b.slice(lo, hi - lo)
                n, names, raws = [], [], []
                for raw in own.encode_column(some.column(1)).to_pylist():
                    ids = np.frombuffer(raw, np.uint16).tolist()
                    n.append(len(ids))
                    names.append(hashlib.sha256(" ".join(map(own.names.__getitem__, ids)).encode()).hexdigest())
                    raws.append(hashlib.sha256(own.decode(ids)).hexdigest())
                yield pa.RecordBatch.from_arrays([some.column(0), pa.array(n, pa.int64()), pa.array(names, pa.string()), pa.array(raws, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(run, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")


def op3_byte_bpe(spark, sf_dir: str) -> DataFrame:
    return round_trip_digests(spark.read.parquet(f"{sf_dir}/documents.parquet"))
