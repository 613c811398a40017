"""Packing over more than one shard of the corpus."""

import random
from collections import defaultdict

import numpy as np
import pyarrow as pa

from waypoint.llm import packing, retrieval


def topics():
    """Forty topics of ten documents, far more than a shard holds; hashes scatter every topic."""
    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(6))
    general = [word() for _ in range(200)]
    rows = []
    for _ in range(40):
        own = [word() for _ in range(30)]
        rows += [(len(rows) + i, " ".join(rng.choice(own if rng.random() < 0.7 else general) for _ in range(80))) for i in range(10)]
    return rows


def test_op6_related_documents_meet_in_shards(spark, monkeypatch):
    monkeypatch.setattr(packing, "SHARD_BYTES", 20_000)
    docs = spark.createDataFrame(topics(), "doc_id long, text string").repartition(4)
    pieces = packing.lexical_packing(docs).collect()
    assert sorted(r["doc_id"] for r in pieces if r["start"] == 0) == list(range(400))
    beside = defaultdict(set)
    for r in pieces:
        beside[r["sequence_id"]].add(r["doc_id"])
    meets = {a for own in beside.values() for a in own for b in own if a != b and a // 10 == b // 10}
    assert len(meets) > 300


def test_op6_search_is_brute_force(monkeypatch):
    rng = np.random.default_rng(1)
    docs = [rng.integers(300, 900, rng.integers(0, 60)).astype(np.uint16) for _ in range(90)]
    docs += docs[:10]
    whole = pa.array([d.tobytes() for d in docs], pa.binary())
    df = np.bincount(np.concatenate([np.unique(d) for d in docs]), minlength=retrieval.TERMS) * 3
    corpus = retrieval.Corpus(df, 3 * len(docs), float(np.mean([len(d) + 1 for d in docs])))
    used = rng.random(len(docs)) < 0.2
    want = []
    for d in docs[:20]:
        own = np.unique(d)
        score = []
        for d in docs:
            tf = np.array([(d == t).sum() for t in own])
            idf = np.log1p((corpus.n - corpus.df[own.astype(int)] + 0.5) / (corpus.df[own.astype(int)] + 0.5))
            raw = float((idf * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * (len(d) + 1) / corpus.mean))).sum())
            score.append(0 if raw == 0 else max(1, round(raw * retrieval.PARTS)))
        want.append([i for i in sorted(range(len(docs)), key=lambda i: (-score[i], i)) if score[i] and not used[i]][:7])
    for common in (1, 24, 1000):  # lists only, both, a matrix only
        monkeypatch.setattr(retrieval, "COMMON", common)
        assert [f.tolist() for f in retrieval.Index(whole, corpus).best(np.arange(20), used, 7)] == want


def test_op6_key_brings_near_copies_together():
    rng = np.random.default_rng(5)
    docs = []
    for _ in range(200):
        base = rng.integers(0, 50_000, 120).astype(np.uint16)
        near = base.copy()
        near[rng.integers(0, 120, 2)] = 7
        docs += [base, near]
    column = pa.array([d.tobytes() for d in docs] + [b"", docs[0][:1].tobytes(), docs[0][:2].tobytes()], pa.binary())
    centre, triple = retrieval.LexicalKey(column, 16).of(column, retrieval.entries(column))
    assert len(np.unique(triple)) > 150
    assert np.mean((triple[0:400:2] == triple[1:400:2]) & (centre[0:400:2] == centre[1:400:2])) > 0.85
    again, _ = retrieval.LexicalKey(column, 16).of(column.slice(100, 50), retrieval.entries(column.slice(100, 50)))
    assert again.tolist() == centre[100:150].tolist()


def test_special_tokens_are_read_as_the_library_reads_them(spark):
    from tokenizers import Tokenizer

    from waypoint.llm import bpe

    library = Tokenizer.from_str(bpe.vocabulary_file())
    texts = ["a <|endoftext|> b", "<|endoftext|>", "plain words here, and more.", "x<|endoftext|>y\n\nz", None, "<|endoftext"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = {i: [*library.encode(t or "", add_special_tokens=False).ids, 1] for i, t in enumerate(texts)}
    got = defaultdict(list)
    for r in sorted(packing.lexical_packing(docs, with_ids=True).collect(), key=lambda r: (r["doc_id"], r["start"])):
        got[r["doc_id"]] += np.frombuffer(r["ids"], np.uint16).tolist()
    assert got == want
    for r in packing.packed_matrices(docs).collect():
        ids, ends = np.frombuffer(r["input_ids"], "<u4"), r["cu_seqlens"]
        assert {d: ids[a:b].tolist() for d, a, b in zip(r["doc_ids"], ends, ends[1:], strict=False)} == want


def test_op6_seed_keeps_its_window_until_no_neighbour_is_left():
    """Hundreds of short documents share one frequent id with the first; the others share none."""
    rng = np.random.default_rng(3)
    seed = np.arange(1000, 1400, dtype=np.uint16)
    near = [np.array([1000 + i % 400, 5000 + i], np.uint16) for i in range(600)]
    far = [rng.integers(20_000, 60_000, 2).astype(np.uint16) for _ in range(600)]
    parts = [seed] + [d for pair in zip(far, near, strict=True) for d in pair]
    order = packing.retrieval_order(parts, 1 << 20)
    assert sorted(order) == list(range(1201)) and order[0] == 0
    assert all(i % 2 == 0 for i in order[1:601])


def test_op8_query_reads_what_was_written(spark):
    import zlib

    rows = packing.op8_token_matrices(spark, "/root/testdata/sf0.001").collect()
    assert len(rows) > 200 and all(r["positions_crc32"] == zlib.crc32(np.arange(r["length"], dtype="<i4").tobytes()) for r in rows)
    packed = packing.packed_matrices(spark.read.parquet("/root/testdata/sf0.001/documents.parquet")).collect()
    ids = {(r["sequence_id"], i): zlib.crc32(r["input_ids"][4 * a : 4 * b]) for r in packed for i, (a, b) in enumerate(zip(r["cu_seqlens"], r["cu_seqlens"][1:], strict=False))}
    assert ids == {(r["sequence_id"], r["segment"]): r["ids_crc32"] for r in rows}
