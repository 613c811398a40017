"""Toxicity: a bidirectional gated recurrent network with attention pooling, trained in numpy.

Each word enters as a learnt vector of its own (known words) joined with the pooled learnt vectors of
its runs of 3 and 5 characters (any word). Overlapping windows of words go through the network; a
small logistic head reads a document's score from all its windows' (the two highest, the mean and how
many). Training picks, for each toxic document of a bounded sample, the windows that can have earned
its label, and takes windows of clean documents as they are. The trained model is a few arrays of
fixed size, sent to all executors.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import worker
from .words import mix, pieces, text_bytes, word_hashes, word_spans

WINDOW, STRIDE = 128, 96
HIDDEN, ATTENTION = 8, 8
WORD_DIM, CHAR_DIM = 6, 8
VOCABULARY, GRAMS = 20_000, 1 << 15
#: The bounded training sample: labelled documents per class, and the characters of each at most.
TRAIN_TOXIC, TRAIN_CLEAN, TRAIN_CHARS = 1200, 1800, 20_000
#: Rounds of training; after each, the clean windows that score highest join the next round's.
ROUNDS, EPOCHS, BATCH, RATE = 3, 2, 256, 0.01
CLEAN_WINDOWS, HARD_WINDOWS, LEAST_SEEN = 3000, 3000, 5
FOLDS = 5
_SLOTS = 1 << 18
WORDS_AT_ONCE = 8192

#: Bytes between words here: ASCII but letters and digits.
_BETWEEN = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def _words(column: pa.Array):
    buf, offs = text_bytes(column)
    starts, ends, counts = word_spans(buf, offs, _BETWEEN)
    return buf, starts, ends, counts, word_hashes(buf, starts, ends)


def _grams(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of the 3- and 5-byte runs of words with a mark at both ends, and where each word's begin."""
    n = ends - starts
    at = np.cumsum(n) - n
    place = np.arange(int(n.sum())) - np.repeat(at, n)
    size = np.repeat(n, n)
    low = _LOWER[buf]
    where = np.repeat(starts, n) + place
    byte = lambda k: np.where((place + k >= 0) & (place + k < size), low[np.clip(where + k, 0, max(0, len(low) - 1))].astype(np.uint64), np.uint64(1)) if len(low) else low.astype(np.uint64)
    three = byte(-1) << np.uint64(16) | byte(0) << np.uint64(8) | byte(1)
    five = byte(-2) << np.uint64(32) | three << np.uint64(8) | byte(2) | np.uint64(1 << 40)
    both = np.column_stack([mix(three), mix(five)]) % np.uint64(GRAMS)
    return both.ravel().astype(np.int64), at * 2


def _window_starts(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For texts of ``counts`` words: each window's text, first word (of all) and length."""
    per = np.where(counts > WINDOW, -(-(counts - WINDOW) // STRIDE) + 1, np.minimum(counts, 1))
    doc = np.repeat(np.arange(len(counts)), per)
    nth = np.arange(len(doc)) - np.repeat(np.cumsum(per) - per, per)
    first = (np.cumsum(counts) - counts)[doc] + nth * STRIDE
    return doc, first, np.minimum(WINDOW, counts[doc] - nth * STRIDE)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (np.tanh(0.5 * x) + 1.0)


class Model:
    """Arrays of the network (all float32) and the slot table of known words."""

    def __init__(self, keys: np.ndarray, evidence: np.ndarray, gram_evidence: np.ndarray, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.slot_key = np.zeros(_SLOTS, np.uint64)
        self.slot_row = np.zeros(_SLOTS, np.int32)
        row = 1
        kept = [0.0]
        for k, e in zip(keys[:VOCABULARY], evidence[:VOCABULARY], strict=True):
            slot = int(k) & (_SLOTS - 1)
            if not self.slot_row[slot]:
                self.slot_key[slot], self.slot_row[slot] = k, row
                row += 1
                kept.append(float(e))
        draw = lambda *shape: rng.normal(0, 1 / np.sqrt(shape[0]), shape).astype(np.float32)
        d, h = WORD_DIM + CHAR_DIM, HIDDEN
        word = np.zeros((row, WORD_DIM), np.float32)
        word[:, 0] = np.array(kept) / 2
        self.p = {"word": word, "char": (0.02 * rng.normal(size=(GRAMS, CHAR_DIM))).astype(np.float32)}
        self.p["char"][:, 0] = gram_evidence / 2
        #: Centre, scale, weights and bias of the head.
        self.head = (np.zeros(4), np.ones(4), np.array([1.0, 0, 0, 0]), 0.0)
        for side in "fb":
            self.p |= {f"W{side}": draw(d, 3 * h), f"b{side}": np.zeros(3 * h, np.float32), f"U{side}": draw(h, 3 * h), f"c{side}": np.zeros(h, np.float32)}
        self.p |= {"A": draw(2 * h, ATTENTION), "a": np.zeros(ATTENTION, np.float32), "v": draw(ATTENTION), "o": draw(2 * h), "d": np.zeros(1, np.float32)}

    def rows(self, hashes: np.ndarray) -> np.ndarray:
        slot = (hashes & np.uint64(_SLOTS - 1)).astype(np.int64)
        return np.where(self.slot_key[slot] == hashes, self.slot_row[slot], 0)

    def inputs(self, rows: np.ndarray, grams: np.ndarray, at: np.ndarray) -> np.ndarray:
        """One vector for each distinct word; the runs of some words are gathered at a time."""
        ends = np.append(at[1:], len(grams))
        chars = np.zeros((len(at), CHAR_DIM), np.float32)
        for lo in range(0, len(at), WORDS_AT_ONCE):
            hi = min(lo + WORDS_AT_ONCE, len(at))
            chars[lo:hi] = np.add.reduceat(self.p["char"][grams[at[lo] : ends[hi - 1]]], at[lo:hi] - at[lo], axis=0)
        n = np.diff(np.append(at, len(grams)))[:, None]
        return np.concatenate([self.p["word"][rows], (chars / np.sqrt(n)).astype(np.float32)], axis=1)

    def run(self, gates: dict[str, np.ndarray], index: np.ndarray, mask: np.ndarray, keep: bool = False):
        """Logits of windows; ``gates`` are the distinct words' input parts, ``index`` says which word stands where.

        ``mask`` has 1 for words and 0 beyond a window's end.
        """
        p, h = self.p, HIDDEN
        n, steps = index.shape
        out = np.zeros((n, steps, 2 * h), np.float32)
        trace = {}
        for side, order in (("f", range(steps)), ("b", range(steps - 1, -1, -1))):
            state = np.zeros((n, h), np.float32)
            saved = []
            for t in order:
                x = gates[side][index[:, t]]
                u = state @ p[f"U{side}"]
                zr = _sigmoid(x[:, : 2 * h] + u[:, : 2 * h])
                z, r = zr[:, :h], zr[:, h:]
                inner = u[:, 2 * h :] + p[f"c{side}"]
                new = np.tanh(x[:, 2 * h :] + r * inner)
                m = mask[:, t, None]
                step = m * (1 - z) * (new - state)
                if keep:
                    saved.append((t, state, z, r, inner, new, m))
                state = state + step
                out[:, t, h * (side == "b") : h * (side == "b") + h] = state
            trace[side] = saved
        hidden = np.tanh(out @ p["A"] + p["a"])
        weight = np.where(mask > 0, hidden @ p["v"], -1e9)
        weight = np.exp(weight - weight.max(axis=1, keepdims=True)) * (mask > 0)
        weight /= np.maximum(weight.sum(axis=1, keepdims=True), 1e-9)
        pooled = np.einsum("nt,nth->nh", weight, out)
        logit = pooled @ p["o"] + p["d"][0]
        return (logit, (trace, out, hidden, weight, pooled)) if keep else logit

    def gates(self, x: np.ndarray) -> dict[str, np.ndarray]:
        pad = np.concatenate([x, np.zeros((1, x.shape[1]), np.float32)])
        return {s: (pad @ self.p[f"W{s}"] + self.p[f"b{s}"]).astype(np.float32) for s in "fb"}

    def gradients(self, x: np.ndarray, index: np.ndarray, mask: np.ndarray, label: np.ndarray, weight_of: np.ndarray) -> tuple[float, dict[str, np.ndarray], np.ndarray]:
        """Loss, parameter gradients, and the gradient of each distinct word's vector."""
        p, h = self.p, HIDDEN
        logit, (trace, out, hidden, weight, pooled) = self.run(self.gates(x), index, mask, True)
        prob = _sigmoid(logit)
        loss = float(-(weight_of * np.where(label > 0, np.log(prob + 1e-7), np.log(1 - prob + 1e-7))).sum() / weight_of.sum())
        dl = (weight_of * (prob - label) / weight_of.sum()).astype(np.float32)
        g = {"o": pooled.T @ dl, "d": np.array([dl.sum()], np.float32)}
        dpool = dl[:, None] * p["o"]
        dout = weight[:, :, None] * dpool[:, None, :]
        dw = np.einsum("nth,nh->nt", out, dpool)
        dscore = weight * (dw - (weight * dw).sum(axis=1, keepdims=True))
        g["v"] = np.einsum("nta,nt->a", hidden, dscore)
        dpre = dscore[:, :, None] * p["v"] * (1 - hidden**2)
        g["A"] = np.einsum("nth,nta->ha", out, dpre)
        g["a"] = dpre.sum(axis=(0, 1))
        dout += dpre @ p["A"].T
        dx = np.zeros((len(x) + 1, x.shape[1]), np.float32)
        by_word = np.argsort(index.ravel(), kind="stable")
        used, begins = np.unique(index.ravel()[by_word], return_index=True)
        for side in "fb":
            W, U = p[f"W{side}"], p[f"U{side}"]
            dU, dc = np.zeros_like(U), np.zeros(h, np.float32)
            dsteps = np.zeros((*index.shape, 3 * h), np.float32)
            carry = np.zeros((len(index), h), np.float32)
            lo = h * (side == "b")
            for t, state, z, r, inner, new, m in reversed(trace[side]):
                ds = carry + dout[:, t, lo : lo + h]
                dnew = ds * m * (1 - z) * (1 - new**2)
                dz = -ds * m * (new - state) * z * (1 - z)
                dr = dnew * inner * r * (1 - r)
                dinner = dnew * r
                du = np.concatenate([dz, dr, dinner], axis=1)
                dU += state.T @ du
                dc += dinner.sum(axis=0)
                carry = ds * (1 - m * (1 - z)) + du @ U.T
                dsteps[:, t] = np.concatenate([dz, dr, dnew], axis=1)
            dgates = np.zeros((len(x) + 1, 3 * h), np.float32)
            dgates[used] = np.add.reduceat(dsteps.reshape(-1, 3 * h)[by_word], begins, axis=0)
            dgates[-1] = 0
            xs = np.concatenate([x, np.zeros((1, x.shape[1]), np.float32)])
            g |= {f"U{side}": dU, f"c{side}": dc, f"W{side}": xs.T @ dgates, f"b{side}": dgates.sum(axis=0)}
            dx += dgates @ W.T
        return loss, g, dx[:-1]

    def window_logits(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Every window's text and logit."""
        buf, starts, ends, counts, hashes = _words(column)
        doc, first, length = _window_starts(counts)
        logit = np.zeros(len(doc))
        if len(doc):
            distinct, example, which = np.unique(hashes, return_index=True, return_inverse=True)
            gates = self.gates(self.inputs(self.rows(distinct), *_grams(buf, starts[example], ends[example])))
            order = np.argsort(length, kind="stable")
            for at in range(0, len(order), 1024):
                some = order[at : at + 1024]
                steps = np.arange(int(length[some].max()))
                inside = steps < length[some, None]
                index = np.where(inside, which[np.minimum(first[some, None] + steps, len(which) - 1)], len(distinct))
                logit[some] = self.run(gates, index, inside.astype(np.float32))
        return doc, logit

    def features(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Of each text: the two highest logits, the mean of the windows' probabilities, the log of their number; and that number."""
        out, windows = np.zeros((len(column), 4)), np.zeros(len(column), np.int64)
        for lo, hi in pieces(column, 1 << 21):
            doc, logit = self.window_logits(column.slice(lo, hi - lo))
            n = np.bincount(doc, minlength=hi - lo)
            windows[lo:hi] = n
            order = np.lexsort((-logit, doc))
            begin = np.cumsum(n) - n
            full = np.flatnonzero(n)
            top = logit[order[begin[full]]]
            second = logit[order[begin[full] + (n[full] > 1)]]
            mean = np.bincount(doc, _sigmoid(logit), hi - lo)[full] / n[full]
            out[lo:hi][full] = np.column_stack([top, second, mean, np.log(n[full])])
        return out, windows

    def scores(self, column: pa.Array) -> np.ndarray:
        """Each text's score, 0 without words."""
        found, windows = self.features(column)
        centre, scale, weights, bias = self.head
        return np.where(windows > 0, _sigmoid(((found - centre) / scale) @ weights + bias), 0.0)


def _held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % FOLDS == 0, F.lit(False))


def training_sample(docs: DataFrame, labels: DataFrame) -> tuple[list[str], np.ndarray]:
    """Texts and labels of the bounded sample: the first ids by hash of each class, held-out ids never."""
    known = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    known = known.where(~_held_out(F.col("doc_id"))).withColumn("draw", F.xxhash64("doc_id"))
    toxic = known.where("toxic = 1").orderBy("draw", "doc_id").limit(TRAIN_TOXIC)
    clean = known.where("toxic = 0").orderBy("draw", "doc_id").limit(TRAIN_CLEAN)
    texts = docs.select("doc_id", F.col("text").cast("string").alias("text")).where(F.char_length("text") <= TRAIN_CHARS)
    drawn = texts.join(F.broadcast(toxic.union(clean)), "doc_id").dropDuplicates(["doc_id"]).select("doc_id", "text", "toxic").toPandas().sort_values("doc_id")
    return drawn["text"].tolist(), drawn["toxic"].to_numpy(np.int64)


def _network(column: pa.Array, label: np.ndarray) -> Model:
    """A model without its head; its working arrays are let go before the head is fitted."""
    buf, starts, ends, counts, hashes = _words(column)
    distinct, example, which = np.unique(hashes, return_index=True, return_inverse=True)
    grams, at = _grams(buf, starts[example], ends[example])
    ends_at = np.append(at[1:], len(grams))
    n_toxic, n_clean = int((label > 0).sum()), int((label == 0).sum())
    of_toxic = np.repeat(label > 0, counts)

    def evidence(toxic: np.ndarray, clean: np.ndarray) -> np.ndarray:
        """Log ratio of the rates among words of either class, nearer to 0 the fewer there are."""
        n = toxic + clean
        odds = np.log((toxic + 0.5) / (of_toxic.sum() + 1)) - np.log((clean + 0.5) / ((~of_toxic).sum() + 1))
        return np.where(n >= LEAST_SEEN, np.clip(odds, -4, 5) * n / (n + 3), 0.0) * (n_toxic > 0) * (n_clean > 0)

    toxic, clean = (np.bincount(which[w], minlength=len(distinct)) for w in (of_toxic, ~of_toxic))
    odds = evidence(toxic, clean)
    sizes = ends_at - at
    gram_odds = evidence(*(np.bincount(grams, np.repeat(c, sizes), GRAMS) for c in (toxic, clean)))
    seen = toxic + clean
    common = np.lexsort((distinct, -seen))
    common = common[seen[common] >= LEAST_SEEN]
    model = Model(distinct[common], odds[common], gram_odds)
    if not n_toxic or not n_clean:
        model.head = (np.zeros(4), np.ones(4), np.zeros(4), -4.0)
        return model

    doc, first, length = _window_starts(counts)
    steps = np.arange(WINDOW)
    inside = steps < length[:, None]
    index = np.where(inside, which[np.minimum(first[:, None] + steps, len(which) - 1)], len(distinct)).astype(np.int32)
    by_gram = np.add.reduceat(gram_odds[grams], at) / sizes if len(at) else np.zeros(0)
    word_odds = np.maximum(np.append(np.where(seen >= LEAST_SEEN, odds, by_gram), 0.0), 0.0)
    strength = np.partition(word_odds[index], WINDOW - 3, axis=1)[:, -3:].sum(axis=1)
    top = np.full(len(column), -np.inf)
    np.maximum.at(top, doc, strength)
    target = label[doc] > 0
    negative = np.flatnonzero(~target)
    positive = np.flatnonzero(target & (strength >= 0.7 * top[doc]))
    rng = np.random.default_rng(11)
    if not len(positive):
        positive = np.flatnonzero(target)
    rows = model.rows(distinct)
    mean = {k: np.zeros_like(v) for k, v in model.p.items()}
    square = {k: np.zeros_like(v) for k, v in model.p.items()}
    turn = 0
    gates_of = lambda: model.gates(model.inputs(rows, grams, at))
    hard = negative[:0]
    for epoch in range(ROUNDS * EPOCHS):
        if epoch % EPOCHS == 0:
            if epoch:
                gates = gates_of()
                logits = np.concatenate([model.run(gates, index[negative[lo : lo + 1024]], inside[negative[lo : lo + 1024]].astype(np.float32)) for lo in range(0, len(negative), 1024)])
                hard = negative[np.argsort(-logits, kind="stable")[:HARD_WINDOWS]]
            clean = np.union1d(hard, rng.permutation(negative)[:CLEAN_WINDOWS])
        both = rng.permutation(np.concatenate([positive, clean]))
        for lo in range(0, len(both), BATCH):
            some = both[lo : lo + BATCH]
            own, local = np.unique(index[some], return_inverse=True)
            local = local.reshape(index[some].shape)
            padded = own[-1] == len(distinct)
            own = own[:-1] if padded else own
            sizes = ends_at[own] - at[own]
            spot = np.repeat(at[own] - (np.cumsum(sizes) - sizes), sizes) + np.arange(int(sizes.sum()))
            x = model.inputs(rows[own], grams[spot], np.cumsum(sizes) - sizes)
            y = (label[doc[some]] > 0).astype(np.float32)
            share = np.where(y > 0, 0.5 / max(1, len(positive)), 0.5 / max(1, len(clean))).astype(np.float32)
            _, g, dx = model.gradients(x, local, inside[some].astype(np.float32), y, share)
            g["word"] = np.zeros_like(model.p["word"])
            np.add.at(g["word"], rows[own], dx[:, :WORD_DIM])
            g["word"][0] = 0
            g["char"] = np.zeros_like(model.p["char"])
            np.add.at(g["char"], grams[spot], np.repeat(dx[:, WORD_DIM:] / np.sqrt(sizes[:, None]), sizes, axis=0))
            turn += 1
            for k, grad in g.items():
                mean[k] += 0.1 * (grad - mean[k])
                square[k] += 0.01 * (grad**2 - square[k])
                model.p[k] -= (RATE * (mean[k] / (1 - 0.9**turn)) / (np.sqrt(square[k] / (1 - 0.99**turn)) + 1e-8)).astype(np.float32)
    return model


def train(texts: list[str], label: np.ndarray) -> Model:
    """Fit a model; with a single class or no texts, one that calls everything clean."""
    column = pa.array(texts, pa.large_string())
    model = _network(column, label)
    if not (label > 0).any() or not (label == 0).any():
        return model
    worker.trim()
    # The head: logistic regression over whole training documents.
    found, windows = model.features(column)
    found, y = found[windows > 0], (label[windows > 0] > 0).astype(float)
    centre, scale = found.mean(axis=0), found.std(axis=0) + 1e-6
    z = np.column_stack([(found - centre) / scale, np.ones(len(found))])
    w = np.zeros(5)
    for _ in range(30):
        prob = np.clip(_sigmoid(z @ w), 1e-6, 1 - 1e-6)
        hessian = (z * (prob * (1 - prob))[:, None]).T @ z + 0.5 * np.eye(5)
        w += np.linalg.solve(hessian, z.T @ (y - prob) - 0.5 * w)
    model.head = (centre, scale, w[:4], float(w[4]))
    return model


def trained(docs: DataFrame, labels: DataFrame) -> Model:
    """Sample and train on the driver, whose working memory is given back at once."""
    model = train(*training_sample(docs, labels))
    worker.trim()
    return model


def scored(docs: DataFrame, model: Model, carry: list[str], text_col: str = "text", with_text: bool = False) -> DataFrame:
    """The columns ``carry`` and ``score`` of every row; ``with_text`` says that the text is one of ``carry`` and goes through once."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    rows = docs.select(*carry) if with_text else docs.select(*carry, F.col(text_col).cast("string").alias("__text"))
    at = carry.index(text_col) if with_text else len(carry)
    schema = ", ".join([*(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in carry), "score double"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.enter("words")
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns[: len(carry)], pa.array(shared.value.scores(b.column(at)))], [*carry, "score"])

    return rows.mapInArrow(run, schema)


def toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``doc_id, held_out, score, predicted`` of every row, from a model trained on the labelled ones.

    Null, empty and wordless texts score 0 (no window, so no sign of toxicity). A null id is not held out and never trained on. Repeated
    rows are scored each; doubtful ids in ``labels`` count as toxic if any of their rows says so;
    without labels of both classes every text is clean. Other columns are ignored.
    """
    model = trained(docs, labels)
    return scored(docs, model, ["doc_id"]).select("doc_id", _held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op10_toxicity(spark, sf_dir: str) -> DataFrame:
    return toxicity(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
