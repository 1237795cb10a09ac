"""Quality classifier by attention-based multiple-instance learning.

A document is a bag of passages that together cover its whole text. Each passage is encoded by a
small learned layer over the shares of its character kinds, of pairs of kinds, of its words by hash,
and of words and lines it repeats. Gated attention - a tanh branch times a sigmoid branch - weighs the passages;
the document's representation is the weighted mean, and a logistic layer scores it. Only document labels are
used: which passages matter is learned from them.

Training: at most ``most_labelled`` labelled documents (by hash of their id, held-out rows excluded), whole
texts, in at most ``train_passages`` passages each; their features are computed on the executors and fitted
on the driver, which so receives at most most_labelled x train_passages x N_FEATURES half-precision numbers
(a tenth of a gigabyte by default, a few megabytes for texts of usual length). Scoring covers
every document in one scan. A passage has ``passage`` bytes, more in texts that would give over
``most_passages``, so a bag is bounded and no text is cut off.

Defined results: null and empty texts are one passage of zeros and get that passage's score; without
labels, or with one class only, every score is that class's smoothed share; repeated rows are rows of
their own; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import is_training, text_slices


def _kinds() -> np.ndarray:
    """0 line end, 1 space, 2 vowel, 3 consonant, 4 capital, 5 digit, 6 part of a non-ASCII letter, 7 other control, then one for each mark."""
    kinds = np.full(256, 7, np.int64)
    kinds[10], kinds[[9, 11, 12, 13, 32]] = 0, 1
    kinds[97:123], kinds[65:91], kinds[48:58], kinds[128:] = 3, 4, 5, 6
    kinds[[ord(c) for c in "aeiouy"]] = 2
    marks = [b for b in range(33, 127) if not chr(b).isalnum()]
    kinds[marks] = 8 + np.arange(len(marks))
    return kinds


KINDS = _kinds()
N_KINDS, COARSE = int(KINDS.max()) + 1, 9
WORD_CELLS = 128
N_FEATURES = N_KINDS + COARSE * COARSE + WORD_CELLS + 4
_FOLD = np.array([b + 32 if 65 <= b <= 90 else b for b in range(256)], np.uint64)


def features(text: str | None, passage: int = 512, most_passages: int = 4096) -> np.ndarray:
    """passages x features, float32; all bytes of the text are in one passage."""
    raw = np.frombuffer((text or "").encode("utf-8", "surrogatepass"), np.uint8)
    if not len(raw):
        return np.zeros((1, N_FEATURES), np.float32)
    length = max(passage, -(-len(raw) // most_passages))
    n = -(-len(raw) // length)
    at = np.arange(len(raw)) // length
    kind = KINDS[raw]
    size = np.bincount(at, minlength=n).astype(np.float64)
    shares = np.bincount(at * N_KINDS + kind, minlength=n * N_KINDS).reshape(n, N_KINDS) / size[:, None]
    coarse = np.minimum(kind, COARSE - 1)
    pairs = np.bincount(at[1:] * COARSE**2 + coarse[:-1] * COARSE + coarse[1:], minlength=n * COARSE**2).reshape(n, -1) / size[:, None]
    space = kind <= 1
    start = np.flatnonzero(~space & np.concatenate([[True], space[:-1]]))
    more, cells = np.zeros((n, 4)), np.zeros((n, WORD_CELLS))
    if len(start):
        stop = np.append(start[1:], len(raw))
        # Letters count by their place in the word; the spaces after it count as nothing.
        begin = np.zeros(len(raw), np.int64)
        begin[start] = start
        place = np.arange(len(raw)) - np.maximum.accumulate(begin)
        letters = np.where(space, np.uint64(0), (_FOLD[raw] + np.uint64(1)) * (np.uint64(2) * place.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15)))
        word = np.add.reduceat(letters * (letters >> np.uint64(32) | np.uint64(1)), start) * np.uint64(0xBF58476D1CE4E5B9)
        cell = (word >> np.uint64(57)).astype(np.int64)
        cells = np.bincount(at[start] * WORD_CELLS + cell, minlength=n * WORD_CELLS).reshape(n, -1) / np.maximum(np.bincount(at[start], minlength=n), 1)[:, None]
        _, first = np.unique(word, return_index=True)
        again = np.ones(len(start))
        again[first] = 0
        words = np.bincount(at[start], minlength=n)
        more[:, 0] = words / size * 8
        more[:, 1] = np.bincount(at[start], weights=again, minlength=n) / np.maximum(words, 1)
    lines = (text or "").split("\n")
    seen, where = set(), 0
    for line in lines if len(lines) > 1 else []:
        k = len(line.encode("utf-8", "surrogatepass"))
        if k > 8 and line in seen:
            more[min(where // length, n - 1), 2] += min(k, length) / length
        seen.add(line)
        where += k + 1
    more[:, 3] = min(1.0, np.log10(len(raw)) / 6)
    return np.concatenate([shares, pairs, cells, more], axis=1).astype(np.float32)


def loss_and_gradient(p: dict, x: np.ndarray, y: np.ndarray, starts: np.ndarray, bag: np.ndarray) -> tuple[float, dict]:
    """Mean cross-entropy of the bags (passages x, first passage of each bag, bag of each passage) and its gradient."""
    h0 = x @ p["W"] + p["b"]
    h = np.maximum(h0, 0)
    tv, su = np.tanh(h @ p["V"]), 1 / (1 + np.exp(-(h @ p["U"])))
    g = tv * su
    e = g @ p["w"]
    e = np.exp(e - np.maximum.reduceat(e, starts)[bag])
    a = e / np.add.reduceat(e, starts)[bag]
    z = np.add.reduceat(a[:, None] * h, starts)
    out = 1 / (1 + np.exp(-(z @ p["c"] + p["d"])))
    sure = np.clip(out, 1e-6, 1 - 1e-6)
    loss = float(-(y * np.log(sure) + (1 - y) * np.log(1 - sure)).mean())
    dl = (out - y) / len(y)
    dz = dl[:, None] * p["c"]
    da = (h * dz[bag]).sum(axis=1)
    de = a * (da - np.add.reduceat(a * da, starts)[bag])
    dg = de[:, None] * p["w"]
    dtv, dsu = dg * su * (1 - tv * tv), dg * tv * su * (1 - su)
    dh = (a[:, None] * dz[bag] + dtv @ p["V"].T + dsu @ p["U"].T) * (h0 > 0)
    return loss, {"W": x.T @ dh, "b": dh.sum(axis=0), "V": h.T @ dtv, "U": h.T @ dsu, "w": g.T @ de, "c": z.T @ dl, "d": dl.sum()}


class GatedAttention:
    """encoder x -> relu(Wx + b); attention softmax(w . tanh(Vh) * sigmoid(Uh)); score sigmoid(c . z + d)."""

    def __init__(self, prior: float) -> None:
        self.prior, self.p = prior, None

    def fit(self, bags: list[np.ndarray], labels: np.ndarray, hidden: int = 24, gate: int = 12, rounds: int = 240, rate: float = 0.02, decay: float = 1e-4, seed: int = 7) -> GatedAttention:
        x = np.concatenate(bags).astype(np.float32)
        self.mean, self.dev = x.mean(axis=0), x.std(axis=0) + 1e-2
        x = (x - self.mean) / self.dev
        sizes = np.array([len(b) for b in bags])
        starts, bag = np.cumsum(sizes) - sizes, np.repeat(np.arange(len(bags)), sizes)
        rng, y = np.random.default_rng(seed), labels.astype(np.float32)
        draw = lambda a, b: (rng.standard_normal((a, b)) / np.sqrt(a)).astype(np.float32)
        p = {"W": draw(x.shape[1], hidden), "b": np.zeros(hidden, np.float32), "V": draw(hidden, gate), "U": draw(hidden, gate), "w": draw(gate, 1)[:, 0], "c": draw(hidden, 1)[:, 0], "d": np.float32(np.log(self.prior / (1 - self.prior)))}
        m1, m2 = {k: np.zeros_like(v) for k, v in p.items()}, {k: np.zeros_like(v) for k, v in p.items()}
        for t in range(1, rounds + 1):
            _, grads = loss_and_gradient(p, x, y, starts, bag)
            for k in p:
                step = grads[k] + (decay * p[k] if k not in ("b", "d") else 0)
                m1[k] = 0.9 * m1[k] + 0.1 * step
                m2[k] = 0.999 * m2[k] + 0.001 * step * step
                p[k] = (p[k] - rate * (1 - t / (rounds + 1)) * (m1[k] / (1 - 0.9**t)) / (np.sqrt(m2[k] / (1 - 0.999**t)) + 1e-8)).astype(np.float32)
        self.p = p
        return self

    def score(self, bags: list[np.ndarray]) -> tuple[np.ndarray, list[np.ndarray]]:
        """Scores, and the attention weights of each bag's passages."""
        if self.p is None:
            return np.full(len(bags), self.prior), [np.full(len(b), 1 / len(b)) for b in bags]
        p, sizes = self.p, np.array([len(b) for b in bags])
        starts, bag = np.cumsum(sizes) - sizes, np.repeat(np.arange(len(bags)), sizes)
        h = np.maximum((np.concatenate(bags) - self.mean) / self.dev @ p["W"] + p["b"], 0)
        e = (np.tanh(h @ p["V"]) / (1 + np.exp(-(h @ p["U"])))) @ p["w"]
        e = np.exp(e - np.maximum.reduceat(e, starts)[bag])
        a = e / np.add.reduceat(e, starts)[bag]
        z = np.add.reduceat(a[:, None] * h, starts)
        return 1 / (1 + np.exp(-(z @ p["c"] + p["d"]).astype(np.float64))), np.split(a, starts[1:])


def train(docs: DataFrame, labels: DataFrame, label_col: str = "quality", most_labelled: int = 6000, train_passages: int = 32, id_col: str = "doc_id", text_col: str = "text", **options) -> GatedAttention:
    rows = labels.where(is_training(F.col(id_col)) & F.col(label_col).isNotNull()).groupBy(F.col(id_col).alias("__id")).agg((F.avg(label_col) >= 0.5).cast("int").alias("__y"))
    chosen = rows.orderBy(F.xxhash64("__id"), "__id").limit(most_labelled)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for doc, y, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                yield pa.RecordBatch.from_pydict({"id": [doc], "y": [y], "x": [features(text, most_passages=train_passages).astype(np.float16).tobytes()]}, pa.schema([("id", pa.int64()), ("y", pa.int32()), ("x", pa.binary())]))

    texts = docs.select(F.col(id_col).alias("__doc"), F.col(text_col).cast("string").alias("__t")).join(F.broadcast(chosen), F.col("__doc") == F.col("__id"))
    got = texts.select(F.col("__id").cast("bigint"), "__y", "__t").mapInArrow(encode, "id bigint, y int, x binary").toArrow().sort_by("id")
    y = np.array(got["y"].to_pylist(), np.float64)
    model = GatedAttention(float((y.sum() + 1) / (len(y) + 2)))
    if len(set(y.tolist())) < 2:
        return model
    return model.fit([np.frombuffer(x, np.float16).reshape(-1, N_FEATURES).astype(np.float32) for x in got["x"].to_pylist()], y, **options)


def score(docs: DataFrame, model: GatedAttention, threshold: float = 0.7, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, score, predicted, passages, top_passage (the one with most attention)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("score", pa.float64()), ("predicted", pa.int32()), ("passages", pa.int64()), ("top_passage", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k, stop in text_slices(batch, 2, 1 << 18):
                some = batch.slice(k, stop - k)
                s, a = shared.value.score([features(t) for t in some.column(2).to_pylist()])
                yield pa.RecordBatch.from_arrays([some.column(0), some.column(1), pa.array(s), pa.array((s >= threshold).astype(np.int32)), pa.array([len(w) for w in a], pa.int64()), pa.array([int(w.argmax()) for w in a], pa.int64())], schema=schema)

    rows = docs.select(F.col(id_col).cast("bigint").alias("__id"), (~is_training(F.col(id_col))).alias("__held"), F.col(text_col).cast("string").alias("__t"))
    return rows.mapInArrow(run, "doc_id bigint, held_out boolean, score double, predicted int, passages bigint, top_passage bigint")
