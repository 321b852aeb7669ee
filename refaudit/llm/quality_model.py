"""Quality classifier: random-indexing word vectors pooled per document, then a two-layer network.

Random indexing: each word has a fixed sparse random vector; a word's meaning vector is the sum of
the random vectors of the words around it, over the whole corpus. Words fall into a fixed number of
bins, so the vectors have one size for any corpus. A document is pooled into the means of its
words' meaning vectors, of their squares, of the products of neighbours (which shows repetition)
and of the random vectors of its words' shapes. A network with one hidden layer, trained in numpy,
turns the pooled features into a logit; a temperature fitted on rows that it was not trained on
makes it a probability.

Work at scale: meaning vectors are summed by every task in one table of fixed size and added up by
Spark by row; labels enter through a bounded, documented sample, which alone is pooled for
training; scoring is one pass without a shuffle.

Edge cases: a null or empty text pools to zeros and gets the score that the network gives zeros.
Without labelled rows of both classes every score is the share of label 1 in the sample (0.5
without any). A score equal to the cut is predicted 1. Repeated rows and repeated or null doc_ids are scored each for itself. An empty table
gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refaudit.llm.frames import map_frames
from refaudit.llm.sampling import held_out, label_sample
from refaudit.llm.words import WordTable, blocks

BINS = 1 << 14
WIDTH = 24
#: Non-zero places in a random vector, and words on each side that count as around.
MARKS = 4
REACH = 2
SHAPES = 64
SHAPE_WIDTH = 12
HIDDEN = 24
#: About so many labelled rows of each class train the network.
ROWS_PER_CLASS = 3000
CUT = 0.3

_rng = np.random.default_rng(7)
PLACES = np.stack([_rng.permutation(WIDTH)[:MARKS] for _ in range(BINS)])
SIGNS = np.tile(np.array([1, -1] * (MARKS // 2), np.float32), (BINS, 1))
SHAPE_VECTORS = _rng.choice(np.array([-1, 0, 0, 1], np.float32), (SHAPES, SHAPE_WIDTH))

_RUNS = ((re.compile(rb"[a-z\x80-\xff]+"), b"a"), (re.compile(rb"[A-Z]+"), b"A"), (re.compile(rb"[0-9]+"), b"0"), (re.compile(rb"([^a-zA-Z0-9])\1+"), rb"\1"))


def _shape(word: bytes) -> bytes:
    for pattern, mark in _RUNS:
        word = pattern.sub(mark, word)
    return word[:8]


def _describe(words: list[bytes]) -> np.ndarray:
    """(bin, shape) of each word."""
    out = np.empty((len(words), 2), np.int32)
    for i, w in enumerate(words):
        out[i] = xxhash.xxh32_intdigest(w.lower()) % BINS, 0 if w.islower() and w.isalpha() else xxhash.xxh32_intdigest(_shape(w)) % SHAPES
    return out


def _accumulate(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    table = WordTable(_describe)
    total = np.zeros(BINS * WIDTH)
    for batch in batches:
        for _, raw in blocks(list(batch["text"])):
            ids, ends = table.encode(raw, lower=False)
            if not len(ids):
                continue
            row = table.features(ids)[:, 0].astype(np.int64)
            text = np.repeat(np.arange(len(ends) - 1), np.diff(ends))
            for reach in range(1, REACH + 1):
                a, b = row[:-reach], row[reach:]
                near = text[:-reach] == text[reach:]
                for left, right in ((a, b), (b, a)):
                    left, right = left[near] * WIDTH, right[near]
                    for k in range(MARKS):
                        total += np.bincount(left + PLACES[right, k], weights=SIGNS[right, k], minlength=len(total))
    used = np.flatnonzero(total.reshape(BINS, WIDTH).any(1))
    if len(used):
        yield pd.DataFrame({"bin": used, "v": list(total.reshape(BINS, WIDTH)[used].astype(np.float32))})


def meaning_vectors(docs: DataFrame, text_col: str = "text") -> np.ndarray:
    """BINS unit vectors (zero for bins without a word), over all texts."""
    parts = map_frames(docs.select(F.col(text_col).alias("text")), _accumulate, "bin int, v array<float>")
    sums = parts.groupBy("bin").agg(*(F.sum(F.col("v")[k].cast("double")).alias(f"v{k}") for k in range(WIDTH))).toPandas()
    out = np.zeros((BINS, WIDTH))
    out[sums["bin"].to_numpy(np.int64)] = sums[[f"v{k}" for k in range(WIDTH)]].to_numpy(np.float64)
    return (out / np.maximum(1e-9, np.linalg.norm(out, axis=1, keepdims=True))).astype(np.float32)


def pool(texts: list, vectors: np.ndarray, table: WordTable) -> np.ndarray:
    """Features of each text."""
    done = []
    for _, raw in blocks(texts):
        ids, ends = table.encode(raw, lower=False)
        out = np.zeros((len(raw), 3 * WIDTH + SHAPE_WIDTH + 2), np.float32)
        n = np.diff(ends)
        if len(ids):
            rows = table.features(ids)
            held = np.flatnonzero(n)
            starts = ends[held]
            v = vectors[rows[:, 0]]
            out[held, :WIDTH] = np.add.reduceat(v, starts)
            near = v[:-1] * v[1:]
            near[ends[held[1:]] - 1] = 0
            if len(near):
                out[held, 2 * WIDTH : 3 * WIDTH] = np.add.reduceat(np.append(near, near[:1] * 0, axis=0), starts)
            out[held, WIDTH : 2 * WIDTH] = np.add.reduceat(np.multiply(v, v, out=v), starts)
            shapes = np.bincount(np.repeat(np.arange(len(raw)) * SHAPES, n) + rows[:, 1], minlength=len(raw) * SHAPES)
            out[:, 3 * WIDTH : -2] = shapes.reshape(len(raw), SHAPES) @ SHAPE_VECTORS
            out[:, :-2] /= np.maximum(1, n)[:, None]
        out[:, -2] = np.log1p(n) / 10
        out[:, -1] = n == 0
        done.append(out)
    return np.concatenate(done) if done else np.zeros((0, 3 * WIDTH + SHAPE_WIDTH + 2), np.float32)


@dataclass
class Network:
    """A hidden layer of rectified units and one logit; inputs are standardised first."""

    base: float = 0.5
    layers: dict[str, np.ndarray] = field(default_factory=dict)
    temperature: float = 1.0

    def logit(self, x: np.ndarray) -> np.ndarray:
        p = self.layers
        hidden = np.maximum(0, (x - p["mean"]) / p["spread"] @ p["w1"] + p["b1"])
        return hidden @ p["w2"] + p["b2"]

    def probability(self, x: np.ndarray) -> np.ndarray:
        if not self.layers:
            return np.full(len(x), self.base)
        return 1 / (1 + np.exp(-np.clip(self.logit(x) / self.temperature, -40, 40)))


def train(x: np.ndarray, y: np.ndarray, epochs: int = 40, batch: int = 64, rate: float = 3e-3, decay: float = 1e-4) -> Network:
    """Adam on four fifths of the rows; the rest sets the temperature. Both classes weigh the same."""
    net = Network(float(y.mean()) if len(y) else 0.5)
    if len(set(y.tolist())) < 2:
        return net
    rng = np.random.default_rng(11)
    order = rng.permutation(len(y))
    check, fit = order[: len(y) // 5], order[len(y) // 5 :]
    if len(set(y[fit].tolist())) < 2:
        check, fit = order, order
    p = {"mean": x[fit].mean(0), "spread": x[fit].std(0) + 1e-3, "w1": rng.normal(0, np.sqrt(2 / x.shape[1]), (x.shape[1], HIDDEN)), "b1": np.zeros(HIDDEN), "w2": rng.normal(0, np.sqrt(1 / HIDDEN), HIDDEN), "b2": np.zeros(1)}
    weigh = np.where(y == 1, 0.5 / max(1e-9, y[fit].mean()), 0.5 / max(1e-9, 1 - y[fit].mean()))
    z = (x - p["mean"]) / p["spread"]
    names = ("w1", "b1", "w2", "b2")
    first, second, step = {k: np.zeros_like(p[k]) for k in names}, {k: np.zeros_like(p[k]) for k in names}, 0
    for _ in range(epochs):
        shuffled = rng.permutation(fit)
        for at in range(0, len(shuffled), batch):
            rows = shuffled[at : at + batch]
            raw = z[rows] @ p["w1"] + p["b1"]
            hidden = np.maximum(0, raw)
            out = 1 / (1 + np.exp(-np.clip(hidden @ p["w2"] + p["b2"], -40, 40)))
            pull = weigh[rows] * (out - y[rows]) / len(rows)
            back = np.outer(pull, p["w2"]) * (raw > 0)
            grads = {"w1": z[rows].T @ back + decay * p["w1"], "b1": back.sum(0), "w2": hidden.T @ pull + decay * p["w2"], "b2": np.array([pull.sum()])}
            step += 1
            for k in names:
                first[k] += 0.1 * (grads[k] - first[k])
                second[k] += 0.001 * (grads[k] ** 2 - second[k])
                p[k] -= rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
    net.layers = p
    logits, truth, w = net.logit(x[check]), y[check], weigh[check]
    loss = lambda t: float((w * np.logaddexp(0, -np.where(truth == 1, 1, -1) * logits / t)).mean())
    net.temperature = min(np.geomspace(0.25, 8, 41), key=loss)
    return net


def _pooler(vectors: np.ndarray):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        table = WordTable(_describe)
        for batch in batches:
            if len(batch):
                yield pd.DataFrame({"doc_id": batch["doc_id"].to_numpy(), "label": batch["label"].to_numpy(), "x": list(pool(list(batch["text"]), vectors, table).astype(np.float32))})

    return run


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "quality", text_col: str = "text", id_col: str = "doc_id", rows: int = ROWS_PER_CLASS) -> tuple[np.ndarray, Network]:
    """(meaning vectors over all documents, network from a bounded sample of labelled ones outside the held-out fold)."""
    vectors = meaning_vectors(docs, text_col)
    sample = label_sample(labels, label_col, rows)
    held = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    # The sample has a bounded number of narrow rows; a repeated doc_id enters once, with its smallest text.
    picked = held.join(F.broadcast(sample), "doc_id").groupBy("doc_id").agg(F.max("label").alias("label"), F.min("text").alias("text"))
    chosen = map_frames(picked, _pooler(vectors), "doc_id long, label int, x array<float>").toPandas()
    if not len(chosen):
        return vectors, Network()
    chosen = chosen.sort_values("doc_id", kind="stable")
    return vectors, train(np.stack(chosen["x"].to_numpy()).astype(np.float64), chosen["label"].to_numpy(np.float64))


def _scorer(vectors: np.ndarray, net: Network):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        table = WordTable(_describe)
        for batch in batches:
            if len(batch):
                yield pd.DataFrame({"doc_id": batch["doc_id"].to_numpy(), "held_out": batch["held_out"].to_numpy(), "score": net.probability(pool(list(batch["text"]), vectors, table))})

    return run


def score(docs: DataFrame, model: tuple[np.ndarray, Network], cut: float = CUT, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per document: doc_id, held_out, score, predicted."""
    held = docs.select(F.col(id_col).cast("long").alias("doc_id"), held_out(id_col).alias("held_out"), F.col(text_col).alias("text"))
    scored = map_frames(held, _scorer(*model), "doc_id long, held_out boolean, score double")
    return scored.withColumn("predicted", (F.col("score") >= cut).cast("int"))
