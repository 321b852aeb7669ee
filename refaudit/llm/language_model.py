"""Gated recurrent language model with a class-factored softmax, in numpy.

Tokens are the lower-cased words of a text and one end. The counts of all training tokens give the
vocabulary: the most frequent words are modelled one by one, in classes of equal size; all others
belong to open classes by a hash of how they begin and whether they end with a mark, and share a
class's probability in proportion to their counts, with room for words never seen. So the model is
a proper distribution over all words: P(word) = P(class | state) * P(word | class, state).

Training is truncated backpropagation through time. A seed is trained on the driver from a bounded
sample (of a repeated doc_id the smallest text); then every task runs over all tokens of all its
training documents, ends included, from that seed, and the parameters of all tasks are averaged with
their token numbers as weights. Training and
scoring carry the state across windows through each whole document.

Work at scale: texts are turned into token ids (two bytes each) once, for training and scoring;
counts are merged in each task before they are shuffled. The most frequent words (a fixed number) are broadcast as hashes and counts; the other words of each document are joined
with the full table of counts by hash, so the sums are over all words exactly, however many there
are. Words are known by 64-bit hashes.

Edge cases: a null or empty text has the end as its only token. Without training documents N and V
are 0, each token's base is log10(1) = 0 and so is its score. Repeated rows and repeated or null
doc_ids are scored each for itself; rows with a null doc_id train nothing. An empty table gives an
empty result. Other columns are ignored.
"""

from __future__ import annotations

import heapq
import uuid
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refaudit.llm.frames import kept, map_frames
from refaudit.llm.sampling import fold, held_out
from refaudit.llm.scratch import Scratch
from refaudit.llm.words import WordTable, blocks, utf8

#: Words modelled one by one, words of a class, and open classes for the rest.
CLOSED, CLASS_WORDS, OPEN = 2048, 64, 32
CLOSED_CLASSES = CLOSED // CLASS_WORDS
CLASSES = CLOSED_CLASSES + OPEN
WIDTH = STATE = 16
#: Words whose counts every task knows; 16 bytes each.
KNOWN = 1 << 18
#: Documents side by side at most, and tokens that a training or scoring task holds at most (one longer document is held alone).
LANES, HELD = 512, 1 << 22
#: Distinct words that a counting task, and a word table, hold at most (but for one block more).
COUNTED, TABLED = 250_000, 200_000
STEPS = 48
SEED_DOCUMENTS, SEED_WINDOWS, SEED_WORDS = 600, 10, 200
#: Every window of every training document; a larger number is for tests.
TRAIN_EVERY = 1
HELD_OUT_REMAINDER = 1
#: Tasks' parameters that are added up at a time.
FAN = 32
_END = b" "
_ID = np.dtype("<i2")
_ROW = np.dtype([("id", "i4"), ("known", "?"), ("base", "f8"), ("inner", "f8"), ("hash", "i8"), ("kind", "i2")])


def word_hash(word: bytes) -> int:
    return xxhash.xxh64_intdigest(word) - (1 << 63)


def open_class(word: bytes) -> int:
    return (xxhash.xxh32_intdigest(word[:3]) % (OPEN // 2)) * 2 + (word[-1:] in b".,;:!?")


# --- counts -----------------------------------------------------------------------------------


def _counter(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    seen: Counter[bytes] = Counter()

    def flush() -> pd.DataFrame:
        words = list(seen)
        out = pd.DataFrame({"hash": [word_hash(w) for w in words], "kind": [open_class(w) for w in words], "n": list(seen.values())})
        seen.clear()
        return out

    for batch in batches:
        seen[_END] += len(batch)
        for _, raw in blocks(list(batch["text"])):
            for text in raw:
                seen.update(text.lower().split())
            if len(seen) > COUNTED:
                yield flush()
    if seen:
        yield flush()


def count_words(training: DataFrame, text_col: str = "text") -> DataFrame:
    """hash, kind (open class) and number of each word and of the end, over all training texts."""
    parts = map_frames(training.select(F.col(text_col).alias("text")), _counter, "hash long, kind int, n long")
    return parts.groupBy("hash").agg(F.min("kind").alias("kind"), F.sum("n").alias("n"))


@dataclass
class Vocabulary:
    """The known words (sorted by hash) with their counts and ids, and sums over all words."""

    hashes: np.ndarray
    counts: np.ndarray
    ids: np.ndarray
    tokens: int
    distinct: int
    #: Tokens and distinct words of each open class.
    open_tokens: np.ndarray
    open_distinct: np.ndarray
    closed_counts: np.ndarray

    def describe(self, words: list[bytes]) -> np.ndarray:
        out = np.zeros(len(words), _ROW)
        h = np.fromiter(map(word_hash, words), np.int64, len(words))
        kind = np.fromiter(map(open_class, words), np.int64, len(words))
        at = np.minimum(np.searchsorted(self.hashes, h), max(0, len(self.hashes) - 1))
        known = self.hashes[at] == h if len(self.hashes) else np.zeros(len(h), bool)
        n = np.where(known, self.counts[at], 0) if len(self.hashes) else np.zeros(len(h))
        ids = np.where(known, self.ids[at], -1) if len(self.hashes) else np.full(len(h), -1)
        out["hash"], out["kind"], out["known"] = h, kind, known
        out["id"] = np.where(ids >= 0, ids, CLOSED + kind)
        out["base"] = np.log10((n + 0.5) / (self.tokens + 0.5 * (self.distinct + 1)))
        out["inner"] = np.where(ids >= 0, 0.0, np.log10((n + 0.5) / (self.open_tokens[kind] + 0.5 * (self.open_distinct[kind] + 1))))
        return out


def vocabulary(counts: DataFrame, known: int = KNOWN) -> Vocabulary:
    # A histogram of the counts has a bounded number of steps; it tells from which count on the words fit.
    step = F.when(F.col("n") < 4096, F.col("n")).otherwise(F.lit(4096) + F.floor(F.log2("n") * 64)).cast("long")
    steps = sorted(((r["step"], r["words"]) for r in counts.groupBy(step.alias("step")).agg(F.count("*").alias("words")).collect()), reverse=True)
    fits = np.cumsum([w for _, w in steps]) <= known
    least = min((s for (s, _), fit in zip(steps, fits, strict=True) if fit), default=None)
    top = counts.where(step >= least if least is not None else F.lit(False)).select("hash", "kind", "n").toPandas().sort_values(["n", "hash"], ascending=[False, True], kind="stable")
    totals = counts.agg(F.sum("n").alias("n"), F.count("*").alias("v")).first()
    kinds = counts.groupBy("kind").agg(F.sum("n").alias("n"), F.count("*").alias("v")).toPandas()
    tokens, distinct = np.zeros(OPEN), np.zeros(OPEN)
    tokens[kinds["kind"]], distinct[kinds["kind"]] = kinds["n"], kinds["v"]
    closed = top.head(CLOSED)
    np.subtract.at(tokens, closed["kind"].to_numpy(), closed["n"].to_numpy())
    np.subtract.at(distinct, closed["kind"].to_numpy(), 1)
    ids = np.full(len(top), -1)
    ids[: len(closed)] = np.arange(len(closed))
    order = np.argsort(top["hash"].to_numpy(), kind="stable")
    closed_counts = np.zeros(CLOSED)
    closed_counts[: len(closed)] = closed["n"]
    return Vocabulary(top["hash"].to_numpy()[order], top["n"].to_numpy()[order], ids[order], totals["n"] or 0, totals["v"], tokens, distinct, closed_counts)


# --- network ----------------------------------------------------------------------------------


def fresh(vocab: Vocabulary) -> dict[str, np.ndarray]:
    """Random recurrent parts; outputs start as the unigram model."""
    rng = np.random.default_rng(5)
    draw = lambda *s: rng.normal(0, 1 / np.sqrt(s[0]), s).astype(np.float32)
    closed = vocab.closed_counts.reshape(CLOSED_CLASSES, CLASS_WORDS)
    groups = np.concatenate([closed.sum(1), vocab.open_tokens]) + 0.5
    inner = np.where(closed > 0, closed, 1e-6)
    return {
        "e": rng.normal(0, 0.3, (CLOSED + OPEN + 1, WIDTH)).astype(np.float32), "wx": draw(WIDTH, 3 * STATE), "b": np.zeros(3 * STATE, np.float32),
        "u": draw(STATE, 2 * STATE), "uc": draw(STATE, STATE),
        "wc": np.zeros((STATE, CLASSES), np.float32), "bc": np.log(groups / groups.sum()).astype(np.float32),
        "wo": np.zeros((CLOSED, STATE), np.float32), "bo": np.log(inner / inner.sum(1, keepdims=True)).ravel().astype(np.float32),
    }


START = CLOSED + OPEN


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return np.float32(0.5) * np.tanh(np.float32(0.5) * x) + np.float32(0.5)


def advance(p: dict, table: np.ndarray, before: np.ndarray, h: np.ndarray, tape: list | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(states (T, B, STATE), last state); `before` (T, B) are the tokens before, START resets the state.

    `tape`, if given, gets what the way back needs: the states that each step began with, gates,
    candidates, reset states, and which lanes went on.
    """
    states = np.empty((*before.shape, STATE), np.float32)
    go = (before != START).astype(np.float32)[:, :, None]
    # The input parts of all steps at once; each step turns its own into gates and candidates in place.
    gates, candidates = (np.ascontiguousarray(part)[before] for part in (table[:, : 2 * STATE], table[:, 2 * STATE :]))
    begun, reset = (np.empty_like(states), np.empty_like(states)) if tape is not None else (None, None)
    half = np.float32(0.5)
    for t in range(len(before)):
        h = h * go[t]
        rz, c = gates[t], candidates[t]
        rz += h @ p["u"]
        rz *= half
        np.tanh(rz, out=rz)
        rz *= half
        rz += half
        rh = rz[:, :STATE] * h
        c += rh @ p["uc"]
        np.tanh(c, out=c)
        if tape is not None:
            begun[t], reset[t] = h, rh
        new = np.subtract(c, h, out=states[t])
        new *= rz[:, STATE:]
        new += h
        h = new
    if tape is not None:
        tape += [begun, gates, candidates, reset, go]
    return states, h.copy()


def _softmax_step(s: np.ndarray, w: np.ndarray, b: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """Of the summed loss of choosing the sorted `at` by softmax(s @ w + b): gradients of w, b and s, and the loss.

    Probabilities are never written out: dividing by a row's total is left to the narrow side, and
    what the right choices take off comes from sums over runs of equal choices.
    """
    x = s @ w
    x += b
    own = x[np.arange(len(x)), at]
    np.exp(x, out=x)
    total = x @ np.ones(x.shape[1], x.dtype)
    part = 1 / total
    wide = np.empty((len(s), s.shape[1] + 1), np.float32)
    np.multiply(s, part[:, None], out=wide[:, :-1])
    wide[:, -1] = part
    grown = wide.T @ x
    counts = np.bincount(at, minlength=x.shape[1])
    chosen = np.flatnonzero(counts)
    grown[-1] -= counts
    grown[:-1, chosen] -= np.add.reduceat(s, (np.cumsum(counts) - counts)[chosen]).T
    turned = np.ascontiguousarray(w.T)
    ds = x @ turned
    ds *= part[:, None]
    ds -= turned[at]
    return grown[:-1], grown[-1], ds, float((np.log(total) - own).sum())


def _log_softmax_at(x: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The normalised entry of each row; logits stay far below where exp overflows, as states lie in -1..1."""
    own = x[np.arange(len(x)), at]
    return own - np.log(np.exp(x, out=x).sum(1))


def class_groups(target: np.ndarray) -> tuple[np.ndarray, list[tuple[int, slice]]]:
    """(class of each of the sorted targets, (closed class, its rows) of each closed class that occurs)."""
    group = np.where(target < CLOSED, target // CLASS_WORDS, target - CLOSED + CLOSED_CLASSES)
    cuts = np.searchsorted(group, np.arange(CLOSED_CLASSES + 1)).tolist()
    return group, [(k, slice(cuts[k], cuts[k + 1])) for k in range(CLOSED_CLASSES) if cuts[k + 1] > cuts[k]]


def log_probs(p: dict, states: np.ndarray, target: np.ndarray) -> np.ndarray:
    """Natural log P(target) of rows of states; of open words only their class."""
    order = np.argsort(target, kind="stable")
    states, target = states[order], target[order]
    group, closed = class_groups(target)
    found = _log_softmax_at(states @ p["wc"] + p["bc"], group)
    for k, rows in closed:
        part = slice(k * CLASS_WORDS, (k + 1) * CLASS_WORDS)
        found[rows] += _log_softmax_at(states[rows] @ p["wo"][part].T + p["bo"][part], target[rows] - k * CLASS_WORDS)
    out = np.empty_like(found)
    out[order] = found
    return out


def gradients(p: dict, before: np.ndarray, target: np.ndarray, h: np.ndarray) -> tuple[dict, np.ndarray, float]:
    """(gradients of the mean loss of a window, last state, loss); targets below 0 do not count."""
    tape: list = []
    table = p["e"] @ p["wx"] + p["b"]
    states, last = advance(p, table, before, h, tape)
    flat, want = states.reshape(-1, STATE), target.ravel()
    real = np.flatnonzero(want >= 0)
    real = real[np.argsort(want[real], kind="stable")]
    g = {k: np.zeros_like(v) for k, v in p.items()}
    dflat = np.zeros_like(flat)
    s, w = flat[real], want[real]
    scale = np.float32(1 / max(1, len(real)))
    group, closed = class_groups(w)
    dw, db, ds, loss = _softmax_step(s, p["wc"], p["bc"], group)
    g["wc"], g["bc"] = dw * scale, db * scale
    for k, rows in closed:
        part = slice(k * CLASS_WORDS, (k + 1) * CLASS_WORDS)
        dw, db, near, found = _softmax_step(s[rows], p["wo"][part].T, p["bo"][part], w[rows] - k * CLASS_WORDS)
        loss += found
        g["wo"][part], g["bo"][part] = dw.T * scale, db * scale
        ds[rows] += near
    dflat[real] = ds * scale
    dstates = dflat.reshape(states.shape)
    begun, gates, c, reset, go = tape
    r, z = gates[:, :, :STATE], gates[:, :, STATE:]
    # What a step's gradient is multiplied with does not depend on it, so all steps have it at once.
    to_z, to_c, to_r, stay = (c - begun) * z * (1 - z), z * (1 - c * c), begun * r * (1 - r), 1 - z
    drz, dc = np.empty_like(gates), np.empty_like(c)
    back, back_c = np.ascontiguousarray(p["u"].T), np.ascontiguousarray(p["uc"].T)
    dh = np.zeros_like(h)
    for t in range(len(before) - 1, -1, -1):
        dh += dstates[t]
        np.multiply(dh, to_c[t], out=dc[t])
        np.multiply(dh, to_z[t], out=drz[t, :, STATE:])
        drh = dc[t] @ back_c
        np.multiply(drh, to_r[t], out=drz[t, :, :STATE])
        drh *= r[t]
        dh *= stay[t]
        dh += drh
        dh += drz[t] @ back
        dh *= go[t]
    g["u"], g["uc"] = begun.reshape(-1, STATE).T @ drz.reshape(-1, 2 * STATE), reset.reshape(-1, STATE).T @ dc.reshape(-1, STATE)
    dgates = np.concatenate([drz, dc], axis=2)
    dtable = np.zeros_like(table)
    order = np.argsort(before.ravel(), kind="stable")
    tokens, first = np.unique(before.ravel()[order], return_index=True)
    dtable[tokens] = np.add.reduceat(dgates.reshape(-1, 3 * STATE)[order], first)
    g["e"], g["wx"], g["b"] = dtable @ p["wx"].T, p["e"].T @ dtable, dtable.sum(0)
    return g, last, loss * float(scale)


class Trainer:
    """Adam over windows whose lanes are consecutive parts of documents."""

    def __init__(self, p: dict, rate: float):
        self.p, self.rate, self.n = {k: v.copy() for k, v in p.items()}, rate, 0
        self.m, self.v = ({k: np.zeros_like(v) for k, v in p.items()} for _ in range(2))
        self.tokens = 0

    def window(self, before: np.ndarray, target: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, float]:
        g, last, loss = gradients(self.p, before, target, h)
        norm = np.sqrt(sum(float((x * x).sum()) for x in g.values()))
        self.n += 1
        for k, x in g.items():
            x *= min(1.0, 1.0 / (norm + 1e-9))
            self.m[k] += 0.1 * (x - self.m[k])
            self.v[k] += 0.005 * (x * x - self.v[k])
            self.p[k] -= (self.rate * (self.m[k] / (1 - 0.9**self.n)) / (np.sqrt(self.v[k] / (1 - 0.995**self.n)) + 1e-6)).astype(np.float32)
        self.tokens += int((target >= 0).sum())
        return last, loss


def lanes_of(ids: np.ndarray, ends: np.ndarray, width: int) -> tuple[list[list[int]], np.ndarray]:
    """(documents of each lane, longest lane first; tokens of each lane): the longest documents are dealt first."""
    size = np.diff(ends)
    heap = [(0, k) for k in range(min(width, len(size)))]
    held: list[list[int]] = [[] for _ in heap]
    for doc in np.argsort(-size, kind="stable"):
        load, k = heapq.heappop(heap)
        held[k].append(int(doc))
        heapq.heappush(heap, (load + int(size[doc]), k))
    loads = np.array([int(size[d].sum()) for d in map(np.array, held)], np.int64)
    order = np.argsort(-loads, kind="stable")
    return [held[k] for k in order], loads[order]


def streams(ids: np.ndarray, ends: np.ndarray, width: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Windows (tokens before, targets, places of the targets in `ids`), (T, B) each; B only shrinks, missing targets are -1."""
    held, loads = lanes_of(ids, ends, width)
    place = np.full((len(held), loads.max() if len(loads) else 0), -1, np.int32)
    for k, docs in enumerate(held):
        place[k, : loads[k]] = np.concatenate([np.arange(ends[d], ends[d + 1]) for d in docs])
    first = np.zeros(len(ids) + 1, bool)
    first[ends[:-1]] = True
    for t in range(0, place.shape[1], STEPS):
        live = int((loads > t).sum())
        at = place[:live, t : t + STEPS].T
        target = np.where(at >= 0, ids[at], -1)
        before = np.where(at < 0, START, np.where(first[at], START, ids[np.maximum(0, at - 1)]))
        yield before, target, at


def encode(table: WordTable, raw: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(rows of all tokens with an end after each text, offsets of the texts)."""
    ids, ends = table.encode([*raw, b""])
    ends = ends[:-1]
    out = np.empty(len(ids) + len(raw), _ROW)
    stop = ends[1:] + np.arange(len(raw))
    words = np.ones(len(out), bool)
    words[stop] = False
    if len(ids):
        out[words] = table.features(ids)
    out[stop] = table.describe([_END])[0]
    return out, np.concatenate([[0], stop + 1])


def train_seed(vocab: Vocabulary, texts: list, epochs: int = 4, width: int = 64) -> dict:
    trainer = Trainer(fresh(vocab), 0.01)
    table = WordTable(vocab.describe)
    for epoch in range(epochs):
        trainer.rate = 0.01 / (1 + epoch)
        for _, raw in blocks(texts):
            rows, ends = encode(table, raw)
            h = np.zeros((width, STATE), np.float32)
            for before, target, _ in streams(rows["id"].astype(np.int64), ends, width):
                h, _ = trainer.window(before, target, h[: before.shape[1]])
    return trainer.p


def _spread_windows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Runs of words spread evenly over each text, at most SEED_WINDOWS of SEED_WORDS words."""
    for batch in batches:
        rows = []
        for doc, text in zip(batch["doc_id"], batch["text"], strict=True):
            words = utf8(text).split()
            starts = range(0, len(words), SEED_WORDS)
            picked = starts if len(starts) <= SEED_WINDOWS else [starts[k * len(starts) // SEED_WINDOWS] for k in range(SEED_WINDOWS)]
            rows += [(doc, s, b" ".join(words[s : s + SEED_WORDS])) for s in picked]
        yield pd.DataFrame(rows, columns=["doc_id", "start", "text"])


def id_blocks(column: list[bytes], limit: int | None = None) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(index of the first document, ids, offsets) of runs of consecutive documents of up to HELD tokens."""
    at, held, size, limit = 0, [], 0, 2 * (limit or HELD)
    for i, raw in enumerate([*column, None]):
        if held and (raw is None or size + len(raw) > limit):
            yield at, np.frombuffer(b"".join(held), _ID), np.concatenate([[0], np.cumsum([len(x) // 2 for x in held])])
            at, held, size = i, [], 0
        if raw is not None:
            held.append(raw)
            size += len(raw)


def lanes_for(ends: np.ndarray) -> int:
    """As many lanes as the longest document lets be about equally long."""
    size = np.diff(ends)
    return int(np.clip(size.sum() // max(1, size.max()), 1, LANES))


def _local_trainer(p: dict, every: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        trainer = Trainer(p, 0.002)
        for batch in batches:
            column = list(batch["ids"])
            if every > 1:
                column = [raw[k : k + 2 * STEPS] for raw in column for k in range(0, len(raw), 2 * STEPS * every)]
            for _, ids, ends in id_blocks(column):
                width = lanes_for(ends)
                h = np.zeros((width, STATE), np.float32)
                for before, target, _ in streams(ids, ends, width):
                    h, _ = trainer.window(before, target, h[: before.shape[1]])
        if trainer.tokens:
            yield pd.DataFrame({"name": list(p), "weight": float(trainer.tokens), "v": [(trainer.p[k].ravel() * np.float64(trainer.tokens)).tolist() for k in p]})

    return run


def _added(rows: pd.DataFrame) -> pd.DataFrame:
    return pd.DataFrame({"name": [rows["name"].iloc[0]], "weight": [rows["weight"].sum()], "v": [np.sum(list(rows["v"]), axis=0)], "slot": [rows["slot"].iloc[0] // FAN]})


def average(encoded: DataFrame, p: dict, every: int = TRAIN_EVERY, scratch: Scratch | None = None) -> dict:
    """Parameters after one round of local training in every task over the `ids` of its documents, weighted by its tokens.

    The tasks' vectors are added up FAN at a time until FAN are left, so no task and not the driver
    ever holds more of them.
    """
    scratch = scratch or Scratch(encoded.sparkSession, "lm")
    schema = "name string, weight double, v array<double>, slot long"
    parts = map_frames(encoded.select("ids"), _local_trainer(p, every), "name string, weight double, v array<double>", 2 * HELD)
    rows = scratch.keep(parts.withColumn("slot", F.spark_partition_id().cast("long")))
    slots = (rows.agg(F.max("slot")).first()[0] or 0) + 1
    while slots > FAN:
        rows = scratch.keep(rows.groupBy("name", F.expr(f"slot div {FAN}")).applyInPandas(_added, schema))
        slots = -(-slots // FAN)
    sums = rows.toPandas()
    if not len(sums):
        return p
    return {name: (np.sum(list(own["v"]), axis=0) / own["weight"].sum()).astype(np.float32).reshape(p[name].shape) for name, own in sums.groupby("name")}


# --- scoring ----------------------------------------------------------------------------------


ENCODED = "doc_id long, held_out boolean, n_tokens long, known long, base double, inner double, rest array<struct<hash:long,kind:int,n:int>>, ids binary"


def _encoder(vocab: Vocabulary):
    """doc_id, held_out and text to what the vocabulary alone tells of a document, and its token ids."""
    model_id = uuid.uuid4().hex

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        table = kept(model_id, lambda: WordTable(vocab.describe, TABLED))
        for batch in batches:
            for at, raw in blocks(list(batch["text"])):
                rows, ends = encode(table, raw)
                known = rows["known"]
                add = lambda x: np.add.reduceat(x, ends[:-1])
                ids = rows["id"].astype(_ID).tobytes()
                own = slice(at, at + len(raw))
                yield pd.DataFrame(
                    {
                        "doc_id": batch["doc_id"].to_numpy()[own], "held_out": batch["held_out"].to_numpy()[own], "n_tokens": np.diff(ends),
                        "known": add(known.astype(np.int64)), "base": add(np.where(known, rows["base"], 0)), "inner": add(np.where(known, rows["inner"], 0)),
                        "rest": rare_words(rows, ends), "ids": [ids[2 * a : 2 * b] for a, b in zip(ends[:-1], ends[1:], strict=True)],
                    }
                )

    return run


def rare_words(rows: np.ndarray, ends: np.ndarray) -> list[list[tuple[int, int, int]]]:
    """(hash, kind, times) of the words of each document that not every task knows."""
    at = np.flatnonzero(~rows["known"])
    if not len(at):
        return [[] for _ in ends[1:]]
    doc, h = np.searchsorted(ends, at, side="right") - 1, rows["hash"][at]
    order = np.lexsort((h, doc))
    doc, h = doc[order], h[order]
    first = np.flatnonzero(np.concatenate([[True], (doc[1:] != doc[:-1]) | (h[1:] != h[:-1])]))
    found = list(zip(h[first].tolist(), rows["kind"][at[order[first]]].tolist(), np.diff(np.append(first, len(h))).tolist(), strict=True))
    cuts = np.searchsorted(doc[first], np.arange(len(ends))).tolist()
    return [found[a:b] for a, b in zip(cuts[:-1], cuts[1:], strict=True)]


def _network_scorer(p: dict | None):
    """Adds `model`, log10 P of a document without the words it does not know, to rows with ids and inner; ids are left out."""
    ln10 = np.log(10)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        gates = p["e"] @ p["wx"] + p["b"] if p else None
        for batch in batches:
            model = batch["inner"].to_numpy(np.float64, copy=True)
            for at, ids, ends in id_blocks(list(batch["ids"])) if p else ():
                found, width = np.zeros(len(ids), np.float32), lanes_for(ends)
                h = np.zeros((width, STATE), np.float32)
                for before, target, place in streams(ids, ends, width):
                    states, h = advance(p, gates, before, h[: before.shape[1]])
                    real = np.flatnonzero(target.ravel() >= 0)
                    found[place.ravel()[real]] = log_probs(p, states.reshape(-1, STATE)[real], target.ravel()[real]) / ln10
                model[at : at + len(ends) - 1] += np.add.reduceat(found, ends[:-1], dtype=np.float64)
            yield batch.drop(columns=["ids", "inner"]).assign(model=model)

    return run


def _scorer(vocab: Vocabulary, p: dict | None):
    """Both steps in a row."""
    first, then = _encoder(vocab), _network_scorer(p)
    return lambda batches: then(first(batches))


def score(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", remainder: int = HELD_OUT_REMAINDER, scratch: Scratch | None = None, seed_documents: int = SEED_DOCUMENTS, every: int = TRAIN_EVERY) -> DataFrame:
    """One row per document: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    scratch = scratch or Scratch(docs.sparkSession, "lm")
    held = docs.select(F.col(id_col).cast("long").alias("doc_id"), held_out(id_col, remainder).alias("held_out"), F.col(text_col).alias("text"))
    training = held.where("doc_id is not null and not held_out")
    counts = scratch.keep(count_words(training))
    vocab = vocabulary(counts)
    rows = scratch.keep(map_frames(held, _encoder(vocab), ENCODED).withColumn("row_id", F.monotonically_increasing_id()))
    model = None
    if vocab.tokens:
        ids = training.select("doc_id").orderBy(F.xxhash64("doc_id"), "doc_id").limit(seed_documents)
        # A bounded number of ids, and of windows of their texts, for the seed alone.
        chosen = training.join(F.broadcast(ids.distinct()), "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text"))
        seed = map_frames(chosen, _spread_windows, "doc_id long, start long, text binary").toPandas()
        model = average(rows.where("doc_id is not null and not held_out"), train_seed(vocab, list(seed.sort_values(["doc_id", "start", "text"], kind="stable")["text"])), every, scratch)
    # Words that not every task knows: their counts come by a join on the hash.
    rest = rows.select("row_id", F.explode("rest").alias("w")).select("row_id", F.col("w.hash").alias("hash"), F.col("w.kind").alias("kind"), F.col("w.n").alias("times"))
    kinds = F.array(*(F.lit(float(t + 0.5 * (d + 1))) for t, d in zip(vocab.open_tokens, vocab.open_distinct, strict=True)))
    c = F.coalesce("n", F.lit(0)) + 0.5
    found = rest.join(counts.select("hash", "n"), "hash", "left").groupBy("row_id").agg(
        F.sum(F.when(F.col("n").isNotNull(), F.col("times")).otherwise(0)).alias("more_known"),
        F.sum(F.col("times") * F.log10(c / F.lit(vocab.tokens + 0.5 * (vocab.distinct + 1)))).alias("more_base"),
        F.sum(F.col("times") * F.log10(c / F.element_at(kinds, F.col("kind") + 1))).alias("more_model"),
    )
    more = lambda name: F.coalesce(name, F.lit(0))
    scored = map_frames(rows.drop("rest"), _network_scorer(model), "doc_id long, held_out boolean, n_tokens long, known long, base double, row_id long, model double", 2 * HELD)
    out = scored.join(found, "row_id", "left")
    return out.select(
        "doc_id", "held_out", "n_tokens", (F.col("known") + more("more_known")).alias("n_known"), F.lit(vocab.tokens).cast("long").alias("train_tokens"),
        (F.col("base") + more("more_base")).alias("base_score"), (F.col("model") + more("more_model")).alias("score") if model else F.lit(0.0).alias("score"),
    )
