"""Toxicity: a bidirectional gated recurrent network with attention pooling, trained in numpy.

Every word enters by a trained hashed word vector, a trained character vector (the mean of the vectors
of its hashed character n-grams, framed, so that beginnings and ends count), its own label log-odds,
and the log-odds of its n-grams. A text is read in overlapping windows
that cover it whole; in each window a forward and a backward gated recurrent unit run over the
words, attention pools their states, and a logit comes out. The document's logit is that of its
worst window, calibrated on rows of the sample together with the number of windows.

Training is multiple-instance: of a toxic document the window that looks worst so far is the
positive one, of others all sampled windows are negative. Log-odds of a training document are taken
without that document, so that rare words do not give their own label away.

Work at scale: labels enter through a bounded, documented sample, cut into a bounded number of
evenly spread windows on the executors; the network has a fixed size. Scoring is one pass without a
shuffle: what depends on a word alone is computed once for each word that a task sees, and windows
run through the network in batches.

Edge cases: a null or empty text, or one without words, has no window and the score of the lowest
logit seen by the calibration. Without labelled rows of both classes every score is the share of
label 1 in the sample (0 without any). A score equal to the cut is predicted
1. Repeated rows and repeated or null doc_ids are scored each for itself. An empty table gives an empty result; `reject` carries all other columns.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refaudit.llm.frames import map_frames, text_scores
from refaudit.llm.sampling import held_out, label_sample
from refaudit.llm.words import WordTable, blocks, utf8

WINDOW = 48
STRIDE = 36
WORD_WIDTH = 4
STATE = 8
WORD_BINS = 1 << 16
#: The upper 20 bits of an n-gram's hash.
GRAM_BINS = 1 << 20
GRAMS = (3, 4, 5, 6)
#: Bins and width of the trained n-gram vectors, and the orders that have them (the first so many of GRAMS).
CHAR_BINS, CHAR_WIDTH, CHAR_ORDERS = 1 << 15, 4, 2
#: Words whose inputs are made together.
CHUNK_WORDS = 20_000
#: About so many labelled rows of each class, and so many windows of each, train the network.
ROWS_PER_CLASS = 1200
#: Training windows of one text where all windows of all sampled texts are more than so many in sum; else all.
WINDOWS_PER_ROW, TRAIN_WINDOWS = 12, 16_384
BATCH = 2048
#: Distinct words whose inputs a scoring task holds, but for one block more.
TABLED = 150_000
#: Training documents that a word needs for a vector of its own, and the share of word vectors left out in training.
COMMON, DROPPED = 3, 0.3
#: Standard errors taken off a toxic count.
ERRORS = 1.5
CUT = 0.5
_STRIP = b".,;:!?\"'()"


def gram_index(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(bins of the n-grams that start at each byte of all framed words, one column for each order and -1 where a word has none; offsets of the words)."""
    framed = b"^" + b"$^".join(words) + b"$"
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 2
    ends = np.concatenate([[0], np.cumsum(sizes)])
    left = np.repeat(ends[1:], sizes) - np.arange(ends[-1])
    x = np.frombuffer(framed, np.uint8).astype(np.uint64)
    out = np.full((len(x), len(GRAMS)), -1, np.int32)
    code = np.zeros(len(x), np.uint64)
    padded = np.concatenate([x, np.zeros(max(GRAMS), np.uint64)])
    for n in range(max(GRAMS)):
        code = code * np.uint64(0x100000001B3) + padded[n : n + len(x)] + np.uint64(1)
        if n + 1 in GRAMS:
            mixed = (code ^ (code >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
            out[:, GRAMS.index(n + 1)] = np.where(left > n, (mixed >> np.uint64(44)).astype(np.int32), -1)
    return out, ends


def word_bins(words: list[bytes]) -> np.ndarray:
    return np.fromiter((xxhash.xxh32_intdigest(w.strip(_STRIP)) % WORD_BINS for w in words), np.int64, len(words))


def log_odds(toxic: np.ndarray, clean: np.ndarray, share: float, weight: float = 3.0) -> np.ndarray:
    """Smoothed log-odds of label 1 against the prior, from document counts; of the toxic count only what a
    sampling error would leave counts, since the greatest of many is looked at."""
    sure = np.maximum(0, toxic - ERRORS * np.sqrt(toxic))
    return np.log((sure + weight * share) / (clean + weight * (1 - share))) - np.log(share / (1 - share))


class CharGrams:
    """The trained n-grams of each word: those that enough training documents have."""

    def __init__(self, grams: np.ndarray, ends: np.ndarray, common: np.ndarray):
        own = grams[:, :CHAR_ORDERS]
        held = (own >= 0) & common[own]
        self.flat = (own[held] % CHAR_BINS).astype(np.uint16)
        self.ends = np.concatenate([[0], np.cumsum(np.add.reduceat(held.sum(1), ends[:-1]))]) if len(ends) > 1 else np.zeros(1, np.int64)

    def of(self, words: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(bins of all n-grams of `words`, place in `words` of each, number of each word)."""
        sizes = self.ends[words + 1] - self.ends[words]
        at = np.repeat(self.ends[words] - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
        return self.flat[at].astype(np.int64), np.repeat(np.arange(len(words)), sizes), sizes

    def vectors(self, table: np.ndarray, words: np.ndarray) -> np.ndarray:
        """Mean n-gram vector of each of `words`; zeros without n-grams."""
        index, _, sizes = self.of(words)
        out, held = np.zeros((len(words), table.shape[1]), np.float32), sizes > 0
        if len(index):
            out[held] = np.add.reduceat(table[index], (np.cumsum(sizes) - sizes)[held]) / sizes[held, None]
        return out

    def spread(self, pull: np.ndarray, words: np.ndarray) -> np.ndarray:
        """Gradient of the n-gram vectors from those of the means of `words`."""
        index, owner, sizes = self.of(words)
        share = pull / np.maximum(1, sizes)[:, None]
        return np.stack([np.bincount(index, weights=share[owner, k], minlength=CHAR_BINS) for k in range(pull.shape[1])], axis=1).astype(np.float32)


def inputs(words: list[bytes], word_odds: np.ndarray, gram_odds: np.ndarray, indexed: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(bins of the words, their fixed inputs: own log-odds, greatest and mean log-odds of their n-grams)."""
    bins = word_bins(words)
    grams, ends = indexed or gram_index(words)
    odds = np.append(gram_odds, np.float32(0))[grams]
    held = grams >= 0
    top = np.where(held, odds, np.float32(-9)).max(1)
    n = np.add.reduceat(held.sum(1), ends[:-1])
    fixed = np.empty((len(words), 3), np.float32)
    fixed[:, 0] = word_odds[bins]
    fixed[:, 1] = np.maximum.reduceat(top, ends[:-1])
    fixed[:, 2] = np.add.reduceat(odds.sum(1), ends[:-1]) / np.maximum(1, n)
    return bins, fixed


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return np.float32(0.5) * np.tanh(np.float32(0.5) * x) + np.float32(0.5)


def run_unit(gates: np.ndarray, u: np.ndarray, uc: np.ndarray, mask: np.ndarray, keep: bool = False):
    """States (T, B, STATE) of one unit over its input parts `gates` (T, B, 3 * STATE); with what training needs, if asked."""
    steps, size, _ = gates.shape
    h = np.zeros((size, STATE), np.float32)
    states = np.empty((steps, size, STATE), np.float32)
    tape = []
    for t in range(steps):
        rz = _sigmoid(gates[t, :, : 2 * STATE] + h @ u)
        r, z = rz[:, :STATE], rz[:, STATE:]
        rh = r * h
        c = np.tanh(gates[t, :, 2 * STATE :] + rh @ uc)
        new = h + mask[t] * z * (c - h)
        if keep:
            tape.append((h, r, z, c, rh))
        states[t] = h = new
    return (states, tape) if keep else states


@dataclass
class Network:
    base: float = 0.0
    word_odds: np.ndarray | None = None
    gram_odds: np.ndarray | None = None
    #: Which n-grams have trained vectors; with it `p` has "chars" (the vectors) and "wg" (their weights).
    common: np.ndarray | None = None
    p: dict[str, np.ndarray] = field(default_factory=dict)
    #: Calibrated logit = a * worst logit + b + c * log(windows).
    calibration: tuple[float, float, float] = (1.0, 0.0, 0.0)
    floor: float = -10.0

    def project(self, words: list[bytes]) -> np.ndarray:
        """Input parts of both units for each word."""
        out = np.empty((len(words), len(self.p["b"])), np.float32)
        for at in range(0, len(words), CHUNK_WORDS):
            part = words[at : at + CHUNK_WORDS]
            indexed = gram_index(part)
            bins, fixed = inputs(part, self.word_odds, self.gram_odds, indexed)
            own = np.concatenate([fixed, self.p["words"][bins]], axis=1) @ self.p["w"] + self.p["b"]
            if self.common is not None:
                own += CharGrams(*indexed, self.common).vectors(self.p["chars"], np.arange(len(part))) @ self.p["wg"]
            out[at : at + len(part)] = own
        return out

    def logits(self, projected: np.ndarray, mask: np.ndarray) -> np.ndarray:
        """Logits of windows: `projected` is (T, B, 6 * STATE), `mask` (T, B, 1)."""
        p, k = self.p, 3 * STATE
        ahead = run_unit(projected[:, :, :k], p["u0"], p["c0"], mask)
        back = run_unit(projected[::-1, :, k:], p["u1"], p["c1"], mask[::-1])[::-1]
        heat = ahead @ p["att"][:STATE] + back @ p["att"][STATE:] + np.float32(1e4) * (mask[:, :, 0] - 1)
        heat = np.exp(heat - heat.max(0))
        heat /= heat.sum(0)
        pooled = np.concatenate([np.einsum("tb,tbs->bs", heat, ahead), np.einsum("tb,tbs->bs", heat, back)], axis=1)
        return pooled @ p["out"] + p["bias"]

    def probability(self, worst: np.ndarray, windows: np.ndarray) -> np.ndarray:
        a, b, c = self.calibration
        return 1 / (1 + np.exp(-np.clip(a * worst + b + c * np.log(np.maximum(1, windows)), -40, 40)))


def window_starts(n: int) -> range:
    """Starts of the overlapping windows that cover n words."""
    return range(0, max(1, n - (WINDOW - STRIDE)), STRIDE) if n else range(0)


def _window_numbers(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        yield pd.DataFrame({"n": [len(window_starts(len(utf8(text).split()))) for text in batch["text"]]})


def windows_per_row(numbers: list[int], total: int | None = None) -> int:
    """How many windows of each text train: as many as keep their sum within TRAIN_WINDOWS, but WINDOWS_PER_ROW at least."""
    n, total = np.sort(np.asarray(numbers, np.int64)), TRAIN_WINDOWS if total is None else total
    if n.sum() <= total:
        return max(WINDOWS_PER_ROW, int(n[-1]) if len(n) else 0)
    sums = np.concatenate([[0], np.cumsum(n)[:-1]])
    left = np.arange(len(n), 0, -1)
    # Up to the first text that its own number would not fit, all are taken whole; the rest share what is left.
    k = int(np.argmax(sums + n * left > total))
    return max(WINDOWS_PER_ROW, int((total - sums[k]) // left[k]))


def _windows(batches: Iterator[pd.DataFrame], most: int) -> Iterator[pd.DataFrame]:
    for batch in batches:
        rows = []
        for (doc, label), text in zip(zip(batch["doc_id"], batch["label"], strict=True), batch["text"], strict=True):
            words = utf8(text).lower().split()
            starts = window_starts(len(words))
            picked = starts if len(starts) <= most else [starts[k * len(starts) // most] for k in range(most)]
            rows += [(doc, label, s, b" ".join(words[s : s + WINDOW])) for s in picked]
        yield pd.DataFrame(rows, columns=["doc_id", "label", "start", "words"])


def _adam(p: dict, grads: dict, state: dict, rate: float) -> None:
    state["n"] = state.get("n", 0) + 1
    for k, g in grads.items():
        m, v = state.setdefault(k, (np.zeros_like(p[k]), np.zeros_like(p[k])))
        m += 0.1 * (g - m)
        v += 0.01 * (g * g - v)
        p[k] -= (rate * (m / (1 - 0.9 ** state["n"])) / (np.sqrt(v / (1 - 0.99 ** state["n"])) + 1e-6)).astype(np.float32)


def _back_unit(dstates: np.ndarray, tape: list, u: np.ndarray, uc: np.ndarray, mask: np.ndarray):
    """Gradients of the input parts and of both matrices, through all steps of the window."""
    steps = len(tape)
    dgates = np.empty((*dstates.shape[:2], 3 * STATE), np.float32)
    du, duc = np.zeros_like(u), np.zeros_like(uc)
    dh = np.zeros(dstates.shape[1:], np.float32)
    for t in range(steps - 1, -1, -1):
        h, r, z, c, rh = tape[t]
        dh = dh + dstates[t]
        m = mask[t]
        dz = m * dh * (c - h) * z * (1 - z)
        dc = m * dh * z * (1 - c * c)
        drh = dc @ uc.T
        dr = drh * h * r * (1 - r)
        drz = np.concatenate([dr, dz], axis=1)
        du += h.T @ drz
        duc += rh.T @ dc
        dgates[t, :, : 2 * STATE], dgates[t, :, 2 * STATE :] = drz, dc
        dh = dh * (1 - m * z) + drh * r + drz @ u.T
    return dgates, du, duc


def _step(net: Network, x: np.ndarray, bins: np.ndarray, mask: np.ndarray, y: np.ndarray, weigh: np.ndarray, chars: np.ndarray | None = None) -> dict[str, np.ndarray]:
    """Gradients of the weighted logistic loss of a batch: `x` (T, B, inputs), `bins` (T, B).

    With `chars` (T, B, CHAR_WIDTH), the words' character vectors, also that of "wg" and, as "chars",
    that of the vectors themselves.
    """
    p, k = net.p, 3 * STATE
    gates = x @ p["w"] + p["b"]
    if chars is not None:
        gates = gates + chars @ p["wg"]
    ahead, tape0 = run_unit(gates[:, :, :k], p["u0"], p["c0"], mask, keep=True)
    turned, tape1 = run_unit(gates[::-1, :, k:], p["u1"], p["c1"], mask[::-1], keep=True)
    both = np.concatenate([ahead, turned[::-1]], axis=2)
    heat = both @ p["att"] + np.float32(1e4) * (mask[:, :, 0] - 1)
    heat = np.exp(heat - heat.max(0))
    heat /= heat.sum(0)
    pooled = np.einsum("tb,tbs->bs", heat, both)
    pull = (weigh * (_sigmoid(pooled @ p["out"] + p["bias"]) - y) / len(y)).astype(np.float32)
    dpooled = pull[:, None] * p["out"]
    inner = np.einsum("bs,tbs->tb", dpooled, both)
    dheat = heat * (inner - (heat * inner).sum(0))
    dboth = heat[:, :, None] * dpooled + dheat[:, :, None] * p["att"]
    d0, du0, dc0 = _back_unit(dboth[:, :, :STATE], tape0, p["u0"], p["c0"], mask)
    d1, du1, dc1 = _back_unit(dboth[::-1, :, STATE:], tape1, p["u1"], p["c1"], mask[::-1])
    dgates = np.concatenate([d0, d1[::-1]], axis=2)
    flat = dgates.reshape(-1, dgates.shape[2])
    dwords = np.zeros_like(p["words"])
    np.add.at(dwords, bins.ravel(), (flat @ p["w"].T)[:, 3:])
    more = {} if chars is None else {"wg": chars.reshape(-1, chars.shape[2]).T @ flat, "chars": (flat @ p["wg"].T).reshape(chars.shape)}
    return more | {"w": x.reshape(-1, x.shape[2]).T @ flat, "b": flat.sum(0), "u0": du0, "c0": dc0, "u1": du1, "c1": dc1, "att": np.einsum("tb,tbs->s", dheat, both), "out": pooled.T @ pull, "bias": np.array([pull.sum()], np.float32), "words": dwords}


def _counts(docs: list[np.ndarray], bins: int) -> np.ndarray:
    return np.bincount(np.concatenate(docs), minlength=bins).astype(np.float32) if docs else np.zeros(bins, np.float32)


def train(sample: pd.DataFrame, epochs: int = 10, batch: int = 128, rate: float = 0.01) -> Network:
    """`sample`: doc_id, label, start, words of the windows."""
    net = Network(float(sample.groupby("doc_id")["label"].first().mean()) if len(sample) else 0.0)
    if sample["label"].nunique() < 2:
        return net
    rng = np.random.default_rng(3)
    vocabulary: dict[bytes, int] = {}
    coded = [np.array([vocabulary.setdefault(w, len(vocabulary)) for w in text.split()], np.int32) for text in sample["words"]]
    words = list(vocabulary)
    bins = word_bins(words)
    grams, ends = gram_index(words)
    labels, docs = sample["label"].to_numpy(np.float32), sample["doc_id"].to_numpy()
    owner = np.unique(docs, return_inverse=True)[1]
    of_doc = [np.flatnonzero(owner == d) for d in range(owner.max() + 1)] if len(owner) < 2000 else np.split(np.argsort(owner, kind="stable"), np.cumsum(np.bincount(owner))[:-1])
    truth = np.array([labels[w[0]] for w in of_doc])
    seen = [np.unique(np.concatenate([coded[i] for i in w])) for w in of_doc]
    word_docs = [np.unique(bins[s]) for s in seen]
    gram_docs = [(g := np.unique(np.concatenate([grams[ends[i] : ends[i + 1]].ravel() for i in s])))[g >= 0] for s in seen]
    share = float(np.clip(truth.mean(), 1e-3, 1 - 1e-3))
    count = {(kind, y): _counts([d for d, t in zip(of, truth, strict=True) if t == y], size) for kind, of, size in (("w", word_docs, WORD_BINS), ("g", gram_docs, GRAM_BINS)) for y in (0, 1)}
    net.word_odds = log_odds(count["w", 1], count["w", 0], share).astype(np.float32)
    net.gram_odds = log_odds(count["g", 1], count["g", 0], share).astype(np.float32)
    net.common = count["g", 0] + count["g", 1] >= COMMON
    char_grams = CharGrams(grams, ends, net.common)
    del gram_docs, grams
    # A training document sees the counts without itself.
    less = {y: [log_odds(np.maximum(0, count[k, 1] - y), np.maximum(0, count[k, 0] - (1 - y)), share).astype(np.float32) for k in ("w", "g")] for y in (0, 1)}
    fixed = {y: inputs(words, *less[y])[1] for y in (0, 1)}

    size = len(sample)
    ids, mask = np.zeros((WINDOW, size), np.int32), np.zeros((WINDOW, size, 1), np.float32)
    for i, c in enumerate(coded):
        ids[: len(c), i], mask[: len(c), i] = c, 1
    x = np.where(labels[None, :, None] == 1, fixed[1][ids], fixed[0][ids])
    init = lambda *s: rng.normal(0, 1 / np.sqrt(s[0]), s).astype(np.float32)
    net.p = {"words": rng.normal(0, 0.05, (WORD_BINS, WORD_WIDTH)).astype(np.float32), "w": init(3 + WORD_WIDTH, 6 * STATE), "b": np.zeros(6 * STATE, np.float32), "att": init(2 * STATE), "out": init(2 * STATE), "bias": np.zeros(1, np.float32)}
    net.p |= {f"u{d}": init(STATE, 2 * STATE) for d in (0, 1)} | {f"c{d}": init(STATE, STATE) for d in (0, 1)}
    net.p |= {"chars": rng.normal(0, 0.05, (CHAR_BINS, CHAR_WIDTH)).astype(np.float32), "wg": init(CHAR_WIDTH, 6 * STATE)}
    # Words of fewer training documents have no vector of their own, so rare words cannot be learnt by heart.
    common = count["w", 0] + count["w", 1] >= COMMON
    net.p["words"][~common] = 0
    worst = (x[:, :, 0] * mask[:, :, 0]).max(0) + (x[:, :, 1] * mask[:, :, 0]).max(0)

    def batch_logits() -> np.ndarray:
        out = np.empty(size, np.float32)
        known = np.concatenate([char_grams.vectors(net.p["chars"], np.arange(at, min(len(words), at + CHUNK_WORDS))) for at in range(0, len(words), CHUNK_WORDS)])
        for at in range(0, size, BATCH):
            part = slice(at, at + BATCH)
            full = np.concatenate([x[:, part], net.p["words"][bins[ids[:, part]]]], axis=2)
            out[part] = net.logits(full @ net.p["w"] + net.p["b"] + known[ids[:, part]] @ net.p["wg"], mask[:, part])
        return out

    state: dict = {}
    toxic = [w for w, t in zip(of_doc, truth, strict=True) if t == 1]
    clean = np.flatnonzero(labels == 0)
    for epoch in range(epochs):
        positive = np.array([w[worst[w].argmax()] for w in toxic])
        hard = clean[np.argsort(-worst[clean])[: len(positive)]]
        negative = np.unique(np.concatenate([hard, rng.choice(clean, min(len(clean), 3 * len(positive)), replace=False)]))
        chosen = rng.permutation(np.concatenate([positive, negative]))
        weigh = np.where(labels == 1, 0.5 * len(chosen) / len(positive), 0.5 * len(chosen) / len(negative)).astype(np.float32)
        for at in range(0, len(chosen), batch):
            rows = chosen[at : at + batch]
            b = bins[ids[:, rows]]
            seen_now = (rng.random(b.shape) > DROPPED).astype(np.float32)[:, :, None]
            full = np.concatenate([x[:, rows], net.p["words"][b] * seen_now], axis=2).astype(np.float32)
            own, place = np.unique(ids[:, rows], return_inverse=True)
            place = place.reshape(b.shape)
            kept_now = (rng.random(b.shape) > DROPPED).astype(np.float32)[:, :, None]
            grads = _step(net, full, b, mask[:, rows], labels[rows], weigh[rows], char_grams.vectors(net.p["chars"], own)[place] * kept_now)
            grads["words"][~common] = 0
            pull = grads["chars"] * kept_now
            grads["chars"] = char_grams.spread(np.stack([np.bincount(place.ravel(), weights=pull[:, :, k].ravel(), minlength=len(own)) for k in range(CHAR_WIDTH)], axis=1), own)
            _adam(net.p, grads, state, rate * (1 - epoch / (epochs + 1)))
        worst = batch_logits()
    top = np.array([worst[w].max() for w in of_doc])
    net.calibration = _calibrate(top, np.array([len(w) for w in of_doc]), truth)
    net.floor = float(top.min())
    return net


def _calibrate(top: np.ndarray, windows: np.ndarray, y: np.ndarray) -> tuple[float, float, float]:
    """Newton steps of a ridge logistic regression on (logit, 1, log windows), with both classes weighing the same."""
    f = np.stack([top, np.ones(len(top)), np.log(windows)], axis=1).astype(np.float64)
    weigh = np.where(y == 1, 0.5 / y.mean(), 0.5 / (1 - y.mean()))
    w = np.array([1.0, 0.0, 0.0])
    prior = np.diag([0.5, 0.5, 2.0])
    for _ in range(30):
        q = 1 / (1 + np.exp(-np.clip(f @ w, -30, 30)))
        grad = f.T @ (weigh * (q - y)) + prior @ (w - np.array([1.0, 0, 0]))
        step = np.linalg.solve((f * (weigh * q * (1 - q))[:, None]).T @ f + prior, grad)
        w = w - np.clip(step, -2, 2)
    return float(w[0]), float(w[1]), float(w[2])


def worst_windows(net: Network, texts: list, table: WordTable) -> tuple[np.ndarray, np.ndarray]:
    """(logit of the worst window, number of windows) of each text, over all its overlapping windows."""
    worst, windows = np.full(len(texts), net.floor, np.float32), np.zeros(len(texts), np.int64)
    for at, raw in blocks(texts):
        ids, ends = table.encode(raw)
        sizes = np.diff(ends)
        starts = [np.arange(n)[:: STRIDE][: len(window_starts(n))] for n in sizes]
        counts = np.fromiter(map(len, starts), np.int64, len(starts))
        windows[at : at + len(raw)] = counts
        if not counts.sum():
            continue
        first = np.concatenate(starts) + np.repeat(ends[:-1], counts)
        length = np.minimum(WINDOW, np.repeat(ends[1:], counts) - first)
        found = np.empty(len(first), np.float32)
        order = np.argsort(length, kind="stable")
        steps = np.arange(WINDOW)[:, None]
        for k in range(0, len(order), BATCH):
            rows = order[k : k + BATCH]
            longest = length[rows].max()
            take = np.minimum(first[rows] + steps[:longest], len(ids) - 1)
            mask = (steps[:longest] < length[rows]).astype(np.float32)[:, :, None]
            found[rows] = net.logits(table.rows[ids[take]], mask)
        held = np.flatnonzero(counts)
        worst[at + held] = np.maximum.reduceat(found, (np.cumsum(counts) - counts)[held])
    return worst, windows


def _scorer(net: Network):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        table = WordTable(net.project, TABLED)
        for batch in batches:
            texts = list(batch["text"])
            if texts:
                score = net.probability(*worst_windows(net, texts, table)) if net.p else np.full(len(texts), net.base)
                yield pd.DataFrame({"doc_id": batch["doc_id"].to_numpy(), "held_out": batch["held_out"].to_numpy(), "score": score})

    return run


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "toxic", text_col: str = "text", id_col: str = "doc_id", rows: int = ROWS_PER_CLASS) -> Network:
    """Trains on a bounded sample of labelled documents outside the held-out fold."""
    sample = label_sample(labels, label_col, rows)
    held = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    # The sample has a bounded number of narrow rows; a repeated doc_id enters once, with its smallest text.
    chosen = held.join(F.broadcast(sample), "doc_id").groupBy("doc_id").agg(F.max("label").alias("label"), F.min("text").alias("text"))
    most = windows_per_row([r["n"] for r in map_frames(chosen.select("text"), _window_numbers, "n long").collect()])
    cut = map_frames(chosen, lambda frames: _windows(frames, most), "doc_id long, label int, start long, words binary").toPandas()
    return train(cut.sort_values(["doc_id", "start", "words"], kind="stable").reset_index(drop=True))


def score(docs: DataFrame, net: Network, cut: float = CUT, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per document: doc_id, held_out, score, predicted."""
    held = docs.select(F.col(id_col).cast("long").alias("doc_id"), held_out(id_col).alias("held_out"), F.col(text_col).alias("text"))
    scored = map_frames(held, _scorer(net), "doc_id long, held_out boolean, score double")
    return scored.withColumn("predicted", (F.col("score") >= cut).cast("int"))


def reject(docs: DataFrame, net: Network, cut: float = CUT, text_col: str = "text") -> DataFrame:
    """The rows of `docs` whose score is below `cut`, with all their columns."""

    def start():
        table = WordTable(net.project, TABLED)
        return lambda texts: net.probability(*worst_windows(net, texts, table)) if net.p else np.full(len(texts), net.base)

    return docs.where(text_scores(docs.sparkSession, start)(F.col(text_col)) < cut)
