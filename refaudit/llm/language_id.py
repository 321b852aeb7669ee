"""Language identification by hierarchical discrimination.

Texts are bags of hashed byte n-grams. First the language family is predicted, by one linear support
vector machine for each family against all others; then one-versus-one machines separate the
languages of that family and vote with their margins. Families are those of a fixed table of language
codes; a learned language that is not in it is a family of its own. Every value of `lang` outside the
held-out fold is learned, however many there are.

Work at scale: training uses a documented sample of labelled rows (bounded for each language), whose
n-gram frequencies are made on the executors. The model grows with the number of families and with
the pairs of languages within one family, not with the documents. Scoring is one pass without a
shuffle, in which a text's margins are means of looked-up weights over all its n-grams; a family's
machines run for its own texts only.

Edge cases: a null text, or one without a letter, is `und` with score 0. A letter-bearing text
without n-grams (a single letter) gets the class that the biases favour. Without labelled rows every
text is `und`. Repeated rows and repeated or null doc_ids are scored each for itself; a null doc_id
or null lang trains nothing. Of equal votes the family, then the language, that sorts first wins. An empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refaudit.llm.frames import map_frames
from refaudit.llm.sampling import fold, held_out
from refaudit.llm.words import blocks, utf8

BINS = 1 << 12
ORDERS = (2, 3)
#: About so many labelled rows train the machines, shared evenly among the languages.
SAMPLE_ROWS = 1200
#: Of each language at least about so many rows train, however many languages there are.
LANGUAGE_ROWS = 8
_UNIT = 1_000_000
UNDETERMINED = "und"

# Families of languages by ISO 639-1 code.
FAMILIES = {
    "germanic": "af da de en fo fy is lb nb nl nn no sv yi",
    "romance": "an ca co es fr gl it la oc pt rm ro sc",
    "slavic": "be bg bs cs hr mk pl ru sh sk sl sr uk",
    "baltic": "lt lv",
    "celtic": "br cy ga gd gv kw",
    "uralic": "et fi hu se",
    "turkic": "az ba kk ky tk tr tt ug uz",
    "indic": "as bn gu hi mr ne or pa sa sd si ur",
    "iranian": "fa ku ps tg",
    "semitic": "am ar he mt ti",
    "dravidian": "kn ml ta te",
    "austronesian": "id jv mg mi ms su tl",
    "sinitic": "zh",
    "japonic": "ja",
    "koreanic": "ko",
}


def family_of(language: str) -> str:
    code = language.split("-")[0].split("_")[0].lower()
    return next((f for f, codes in FAMILIES.items() if code in codes.split()), f"own:{language}")


# A-Z become small; all other ASCII but letters becomes a space.
_PLAIN = bytes(b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def gram_sums(raw: list[bytes], weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(sums of weight rows over the n-grams of each text, numbers of n-grams)."""
    # Texts are framed by spaces and no n-gram crosses a frame, as each starts and ends inside one text.
    framed = [b" " + t.translate(_PLAIN) + b" " for t in raw]
    ends = np.concatenate([[0], np.cumsum([len(t) for t in framed])])
    x = np.frombuffer(b"".join(framed), np.uint8).astype(np.uint32)
    sums, counts = np.zeros((len(raw), weights.shape[1])), np.zeros(len(raw), np.int64)
    for n in ORDERS:
        code = x[: len(x) - n + 1].copy()
        for j in range(1, n):
            code = code * np.uint32(257) + x[j : len(x) - n + 1 + j]
        code *= np.uint32(2654435761)
        index = (code >> np.uint32(32 - 12)).astype(np.intp)
        last = np.maximum(ends[1:] - n + 1, ends[:-1])
        bounds = np.stack([ends[:-1], last], axis=1).ravel()
        keep = last > ends[:-1]
        for c in range(weights.shape[1]):
            value = np.append(weights[index, c], 0.0)
            sums[keep, c] += np.add.reduceat(value, np.minimum(bounds, len(value) - 1))[::2][keep]
        counts += np.where(keep, last - ends[:-1], 0)
    return sums, counts


def gram_frequencies(raw: bytes) -> np.ndarray:
    x = np.frombuffer(b" " + raw.translate(_PLAIN) + b" ", np.uint8).astype(np.uint32)
    out = np.zeros(BINS)
    for n in ORDERS:
        if len(x) >= n:
            code = x[: len(x) - n + 1].copy()
            for j in range(1, n):
                code = code * np.uint32(257) + x[j : len(x) - n + 1 + j]
            out += np.bincount((code * np.uint32(2654435761) >> np.uint32(32 - 12)).astype(np.intp), minlength=BINS)
    return out / max(1.0, out.sum())


@dataclass
class Machines:
    """Linear machines over the same n-grams: one column of weights and one bias for each."""

    weights: np.ndarray
    biases: np.ndarray

    def margins(self, raw: list[bytes]) -> np.ndarray:
        sums, counts = gram_sums(raw, self.weights)
        return sums / np.maximum(1, counts)[:, None] + self.biases


@dataclass
class Model:
    languages: list[str]
    families: list[str]
    #: One machine for each family against all others; one in all for two families, none for one.
    of_family: Machines
    #: For each family the numbers of its languages, its pairs of places among them, and the pairs' machines.
    inner: list[tuple[list[int], list[tuple[int, int]], Machines]]
    sharpness: float = 1.0

    def _sure(self, margins: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-self.sharpness * np.clip(margins, -30, 30)))

    def decide(self, raw: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(language numbers, scores in 0..1); the machines of a family run for its texts only."""
        if len(self.families) == 1:
            family, sure = np.zeros(len(raw), int), np.ones(len(raw))
        else:
            prob = self._sure(self.of_family.margins(raw))
            prob = np.concatenate([prob, 1 - prob], axis=1) if len(self.families) == 2 else prob
            family, sure = prob.argmax(1), prob.max(1) / np.maximum(1e-12, prob.sum(1))
        chosen, score = np.zeros(len(raw), int), np.zeros(len(raw))
        for k, (own, pairs, machines) in enumerate(self.inner):
            rows = np.flatnonzero(family == k)
            if not len(rows):
                continue
            if not pairs:
                chosen[rows], score[rows] = own[0], sure[rows]
                continue
            prob = self._sure(machines.margins([raw[r] for r in rows]))
            votes = np.zeros((len(rows), len(own)))
            for column, (a, b) in enumerate(pairs):
                votes[:, a] += prob[:, column]
                votes[:, b] += 1 - prob[:, column]
            best = votes.argmax(1)
            chosen[rows], score[rows] = np.array(own)[best], sure[rows] * votes.max(1) / (len(own) - 1)
        return chosen, np.clip(score, 0, 1)


def _svm(x: np.ndarray, y: np.ndarray, penalty: float = 1e-3, steps: int = 80) -> tuple[np.ndarray, float]:
    """Linear machine with squared hinge loss by accelerated gradient steps; y is +1 or -1, classes weigh the same."""
    y = y.astype(np.float32)
    share = np.where(y > 0, 0.5 / max(1, (y > 0).sum()), 0.5 / max(1, (y < 0).sum())).astype(np.float32)
    w, b = np.zeros(x.shape[1], np.float32), np.float32(0)
    probe = np.random.default_rng(1).normal(size=x.shape[1]).astype(np.float32)
    for _ in range(15):
        probe = x.T @ (share * (x @ probe))
        top = np.linalg.norm(probe)
        probe /= max(top, 1e-12)
    rate = 1 / (2 * (top + 1) + penalty)
    vw, vb, old = w, b, np.float32(1)
    for _ in range(steps):
        slack = np.maximum(0, 1 - y * (x @ vw + vb))
        pull = -2 * share * y * slack
        nw, nb = vw - rate * (x.T @ pull + penalty * vw), vb - rate * pull.sum()
        new = (1 + np.sqrt(1 + 4 * old * old)) / 2
        vw, vb, w, b, old = nw + (old - 1) / new * (nw - w), nb + (old - 1) / new * (nb - b), nw, nb, new
    return w, float(b)


def train(x: np.ndarray, languages: list[str]) -> Model:
    """`x`: n-gram frequencies, one row per text."""
    names = sorted(set(languages))
    families = sorted({family_of(k) for k in names})
    family = {k: families.index(family_of(k)) for k in names}
    spoken = np.array([names.index(k) for k in languages])
    own = np.array([family[k] for k in languages])
    x = x.astype(np.float32)
    scale = 1 / np.sqrt(x.mean(0) + np.float32(1e-5))
    norm = float(np.sqrt(((x * scale) ** 2).sum(1).mean())) or 1.0
    scaled = x * (scale / np.float32(norm))
    margins: list[np.ndarray] = []

    def machines(tasks: list[tuple[np.ndarray, np.ndarray]]) -> Machines:
        """Of (rows, which of them count as +1)."""
        weights, biases = np.zeros((x.shape[1], len(tasks)), np.float32), np.zeros(len(tasks))
        for column, (rows, first) in enumerate(tasks):
            y = np.where(first, 1.0, -1.0)
            w, bias = _svm(scaled[rows], y)
            weights[:, column], biases[column] = w * scale / norm, bias
            margins.append(y * (scaled[rows] @ w + bias))
        return Machines(weights, biases)

    every = np.arange(len(own))
    of_family = machines([(every, own == k) for k in range(len(families) if len(families) > 2 else len(families) - 1)])
    inner = []
    for k in range(len(families)):
        kin = [i for i, name in enumerate(names) if family[name] == k]
        pairs = list(combinations(range(len(kin)), 2))
        tasks = [(np.flatnonzero((spoken == kin[a]) | (spoken == kin[b])), kin[a]) for a, b in pairs]
        inner.append((kin, pairs, machines([(rows, spoken[rows] == first) for rows, first in tasks])))
    model = Model(names, families, of_family, inner)
    if margins:
        all_margins = np.concatenate(margins)
        model.sharpness = float(min((np.log1p(np.exp(-k * all_margins)).mean(), k) for k in (1, 2, 3, 4, 6, 8))[1])
    return model


def _featurise(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        raws = [raw for _, part in blocks(list(batch["text"])) for raw in part]
        if raws:
            yield pd.DataFrame({"doc_id": batch["doc_id"].to_numpy(), "label": [utf8(k).decode() for k in batch["label"]], "x": [gram_frequencies(r).astype(np.float32) for r in raws]})


def fit(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", lang_col: str = "lang", rows: int = SAMPLE_ROWS, least: int = LANGUAGE_ROWS) -> Model | None:
    """Learns from about `rows` documents outside the held-out fold, but `least` of each language; None if there is none."""
    usable = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), F.col(lang_col).alias("label"))
    usable = usable.where("doc_id is not null and label is not null and text is not null").where(fold("doc_id") != 0)
    toss = F.pmod(F.xxhash64("doc_id"), F.lit(_UNIT))
    counts = usable.groupBy(F.col("label").cast("string").alias("label")).agg(F.count("*").alias("n"), F.min(toss).alias("first")).collect()
    if not counts:
        return None
    per = max(least, rows // len(counts))
    # One row per language, each of which takes its first document at least. Of a repeated doc_id and language the smallest text enters.
    shares = docs.sparkSession.createDataFrame([(r["label"], max(-(-_UNIT * per // r["n"]), r["first"] + 1)) for r in counts], "label string, share long")
    picked = usable.withColumn("label", F.col("label").cast("string")).join(F.broadcast(shares), "label").where(toss < F.col("share"))
    picked = picked.groupBy("doc_id", "label").agg(F.min("text").alias("text"))
    sample = map_frames(picked, _featurise, "doc_id long, label string, x array<float>").toPandas()
    if not len(sample):
        return None
    order = np.lexsort((sample["doc_id"].to_numpy(np.int64), sample["label"].to_numpy(str)))
    return train(np.stack(sample["x"].to_numpy()[order]).astype(np.float32), [str(v) for v in sample["label"].to_numpy()[order]])


def _predictor(model: Model | None):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            texts = list(batch["text"])
            lang, score = np.full(len(texts), UNDETERMINED, object), np.zeros(len(texts))
            for at, raw in blocks(texts) if model else ():
                chosen, sure = model.decide(raw)
                lang[at : at + len(raw)], score[at : at + len(raw)] = [model.languages[c] for c in chosen], sure
            for i, text in enumerate(texts):
                if not any(map(str.isalpha, utf8(text).decode("utf-8", "replace"))):
                    lang[i], score[i] = UNDETERMINED, 0.0
            if len(texts):
                yield pd.DataFrame({"doc_id": batch["doc_id"].to_numpy(), "held_out": batch["held_out"].to_numpy(), "lang_pred": lang, "score": score})

    return run


def identify(docs: DataFrame, model: Model | None, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per document: doc_id, held_out, lang_pred, score."""
    held = docs.select(F.col(id_col).cast("long").alias("doc_id"), held_out(id_col).alias("held_out"), F.col(text_col).alias("text"))
    return map_frames(held, _predictor(model), "doc_id long, held_out boolean, lang_pred string, score double")
