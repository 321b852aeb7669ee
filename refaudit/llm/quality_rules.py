"""Quality rules: hashed n-gram log-likelihood ratio of a trusted target against the raw corpus.

Words and word pairs of whole texts fall into a fixed number of bins; two multinomials with additive
smoothing are counted, one over all documents and one over all documents with a trusted label. A
document's score is its mean log ratio per n-gram (so length does not count), and every document is
kept or not by one fixed threshold, after base rules on its length and repetition.

Work at scale: counting has one table of bins in each task, whose non-zero rows are summed by Spark;
the model has a fixed size whatever the corpus. The raw counts take one pass. The trusted ids are
broadcast in blocks of bounded size, one pass over the documents for each, so no text is shuffled.
Scoring is one pass without a shuffle.

Edge cases: a null text has no words and fails the base rules, as does an empty one; its score is 0.
Labels with null or repeated doc_ids add nothing; without any trusted document both multinomials
are taken as equal, so that only the base rules decide. Rows with repeated or null doc_ids are
scored each for itself. An empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refaudit.llm.frames import map_frames
from refaudit.llm.words import WordTable, blocks, per_text

BINS = 1 << 16
SMOOTHING = 0.5
THRESHOLD = -0.15
#: Trusted ids that are broadcast at once, about.
BLOCK_IDS = 1 << 20
MIN_WORDS = 50
MAX_REPEAT_PERCENT = 50
SYMBOLS = b"#*$%&|<>"
BASE = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"


def _describe(words: list[bytes]) -> np.ndarray:
    """(64-bit hash, code points, symbols) of each word."""
    out = np.empty((len(words), 3), np.int64)
    for i, w in enumerate(words):
        tail = 0 if w.isascii() else sum(0x80 <= b < 0xC0 for b in w)
        out[i] = xxhash.xxh64_intdigest(w) - (1 << 63), len(w) - tail, 0 if w.isalnum() else sum(map(w.count, _EACH))
    return out


_EACH = [bytes([b]) for b in SYMBOLS]


def gram_bins(hashes: np.ndarray, ends: np.ndarray, bins: int = BINS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bins of words, bins of word pairs at their first word, and which pairs lie in one text."""
    h = hashes.astype(np.uint64)
    mixed = h[:-1] * np.uint64(0x9E3779B97F4A7C15) + h[1:] * np.uint64(0xC2B2AE3D27D4EB4F) if len(h) > 1 else np.empty(0, np.uint64)
    mixed ^= mixed >> np.uint64(29)
    mixed *= np.uint64(0xBF58476D1CE4E5B9)
    inside = np.ones(len(mixed), bool)
    inside[(ends[1:-1][(ends[1:-1] > 0) & (ends[1:-1] < len(h))]) - 1] = False
    one = (h * np.uint64(0x94D049BB133111EB) >> np.uint64(40)).astype(np.int64) % bins
    return one, (mixed >> np.uint64(40)).astype(np.int64) % bins, inside


def _counter(bins: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        table, total = WordTable(_describe), np.zeros(bins, np.int64)
        for batch in batches:
            for _, raw in blocks(list(batch["text"])):
                ids, ends = table.encode(raw, lower=False)
                if len(ids):
                    one, two, inside = gram_bins(table.features(ids)[:, 0], ends, bins)
                    total += np.bincount(one, minlength=bins) + np.bincount(two[inside], minlength=bins)
        found = np.flatnonzero(total)
        yield pd.DataFrame({"bin": found, "n": total[found]})

    return run


def count_grams(docs: DataFrame, text_col: str = "text", bins: int = BINS) -> np.ndarray:
    """Counts of all n-grams of all texts by bin; the result has `bins` entries for any corpus."""
    found = map_frames(docs.select(F.col(text_col).alias("text")), _counter(bins), "bin long, n long").groupBy("bin").agg(F.sum("n").alias("n")).toPandas()
    out = np.zeros(bins)
    out[found["bin"].to_numpy(np.int64)] = found["n"].to_numpy(np.float64)
    return out


def fit(docs: DataFrame, labels: DataFrame, text_col: str = "text", id_col: str = "doc_id", bins: int = BINS, block_ids: int = BLOCK_IDS) -> np.ndarray:
    """Log ratio of each bin. `labels` has doc_id and quality; quality 1 marks the trusted documents."""
    raw = count_grams(docs, text_col, bins)
    trusted = labels.where("quality = 1").select(F.col("doc_id").cast("long").alias("__id")).where("__id is not null").distinct()
    n = -(-trusted.count() // block_ids)
    held, target = docs.withColumn("__id", F.col(id_col).cast("long")), np.zeros(bins)
    for k in range(n):
        # A bounded number of ids: texts stay where they are.
        block = trusted.where(F.pmod(F.xxhash64("__id"), F.lit(n)) == k)
        target += count_grams(held.join(F.broadcast(block), "__id", "left_semi"), text_col, bins)
    if not target.sum():
        return np.zeros(bins)
    smooth = lambda c: np.log((c + SMOOTHING) / (c.sum() + SMOOTHING * bins))
    return smooth(target) - smooth(raw)


def repeated(ids: np.ndarray) -> int:
    """Words of a text that lie in a window of three words found twice or more in it."""
    if len(ids) < 4:
        return 0
    if ids.max() >= 1 << 21:
        ids = np.unique(ids, return_inverse=True)[1]
    x = ids.astype(np.int64)
    if x.max() >= 1 << 21:  # over two million different words in one text
        pair = np.unique((x[:-1] << 31) | x[1:], return_inverse=True)[1].astype(np.int64)
        codes = (pair[:-1] << 31) | x[2:]
    else:
        codes = (x[:-2] << 42) | (x[1:-1] << 21) | x[2:]
    order = np.sort(codes)
    again = order[1:][order[1:] == order[:-1]]
    if not len(again):
        return 0
    twice = np.isin(codes, again)
    cover = np.zeros(len(ids), bool)
    for shift in range(3):
        cover[shift : len(ids) - 2 + shift] |= twice
    return int(cover.sum())


def dup_lines(raw: bytes) -> int:
    lines = [line for line in raw.split(b"\n") if line.strip()]
    return len(lines) - len(set(lines))


def _scorer(ratio: np.ndarray):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        table = WordTable(_describe)
        for batch in batches:
            parts = []
            for _, raw in blocks(list(batch["text"])):
                ids, ends = table.encode(raw, lower=False)
                n = np.diff(ends)
                if len(ids):
                    seen = table.features(ids)
                    one, two, inside = gram_bins(seen[:, 0], ends, len(ratio))
                    value = ratio[one]
                    value[:-1] += ratio[two] * inside
                    sums, score = per_text(seen[:, 1:], ends), per_text(value, ends) / np.maximum(1, n + np.maximum(0, n - 1))
                else:
                    sums, score = np.zeros((len(n), 2), np.int64), np.zeros(len(n))
                again = [repeated(ids[a:b]) for a, b in zip(ends[:-1], ends[1:], strict=True)]
                parts.append(pd.DataFrame({"n_words": n, "word_chars": sums[:, 0], "n_symbols": sums[:, 1], "n_dup_lines": [dup_lines(x) for x in raw], "n_repeat_words": again, "score": score}))
            out = pd.concat(parts, ignore_index=True) if parts else pd.DataFrame(columns=["n_words"])
            if len(out):
                out.insert(0, "doc_id", batch["doc_id"].to_numpy())
                yield out

    return run


def judge(docs: DataFrame, ratio: np.ndarray, threshold: float = THRESHOLD, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per document: the base counts, base_failed, score (mean log ratio per n-gram), kept."""
    held = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    scored = map_frames(held, _scorer(ratio), BASE + ", score double")
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))
    return scored.withColumn("base_failed", failed).withColumn("kept", ~failed & (F.col("score") >= threshold))
