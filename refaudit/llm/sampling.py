"""Folds by a checksum of doc_id, and bounded samples of labelled rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

FOLDS = 5
_MILLION = 1_000_000


def fold(id_col: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo 5; null for a null id."""
    return (F.crc32(F.col(id_col).cast("string").cast("binary")) % FOLDS).cast("int")


def held_out(id_col: str = "doc_id", remainder: int = 0) -> Column:
    return F.coalesce(fold(id_col) == remainder, F.lit(False))


def label_sample(labels: DataFrame, label_col: str, per_class: int, classes: int = 200, without_fold: int | None = 0) -> DataFrame:
    """(doc_id, label) of about `per_class` rows of each of the most frequent classes, outside one fold if asked.

    Rows are taken where a hash of their id falls below the class's share, so the sample is the same
    in every run and needs one count per class; it has at most about per_class * classes rows. Null
    ids and labels are left out; of several labels of one id the largest counts.
    """
    usable = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label_col).alias("label")).where("doc_id is not null and label is not null")
    if without_fold is not None:
        usable = usable.where(fold("doc_id") != without_fold)
    usable = usable.groupBy("doc_id").agg(F.max("label").alias("label"))
    counts = usable.groupBy("label").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "label").limit(classes).collect()
    if not counts:
        return usable.limit(0)
    toss = F.pmod(F.xxhash64("doc_id"), F.lit(_MILLION))
    shares = {r["label"]: -(-_MILLION * per_class // r["n"]) for r in counts}
    below = None
    for label, share in shares.items():
        own = (F.col("label") == label) & (toss < share)
        below = own if below is None else below | own
    return usable.where(below)
