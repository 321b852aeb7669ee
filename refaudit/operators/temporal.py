"""Joins in time: the latest earlier row (as-of) and the row whose validity interval holds the moment."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_left(left: DataFrame, right: DataFrame, key: str, ts: str, values: list[str]) -> DataFrame:
    """`left` with `values` of the latest row of `right` of the same key at or before its time; nulls if there is none.

    Both sides are united and shuffled once by key; a running last value replaces the join. `right`
    has one row for a key and time. Rows without a key or time find nothing.
    """
    both = left.select(F.lit(1).alias("__side"), F.col(key).alias("__k"), F.col(ts).alias("__t"), F.struct("*").alias("__row"), *(F.lit(None).cast(right.schema[v].dataType).alias(f"__{v}") for v in values), F.lit(None).cast("boolean").alias("__found"))
    known = right.where(F.col(key).isNotNull() & F.col(ts).isNotNull())
    both = both.unionByName(known.select(F.lit(0).alias("__side"), F.col(key).alias("__k"), F.col(ts).alias("__t"), F.lit(None).cast(both.schema["__row"].dataType).alias("__row"), *(F.col(v).alias(f"__{v}") for v in values), F.lit(True).alias("__found")))
    by = Window.partitionBy("__k").orderBy("__t", "__side").rowsBetween(Window.unboundedPreceding, 0)
    last = both.select("__side", "__row", "__k", "__t", F.last(F.when(F.col("__found"), F.struct(*(F.col(f"__{v}").alias(v) for v in values))), ignorenulls=True).over(by).alias("__v"))
    here = F.when(F.col("__t").isNotNull(), F.col("__v"))
    return last.where("__side = 1").select("__row.*", *(here[v].alias(v) for v in values))


def valid_at(fact: DataFrame, dim: DataFrame, key: tuple[str, str], ts: str, start: str, end: str, slice_seconds: int = 30 * 86400) -> DataFrame:
    """Fact rows left-joined with the version of a slowly changing dimension that holds at their time (start <= time < end).

    Intervals are cut into slices of time, so the join is an equality on key and slice with a range
    test on top. An open interval needs an end.
    """
    slot = lambda c: F.floor(F.unix_timestamp(c) / slice_seconds)
    cut = dim.withColumn("__slice", F.explode(F.sequence(slot(F.col(start)), slot(F.col(end)))))
    rows = fact.withColumn("__at", slot(F.col(ts)))
    cond = (F.col(key[0]) == F.col(key[1])) & (F.col("__at") == F.col("__slice")) & (F.col(ts) >= F.col(start)) & (F.col(ts) < F.col(end))
    return rows.join(cut, cond, "left").drop("__at", "__slice")
