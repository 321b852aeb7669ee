"""Audit before loading: clean rows, quarantined rows with reasons, and a report, from one classification."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refaudit.functions.keys import STATUSES
from refaudit.operators.diagnostics import GOOD, classify_rows
from refaudit.operators.model import StarQuery, assert_parent_keys


@dataclass(frozen=True)
class Audit:
    clean: DataFrame
    quarantine: DataFrame
    report: DataFrame


def audit(star: StarQuery, check_parents: bool = True) -> Audit:
    """`quarantine` has the fact's columns and `reasons`, an array of struct<fk, status>."""
    if check_parents:
        assert_parent_keys(star)
    rows = classify_rows(star)
    statuses = [f"st_{f.name}" for f in star.fks]
    bad = F.lit(False)
    for s in statuses:
        bad = bad | ~F.col(s).isin(*GOOD)
    reasons = F.filter(F.array(*(F.struct(F.lit(f.name).alias("fk"), F.col(f"st_{f.name}").alias("status")) for f in star.fks)), lambda x: ~x["status"].isin(*GOOD))
    report = rows.select(F.explode(F.array(*(F.struct(F.lit(f.name).alias("fk"), F.col(f"st_{f.name}").alias("status")) for f in star.fks))).alias("x"))
    report = report.groupBy("x.fk").agg(*(F.count_if(F.col("x.status") == s).alias(f"n_{s.lower()}") for s in STATUSES))
    return Audit(rows.where(~bad).drop(*statuses), rows.where(bad).withColumn("reasons", reasons).drop(*statuses), report)
