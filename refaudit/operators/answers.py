"""Answers from evidence: the grouped answer, the total, and joined rows without aggregation."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refaudit.functions.keys import MATCHED, PLACEHOLDER, STATUSES, key_status
from refaudit.operators import diagnostics, partials
from refaudit.operators.evidence import Evidence
from refaudit.operators.model import StarQuery

KEEP, DROP = "keep", "drop"


def _valid(e: Evidence, placeholder: str) -> DataFrame:
    return e.df.where(e.all_(e.matched if placeholder == KEEP else e.real))


def consistent(e: Evidence, placeholder: str = KEEP, unique_attr: bool = False) -> DataFrame:
    """The answer of the original inner-join query. With `unique_attr` no attribute value occurs under two
    keys, so each evidence row is a group already and no second aggregation runs."""
    valid = _valid(e, placeholder)
    if not unique_attr:
        valid = valid.groupBy(*e.attrs).agg(F.sum("n_rows").alias("n_rows"), *partials.merges(e.star.measures))
    return valid.select(*e.attrs, *(m.finish() for m in e.star.measures))


def grand_total(e: Evidence, placeholder: str = DROP) -> DataFrame:
    """One row over all rows with a partner, without the placeholder groups by default."""
    total = _valid(e, placeholder).agg(F.coalesce(F.sum("n_rows"), F.lit(0)).alias("n_rows"), *partials.merges(e.star.measures))
    return total.select(*(m.finish() for m in e.star.measures))


@dataclass(frozen=True)
class Together:
    """Answer, total and report from one aggregation over the evidence; `df` has the answer's groups and one row for all."""

    df: DataFrame
    star: StarQuery

    def _finished(self, rows: DataFrame, prefix: str, attrs: list[str]) -> DataFrame:
        own = [F.col(prefix + n).alias(n) for n in ("n_rows", *partials.names(self.star.measures))]
        return rows.select(*attrs, *own).select(*attrs, *(m.finish() for m in self.star.measures))

    @property
    def answer(self) -> DataFrame:
        attrs = [a.name for a in self.star.group]
        return self._finished(self.df.where("not whole and a_n_rows > 0") if attrs else self.df, "a_", attrs)

    @property
    def _whole(self) -> DataFrame:
        """The one row for all, also of evidence without rows."""
        counts = {"n_rows", *(f"{f.name}__{s}" for f in self.star.fks for s in STATUSES)}
        columns = [c for c in self.df.columns if c != "whole" and c not in [a.name for a in self.star.group]]
        return self.df.where("whole").agg(*((F.coalesce(F.any_value(c), F.lit(0)) if c in counts else F.any_value(c)).alias(c) for c in columns))

    @property
    def total(self) -> DataFrame:
        return self._finished(self._whole, "t_", [])

    @property
    def report(self) -> DataFrame:
        return diagnostics.unfold_report(self._whole, self.star)

    @property
    def warnings(self) -> DataFrame:
        return diagnostics.warnings_of(self.report)


def together(e: Evidence, placeholder: str = KEEP) -> Together:
    """All that a tool shows beside an answer, in one job: grouping sets over the evidence."""
    valid, real = e.all_(e.matched if placeholder == KEEP else e.real), e.all_(e.real)
    attrs = [F.col(a) for a in e.attrs]
    sums = [*diagnostics.report_sums(e), *(F.sum(F.when(test, F.col("n_rows"))).alias(f"{x}_n_rows") for x, test in (("a", valid), ("t", real)))]
    sums += [*partials.merges(e.star.measures, valid, "a_"), *partials.merges(e.star.measures, real, "t_")]
    if attrs:
        rows = e.df.groupingSets([attrs, []], *attrs).agg(F.grouping_id().alias("level"), *sums)
        whole = F.col("level") == (1 << len(attrs)) - 1
        out = rows.withColumn("whole", whole).drop("level")
        return Together(out, e.star)
    return Together(e.df.agg(*sums).withColumn("whole", F.lit(True)), e.star)


def joined_rows(star: StarQuery) -> DataFrame:
    """Fact rows after the left joins, with a status for each key."""
    rows = star.fact_rows()
    for fk in star.fks:
        rows = rows.join(star.dim_rows(fk), F.col(f"fk_{fk.name}") == F.col(f"pk_{fk.name}"), "left")
        rows = rows.withColumn(f"st_{fk.name}", key_status(F.col(f"fk_{fk.name}"), F.col(f"pk_{fk.name}"), fk.placeholder))
    return star.after_join(rows)


def labelled_rows(star: StarQuery, keep: tuple[str, ...] = (MATCHED, PLACEHOLDER)) -> DataFrame:
    """The join without aggregation: rows whose every key has a status in `keep`, the statuses beside them."""
    rows = joined_rows(star)
    for fk in star.fks:
        rows = rows.where(F.col(f"st_{fk.name}").isin(*keep))
    return rows.select(*(F.col(f"fk_{f.name}") for f in star.fks), *(a.name for a in star.group), *(F.col(f"m_{c}").alias(c) for c in dict.fromkeys(c for m in star.measures for c in m.inputs)), *(f"st_{f.name}" for f in star.fks))
