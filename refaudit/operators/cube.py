"""Cubes over evidence: every level keeps its integrity counters, and only evidence rows are expanded."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from refaudit.operators import partials
from refaudit.operators.evidence import Evidence


def _counted(e: Evidence) -> list[Column]:
    lost = ~e.all_(e.matched)
    each = [F.sum(c).alias(c) for f in e.star.fks for c in (f"n_keyed_{f.name}", f"n_matched_{f.name}")]
    return [F.sum("n_rows").alias("n_rows"), F.coalesce(F.sum(F.when(lost, F.col("n_rows"))), F.lit(0)).cast("long").alias("rows_lost"), *each]


def integrity_cube(e: Evidence, how: str = "cube", sets: list[list[str]] | None = None) -> DataFrame:
    """Attributes, `level` (grouping id), counters and finished measures. A null attribute is a subtotal where
    its bit of `level` is 1 and rows without a partner where it is 0."""
    if how == "sets":
        grouped = e.df.groupingSets([[F.col(c) for c in s] for s in sets or [e.attrs]], *(F.col(a) for a in e.attrs))
    else:
        grouped = getattr(e.df, how)(*e.attrs)
    rows = grouped.agg(F.grouping_id().cast("long").alias("level"), *_counted(e), *partials.merges(e.star.measures))
    counters = ["n_rows", "rows_lost", *(c for f in e.star.fks for c in (f"n_keyed_{f.name}", f"n_matched_{f.name}"))]
    return rows.select(*e.attrs, "level", *counters, *(m.finish() for m in e.star.measures))


def dice(e: Evidence, **values: list) -> Evidence:
    """Evidence of the cells whose attributes have one of the given values; None stands for rows without a partner."""
    df = e.df
    for attr, allowed in values.items():
        some = [v for v in allowed if v is not None]
        test = F.col(attr).isin(*some) if some else F.lit(False)
        df = df.where(F.coalesce(test, F.lit(False)) | F.col(attr).isNull() if None in allowed else test)
    return Evidence(df, e.star, e.grain, e.kept)


def slice_(e: Evidence, attr: str, value) -> Evidence:
    return dice(e, **{attr: [value]})


def pivot(e: Evidence, row: str, column: str, measure: str, values: list, placeholder: str = "keep") -> DataFrame:
    """One row for each value of `row`, one column for each of `values` of `column`, with one finished measure."""
    m = next(x for x in e.star.measures if x.alias == measure)
    valid = e.df.where(e.all_(e.matched if placeholder == "keep" else e.real))
    grouped = valid.groupBy(row, column).agg(F.sum("n_rows").alias("n_rows"), *partials.merges((m,))).select(row, column, m.finish())
    # The columns are named, so no pass over the data looks for them.
    return grouped.groupBy(row).pivot(column, values).agg(F.first(measure))


def crosstab(e: Evidence, row: str, column: str, values: list) -> DataFrame:
    """Rows of each cell and, beside them, the rows that found no partner: n_<value>, bad."""
    bad = F.coalesce(F.sum(F.when(~e.all_(e.matched), F.col("n_rows"))), F.lit(0)).cast("long").alias("bad")
    cells = [F.coalesce(F.sum(F.when((F.col(column) == v) & e.all_(e.matched), F.col("n_rows"))), F.lit(0)).cast("long").alias(f"n_{v}") for v in values]
    return e.df.groupBy(row).agg(*cells, bad)
