"""What tools do without the method: the rivals, and the oracle of tests."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refaudit.operators import partials
from refaudit.operators.model import StarQuery


def _inner(star: StarQuery) -> DataFrame:
    rows = star.fact_rows()
    for fk in star.fks:
        rows = rows.join(star.dim_rows(fk), F.col(f"fk_{fk.name}") == F.col(f"pk_{fk.name}"), "inner")
    for i, (name, _) in enumerate(star.where_dim):
        rows = rows.where(F.col(f"ok_{name}_{i}"))
    return rows


def inner_grouped(star: StarQuery) -> DataFrame:
    """The generated query as it is: inner joins and one aggregation."""
    grouped = _inner(star).groupBy(*(a.name for a in star.group)).agg(F.count("*").alias("n_rows"), *partials.starts(star.measures))
    return grouped.select(*(a.name for a in star.group), *(m.finish() for m in star.measures))


def label_join(star: StarQuery) -> DataFrame:
    """The generated query without aggregation."""
    return _inner(star).select(*(F.col(f"fk_{f.name}") for f in star.fks), *(a.name for a in star.group))


def inner_total(star: StarQuery, without_placeholder: bool = True) -> DataFrame:
    rows = _inner(star)
    for fk in star.fks:
        if without_placeholder and fk.placeholder:
            rows = rows.where(~F.col(f"pk_{fk.name}").isin(*fk.placeholder))
    return rows.agg(F.count("*").alias("n_rows"), *partials.starts(star.measures)).select(*(m.finish() for m in star.measures))


def repair_with_placeholder(star: StarQuery) -> StarQuery:
    """The loading step's repair: every absent or dangling key becomes the placeholder, so measures of real groups move to an artificial one."""
    fact = star.fact
    for fk in star.fks:
        if not fk.placeholder or len(fk.columns) > 1:
            raise ValueError(f"{fk.name} has no single-column placeholder")
        column = fk.columns[0]
        parents = star.dims[fk.parent].select(F.col(fk.parent_keys[0]).alias("__pk"))
        kind = dict(fact.dtypes)[column]
        fact = fact.join(parents, F.col(column) == F.col("__pk"), "left").withColumn(column, F.coalesce("__pk", F.lit(fk.placeholder[0]).cast(kind))).drop("__pk")
    return star.with_(fact=fact)


def separate_audit(star: StarQuery) -> DataFrame:
    """Integrity counts by queries of their own: one pass over the fact for each key."""
    out = None
    for fk in star.fks:
        rows = star.fact_rows().select(F.col(f"fk_{fk.name}").alias("fk"))
        parents = star.dims[fk.parent].select(fk.value(fk.parent_keys).alias("pk"))
        joined = rows.join(parents, F.col("fk") == F.col("pk"), "left")
        found = joined.agg(F.count("*").alias("n_rows"), F.count_if(F.col("fk").isNull()).alias("n_absent"), F.count_if(F.col("fk").isNotNull() & F.col("pk").isNull()).alias("n_dangling"))
        found = found.select(F.lit(fk.name).alias("fk"), "n_rows", "n_absent", "n_dangling")
        out = found if out is None else out.unionAll(found)
    return out
