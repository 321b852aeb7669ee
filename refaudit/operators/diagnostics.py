"""Integrity reports, warnings and losses, all from evidence; and the invalid values themselves."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from refaudit.functions.keys import ABSENT, DANGLING, MATCHED, PLACEHOLDER, STATUSES, key_status
from refaudit.operators import partials
from refaudit.operators.evidence import Evidence, fact_key_summary
from refaudit.operators.model import StarQuery

#: Share of bad rows from which a warning is severe.
SEVERE = 0.05


def key_report(e: Evidence) -> DataFrame:
    """One row per key: fk, n_rows and the rows of each status, with their shares. One aggregation serves all keys."""
    return unfold_report(e.df.agg(*report_sums(e)), e.star)


def report_sums(e: Evidence) -> list[Column]:
    """The aggregates of a report in one row: n_rows, and <fk>__<status> for each key and status."""
    sums = [F.coalesce(F.sum("n_rows"), F.lit(0)).alias("n_rows")]
    for fk in e.star.fks:
        sums += [F.coalesce(F.sum(c), F.lit(0)).alias(f"{fk.name}__{status}") for status, c in e.counted(fk).items()]
    return sums


def unfold_report(wide: DataFrame, star: StarQuery) -> DataFrame:
    """One row per key from the one row of `report_sums`."""
    per = F.array(*(F.struct(F.lit(f.name).alias("fk"), *(F.col(f"{f.name}__{s}").alias(f"n_{s.lower()}") for s in STATUSES)) for f in star.fks))
    long = wide.select("n_rows", F.explode(per).alias("k")).select("k.fk", "n_rows", *(f"k.n_{s.lower()}" for s in STATUSES))
    bad = F.col("n_absent") + F.col("n_dangling")
    return long.withColumn("bad_share", F.coalesce(F.try_divide(bad.cast("double"), F.col("n_rows")), F.lit(0.0)))


def group_report(e: Evidence) -> DataFrame:
    """The same counts for each group of attributes; groups of rows without a partner have null attributes."""
    sums = [F.sum("n_rows").alias("n_rows")]
    for fk in e.star.fks:
        sums += [F.sum(c).cast("long").alias(f"n_{s.lower()}_{fk.name}") for s, c in e.counted(fk).items()]
    return e.df.groupBy(*e.attrs).agg(*sums)


def warnings(e: Evidence, severe: float = SEVERE) -> DataFrame:
    """One row per key and kind of trouble that occurs: severity, fk, kind, n, share, text. Clean data give none."""
    return warnings_of(key_report(e), severe)


def warnings_of(report: DataFrame, severe: float = SEVERE) -> DataFrame:
    """The warnings of a report."""
    kinds = {ABSENT: "have no key", DANGLING: "have a key without partner", PLACEHOLDER: "refer to the unknown row"}
    items = F.array(*(F.struct(F.lit(k).alias("kind"), F.col(f"n_{k.lower()}").alias("n"), F.lit(words).alias("words")) for k, words in kinds.items()))
    found = report.select("fk", "n_rows", F.explode(items).alias("w")).where("w.n > 0")
    share = F.col("w.n").cast("double") / F.col("n_rows")
    severity = F.when(F.col("w.kind") == PLACEHOLDER, F.lit("notice")).when(share >= severe, F.lit("error")).otherwise(F.lit("warning"))
    text = F.format_string("%d of %d rows %s in %s", F.col("w.n"), F.col("n_rows"), F.col("w.words"), F.col("fk"))
    return found.select(severity.alias("severity"), "fk", F.col("w.kind").alias("kind"), F.col("w.n").alias("n"), share.alias("share"), text.alias("text"))


def has_errors(e: Evidence) -> DataFrame:
    """One boolean: whether any row lacks a partner; reads evidence only."""
    return e.df.agg(F.coalesce(F.max((~e.all_(e.matched)).cast("int")), F.lit(0)).cast("boolean").alias("has_errors"))


def loss(e: Evidence) -> DataFrame:
    """Rows, and sums of measures, that the original inner join loses; a row with several bad keys counts once."""
    lost = ~e.all_(e.matched)
    sums = [c for c in dict.fromkeys(n for m in e.star.measures for n in m.partials) if c.startswith("sum_")]
    return e.df.agg(
        F.coalesce(F.sum("n_rows"), F.lit(0)).alias("n_rows"),
        F.coalesce(F.sum(F.when(lost, F.col("n_rows"))), F.lit(0)).alias("rows_lost"),
        *(F.sum(c).alias(f"all_{c}") for c in sums),
        *(F.sum(F.when(lost, F.col(c))).alias(f"lost_{c}") for c in sums),
    )


def invalid_values(star: StarQuery, fk_name: str, top: int | None = None, summary: DataFrame | None = None) -> DataFrame:
    """Each non-null value of one key that has no partner, with its rows, most frequent first if `top` is given.

    `summary` is the star's `fact_key_summary` that was written before; the fact is then not read again.
    """
    fk = star.fk(fk_name)
    alone = star.with_(fks=(fk,), group=())
    if summary is None:
        summary = fact_key_summary(alone)
    else:
        summary = summary.groupBy(f"fk_{fk_name}").agg(F.sum("n_rows").alias("n_rows"), *partials.merges(star.measures))
    values = summary.where(F.col(f"fk_{fk_name}").isNotNull())
    parents = star.dims[fk.parent].select(fk.value(fk.parent_keys).alias("__pk"))
    bad = values.join(parents, F.col(f"fk_{fk_name}") == F.col("__pk"), "left_anti").withColumnRenamed(f"fk_{fk_name}", "value")
    return bad.orderBy(F.desc("n_rows"), "value").limit(top) if top else bad


def any_invalid(star: StarQuery, fk_name: str) -> DataFrame:
    """At most one row: the search stops at the first bad key."""
    fk = star.fk(fk_name)
    parents = star.dims[fk.parent].select(fk.value(fk.parent_keys).alias("__pk"))
    return star.fact_rows().select(f"fk_{fk_name}").join(parents, F.col(f"fk_{fk_name}") == F.col("__pk"), "left_anti").limit(1)


def bad_row_kinds(e: Evidence) -> DataFrame:
    """Every (fk, status) with its rows: the report's rows turned into columns and back, for charts."""
    statuses = ", ".join(f"'{s}', n_{s.lower()}" for s in STATUSES)
    return key_report(e).select("fk", F.expr(f"stack({len(STATUSES)}, {statuses}) as (status, n)"))


def database_state(e: Evidence) -> DataFrame:
    """State of each key and of all together: VIOLATED, STRICT (every row has a partner) or RIGOROUS (and none is the placeholder)."""
    report = key_report(e)
    state = F.when(F.col("n_absent") + F.col("n_dangling") > 0, F.lit("VIOLATED")).when(F.col("n_placeholder") > 0, F.lit("STRICT")).otherwise(F.lit("RIGOROUS"))
    each = report.select("fk", state.alias("state"), "n_rows", "n_absent", "n_dangling", "n_placeholder")
    totals = [F.sum(c).alias(c) for c in ("n_absent", "n_dangling", "n_placeholder")]
    every = each.agg(F.max("n_rows").alias("n_rows"), *totals).select(F.lit("*").alias("fk"), state.alias("state"), "n_rows", "n_absent", "n_dangling", "n_placeholder")
    return each.unionByName(every)


def classify_rows(star: StarQuery, keep: tuple[str, ...] = ()) -> DataFrame:
    """The fact, all its columns, with st_<fk> for each key."""
    rows = star.fact
    for fk in star.fks:
        parents = star.dims[fk.parent].select(fk.value(fk.parent_keys).alias(f"__pk_{fk.name}"))
        rows = rows.join(parents, fk.value() == F.col(f"__pk_{fk.name}"), "left").withColumn(f"st_{fk.name}", key_status(fk.value(), F.col(f"__pk_{fk.name}"), fk.placeholder)).drop(f"__pk_{fk.name}")
    for fk in star.fks:
        if keep:
            rows = rows.where(F.col(f"st_{fk.name}").isin(*keep))
    return rows


def both_sides(star: StarQuery, fk_name: str) -> DataFrame:
    """Rows by side in one pass: facts with a partner, facts without one, and parents that nothing refers to. Facts are grouped by key first."""
    fk = star.fk(fk_name)
    used = star.fact_rows().groupBy(F.col(f"fk_{fk_name}").alias("__fk")).agg(F.count("*").alias("__n"))
    parents = star.dims[fk.parent].select(fk.value(fk.parent_keys).alias("__pk"))
    side = F.when(F.col("__pk").isNull(), F.lit("fact without parent")).when(F.col("__n").isNull(), F.lit("parent without fact")).otherwise(F.lit("both"))
    return used.join(parents, F.col("__fk") == F.col("__pk"), "full").groupBy(side.alias("side")).agg(F.sum(F.coalesce("__n", F.lit(1))).alias("n"))


GOOD = (MATCHED, PLACEHOLDER)
