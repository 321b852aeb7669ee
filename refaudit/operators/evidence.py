"""The evidence table: answer partials and integrity counters from one pass over the fact.

Left outer joins instead of inner ones, grouped by the requested attributes and, for each key, by the
parent's key value (KEY grain) or by the key's status alone (STATUS grain: at most four rows per key
and attribute combination, however many keys there are). Both orders of evaluation give the same
table: joining first and grouping then, or grouping the fact by its key values first.
"""

from __future__ import annotations

from dataclasses import dataclass
from typing import TYPE_CHECKING

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from refaudit.functions.keys import ABSENT, DANGLING, MATCHED, PLACEHOLDER, is_placeholder, is_real, key_status
from refaudit.operators import partials
from refaudit.operators.model import ForeignKey, StarQuery
from refaudit.sources.scratch import Scratch

if TYPE_CHECKING:
    from refaudit.plans.planner import Stats

JOIN_FIRST, GROUP_FIRST, AUTO = "join_first", "group_first", "auto"
KEY, STATUS = "key", "status"


@dataclass(frozen=True)
class Evidence:
    """`df` has the attributes, pk_<fk> or st_<fk>, n_rows, n_keyed_<fk>, n_matched_<fk> and the partials."""

    df: DataFrame
    star: StarQuery
    grain: str = KEY
    #: Whether `df` reads rows that were computed before, so that reading it again costs no pass over the fact.
    kept: bool = False

    @property
    def attrs(self) -> list[str]:
        return [a.name for a in self.star.group]

    @property
    def keys(self) -> list[str]:
        return [("pk_" if self.grain == KEY else "st_") + f.name for f in self.star.fks]

    def matched(self, fk: ForeignKey) -> Column:
        return F.col(f"pk_{fk.name}").isNotNull() if self.grain == KEY else F.col(f"st_{fk.name}").isin(MATCHED, PLACEHOLDER)

    def real(self, fk: ForeignKey) -> Column:
        return is_real(F.col(f"pk_{fk.name}"), fk.placeholder) if self.grain == KEY else F.col(f"st_{fk.name}") == MATCHED

    def placeheld(self, fk: ForeignKey) -> Column:
        return is_placeholder(F.col(f"pk_{fk.name}"), fk.placeholder) if self.grain == KEY else F.col(f"st_{fk.name}") == PLACEHOLDER

    def counted(self, fk: ForeignKey) -> dict[str, Column]:
        """Rows of a group by the status of one key."""
        held = F.when(self.placeheld(fk), F.col("n_rows")).otherwise(0)
        return {
            ABSENT: F.col("n_rows") - F.col(f"n_keyed_{fk.name}"),
            DANGLING: F.col(f"n_keyed_{fk.name}") - F.col(f"n_matched_{fk.name}"),
            PLACEHOLDER: held,
            MATCHED: F.col(f"n_matched_{fk.name}") - held,
        }

    def all_(self, test) -> Column:
        out = F.lit(True)
        for fk in self.star.fks:
            out = out & test(fk)
        return out

    def keep(self, level: StorageLevel = StorageLevel.MEMORY_AND_DISK) -> Evidence:
        """Materialised once for several answers. Without this, an answer alone makes Catalyst turn the
        outer joins into inner ones, which is right and fast but computes no evidence."""
        return Evidence(self.df.persist(level), self.star, self.grain, True)

    def release(self) -> None:
        self.df.unpersist()

    def store(self, scratch: Scratch | None = None) -> Evidence:
        """Written once to the shared folder and read from there, so a lost executor takes nothing with it; goes when the driver ends."""
        if self.kept:
            return self
        scratch = scratch or Scratch(self.df.sparkSession, "evidence")
        return Evidence(scratch.keep(self.df), self.star, self.grain, True)


def _join(rows: DataFrame, dim: DataFrame, fk: ForeignKey, spread_nulls: bool, hint: str | None) -> DataFrame:
    name = fk.name
    right = dim.hint(hint) if hint else dim
    if not spread_nulls:
        return rows.join(right, F.col(f"fk_{name}") == F.col(f"pk_{name}"), "left")
    # Null keys find no partner; a second key column lets them go anywhere, so they do not meet in one task.
    salt = F.xxhash64(*[c for c in rows.columns if c != f"fk_{name}"]) if len(rows.columns) > 1 else F.lit(0)
    left = rows.withColumn("__salt", F.when(F.col(f"fk_{name}").isNull(), F.coalesce(F.pmod(salt, F.lit(1 << 20)), F.lit(0)) + 1).otherwise(F.lit(0)))
    right = right.withColumn("__zero", F.lit(0).cast("long"))
    return left.join(right, (F.col(f"fk_{name}") == F.col(f"pk_{name}")) & (F.col("__salt") == F.col("__zero")), "left").drop("__salt", "__zero")


def fact_key_summary(star: StarQuery) -> DataFrame:
    """The fact grouped by its key values and fact-side attributes: n_rows and partials; one row for each invalid value too."""
    rows = star.fact_rows()
    by = [f"fk_{f.name}" for f in star.fks] + [a.name for a in star.group if a.fk is None]
    return rows.groupBy(*by).agg(F.count("*").alias("n_rows"), *partials.starts(star.measures))


def build(
    star: StarQuery, order: str = JOIN_FIRST, grain: str = KEY, spread_nulls: bool | None = None, hints: dict[str, str] | None = None, broadcast_first: tuple[str, ...] = (),
    summary: DataFrame | None = None, known: Stats | None = None,
) -> Evidence:
    """Evidence of `star`. `broadcast_first` names keys whose joins come first (all left joins on different keys commute).

    `summary` is a `fact_key_summary` that was written before, for GROUP_FIRST; `known` are statistics
    that spare AUTO its pass. `spread_nulls` is by default on where AUTO joins the fact itself without
    a broadcast: there all null keys would meet in one task.
    """
    spread = dict.fromkeys((f.name for f in star.fks), bool(spread_nulls))
    if order == AUTO:
        from refaudit.plans.planner import choose_order

        plan = choose_order(star, known, grain=grain)
        order, broadcast_first = plan.order, plan.broadcast
        if spread_nulls is None and order == JOIN_FIRST:
            spread = {f.name: f.name not in plan.broadcast for f in star.fks}
    grouped = order == GROUP_FIRST
    rows = (fact_key_summary(star) if summary is None else summary) if grouped else star.fact_rows()
    for fk in sorted(star.fks, key=lambda f: f.name not in broadcast_first):
        rows = _join(rows, star.dim_rows(fk), fk, spread[fk.name], (hints or {}).get(fk.name))
    rows = star.after_join(rows)
    attrs = [a.name for a in star.group]
    by: list[Column] = [F.col(a) for a in attrs]
    for fk in star.fks:
        pk = F.col(f"pk_{fk.name}")
        by.append(pk if grain == KEY else key_status(F.col(f"fk_{fk.name}"), pk, fk.placeholder).alias(f"st_{fk.name}"))
    counters = [(F.sum("n_rows") if grouped else F.count("*")).alias("n_rows")]
    for fk in star.fks:
        present = F.col(f"fk_{fk.name}")
        counters.append((F.coalesce(F.sum(F.when(present.isNotNull(), F.col("n_rows"))), F.lit(0)).cast("long") if grouped else F.count(present)).alias(f"n_keyed_{fk.name}"))
    own = partials.merges(star.measures) if grouped else partials.starts(star.measures)
    df = rows.groupBy(*by).agg(*counters, *own)
    made = Evidence(df, star, grain)
    # In a group of one key value the partner is found by all rows or by none, so this counter follows.
    for fk in star.fks:
        df = df.withColumn(f"n_matched_{fk.name}", F.when(made.matched(fk), F.col("n_rows")).otherwise(F.lit(0).cast("long")))
    columns = [*attrs, *made.keys, "n_rows", *(f"{c}_{f.name}" for f in star.fks for c in ("n_keyed", "n_matched")), *partials.names(star.measures)]
    return Evidence(df.select(*columns), star, grain)


def _regroup(df: DataFrame, star: StarQuery, by: list) -> DataFrame:
    counters = [F.sum(c).alias(c) for c in ("n_rows", *(f"{c}_{f.name}" for f in star.fks for c in ("n_keyed", "n_matched")))]
    return df.groupBy(*by).agg(*counters, *partials.merges(star.measures))


def merge(*parts: Evidence) -> Evidence:
    """Evidence of the union of the facts behind `parts`, which have the same star and grain."""
    first, df = parts[0], parts[0].df
    for p in parts[1:]:
        if (p.grain, p.keys, p.attrs) != (first.grain, first.keys, first.attrs):
            raise ValueError("only evidence of one star and grain can be merged")
        df = df.unionByName(p.df)
    return Evidence(_regroup(df, first.star, [*first.attrs, *first.keys]).select(*first.df.columns), first.star, first.grain)


def save(e: Evidence, path: str, mode: str = "error") -> None:
    e.df.write.mode(mode).parquet(path)


def load(spark: SparkSession, path: str, star: StarQuery, grain: str = KEY) -> Evidence:
    return Evidence(spark.read.parquet(path), star, grain, True)
