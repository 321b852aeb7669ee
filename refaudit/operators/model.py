"""Constraints and star queries."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from refaudit.operators.partials import Measure


@dataclass(frozen=True)
class ForeignKey:
    """`column` of the child refers to `parent_key` of the table named `parent`.

    `column` and `parent_key` may be tuples of the same length (a composite key); such a key is
    absent if any part of it is null. `placeholder` holds the keys of explicit unknown rows.
    """

    name: str
    column: str | tuple[str, ...]
    parent: str
    parent_key: str | tuple[str, ...]
    placeholder: tuple = ()

    @property
    def columns(self) -> tuple[str, ...]:
        return (self.column,) if isinstance(self.column, str) else tuple(self.column)

    @property
    def parent_keys(self) -> tuple[str, ...]:
        return (self.parent_key,) if isinstance(self.parent_key, str) else tuple(self.parent_key)

    def value(self, columns: tuple[str, ...] | None = None) -> Column:
        """The key as one column: itself, or a struct that is null if a part is null."""
        parts = columns or self.columns
        if len(parts) == 1:
            return F.col(parts[0])
        known = F.lit(True)
        for c in parts:
            known = known & F.col(c).isNotNull()
        return F.when(known, F.struct(*(F.col(c).alias(f"k{i}") for i, c in enumerate(parts))))


@dataclass(frozen=True)
class Attr:
    """A grouping attribute: of the dimension behind `fk`, or of the fact itself if `fk` is None."""

    column: str
    fk: str | None = None
    alias: str | None = None

    @property
    def name(self) -> str:
        return self.alias or self.column


@dataclass(frozen=True)
class StarQuery:
    """Group the fact, joined with its dimensions, by attributes and aggregate measures of the fact.

    `where_fact` applies below the outer joins. `where_dim` applies above them, to rows whose key
    found a partner; rows with a bad key are kept, since nobody knows the attribute they should have.
    """

    fact: DataFrame
    dims: dict[str, DataFrame]
    fks: tuple[ForeignKey, ...]
    group: tuple[Attr, ...] = ()
    measures: tuple[Measure, ...] = field(default_factory=lambda: (Measure("count_star", None, "n"),))
    where_fact: Column | str | None = None
    where_dim: tuple[tuple[str, Column | str], ...] = ()

    def __post_init__(self) -> None:
        names = [f.name for f in self.fks]
        if len(set(names)) != len(names):
            raise ValueError("foreign keys need different names")
        for a in self.group:
            if a.fk is not None and a.fk not in names:
                raise ValueError(f"{a.column} belongs to no declared key")
        for fk in self.fks:
            if len(fk.columns) != len(fk.parent_keys):
                raise ValueError(f"{fk.name}: both sides need the same number of columns")

    def fk(self, name: str) -> ForeignKey:
        return next(f for f in self.fks if f.name == name)

    def with_(self, **changes) -> StarQuery:
        return replace(self, **changes)

    def fact_rows(self) -> DataFrame:
        """The selected fact rows with the columns that the query needs: fk_<name>, attributes, measures."""
        rows = self.fact if self.where_fact is None else self.fact.where(self.where_fact)
        keep = [f.value().alias(f"fk_{f.name}") for f in self.fks]
        keep += [F.col(a.column).alias(a.name) for a in self.group if a.fk is None]
        for c in dict.fromkeys(c for m in self.measures for c in m.inputs):
            keep.append(F.col(c).alias(f"m_{c}"))
        return rows.select(*keep)

    def dim_rows(self, fk: ForeignKey) -> DataFrame:
        """The dimension behind `fk` as pk_<name>, its attributes, and the outcome of its predicate."""
        dim = self.dims[fk.parent]
        keep = [fk.value(fk.parent_keys).alias(f"pk_{fk.name}")]
        keep += [F.col(a.column).alias(a.name) for a in self.group if a.fk == fk.name]
        keep += [F.coalesce(F.expr(p) if isinstance(p, str) else p, F.lit(False)).alias(f"ok_{fk.name}_{i}") for i, (name, p) in enumerate(self.where_dim) if name == fk.name]
        return dim.select(*keep)

    def after_join(self, joined: DataFrame) -> DataFrame:
        """Applies the dimension predicates above the outer joins."""
        for i, (name, _) in enumerate(self.where_dim):
            joined = joined.where(F.col(f"pk_{name}").isNull() | F.col(f"ok_{name}_{i}"))
        return joined


def check_types(star: StarQuery) -> None:
    """Both sides of each key must have the same type; only an explicit cast makes them so."""
    for fk in star.fks:
        child, parent = dict(star.fact.dtypes), dict(star.dims[fk.parent].dtypes)
        for c, p in zip(fk.columns, fk.parent_keys, strict=True):
            if child[c] != parent[p]:
                raise TypeError(f"{fk.name}: {c} is {child[c]} and {p} is {parent[p]}")


def validate(star: StarQuery) -> DataFrame:
    """One row per key: parent rows with a null key, and parent keys that occur more than once."""
    check_types(star)
    out = None
    for fk in star.fks:
        key = fk.value(fk.parent_keys)
        per = star.dims[fk.parent].select(key.alias("k")).groupBy("k").agg(F.count("*").alias("n"))
        found = per.agg(
            F.coalesce(F.sum(F.when(F.col("k").isNull(), F.col("n"))), F.lit(0)).cast("long").alias("null_keys"),
            F.count(F.when(F.col("k").isNotNull() & (F.col("n") > 1), 1)).alias("repeated_keys"),
            F.count("k").alias("parent_keys"),
        ).select(F.lit(fk.name).alias("fk"), "parent_keys", "null_keys", "repeated_keys")
        out = found if out is None else out.unionAll(found)
    return out


def assert_parent_keys(star: StarQuery) -> None:
    """A repeated parent key would multiply fact rows under a left join, so it is refused."""
    bad = validate(star).where("null_keys > 0 or repeated_keys > 0").collect()
    if bad:
        raise ValueError("parent keys are not keys: " + ", ".join(f"{r.fk} ({r.null_keys} null, {r.repeated_keys} repeated)" for r in bad))


def flatten_chain(first: DataFrame, hops: list[tuple[str, DataFrame, str]]) -> DataFrame:
    """A snowflake's dimension made flat: left joins along (column, table, its key); `broken_hop` counts the hops up to the first without a partner (0: none)."""
    out, broken = first, F.lit(0)
    for i, (column, table, key) in enumerate(hops, 1):
        marked = table.withColumn(f"__found_{i}", F.lit(True))
        out = out.join(marked, F.col(column) == F.col(key), "left")
        broken = F.when((broken == 0) & F.col(f"__found_{i}").isNull(), F.lit(i)).otherwise(broken)
    return out.withColumn("broken_hop", broken).drop(*(f"__found_{i}" for i in range(1, len(hops) + 1)))
