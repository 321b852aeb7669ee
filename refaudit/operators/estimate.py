"""Estimated answers of a rigorous database: bad rows are shared out among real groups by a probability vector.

Only sums and counts can be shared; averages follow from them. Minima and maxima get bounds. All
work is on KEY-grain evidence, never on the fact: evidence that is not kept yet is written once to
the shared folder first, so several reads of it cost one pass over the fact.
"""

from __future__ import annotations

from itertools import product

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from refaudit.functions.keys import is_real
from refaudit.operators.evidence import KEY, Evidence

FREQUENCY, UNIFORM = "frequency", "uniform"


def shareable(e: Evidence) -> list[str]:
    return ["n_rows", *(c for c in dict.fromkeys(n for m in e.star.measures for n in m.partials) if c.startswith(("sum_", "cnt_")))]


#: Which badly keyed rows are shared out: all, only those without a partner, or only those that refer to the placeholder.
ALL, UNMATCHED, HELD = "all", "unmatched", "placeholder"


def _checked(e: Evidence) -> Evidence:
    if e.grain != KEY:
        raise ValueError("estimates need evidence by key")
    return e.store()


def _pooled(e: Evidence, pool: str) -> Column:
    """Whether an evidence row is shared out."""
    bad, matched = ~F.coalesce(e.all_(e.real), F.lit(False)), e.all_(e.matched)
    if pool not in (ALL, UNMATCHED, HELD):
        raise ValueError(f"no such pool: {pool}")
    return bad if pool == ALL else bad & ~matched if pool == UNMATCHED else bad & matched


def vector(e: Evidence, kind: str | DataFrame = FREQUENCY, over: str = "seen", normalise: bool = False) -> DataFrame:
    """pk_<fk>, p of the only key of `e`: observed frequency, uniform over seen or all parent keys, or given as (key, p)."""
    fk = e.star.fks[0]
    pk = f"pk_{fk.name}"
    if isinstance(kind, DataFrame):
        given = kind.select(F.col(kind.columns[0]).alias(pk), F.col(kind.columns[1]).cast("double").alias("p"))
        total = given.agg(F.sum("p")).first()[0] or 0.0
        if not normalise and abs(total - 1) > 1e-9:
            raise ValueError(f"probabilities add up to {total}, not to 1")
        return given.withColumn("p", F.col("p") / total) if total else given
    if kind == UNIFORM and over == "parent":
        keys = e.star.dims[fk.parent].select(fk.value(fk.parent_keys).alias(pk)).where(is_real(F.col(pk), fk.placeholder))
        count = keys.agg(F.count("*").alias("keys"))
        return keys.crossJoin(F.broadcast(count)).select(pk, (F.lit(1.0) / F.col("keys")).alias("p"))
    seen = e.df.where(e.real(fk)).groupBy(pk).agg(F.sum("n_rows").alias("n"))
    total = seen.agg(F.sum("n").alias("rows"), F.count("*").alias("keys"))
    p = F.col("n").cast("double") / F.col("rows") if kind == FREQUENCY else F.lit(1.0) / F.col("keys")
    # The totals are one row.
    return seen.crossJoin(F.broadcast(total)).select(pk, p.alias("p"))


def distribute(e: Evidence, kind: str | DataFrame = FREQUENCY, over: str = "seen", normalise: bool = False, pool: str = ALL) -> DataFrame:
    """Attributes with exact_<c> and est_<c> of every shareable column, for evidence of a single key.

    The estimate is exact + p * pool, where the pool are the rows that are absent, dangling or refer
    to the placeholder; `pool` may leave some of these out. A key has its fact-side attributes shared by frequency within the key.
    """
    e = _checked(e)
    if len(e.star.fks) != 1:
        raise ValueError("use distribute_star for several keys")
    fk = e.star.fks[0]
    pk, columns = f"pk_{fk.name}", shareable(e)
    real = e.df.where(e.real(fk))
    shared_out = e.df.where(_pooled(e, pool)).agg(*(F.coalesce(F.sum(c).cast("double"), F.lit(0.0)).alias(f"pool_{c}") for c in columns))
    p = vector(e, kind, over, normalise)
    within = F.col("n_rows").cast("double") / F.sum("n_rows").over(Window.partitionBy(pk))
    dims = e.star.dim_rows(fk).drop(*(c for c in e.star.dim_rows(fk).columns if c.startswith("ok_")))
    dim_attrs = [a.name for a in e.star.group if a.fk == fk.name]
    rows = real.withColumn("__within", within).join(p, pk, "full")
    # Keys of the vector without a fact row take their attributes from the dimension.
    if not (isinstance(kind, str) and (kind == FREQUENCY or over == "seen")) and dim_attrs:
        named = dims.select(F.col(pk).alias("__pk"), *(F.col(a).alias(f"__{a}") for a in dim_attrs))
        rows = rows.join(named, F.col(pk) == F.col("__pk"), "left")
        rows = rows.select(*(F.coalesce(a, f"__{a}").alias(a) if a in dim_attrs else F.col(a) for a in e.attrs), "__within", "p", *columns)
    shared = rows.crossJoin(F.broadcast(shared_out)).withColumn("__p", F.coalesce("p", F.lit(0.0)) * F.coalesce("__within", F.lit(1.0)))
    out = shared.groupBy(*e.attrs).agg(
        *(F.coalesce(F.sum(F.col(c).cast("double")), F.lit(0.0)).alias(f"exact_{c}") for c in columns),
        *(F.sum(F.coalesce(F.col(c).cast("double"), F.lit(0.0)) + F.col("__p") * F.col(f"pool_{c}")).alias(f"est_{c}") for c in columns),
    )
    return out


def distribute_star(e: Evidence, mode: str = "conditional", pool: str = ALL, vectors: dict[str, DataFrame] | None = None) -> DataFrame:
    """Attributes with exact_<c> and est_<c> for any number of keys.

    A real combination weighs as many rows as it has or, with `vectors` of (key, p) for some keys, the
    product of its keys' probabilities (0 for a key that its vector does not name; keys without a
    vector count by their rows within the combination of the others).

    A row whose bad keys are a part of all is shared among the real combinations that agree with its
    good keys, by their frequency; where none agrees, and always if `mode` is 'independent', among
    all real combinations.
    """
    e = _checked(e)
    columns = shareable(e)
    fks = e.star.fks
    good = {f.name: F.coalesce(e.real(f), F.lit(False)) for f in fks}
    marked = e.df.select(*e.attrs, *(f"pk_{f.name}" for f in fks), *(F.col(c).cast("double").alias(c) for c in columns), *(good[f.name].alias(f"good_{f.name}") for f in fks), _pooled(e, pool).alias("__pooled"))
    every = F.lit(True)
    for f in fks:
        every = every & F.col(f"good_{f.name}")
    real = marked.where(every).withColumn("__weight", F.col("n_rows"))
    if vectors:
        within = Window.partitionBy(*(f"pk_{name}" for name in vectors))
        real = real.withColumn("__weight", F.col("n_rows") / F.sum("n_rows").over(within))
        for name, given in vectors.items():
            p = given.select(F.col(given.columns[0]).alias(f"pk_{name}"), F.col(given.columns[1]).cast("double").alias("__p"))
            real = real.join(p, f"pk_{name}", "left").withColumn("__weight", F.col("__weight") * F.coalesce("__p", F.lit(0.0))).drop("__p")
    total = real.agg(F.sum("__weight").alias("__all"))
    out = real.select(*e.attrs, *(F.coalesce(c, F.lit(0.0)).alias(f"exact_{c}") for c in columns), *(F.coalesce(c, F.lit(0.0)).alias(f"est_{c}") for c in columns))
    left = []
    for pattern in product((True, False), repeat=len(fks)):
        if all(pattern):
            continue
        known = [f for f, g in zip(fks, pattern, strict=True) if g]
        here: Column = F.lit(True)
        for f, g in zip(fks, pattern, strict=True):
            here = here & (F.col(f"good_{f.name}") == F.lit(g))
        keys = [f"pk_{f.name}" for f in known]
        pools = marked.where(here & F.col("__pooled")).groupBy(*keys).agg(*(F.coalesce(F.sum(c), F.lit(0.0)).alias(f"pool_{c}") for c in columns))
        if keys and mode == "conditional":
            weights = real.withColumn("__share", F.try_divide(F.col("__weight"), F.sum("__weight").over(Window.partitionBy(*keys)))).where("__share is not null")
            found = weights.join(pools, keys)
            out = out.unionByName(found.select(*e.attrs, *(F.lit(0.0).alias(f"exact_{c}") for c in columns), *((F.col("__share") * F.col(f"pool_{c}")).alias(f"est_{c}") for c in columns)))
            pools = pools.join(real.where("__weight > 0").select(*keys).distinct(), keys, "left_anti")
        left.append(pools.select(*(f"pool_{c}" for c in columns)))
    rest = left[0]
    for part in left[1:]:
        rest = rest.unionByName(part)
    rest = rest.agg(*(F.coalesce(F.sum(f"pool_{c}"), F.lit(0.0)).alias(f"pool_{c}") for c in columns))
    spread = real.crossJoin(F.broadcast(total)).crossJoin(F.broadcast(rest))
    out = out.unionByName(spread.select(*e.attrs, *(F.lit(0.0).alias(f"exact_{c}") for c in columns), *((F.col("__weight") / F.col("__all") * F.col(f"pool_{c}")).alias(f"est_{c}") for c in columns)))
    return out.groupBy(*e.attrs).agg(*(F.sum(f"{k}_{c}").alias(f"{k}_{c}") for k in ("exact", "est") for c in columns))


def bounds(e: Evidence) -> DataFrame:
    """Attributes with low_<c> and high_<c>: every group lies between its exact value and that plus the whole pool.

    For sums the positive and negative evidence rows of the pool count apart; minima and maxima are
    bounded by those of the pool.
    """
    e = e.store()
    columns = shareable(e)
    extremes = [c for c in dict.fromkeys(n for m in e.star.measures for n in m.partials) if c.startswith(("min_", "max_"))]
    is_good = e.all_(e.real)
    bad = e.df.where(~F.coalesce(is_good, F.lit(False)))
    pool = bad.agg(
        *(F.coalesce(F.sum(F.greatest(F.col(c).cast("double"), F.lit(0.0))), F.lit(0.0)).alias(f"up_{c}") for c in columns),
        *(F.coalesce(F.sum(F.least(F.col(c).cast("double"), F.lit(0.0))), F.lit(0.0)).alias(f"down_{c}") for c in columns),
        *((F.min(c) if c.startswith("min_") else F.max(c)).cast("double").alias(f"pool_{c}") for c in extremes),
    )
    exact = e.df.where(is_good).groupBy(*e.attrs).agg(*(F.coalesce(F.sum(c).cast("double"), F.lit(0.0)).alias(c) for c in columns), *((F.min(c) if c.startswith("min_") else F.max(c)).cast("double").alias(c) for c in extremes))
    both = exact.crossJoin(F.broadcast(pool))
    return both.select(
        *e.attrs,
        *((F.col(c) + F.col(f"down_{c}")).alias(f"low_{c}") for c in columns),
        *((F.col(c) + F.col(f"up_{c}")).alias(f"high_{c}") for c in columns),
        *((F.least(c, f"pool_{c}") if c.startswith("min_") else F.col(c)).alias(f"low_{c}") for c in extremes),
        *((F.greatest(c, f"pool_{c}") if c.startswith("max_") else F.col(c)).alias(f"high_{c}") for c in extremes),
    )


def accuracy(estimated: DataFrame, truth: DataFrame, attrs: list[str], estimate_col: str, truth_col: str) -> DataFrame:
    """groups, mean and greatest relative error per group, and both totals."""
    left = estimated.select(*attrs, F.col(estimate_col).cast("double").alias("est"))
    right = truth.select(*(F.col(a).alias(f"__{a}") for a in attrs), F.col(truth_col).cast("double").alias("truth"))
    cond = F.lit(True)
    for a in attrs:
        cond = cond & F.col(a).eqNullSafe(F.col(f"__{a}"))
    both = left.join(right, cond, "full")
    error = F.try_divide(F.abs(F.coalesce("est", F.lit(0.0)) - F.coalesce("truth", F.lit(0.0))), F.abs("truth"))
    return both.agg(F.count("*").alias("groups"), F.avg(error).alias("mean_error"), F.max(error).alias("max_error"), F.sum("est").alias("est_total"), F.sum("truth").alias("truth_total"))
