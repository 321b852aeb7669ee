"""Deterministic referential errors in the three keys of lineitem, and the same rows as DuckDB SQL.

Only integers are used and every product stays below 2^63, so both engines make the same rows. A row
is bad in a key if a hash of it falls below the rate; a second hash makes it null, invalid or the
placeholder. Laws: `plain` and `uniform` spread invalid values evenly, `zipf` (exponent 1) and
`geometric` (one half) favour the first ranks, either of the inserted value or of the victim key.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

PRIME = (1 << 31) - 1
#: Multiplier and offset of each key's hashes; fixed values of the fixture.
KEYS = {"l_orderkey": ("orders", "o_orderkey", 48271, 1), "l_partkey": ("part", "p_partkey", 69621, 2), "l_suppkey": ("supplier", "s_suppkey", 16807, 3)}
PLAIN, UNIFORM, ZIPF, GEOMETRIC = "plain", "uniform", "zipf", "geometric"
ZIPF_UNIT = 100_000_000
#: Ranks of a running weight are found by an equality join on so many slices of the whole weight.
SLICES = 4096


@dataclass(frozen=True)
class Errors:
    ppm: int = 10_000
    law: str = PLAIN
    law_on: str = "value"
    keys: tuple[str, ...] = ("l_orderkey", "l_partkey", "l_suppkey")


def _base(table: str) -> str:
    x = f"(1000003 * l_orderkey + 10007 * l_partkey + 7919 * l_suppkey + 104729 * l_linenumber + 17) % {PRIME}"
    return f"select *, (xx * xx + 12345) % {PRIME} as yy from (select *, {x} as xx from {table}) b0"


def _hashes(errors: Errors) -> str:
    parts = []
    for k in errors.keys:
        _, _, c, b = KEYS[k]
        parts += [f"({c} * yy) % {PRIME} as h_{k}", f"((({c} * yy) % {PRIME}) * (({c} * yy) % {PRIME}) + {b}) % {PRIME} as g_{k}"]
    return ", ".join(parts)


def _fresh(k: str) -> str:
    """A hash that neither choice has used."""
    return f"((g_{k} * g_{k} + 7) % {PRIME})"


def _div(a: str, b: str, duck: bool) -> str:
    return f"({a}) // ({b})" if duck else f"({a}) div ({b})"


def _weight(rank: str, law: str, duck: bool) -> str:
    if law == ZIPF:
        return f"({_div(f'cast({ZIPF_UNIT} as bigint)', rank, duck)})"
    if law == GEOMETRIC:
        return f"(case when {rank} <= 30 then cast(power(2, 30 - least({rank}, 30)) as bigint) else 0 end)"
    return "1"


def _bad(k: str, errors: Errors, n: str, total: str, duck: bool) -> str:
    if errors.law_on == "value" or errors.law in (PLAIN, UNIFORM):
        return f"h_{k} % 1000000 < {errors.ppm}"
    share = _div(f"cast({errors.ppm} as bigint) * {_weight(f'({k} + 1)', errors.law, duck)}", f"greatest(1, {_div(total, n, duck)})", duck)
    return f"h_{k} % 1000000 < least(1000000, {share})"


def _value(k: str, errors: Errors, n: str) -> str:
    if errors.law == PLAIN or errors.law_on == "victim":
        return f"{n} + g_{k} % {n}"
    if errors.law == UNIFORM:
        return f"{n} + {_fresh(k)} % {n}"
    if errors.law == GEOMETRIC:
        return f"{n} + least({n}, 32 - length(bin({_fresh(k)}))) - 1"
    return f"{n} + rank_{k} - 1"


def _chosen(k: str, errors: Errors, n: str, total: str, duck: bool) -> str:
    kind = f"case g_{k} % 3 when 0 then null when 1 then cast({_value(k, errors, n)} as bigint) else cast(0 as bigint) end"
    return f"case when {_bad(k, errors, n, total, duck)} then {kind} else {k} end"


def zipf_total(n: int) -> int:
    """Sum of ZIPF_UNIT // r for r from 1 to n, by runs of equal quotients: at most 20,000 steps for any n."""
    total, r, last = 0, 1, min(n, ZIPF_UNIT)
    while r <= last:
        quotient = ZIPF_UNIT // r
        end = min(last, ZIPF_UNIT // quotient)
        total, r = total + quotient * (end - r + 1), end + 1
    return total


def _total(errors: Errors, n: int) -> int:
    return zipf_total(n) if errors.law == ZIPF else (1 << 30) if errors.law == GEOMETRIC else n


def inject(lineitem: DataFrame, parents: dict[str, DataFrame], errors: Errors = Errors()) -> DataFrame:
    """`lineitem` with the same columns and errors in its keys."""
    spark = lineitem.sparkSession
    sizes = {k: parents[KEYS[k][0]].count() for k in errors.keys}
    hashed = spark.sql(f"select *, {_hashes(errors)} from ({_base('{t}')}) b1", t=lineitem)
    for k in errors.keys if errors.law == ZIPF and errors.law_on == "value" else ():
        hashed = _ranked(hashed, k, sizes[k])
    chosen = {k: F.expr(_chosen(k, errors, str(sizes[k]), str(_total(errors, sizes[k])), False)) for k in errors.keys}
    return hashed.select(*(chosen[c].alias(c) if c in chosen else F.col(c) for c in lineitem.columns))


def _ranked(rows: DataFrame, k: str, n: int) -> DataFrame:
    """rank_<k>: the rank in whose stretch of the running weight a row's draw falls; a range join by slices."""
    total = zipf_total(n)
    width = -(-total // SLICES)
    ranks = rows.sparkSession.range(1, n + 1).select(F.col("id").alias("rank"), F.expr(f"{ZIPF_UNIT} div id").alias("w"))
    # Running sums of ranks: within parts of 1024 ranks, then over the parts.
    from pyspark.sql import Window

    part = ranks.withColumn("part", F.expr("(rank - 1) div 1024"))
    inner = part.withColumn("run", F.sum("w").over(Window.partitionBy("part").orderBy("rank")))
    sums = part.groupBy("part").agg(F.sum("w").alias("s")).withColumn("skip", F.coalesce(F.sum("s").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    stretch = inner.join(sums.select("part", "skip"), "part").select(F.col("rank").alias(f"rank_{k}"), (F.col("skip") + F.col("run") - F.col("w")).alias("low"), (F.col("skip") + F.col("run")).alias("high"))
    stretch = stretch.select("*", F.explode(F.sequence(F.expr(f"low div {width}"), F.expr(f"(high - 1) div {width}"))).alias("slice"))
    draw = F.expr(f"({_fresh(k)} * {total // 1024}) div {PRIME} * 1024 + {_fresh(k)} % 1024")
    drawn = rows.withColumn("draw", F.least(draw, F.lit(total - 1))).withColumn("slice", F.expr(f"draw div {width}"))
    return drawn.join(stretch, (drawn.slice == stretch.slice) & (F.col("draw") >= F.col("low")) & (F.col("draw") < F.col("high")), "left").drop("slice", "draw", "low", "high")


def duck_sql(errors: Errors = Errors(), table: str = "lineitem") -> str:
    """DuckDB SQL for the rows of `inject` over the view lineitem, or over another relation with its columns."""
    size = {k: f"(select count(*) from {KEYS[k][0]})" for k in errors.keys}
    total = {ZIPF: "(select sum(100000000 // r) from range(1, {n} + 1) t(r))", GEOMETRIC: str(1 << 30)}.get(errors.law, "{n}")
    ctes = [f"hashed0 as (select *, {_hashes(errors)} from ({_base(table)}) b1)"]
    last = "hashed0"
    for i, k in enumerate(errors.keys if errors.law == ZIPF and errors.law_on == "value" else (), 1):
        n = size[k]
        whole = total.format(n=n)
        ctes.append(f"ranks_{k} as (select r as rank_{k}, coalesce(sum(100000000 // r) over (order by r rows between unbounded preceding and 1 preceding), 0) as low, sum(100000000 // r) over (order by r) as high from range(1, {n} + 1) t(r))")
        draw = f"least((({_fresh(k)} * ({whole} // 1024)) // {PRIME}) * 1024 + {_fresh(k)} % 1024, {whole} - 1)"
        ctes.append(f"hashed{i} as (select h.*, r.rank_{k} from (select *, {draw} as draw_{k} from {last}) h asof left join ranks_{k} r on h.draw_{k} >= r.low)")
        last = f"hashed{i}"
    columns = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
    out = [f"{_chosen(k, errors, size[k], total.format(n=size[k]), True)} as {k}" if k in errors.keys else k for k in columns]
    return f"with {', '.join(ctes)} select {', '.join(out)} from {last}"
