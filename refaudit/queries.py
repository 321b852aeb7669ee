"""Registered queries of the methods, variants, baselines, measures and workloads, with DuckDB oracles.

Oracles use another formulation than the engine: inner joins, NOT EXISTS and plain predicates, never
the left-join pre-aggregate. Decimals come out as doubles and doubles are rounded, in both engines.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from refaudit import workloads as wl
from refaudit.functions.keys import clean_code, money, register_sql
from refaudit.operators import answers, baselines, cube, diagnostics, estimate, etl, evidence
from refaudit.operators.evidence import GROUP_FIRST, JOIN_FIRST, KEY, STATUS
from refaudit.operators.inject import GEOMETRIC, PLAIN, UNIFORM, ZIPF, Errors, duck_sql, inject
from refaudit.operators.model import Attr, ForeignKey, StarQuery, validate
from refaudit.operators.partials import Measure
from refaudit.operators.temporal import asof_left, valid_at
from refaudit.plans.engine import Engine
from refaudit.plans.planner import choose_order
from refaudit.plans.planner import stats as star_stats
from refaudit.sources.scratch import Scratch, shared_root
from refaudit.sources.tables import load, load_all
from refaudit.streaming.audit import audit_stream

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def plain(df: DataFrame) -> DataFrame:
    """Decimals as doubles, doubles to six places."""
    out = []
    for name, kind in df.dtypes:
        c = F.col(name)
        out.append((F.round(c.cast("double"), 6) if kind == "double" or kind.startswith("decimal") else c).alias(name))
    return df.select(*out)


def _add(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = lambda spark, sf_dir: plain(query(spark, sf_dir))
    if oracle:
        ORACLES[name] = oracle


# --- oracle text ------------------------------------------------------------------------------

DIRTY = duck_sql(Errors())
SUPP4_TABLE = "(select l.* replace (((l_partkey + (l_linenumber % 4) * (n // 4)) % n) as l_suppkey) from lineitem l, (select count(*) as n from supplier) c)"


def _dec(c: str) -> str:
    return f"cast({c} as decimal(18,2))"


def _measure_sql(m: Measure) -> str:
    d = _dec(m.column) if m.column in ("l_extendedprice", "l_quantity", "o_totalprice", "value") else m.column
    text = {
        "sum": f"round(cast(sum({d}) as double), 6)", "min": f"round(cast(min({d}) as double), 6)", "max": f"round(cast(max({d}) as double), 6)",
        "avg": f"round(cast(sum({d}) as double) / count({d}), 6)", "count": f"count({d})", "count_star": "count(*)",
    }[m.kind]
    return f"{text} as {m.alias}"


def _fact_sql(name: str, errors: Errors | None, doubled: bool = False) -> str:
    if errors is None:
        return "select * from lineitem"
    table = SUPP4_TABLE if name == "w4" else "lineitem"
    return duck_sql(errors, f"(select * from {table} union all select * from {table})" if doubled else table)


def _joins_sql(fks, kind: str = "join") -> str:
    return " ".join(f"{kind} {f.parent} on f.{'l_suppkey' if f.column == 'l_supp4' else f.column} = {f.parent}.{f.parent_key}" for f in fks)


def _inner_sql(name: str, errors: Errors | None = Errors(), where: str = "", doubled: bool = False) -> str:
    fks, group, measures = wl.WORKLOADS[name]
    by = ", ".join(a.name for a in group)
    return f"select {by}, {', '.join(map(_measure_sql, measures))} from ({_fact_sql(name, errors, doubled)}) f {_joins_sql(fks)} {where} group by {by}"


def _exists(fk: ForeignKey, alias: str = "f") -> str:
    return f"exists (select 1 from {fk.parent} p where p.{fk.parent_key} = {alias}.{_col(fk)})"


def _col(fk: ForeignKey) -> str:
    return "l_suppkey" if fk.column == "l_supp4" else fk.column


def _status_sql(fk: ForeignKey, alias: str = "f") -> str:
    held = f"when {alias}.{_col(fk)} in ({', '.join(map(str, fk.placeholder))}) then 'PLACEHOLDER' " if fk.placeholder else ""
    return f"case when {alias}.{_col(fk)} is null then 'ABSENT' when not {_exists(fk, alias)} then 'DANGLING' {held}else 'MATCHED' end"


def _report_sql(fact: str, fks) -> str:
    rows = []
    for fk in fks:
        s = f"select {_status_sql(fk)} as s from ({fact}) f"
        rows.append(
            f"select '{fk.name}' as fk, count(*) as n_rows, count(*) filter (s = 'MATCHED') as n_matched, count(*) filter (s = 'PLACEHOLDER') as n_placeholder, "
            f"count(*) filter (s = 'DANGLING') as n_dangling, count(*) filter (s = 'ABSENT') as n_absent, "
            f"round(coalesce(count(*) filter (s in ('ABSENT', 'DANGLING')) / cast(nullif(count(*), 0) as double), 0), 6) as bad_share from ({s}) t"
        )
    return " union all ".join(rows)


# --- the worked example -----------------------------------------------------------------------

#: Fixed values of the worked example.
MINI_FACT = [(1, 7, 10), (2, 3, 12), (3, 2, 23), (4, 1, 13), (5, None, 22), (6, 2, 34), (7, 1, 75), (8, None, None), (9, 99, 7)]
MINI_DIM = [(1, "One"), (2, "Two"), (3, "Three"), (99, "Not Avail.")]
_MINI = (
    "with t1(a, k, m) as (values " + ", ".join(f"({a}, {'null' if k is None else k}, {'null' if m is None else m})" for a, k, m in MINI_FACT) + "), "
    "t2(k, b) as (values " + ", ".join(f"({k}, '{b}')" for k, b in MINI_DIM) + ") "
)


def mini_star(spark: SparkSession) -> StarQuery:
    fact = spark.createDataFrame(MINI_FACT, "a int, k int, m int")
    dim = spark.createDataFrame(MINI_DIM, "k int, b string")
    return StarQuery(fact, {"t2": dim}, (ForeignKey("k", "k", "t2", "k", (99,)),), (Attr("b", "k"),), (Measure("sum", "m", "sum_m"), Measure("count", "m", "count_m"), Measure("count_star", None, "n")))


for _order in (JOIN_FIRST, GROUP_FIRST):
    _add(
        f"w0_evidence_{_order}",
        lambda spark, _, o=_order: evidence.build(mini_star(spark), o).df.select("b", "pk_k", "n_rows", "n_keyed_k", "n_matched_k", "sum_m"),
        _MINI + "select b, k as pk_k, n_rows, n_rows as n_keyed_k, n_rows as n_matched_k, sum_m from (select t2.b, t2.k, count(*) as n_rows, cast(sum(m) as bigint) as sum_m from t1 join t2 on t1.k = t2.k group by 1, 2) "
        "union all select null, null, count(*), count(k), 0, cast(sum(m) as bigint) from t1 where k is null or not exists (select 1 from t2 where t2.k = t1.k)",
    )
_add("w0_grouped", lambda spark, _: answers.consistent(evidence.build(mini_star(spark))), _MINI + "select b, cast(sum(m) as bigint) as sum_m, count(m) as count_m, count(*) as n from t1 join t2 on t1.k = t2.k group by b")
_add("w0_total", lambda spark, _: answers.grand_total(evidence.build(mini_star(spark))), _MINI + "select cast(sum(m) as bigint) as sum_m, count(m) as count_m, count(*) as n from t1 join t2 on t1.k = t2.k where t2.k <> 99")
_add("w0_label_join", lambda spark, _: baselines.label_join(mini_star(spark)), _MINI + "select t1.k as fk_k, b from t1 join t2 on t1.k = t2.k")
_add(
    "w0_estimate",
    lambda spark, _: estimate.distribute(evidence.build(mini_star(spark))).select("b", "exact_sum_m", "est_sum_m"),
    _MINI + "select b, cast(s as double) as exact_sum_m, round(s + n / sum(n) over () * (select sum(m) from t1 where k is null or k = 99 or k not in (select k from t2)), 6) as est_sum_m "
    "from (select b, sum(m) as s, count(*) as n from t1 join t2 on t1.k = t2.k where t2.k <> 99 group by b)",
)

# --- workloads: each way to the consistent answer, the original, the report -------------------

for _w in wl.WORKLOADS:
    _inner = _inner_sql(_w)
    for _order, _grain in ((JOIN_FIRST, KEY), (GROUP_FIRST, KEY), (JOIN_FIRST, STATUS), (GROUP_FIRST, STATUS)):
        _add(f"{_w}_{_order}_{_grain}", lambda spark, d, w=_w, o=_order, g=_grain: answers.consistent(evidence.build(wl.star(spark, d, w), o, g)), _inner)
    _add(f"{_w}_auto", lambda spark, d, w=_w: answers.consistent(evidence.build(wl.star(spark, d, w), evidence.AUTO, STATUS)), _inner)
    _add(f"{_w}_original", lambda spark, d, w=_w: baselines.inner_grouped(wl.star(spark, d, w)), _inner)
    _add(f"{_w}_key_report", lambda spark, d, w=_w: diagnostics.key_report(evidence.build(wl.star(spark, d, w), grain=STATUS)), _report_sql(_fact_sql(_w, Errors()), wl.WORKLOADS[_w][0]))
    _add(f"{_w}_clean_has_no_warning", lambda spark, d, w=_w: diagnostics.warnings(evidence.build(wl.star(spark, d, w, None), grain=STATUS)).where("kind <> 'PLACEHOLDER'").agg(F.count("*").alias("warnings")), "select cast(0 as bigint) as warnings")
_add("w1_doubled", lambda spark, d: answers.consistent(evidence.build(wl.star(spark, d, "w1", doubled=True), GROUP_FIRST)), _inner_sql("w1", doubled=True))
for _w in ("w1", "w2", "w3", "w4"):
    for _order in (JOIN_FIRST, GROUP_FIRST):
        _add(f"{_w}_doubled_{_order}", lambda spark, d, w=_w, o=_order: answers.consistent(evidence.build(wl.star(spark, d, w, doubled=True), o)), _inner_sql(_w, doubled=True))


def materialised(spark: SparkSession, d: str, w: str) -> DataFrame:
    """Grouping first with its intermediate table written, as opposed to left inside one plan."""
    s = wl.star(spark, d, w)
    return answers.consistent(evidence.build(s, GROUP_FIRST, summary=Scratch(spark, "summary").keep(evidence.fact_key_summary(s))))


for _w in ("w1", "w4", "w5"):
    _add(f"{_w}_group_first_materialised", lambda spark, d, w=_w: materialised(spark, d, w), _inner_sql(_w))
_add("w1_spread_nulls", lambda spark, d: answers.consistent(evidence.build(wl.star(spark, d, "w1"), spread_nulls=True)), _inner_sql("w1"))

# --- error laws and rates ---------------------------------------------------------------------

for _law, _on in ((PLAIN, "value"), (UNIFORM, "value"), (ZIPF, "value"), (GEOMETRIC, "value"), (ZIPF, "victim"), (GEOMETRIC, "victim")):
    for _ppm in (1_000, 10_000, 100_000):
        _e = Errors(_ppm, _law, _on)
        _add(f"errors_{_law}_{_on}_{_ppm}", lambda spark, d, e=_e: diagnostics.key_report(evidence.build(wl.star(spark, d, "w5", e), grain=STATUS)), _report_sql(duck_sql(_e), wl.WORKLOADS["w5"][0]))

# --- evidence, totals, reports on the supplier key --------------------------------------------

_F1 = f"({DIRTY}) f"
_S = wl.SUPPLIER
_GOOD1 = "join supplier s on s.s_suppkey = f.l_suppkey"
_add(
    "evidence_key",
    lambda spark, d: evidence.build(wl.star(spark, d, "w1")).df.select("s_nationkey", "pk_supplier", "n_rows", "n_keyed_supplier", "n_matched_supplier", "sum_l_extendedprice"),
    f"select s_nationkey, s_suppkey as pk_supplier, count(*) as n_rows, count(*) as n_keyed_supplier, count(*) as n_matched_supplier, round(cast(sum({_dec('l_extendedprice')}) as double), 6) as sum_l_extendedprice from {_F1} {_GOOD1} group by 1, 2 "
    f"union all select null, null, count(*), count(l_suppkey), 0, round(cast(sum({_dec('l_extendedprice')}) as double), 6) from {_F1} where l_suppkey is null or not {_exists(_S)}",
)
_add(
    "evidence_status",
    lambda spark, d: evidence.build(wl.star(spark, d, "w1"), GROUP_FIRST, STATUS).df.groupBy("st_supplier").agg(F.sum("n_rows").alias("n_rows"), F.sum("sum_l_extendedprice").alias("sum_price")),
    f"select s as st_supplier, count(*) as n_rows, round(cast(sum({_dec('l_extendedprice')}) as double), 6) as sum_price from (select *, {_status_sql(_S)} as s from {_F1}) t group by s",
)
_add("total_without_placeholder", lambda spark, d: answers.grand_total(evidence.build(wl.star(spark, d, "w1"))), f"select {', '.join(map(_measure_sql, wl.PRICE))} from {_F1} {_GOOD1} where l_suppkey <> 0")
_add("total_with_placeholder", lambda spark, d: answers.grand_total(evidence.build(wl.star(spark, d, "w1")), "keep"), f"select {', '.join(map(_measure_sql, wl.PRICE))} from {_F1} {_GOOD1}")
_add("total_original", lambda spark, d: baselines.inner_total(wl.star(spark, d, "w1")), ORACLES["total_without_placeholder"])
_add("rigorous_answer", lambda spark, d: answers.consistent(evidence.build(wl.star(spark, d, "w1"), grain=STATUS), "drop"), _inner_sql("w1", where="where f.l_suppkey <> 0"))
_add(
    "unique_attribute_answer",
    lambda spark, d: answers.consistent(evidence.build(wl.star(spark, d, "w1").with_(group=(Attr("s_name", "supplier"),), measures=(wl.PRICE[0],))), unique_attr=True),
    f"select s_name, {_measure_sql(wl.PRICE[0])} from {_F1} {_GOOD1} group by s_name",
)
_add(
    "all_partials",
    lambda spark, d: answers.consistent(
        evidence.build(wl.star(spark, d, "w1").with_(measures=(Measure("range", "l_extendedprice", "range_price"), Measure("var_pop", "l_quantity", "var_quantity"), Measure("stddev_pop", "l_quantity", "sd_quantity"), Measure("wavg", "l_extendedprice", "wavg_price", "l_quantity"))), GROUP_FIRST)
    ).withColumns({c: F.round(c, 3) for c in ("var_quantity", "sd_quantity", "wavg_price")}),
    f"select s_nationkey, round(cast(max({_dec('l_extendedprice')}) - min({_dec('l_extendedprice')}) as double), 6) as range_price, round(var_pop(l_quantity), 3) as var_quantity, round(stddev_pop(l_quantity), 3) as sd_quantity, "
    f"round(sum(l_extendedprice * l_quantity) / sum(l_quantity), 3) as wavg_price from {_F1} {_GOOD1} group by 1",
)


def approx_distinct_error(spark: SparkSession, d: str) -> DataFrame:
    """The sketch's distinct counts beside exact ones."""
    s = wl.star(spark, d, "w1").with_(measures=(Measure("approx_distinct", "l_partkey", "parts"),))
    sketch = answers.consistent(evidence.build(s, GROUP_FIRST)).select(F.col("s_nationkey").alias("nation"), "parts")
    exact = answers.labelled_rows(s).groupBy("s_nationkey").agg(F.count_distinct("l_partkey").alias("exact"))
    both = exact.join(sketch, F.col("s_nationkey").eqNullSafe(F.col("nation")))
    return both.select("s_nationkey", "exact", (F.abs(F.col("parts") - F.col("exact")) <= F.greatest(F.lit(1.0), 0.05 * F.col("exact"))).alias("within"))


_add("approx_distinct_error", approx_distinct_error, f"select s_nationkey, count(distinct l_partkey) as exact, true as within from {_F1} {_GOOD1} group by 1")
_add("approx_distinct", lambda spark, d: answers.consistent(evidence.build(wl.star(spark, d, "w1").with_(measures=(Measure("approx_distinct", "l_partkey", "parts"),)), GROUP_FIRST)))
_add(
    "nullable_count",
    lambda spark, d: answers.consistent(evidence.build((s := wl.star(spark, d, "w1")).with_(fact=s.fact.withColumn("m", F.when(F.col("l_linenumber") % 5 != 0, F.col("l_extendedprice"))), measures=(Measure("count", "m", "count_m"), Measure("count_star", None, "n"))))),
    f"select s_nationkey, count(*) filter (l_linenumber % 5 <> 0 and l_extendedprice is not null) as count_m, count(*) as n from {_F1} {_GOOD1} group by 1",
)
_add(
    "group_report",
    lambda spark, d: diagnostics.group_report(evidence.build(wl.star(spark, d, "w1"))),
    f"select s_nationkey, count(*) as n_rows, count(*) filter (s = 'ABSENT') as n_absent_supplier, count(*) filter (s = 'DANGLING') as n_dangling_supplier, count(*) filter (s = 'PLACEHOLDER') as n_placeholder_supplier, count(*) filter (s = 'MATCHED') as n_matched_supplier "
    f"from (select x.s_nationkey, {_status_sql(_S)} as s from {_F1} left join supplier x on x.s_suppkey = f.l_suppkey) t group by 1",
)
_REPORT5 = _report_sql(DIRTY, wl.WORKLOADS["w5"][0])
_add(
    "warnings",
    lambda spark, d: diagnostics.warnings(evidence.build(wl.star(spark, d, "w5"), grain=STATUS)),
    "select case when kind = 'PLACEHOLDER' then 'notice' when n / cast(n_rows as double) >= 0.05 then 'error' else 'warning' end as severity, fk, kind, n, round(n / cast(n_rows as double), 6) as share, "
    "concat(n, ' of ', n_rows, ' rows ', case kind when 'ABSENT' then 'have no key' when 'DANGLING' then 'have a key without partner' else 'refer to the unknown row' end, ' in ', fk) as text "
    f"from (select fk, n_rows, unnest(['ABSENT', 'DANGLING', 'PLACEHOLDER']) as kind, unnest([n_absent, n_dangling, n_placeholder]) as n from ({_REPORT5}) r) t where n > 0",
)
_add("has_errors", lambda spark, d: diagnostics.has_errors(evidence.build(wl.star(spark, d, "w5"), grain=STATUS)), "select true as has_errors")
_add(
    "loss",
    lambda spark, d: diagnostics.loss(evidence.build(wl.star(spark, d, "w5"), grain=STATUS)).select("n_rows", "rows_lost", "lost_sum_l_extendedprice"),
    f"select count(*) as n_rows, count(*) filter (bad) as rows_lost, round(cast(sum({_dec('l_extendedprice')}) filter (bad) as double), 6) as lost_sum_l_extendedprice from (select *, not ("
    + " and ".join(f"coalesce({_exists(f)}, false)" for f in wl.WORKLOADS["w5"][0])
    + f") as bad from {_F1}) t",
)
_add(
    "invalid_values",
    lambda spark, d: diagnostics.invalid_values(wl.star(spark, d, "w1"), "supplier").select("value", "n_rows"),
    f"select l_suppkey as value, count(*) as n_rows from {_F1} where l_suppkey is not null and not {_exists(_S)} group by 1",
)
_add(
    "top_invalid_values",
    lambda spark, d: diagnostics.invalid_values(wl.star(spark, d, "w1", Errors(100_000, GEOMETRIC)), "supplier", 5).select("value", "n_rows"),
    f"select l_suppkey as value, count(*) as n_rows from ({duck_sql(Errors(100_000, GEOMETRIC))}) f where l_suppkey is not null and not {_exists(_S)} group by 1 order by 2 desc, 1 limit 5",
)
_add(
    "invalid_values_from_summary",
    lambda spark, d: diagnostics.invalid_values((s := wl.star(spark, d, "w4")), "part", summary=Scratch(spark, "summary").keep(evidence.fact_key_summary(s))).select("value", "n_rows"),
    f"select l_partkey as value, count(*) as n_rows from ({_fact_sql('w4', Errors())}) f where l_partkey is not null and not {_exists(wl.PART)} group by 1",
)
_add("any_invalid", lambda spark, d: diagnostics.any_invalid(wl.star(spark, d, "w1"), "supplier").agg(F.count("*").alias("found")), "select cast(1 as bigint) as found")
_add("bad_row_kinds", lambda spark, d: diagnostics.bad_row_kinds(evidence.build(wl.star(spark, d, "w5"), grain=STATUS)), f"select fk, unnest(['MATCHED', 'PLACEHOLDER', 'DANGLING', 'ABSENT']) as status, unnest([n_matched, n_placeholder, n_dangling, n_absent]) as n from ({_REPORT5}) r")
_STATE = "case when n_absent + n_dangling > 0 then 'VIOLATED' when n_placeholder > 0 then 'STRICT' else 'RIGOROUS' end as state"
for _name, _errors in (("dirty", Errors()), ("clean", None)):
    _r = _report_sql(_fact_sql("w5", _errors), wl.WORKLOADS["w5"][0])
    _add(
        f"database_state_{_name}",
        lambda spark, d, e=_errors: diagnostics.database_state(evidence.build(wl.star(spark, d, "w5", e), grain=STATUS)),
        f"with r as ({_r}), a as (select * from r union all select '*', max(n_rows), sum(n_matched), sum(n_placeholder), sum(n_dangling), sum(n_absent), 0 from r) "
        f"select fk, {_STATE}, n_rows, cast(n_absent as bigint) as n_absent, cast(n_dangling as bigint) as n_dangling, cast(n_placeholder as bigint) as n_placeholder from a",
    )
_add(
    "classified_rows",
    lambda spark, d: diagnostics.classify_rows(wl.star(spark, d, "w5")).groupBy("st_orders", "st_part", "st_supplier").agg(F.count("*").alias("n")),
    f"select st_orders, st_part, st_supplier, count(*) as n from (select {_status_sql(wl.ORDERS)} as st_orders, {_status_sql(wl.PART)} as st_part, {_status_sql(_S)} as st_supplier from {_F1}) t group by all",
)
_add(
    "labelled_rows_with_bad",
    lambda spark, d: answers.labelled_rows(wl.star(spark, d, "w1"), ("DANGLING", "ABSENT")).select("fk_supplier", "s_nationkey", "l_extendedprice", "st_supplier"),
    f"select l_suppkey as fk_supplier, cast(null as integer) as s_nationkey, l_extendedprice, s as st_supplier from (select *, {_status_sql(_S)} as s from {_F1}) t where s in ('DANGLING', 'ABSENT')",
)
_add("labelled_rows", lambda spark, d: answers.labelled_rows(wl.star(spark, d, "w1")).select("fk_supplier", "s_nationkey"), f"select l_suppkey as fk_supplier, s_nationkey from {_F1} {_GOOD1}")
_add("label_join", lambda spark, d: baselines.label_join(wl.star(spark, d, "w1")), f"select l_suppkey as fk_supplier, s_nationkey from {_F1} {_GOOD1}")
_add(
    "repair_with_placeholder",
    lambda spark, d: baselines.inner_grouped(baselines.repair_with_placeholder(wl.star(spark, d, "w1"))),
    f"select s_nationkey, {', '.join(map(_measure_sql, wl.PRICE))} from (select * replace (case when l_suppkey in (select s_suppkey from supplier) then l_suppkey else 0 end as l_suppkey) from {_F1}) f {_GOOD1} group by 1",
)
_add("separate_audit", lambda spark, d: baselines.separate_audit(wl.star(spark, d, "w5")), f"select fk, n_rows, n_absent, n_dangling from ({_REPORT5}) r")
_add(
    "validated_parents",
    lambda spark, d: validate(wl.star(spark, d, "w5", None)),
    " union all ".join(f"select '{f.name}' as fk, count(distinct {f.parent_key}) as parent_keys, count(*) filter ({f.parent_key} is null) as null_keys, cast(count({f.parent_key}) - count(distinct {f.parent_key}) as bigint) as repeated_keys from {f.parent}" for f in wl.WORKLOADS["w5"][0]),
)
_add(
    "filtered_fact_and_dimension",
    lambda spark, d: answers.consistent(evidence.build(wl.star(spark, d, "w1").with_(where_fact="l_quantity >= 10", where_dim=(("supplier", "s_acctbal > 0"),)), grain=STATUS)),
    _inner_sql("w1", where=f"where {_dec('l_quantity')} >= 10 and s_acctbal > 0"),
)
_add(
    "filtered_report_keeps_bad_rows",
    lambda spark, d: diagnostics.key_report(evidence.build(wl.star(spark, d, "w1").with_(where_dim=(("supplier", "s_acctbal > 0"),)), grain=STATUS)),
    _report_sql(f"select f.* from {_F1} left join supplier s on s.s_suppkey = f.l_suppkey where s.s_suppkey is null or s.s_acctbal > 0", (_S,)),
)
_add(
    "merged_halves",
    lambda spark, d: answers.consistent(evidence.merge(*(evidence.build((s := wl.star(spark, d, "w1")).with_(fact=s.fact.where(f"l_linenumber % 2 = {k}")), grain=STATUS) for k in (0, 1)))),
    _inner_sql("w1"),
)

# --- estimates --------------------------------------------------------------------------------

_POOL = f"(select cast(sum({_dec('l_extendedprice')}) as double) as ps, cast(count(*) as double) as pn from {_F1} where l_suppkey is null or l_suppkey = 0 or not {_exists(_S)})"
_REAL = f"(select s_suppkey, s_nationkey, cast(sum({_dec('l_extendedprice')}) as double) as s, cast(count(*) as double) as n from {_F1} {_GOOD1} where s_suppkey <> 0 group by 1, 2)"
_EST = "select s_nationkey, round(sum(s), 2) as exact_price, round(sum(s + p * ps), 2) as est_price, round(sum(n + p * pn), 4) as est_rows from (select r.*, {p} as p from {real} r) t, {pool} q group by 1"


def _est(df: DataFrame) -> DataFrame:
    return df.select("s_nationkey", F.round("exact_sum_l_extendedprice", 2).alias("exact_price"), F.round("est_sum_l_extendedprice", 2).alias("est_price"), F.round("est_n_rows", 4).alias("est_rows"))


_add("estimate_frequency", lambda spark, d: _est(estimate.distribute(evidence.build(wl.star(spark, d, "w1")))), _EST.format(p="n / sum(n) over ()", real=_REAL, pool=_POOL))
_add("estimate_uniform", lambda spark, d: _est(estimate.distribute(evidence.build(wl.star(spark, d, "w1")), "uniform")), _EST.format(p="1.0 / count(*) over ()", real=_REAL, pool=_POOL))
_add(
    "estimate_uniform_over_parents",
    lambda spark, d: _est(estimate.distribute(evidence.build(wl.star(spark, d, "w1")), "uniform", "parent")),
    _EST.format(p="1.0 / count(*) over ()", real=f"(select s.s_suppkey, s.s_nationkey, coalesce(r.s, 0) as s, coalesce(r.n, 0) as n from supplier s left join {_REAL} r on r.s_suppkey = s.s_suppkey where s.s_suppkey <> 0)", pool=_POOL),
)
_add(
    "estimate_given_vector",
    lambda spark, d: _est(estimate.distribute(evidence.build(wl.star(spark, d, "w1")), load(spark, d, "supplier").where("s_suppkey <> 0").select("s_suppkey", (F.col("s_suppkey") % 7 + 1).cast("double").alias("p")), normalise=True)),
    _EST.format(p="w / sum(w) over ()", real=f"(select s.s_suppkey, s.s_nationkey, coalesce(r.s, 0) as s, coalesce(r.n, 0) as n, cast(s.s_suppkey % 7 + 1 as double) as w from supplier s left join {_REAL} r on r.s_suppkey = s.s_suppkey where s.s_suppkey <> 0)", pool=_POOL),
)


def _star_est(spark: SparkSession, d: str, mode: str) -> DataFrame:
    e = evidence.build(wl.star(spark, d, "w4", Errors(100_000)))
    got = estimate.distribute_star(e, mode)
    return got.groupBy("s_nationkey").agg(F.round(F.sum("exact_n_rows"), 4).alias("exact_rows"), F.round(F.sum("est_n_rows"), 3).alias("est_rows"))


_F4 = f"(select *, coalesce(l_suppkey <> 0 and {_exists(wl.SUPPLIER4)}, false) as gs, coalesce(l_partkey <> 0 and {_exists(wl.PART)}, false) as gp from ({_fact_sql('w4', Errors(100_000))}) f)"
_COMBO = f"combo as (select l_suppkey as s, l_partkey as p, cast(count(*) as double) as n from {_F4} where gs and gp group by 1, 2)"
_add(
    "estimate_star_independent",
    lambda spark, d: _star_est(spark, d, "independent"),
    f"with {_COMBO} select s_nationkey, round(sum(n), 4) as exact_rows, round(sum(n) + sum(n) / (select sum(n) from combo) * (select count(*) from {_F4} where not (gs and gp)), 3) as est_rows from combo join supplier on s_suppkey = s group by 1",
)
_add(
    "estimate_star_conditional",
    lambda spark, d: _star_est(spark, d, "conditional"),
    f"with {_COMBO}, bp as (select l_suppkey as s, count(*) as b from {_F4} where gs and not gp group by 1), bs as (select l_partkey as p, count(*) as b from {_F4} where gp and not gs group by 1), "
    f"rest as (select (select count(*) from {_F4} where not gs and not gp) + (select coalesce(sum(b), 0) from bp where s not in (select s from combo)) + (select coalesce(sum(b), 0) from bs where p not in (select p from combo)) as r) "
    "select s_nationkey, round(sum(n), 4) as exact_rows, round(sum(n + coalesce(bp.b, 0) * n / ts + coalesce(bs.b, 0) * n / tp + (select r from rest) * n / (select sum(n) from combo)), 3) as est_rows "
    "from (select *, sum(n) over (partition by s) as ts, sum(n) over (partition by p) as tp from combo) c left join bp on bp.s = c.s left join bs on bs.p = c.p join supplier on s_suppkey = c.s group by 1",
)
_add(
    "estimate_bounds",
    lambda spark, d: estimate.bounds(evidence.build(wl.star(spark, d, "w1"))).select("s_nationkey", "low_sum_l_extendedprice", "high_sum_l_extendedprice", "low_n_rows", "high_n_rows", "low_min_l_extendedprice", "high_max_l_extendedprice"),
    f"select s_nationkey, round(sum(s), 6) as low_sum_l_extendedprice, round(sum(s) + max(ps), 6) as high_sum_l_extendedprice, sum(n) as low_n_rows, sum(n) + max(pn) as high_n_rows, least(min(mi), max(pmi)) as low_min_l_extendedprice, greatest(max(ma), max(pma)) as high_max_l_extendedprice from "
    f"(select s_nationkey, cast(sum({_dec('l_extendedprice')}) as double) as s, cast(count(*) as double) as n, min(l_extendedprice) as mi, max(l_extendedprice) as ma from {_F1} {_GOOD1} where s_suppkey <> 0 group by 1) r, "
    f"(select cast(sum({_dec('l_extendedprice')}) as double) as ps, cast(count(*) as double) as pn, min(l_extendedprice) as pmi, max(l_extendedprice) as pma from {_F1} where l_suppkey is null or l_suppkey = 0 or not {_exists(_S)}) q group by 1",
)


_add(
    "estimate_without_placeholder_rows",
    lambda spark, d: _est(estimate.distribute(evidence.build(wl.star(spark, d, "w1")), pool="unmatched")),
    _EST.format(p="n / sum(n) over ()", real=_REAL, pool=_POOL.replace("or l_suppkey = 0 ", "")),
)


def star_vectors(spark: SparkSession, d: str) -> DataFrame:
    """All badly keyed rows shared out by given vectors of both keys."""
    e = evidence.build(wl.star(spark, d, "w4", Errors(100_000)))
    given = {"supplier": load(spark, d, "supplier").select("s_suppkey", (F.col("s_suppkey") % 7 + 1).cast("double")), "part": load(spark, d, "part").select("p_partkey", (F.col("p_partkey") % 5 + 1).cast("double"))}
    got = estimate.distribute_star(e, "independent", vectors=given)
    return got.groupBy("s_nationkey").agg(F.round(F.sum("exact_n_rows"), 4).alias("exact_rows"), F.round(F.sum("est_n_rows"), 3).alias("est_rows"))


_add(
    "estimate_star_given_vectors",
    star_vectors,
    f"with {_COMBO}, w as (select *, cast((s % 7 + 1) * (p % 5 + 1) as double) as w from combo) "
    f"select s_nationkey, round(sum(n), 4) as exact_rows, round(sum(n) + sum(w) / (select sum(w) from w) * (select count(*) from {_F4} where not (gs and gp)), 3) as est_rows from w join supplier on s_suppkey = s group by 1",
)


def accuracy_star(spark: SparkSession, d: str, ppm: int) -> StarQuery:
    """The supplier key with all keys moved up by one, so that no clean row has the placeholder, an unknown supplier 0."""
    t = load_all(spark, d, "lineitem", "supplier")
    dim = t["supplier"].select((F.col("s_suppkey") + 1).alias("s_suppkey"), "s_nationkey").unionAll(spark.createDataFrame([(0, None)], "s_suppkey long, s_nationkey int"))
    rows = t["lineitem"].withColumn("l_suppkey", F.col("l_suppkey") + 1)
    rows = inject(rows, {"supplier": dim}, Errors(ppm, keys=("l_suppkey",))) if ppm else rows
    return StarQuery(rows.withColumn("l_extendedprice", money(F.col("l_extendedprice"))), {"supplier": dim}, (wl.SUPPLIER,), (Attr("s_nationkey", "supplier"),), (Measure("sum", "l_extendedprice", "sum_price"),))


RATES = (1_000, 10_000, 100_000)


def estimate_accuracy(spark: SparkSession, d: str) -> DataFrame:
    """How far the plain answer and each vector's estimate are from the clean answer, for growing error rates."""
    truth = baselines.inner_grouped(accuracy_star(spark, d, 0))
    out = None
    for ppm in RATES:
        e = evidence.build(accuracy_star(spark, d, ppm)).store()
        ways = {"exact": ("exact_sum_l_extendedprice", "frequency"), "frequency": ("est_sum_l_extendedprice", "frequency"), "uniform": ("est_sum_l_extendedprice", "uniform")}
        for name, (column, kind) in ways.items():
            got = estimate.accuracy(estimate.distribute(e, kind), truth, ["s_nationkey"], column, "sum_price").select(F.lit(ppm).alias("ppm"), F.lit(name).alias("vector"), "*")
            out = got if out is None else out.unionAll(got)
    return out.withColumns({c: F.round(c, 2) for c in ("est_total", "truth_total")})


def _accuracy_sql(ppm: int) -> str:
    moved = duck_sql(Errors(ppm, keys=("l_suppkey",)), "(select * replace (l_suppkey + 1 as l_suppkey) from lineitem)").replace("(select count(*) from supplier)", "(select count(*) + 1 from supplier)")
    price = f"cast(sum({_dec('l_extendedprice')}) as double)"
    parts = f"(select s_nationkey, {price} as s, cast(count(*) as double) as n from ({moved}) f join supplier on l_suppkey = s_suppkey + 1 group by s_suppkey, s_nationkey)"
    pool = f"(select coalesce({price}, 0) as ps from ({moved}) f where l_suppkey is null or l_suppkey not in (select s_suppkey + 1 from supplier))"
    truth = f"(select s_nationkey, {price} as truth from lineitem join supplier on l_suppkey = s_suppkey group by 1)"
    ways = f"(select s_nationkey, sum(s) as exact, sum(s + share * ps) as frequency, sum(s + even * ps) as uniform from (select *, n / sum(n) over () as share, 1.0 / count(*) over () as even from {parts} r) t, {pool} q group by 1)"
    return " union all ".join(
        f"select {ppm} as ppm, '{way}' as vector, count(*) as groups, round(avg(abs({way} - truth) / abs(truth)), 6) as mean_error, round(max(abs({way} - truth) / abs(truth)), 6) as max_error, "
        f"round(sum({way}), 2) as est_total, round(sum(truth), 2) as truth_total from {ways} w join {truth} t using (s_nationkey)"
        for way in ("exact", "frequency", "uniform")
    )


_add("estimate_accuracy", estimate_accuracy, " union all ".join(map(_accuracy_sql, RATES)))

# --- cubes ------------------------------------------------------------------------------------


def _cube_star(spark: SparkSession, d: str):
    return evidence.build(wl.star(spark, d, "w4"), grain=STATUS)


_CUBE_ROWS = f"(select s.s_nationkey, p.p_brand, f.l_extendedprice, s_suppkey is null or p_partkey is null as bad, f.l_suppkey, s_suppkey, f.l_partkey, p_partkey from ({_fact_sql('w4', Errors())}) f left join supplier s on s.s_suppkey = f.l_suppkey left join part p on p.p_partkey = f.l_partkey)"
for _how, _by in (("cube", "cube (s_nationkey, p_brand)"), ("rollup", "rollup (s_nationkey, p_brand)"), ("sets", "grouping sets ((s_nationkey), (p_brand), ())")):
    _add(
        f"integrity_{_how}",
        lambda spark, d, h=_how: cube.integrity_cube(_cube_star(spark, d), h, [["s_nationkey"], ["p_brand"], []]),
        f"select s_nationkey, p_brand, cast(grouping(s_nationkey) * 2 + grouping(p_brand) as bigint) as level, count(*) as n_rows, count(*) filter (bad) as rows_lost, count(l_suppkey) as n_keyed_supplier, count(s_suppkey) as n_matched_supplier, "
        f"count(l_partkey) as n_keyed_part, count(p_partkey) as n_matched_part, round(cast(sum({_dec('l_extendedprice')}) as double), 6) as sum_price from {_CUBE_ROWS} t group by {_by}",
    )
_BRANDS = ["Brand#11", "Brand#22", "Brand#33"]
_add(
    "cube_slice",
    lambda spark, d: answers.consistent(cube.slice_(_cube_star(spark, d), "s_nationkey", 3)),
    f"select s_nationkey, p_brand, round(cast(sum({_dec('l_extendedprice')}) as double), 6) as sum_price from {_CUBE_ROWS} t where not bad and s_nationkey = 3 group by 1, 2",
)
_add(
    "cube_dice",
    lambda spark, d: answers.consistent(cube.dice(_cube_star(spark, d), s_nationkey=[1, 2, 3], p_brand=_BRANDS)),
    f"select s_nationkey, p_brand, round(cast(sum({_dec('l_extendedprice')}) as double), 6) as sum_price from {_CUBE_ROWS} t where not bad and s_nationkey in (1, 2, 3) and p_brand in ({', '.join(repr(b) for b in _BRANDS)}) group by 1, 2",
)
_add(
    "cube_pivot",
    lambda spark, d: cube.pivot(_cube_star(spark, d), "p_brand", "s_nationkey", "sum_price", [1, 2, 3]).withColumnsRenamed({str(k): f"n{k}" for k in (1, 2, 3)}),
    "select p_brand, " + ", ".join(f"round(cast(sum({_dec('l_extendedprice')}) filter (s_nationkey = {k}) as double), 6) as n{k}" for k in (1, 2, 3)) + f" from {_CUBE_ROWS} t where not bad group by 1",
)
_add(
    "cube_crosstab",
    lambda spark, d: cube.crosstab(_cube_star(spark, d), "p_brand", "s_nationkey", [1, 2, 3]),
    "select p_brand, " + ", ".join(f"count(*) filter (s_nationkey = {k} and not bad) as n_{k}" for k in (1, 2, 3)) + f", count(*) filter (bad) as bad from {_CUBE_ROWS} t group by 1",
)

_NATIONS = list(range(25))
_add(
    "cube_pivot_all_nations",
    lambda spark, d: cube.pivot(_cube_star(spark, d), "p_brand", "s_nationkey", "sum_price", _NATIONS).withColumnsRenamed({str(k): f"n{k}" for k in _NATIONS}),
    "select p_brand, " + ", ".join(f"round(cast(sum({_dec('l_extendedprice')}) filter (s_nationkey = {k}) as double), 6) as n{k}" for k in _NATIONS) + f" from {_CUBE_ROWS} t where not bad group by 1",
)
_add(
    "cube_crosstab_all_nations",
    lambda spark, d: cube.crosstab(_cube_star(spark, d), "p_brand", "s_nationkey", _NATIONS),
    "select p_brand, " + ", ".join(f"count(*) filter (s_nationkey = {k} and not bad) as n_{k}" for k in _NATIONS) + f", count(*) filter (bad) as bad from {_CUBE_ROWS} t group by 1",
)

# --- loading, SQL front end, engine, planner --------------------------------------------------

_BAD5 = " or ".join(f"not coalesce({_exists(f)}, false)" for f in wl.WORKLOADS["w5"][0])
_add("etl_clean", lambda spark, d: etl.audit(wl.star(spark, d, "w5"), False).clean.agg(F.count("*").alias("n"), F.sum("l_extendedprice").alias("price")), f"select count(*) as n, round(cast(sum({_dec('l_extendedprice')}) as double), 6) as price from {_F1} where not ({_BAD5})")
_add(
    "etl_quarantine",
    lambda spark, d: etl.audit(wl.star(spark, d, "w5"), False).quarantine.select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", F.array_join(F.transform("reasons", lambda r: F.concat_ws(":", r["fk"], r["status"])), ",").alias("reasons")),
    "select l_orderkey, l_partkey, l_suppkey, l_linenumber, concat_ws(',', " + ", ".join(f"case when so{i} in ('ABSENT', 'DANGLING') then '{f.name}:' || so{i} end" for i, f in enumerate(wl.WORKLOADS["w5"][0]))
    + ") as reasons from (select *, " + ", ".join(f"{_status_sql(f)} as so{i}" for i, f in enumerate(wl.WORKLOADS["w5"][0])) + f" from {_F1}) t where so0 in ('ABSENT', 'DANGLING') or so1 in ('ABSENT', 'DANGLING') or so2 in ('ABSENT', 'DANGLING')",
)
_add("etl_report", lambda spark, d: etl.audit(wl.star(spark, d, "w5"), False).report, f"select fk, n_matched, n_placeholder, n_dangling, n_absent from ({_REPORT5}) r")


def _views(spark: SparkSession, d: str) -> Engine:
    for name, df in load_all(spark, d, "orders", "part", "supplier").items():
        df.createOrReplaceTempView(f"ra_{name}")
    wl.dirty_lineitem(spark, d, Errors()).createOrReplaceTempView("ra_lineitem")
    keys = tuple(ForeignKey(f.name, f.column, f"ra_{f.parent}", f.parent_key, f.placeholder) for f in (wl.ORDERS, wl.PART, wl.SUPPLIER))
    # The same suppliers under the fact's name of the key, for USING and NATURAL.
    load(spark, d, "supplier").withColumnRenamed("s_suppkey", "l_suppkey").createOrReplaceTempView("ra_supplier_by_key")
    return Engine(spark, (*keys, ForeignKey("supplier_by_key", "l_suppkey", "ra_supplier_by_key", "l_suppkey", (0,))))


def _rewritten(spark: SparkSession, d: str, text: str) -> DataFrame:
    """The answer by way of the rewriting, which must apply."""
    engine = _views(spark, d)
    if engine.explain_rewrite(text).startswith("not"):
        raise ValueError(engine.explain_rewrite(text))
    return engine.sql(text, ("answer",)).answer


GENERATED = wl.aggregate_sql("ra_lineitem", [("ra_supplier", "l_suppkey", "s_suppkey"), ("ra_part", "l_partkey", "p_partkey")], ["s_nationkey", "p_brand"], [("sum", "l_extendedprice", "total"), ("count", "*", "n")])
_add(
    "sql_rewritten",
    lambda spark, d: _views(spark, d).sql(GENERATED, ("answer",)).answer,
    f"select s_nationkey, p_brand, round(cast(sum({_dec('l_extendedprice')}) as double), 6) as total, count(*) as n from {_F1} join supplier on l_suppkey = s_suppkey join part on l_partkey = p_partkey group by 1, 2",
)
_add(
    "sql_rewritten_on_top",
    lambda spark, d: _views(spark, d)
    .sql("select s.s_nationkey, sum(l.l_extendedprice) as total, count(*) as n from ra_lineitem l join ra_supplier s on l.l_suppkey = s.s_suppkey where l.l_quantity > 5 and s.s_acctbal > 0 group by s.s_nationkey having count(*) > 10 order by total desc, s_nationkey limit 4", ("answer",))
    .answer,
    f"select s_nationkey, round(cast(sum({_dec('l_extendedprice')}) as double), 6) as total, count(*) as n from {_F1} join supplier on l_suppkey = s_suppkey where {_dec('l_quantity')} > 5 and s_acctbal > 0 group by 1 having count(*) > 10 order by sum({_dec('l_extendedprice')}) desc, 1 limit 4",
)
_TOTAL = f"round(cast(sum({_dec('l_extendedprice')}) as double), 6) as total"
for _name, _text, _oracle in (
    ("total", "select sum(l_extendedprice) as total, count(*) as n from ra_lineitem join ra_supplier on l_suppkey = s_suppkey", f"select {_TOTAL}, count(*) as n from {_F1} {_GOOD1}"),
    ("total_of_nothing", "select sum(l_extendedprice) as total, count(*) as n, count(l_quantity) as q from ra_lineitem join ra_supplier on l_suppkey = s_suppkey where l_quantity < 0", f"select {_TOTAL}, count(*) as n, count(l_quantity) as q from {_F1} {_GOOD1} where l_quantity < 0"),
    ("using", "select s_nationkey, sum(l_extendedprice) as total from ra_lineitem join ra_supplier_by_key using (l_suppkey) group by s_nationkey", f"select s_nationkey, {_TOTAL} from {_F1} {_GOOD1} group by 1"),
    ("natural", "select s_nationkey, sum(l_extendedprice) as total, max(l_suppkey) as top from ra_lineitem natural join ra_supplier_by_key group by 1 having count(*) > 2", f"select s_nationkey, {_TOTAL}, max(l_suppkey) as top from {_F1} {_GOOD1} group by 1 having count(*) > 2"),
    (
        "comma",
        "select s.s_nationkey, p.p_brand as brand, sum(l.l_extendedprice) as total from ra_lineitem l, ra_supplier s, ra_part p where l.l_suppkey = s.s_suppkey and p.p_partkey = l.l_partkey and l.l_discount > 0.04 and p.p_brand <> 'Brand#1.1' group by s.s_nationkey, p.p_brand",
        f"select s_nationkey, p_brand as brand, {_TOTAL} from {_F1} {_GOOD1} join part on l_partkey = p_partkey where l_discount > 0.04 and p_brand <> 'Brand#1.1' group by 1, 2",
    ),
    (
        "filter_and_expressions",
        "select s_nationkey as nation, sum(l_extendedprice) filter (where l_discount > 0.05) as dear, count(*) filter (where l_returnflag = 'R') as returned, count(null) as none, sum(l_extendedprice * 2) / count(*) as twice from ra_lineitem join ra_supplier on l_suppkey = s_suppkey group by s_nationkey",
        f"select s_nationkey as nation, round(cast(sum({_dec('l_extendedprice')}) filter (l_discount > 0.05) as double), 6) as dear, count(*) filter (l_returnflag = 'R') as returned, cast(0 as bigint) as none, round(cast(sum({_dec('l_extendedprice')}) as double) * 2 / count(*), 6) as twice from {_F1} {_GOOD1} group by 1",
    ),
    (
        "sorted_by_hidden",
        "select s.s_nationkey from ra_lineitem l join ra_supplier s on l.l_suppkey = s.s_suppkey group by s.s_nationkey order by sum(l.l_extendedprice) desc nulls last, s.s_nationkey limit 3",
        f"select s_nationkey from {_F1} {_GOOD1} group by 1 order by sum({_dec('l_extendedprice')}) desc, 1 limit 3",
    ),
    ("labels", wl.label_sql("ra_lineitem", "ra_supplier", "l_suppkey", "s_suppkey", ["l_orderkey", "l_linenumber", "l_suppkey", "s_name"]), f"select l_orderkey, l_linenumber, l_suppkey, s_name from {_F1} {_GOOD1}"),
    (
        "filtered_labels",
        "select l_orderkey, upper(s_name) as name, p_brand from ra_lineitem, ra_supplier, ra_part where l_suppkey = s_suppkey and l_partkey = p_partkey and l_quantity > 40.5 and s_nationkey in (1, 2, 3)",
        f"select l_orderkey, upper(s_name) as name, p_brand from {_F1} {_GOOD1} join part on l_partkey = p_partkey where l_quantity > 40.5 and s_nationkey in (1, 2, 3)",
    ),
):
    _add(f"sql_{_name}", lambda spark, d, t=_text: _rewritten(spark, d, t), _oracle)


def label_report(spark: SparkSession, d: str) -> DataFrame:
    """What a tool shows beside labelled rows: why rows are missing."""
    return _views(spark, d).sql(wl.label_sql("ra_lineitem", "ra_supplier", "l_suppkey", "s_suppkey", ["l_orderkey", "s_name"])).report


_add("sql_label_report", label_report, _report_sql(DIRTY, (wl.SUPPLIER,)))
_add(
    "sql_left_alone",
    lambda spark, d: _views(spark, d).sql("select p_brand, count(distinct l_suppkey) as suppliers from ra_lineitem join ra_part on l_partkey = p_partkey group by p_brand"),
    f"select p_brand, count(distinct l_suppkey) as suppliers from {_F1} join part on l_partkey = p_partkey group by 1",
)
_add("engine_answer", lambda spark, d: Engine(spark).run(wl.star(spark, d, "w5"), ("answer", "report", "total"), keep=False).answer, _inner_sql("w5"))
_add("engine_total", lambda spark, d: Engine(spark).run(wl.star(spark, d, "w1"), ("total", "report"), keep=False).total, ORACLES["total_without_placeholder"])
_add("engine_report", lambda spark, d: Engine(spark).run(wl.star(spark, d, "w5"), ("answer", "report", "total"), keep=False).report, _report_sql(DIRTY, wl.WORKLOADS["w5"][0]))


def from_saved(spark: SparkSession, d: str, what: str) -> DataFrame:
    """Evidence saved by one call and answered from by a later one, without a pass over the fact."""
    s = wl.star(spark, d, "w5")
    path = f"{shared_root(spark)}/saved-{uuid.uuid4().hex}"
    evidence.save(evidence.build(s, grain=STATUS), path)
    return getattr(Engine(spark).from_evidence(evidence.load(spark, path, s, STATUS)), what)


_add("saved_evidence_answer", lambda spark, d: from_saved(spark, d, "answer"), _inner_sql("w5"))
_add("saved_evidence_report", lambda spark, d: from_saved(spark, d, "report"), _report_sql(DIRTY, wl.WORKLOADS["w5"][0]))


def order_choice(spark: SparkSession, d: str) -> DataFrame:
    """The planner's choice and its inputs for each workload and grain."""
    rows = []
    for w in wl.WORKLOADS:
        s = wl.star(spark, d, w)
        known = star_stats(s)
        for limit in (None, 0):
            for grain in (KEY, STATUS):
                p = choose_order(s, known, limit, grain)
                rows.append((w, "broadcast" if limit is None else "shuffled", grain, p.order, known.rows, known.distinct_keys, round(known.group_size, 2), p.join_first_cost, p.group_first_cost))
    return spark.createDataFrame(rows, "workload string, joins string, grain string, chosen string, n_rows long, distinct_keys long, group_size double, join_first_cost double, group_first_cost double")


_add("order_choice", order_choice)


def group_sizes(spark: SparkSession, d: str) -> DataFrame:
    """Exact rows and distinct compound keys of each workload, and whether the planner's sketch is within a twentieth."""
    out = None
    for w in wl.WORKLOADS:
        s = wl.star(spark, d, w)
        keys = s.fact_rows().groupBy(*(f"fk_{f.name}" for f in s.fks)).agg(F.count("*").alias("n"))
        sketched = star_stats(s).distinct_keys
        found = keys.agg(F.sum("n").alias("n_rows"), F.count("*").alias("distinct_keys")).select(F.lit(w).alias("workload"), "n_rows", "distinct_keys", (F.abs(F.lit(sketched) - F.col("distinct_keys")) <= 2 + F.col("distinct_keys") / 20).alias("within"))
        out = found if out is None else out.unionAll(found)
    return out


_add(
    "group_sizes",
    group_sizes,
    " union all ".join(f"select '{w}' as workload, cast(sum(n) as bigint) as n_rows, count(*) as distinct_keys, true as within from (select count(*) as n from ({_fact_sql(w, Errors())}) f group by {', '.join(_col(f) for f in wl.WORKLOADS[w][0])}) t" for w in wl.WORKLOADS),
)


def evidence_sizes(spark: SparkSession, d: str) -> DataFrame:
    """Rows of the fact and of KEY and STATUS evidence for each workload."""
    out = None
    for w in wl.WORKLOADS:
        s = wl.star(spark, d, w)
        sizes = s.fact.agg(F.count("*").alias("fact_rows"))
        for grain in (KEY, STATUS):
            sizes = sizes.crossJoin(F.broadcast(evidence.build(s, grain=grain).df.agg(F.count("*").alias(f"{grain}_rows"))))
        sizes = sizes.select(F.lit(w).alias("workload"), "*")
        out = sizes if out is None else out.unionAll(sizes)
    return out


def _sizes_sql(w: str) -> str:
    fks, group, _ = wl.WORKLOADS[w]
    fact, by = _fact_sql(w, Errors()), ", ".join(a.name for a in group)
    joined = f"from ({fact}) f {_joins_sql(fks, 'left join')}"
    pks = ", ".join(f"{f.parent}.{f.parent_key} as pk{i}" for i, f in enumerate(fks))
    statuses = ", ".join(f"{_status_sql(f)} as st{i}" for i, f in enumerate(fks))
    return f"select '{w}' as workload, (select count(*) from ({fact}) f) as fact_rows, (select count(*) from (select distinct {by}, {pks} {joined})) as key_rows, (select count(*) from (select distinct {by}, {statuses} {joined})) as status_rows"


_add("evidence_sizes", evidence_sizes, " union all ".join(map(_sizes_sql, wl.WORKLOADS)))

# --- other keys -------------------------------------------------------------------------------

_add(
    "snowflake_customer",
    lambda spark, d: answers.consistent(evidence.build(wl.customer_star(spark, d))),
    f"select r_name, c_mktsegment, round(cast(sum({_dec('o_totalprice')}) as double), 6) as sum_total, count(*) as n from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by 1, 2",
)
_EVENTS = "(select * replace (case when event_id % 70 = 0 then null when event_id % 50 = 0 then user_id + 1000000000 else user_id end as user_id) from events)"
_add(
    "events_by_segment",
    lambda spark, d: answers.consistent(evidence.build(wl.event_star(spark, d), GROUP_FIRST)),
    f"select event_type, c_mktsegment, round(cast(sum({_dec('value')}) as double), 6) as sum_value, count(*) as n from {_EVENTS} e join customer on user_id = c_custkey group by 1, 2",
)
_add("events_report", lambda spark, d: diagnostics.key_report(evidence.build(wl.event_star(spark, d), grain=STATUS)), _report_sql(f"select * from {_EVENTS}", (ForeignKey("customer", "user_id", "customer", "c_custkey"),)))
_add("labels_by_document", lambda spark, d: answers.consistent(evidence.build(wl.label_star(spark, d))), "select lang, source, count(*) as n, round(avg(quality), 6) as avg_quality from labels join documents using (doc_id) group by 1, 2")
_add("unreferenced_parents", lambda spark, d: wl.unreferenced_parents(wl.label_star(spark, d), "documents"), "select doc_id from documents where doc_id not in (select doc_id from labels where doc_id is not null)")


def composite_star(spark: SparkSession, d: str) -> StarQuery:
    """A two-column key: line items against the (part, supplier) pairs of order lines with an even number."""
    rows = wl.dirty_lineitem(spark, d, Errors())
    pairs = load(spark, d, "lineitem").where("l_linenumber % 2 = 0").select(F.col("l_partkey").alias("ps_partkey"), F.col("l_suppkey").alias("ps_suppkey")).distinct().withColumn("kind", F.col("ps_partkey") % 3)
    return StarQuery(rows, {"pairs": pairs}, (ForeignKey("pair", ("l_partkey", "l_suppkey"), "pairs", ("ps_partkey", "ps_suppkey")),), (Attr("kind", "pair"),), (Measure("count_star", None, "n"),))


_add(
    "composite_key",
    lambda spark, d: evidence.build(composite_star(spark, d)).df.groupBy("kind").agg(F.sum("n_rows").alias("n_rows"), F.sum("n_keyed_pair").alias("n_keyed"), F.sum("n_matched_pair").alias("n_matched")),
    f"select kind, count(*) as n_rows, count(*) filter (l_partkey is not null and l_suppkey is not null) as n_keyed, count(pp) as n_matched from (select f.*, p.ps_partkey as pp, p.ps_partkey % 3 as kind from {_F1} left join (select distinct l_partkey as ps_partkey, l_suppkey as ps_suppkey from lineitem where l_linenumber % 2 = 0) p on p.ps_partkey = f.l_partkey and p.ps_suppkey = f.l_suppkey) t group by 1",
)

_add(
    "both_sides",
    lambda spark, d: diagnostics.both_sides(wl.star(spark, d, "w2"), "part"),
    f"select * from (select 'both' as side, count(*) as n from {_F1} where {_exists(wl.PART)} union all select 'fact without parent', count(*) from {_F1} where l_partkey is null or not {_exists(wl.PART)} "
    f"union all select 'parent without fact', count(*) from part where p_partkey not in (select l_partkey from {_F1} where l_partkey is not null)) t where n > 0",
)


def sql_function(spark: SparkSession, d: str) -> DataFrame:
    register_sql(spark)
    wl.star(spark, d, "w1").fact.createOrReplaceTempView("ra_fact")
    load(spark, d, "supplier").createOrReplaceTempView("ra_supplier")
    return spark.sql("select key_status(l_suppkey, s_suppkey, 0) as status, count(*) as n from ra_fact left join ra_supplier on l_suppkey = s_suppkey group by 1")


_add("sql_key_status", sql_function, f"select s as status, count(*) as n from (select {_status_sql(_S)} as s from {_F1}) t group by s")


def asof_orders(spark: SparkSession, d: str) -> DataFrame:
    """Each event with the total of its user's latest earlier order."""
    events = load(spark, d, "events").select("event_id", F.col("user_id").alias("k"), F.col("ts").cast("timestamp").alias("t"))
    orders = load(spark, d, "orders").groupBy(F.col("o_custkey").alias("k"), F.col("o_orderdate").cast("timestamp").alias("t")).agg(F.max("o_totalprice").alias("price"))
    return asof_left(events, orders, "k", "t", ["price"]).select("event_id", "price")


_add(
    "asof_join",
    asof_orders,
    "select event_id, round(price, 6) as price from events e asof left join (select o_custkey, o_orderdate, max(o_totalprice) as price from orders group by 1, 2) o on e.user_id = o.o_custkey and e.ts >= o.o_orderdate",
)


def valid_versions(spark: SparkSession, d: str) -> DataFrame:
    """Orders by the version of their customer's segment that holds on the order's day; a version lasts from one of the customer's orders to the next."""
    orders = load(spark, d, "orders").withColumn("o_orderdate", F.col("o_orderdate").cast("timestamp"))
    by = Window.partitionBy("o_custkey").orderBy("start")
    versions = orders.select("o_custkey", F.col("o_orderdate").alias("start")).distinct().withColumn("end", F.lead("start").over(by)).where("end is not null").select(F.col("o_custkey").alias("v_custkey"), "start", "end")
    return valid_at(orders, versions, ("o_custkey", "v_custkey"), "o_orderdate", "start", "end").agg(F.count("*").alias("n"), F.count("v_custkey").alias("n_valid"))


_add(
    "valid_at_join",
    valid_versions,
    "with v as (select o_custkey as c, s, lead(s) over (partition by o_custkey order by s) as e from (select distinct o_custkey, o_orderdate as s from orders)) "
    "select count(*) as n, count(*) filter (exists (select 1 from v where v.c = o.o_custkey and o.o_orderdate >= v.s and o.o_orderdate < v.e)) as n_valid from orders o",
)


def moving_rate(spark: SparkSession, d: str) -> DataFrame:
    """Share of bad supplier keys over the seven days up to each ship day; the window runs over days."""
    s = wl.star(spark, d, "w1")
    day = F.datediff("l_shipdate", F.lit("1990-01-01"))
    e = evidence.build(s.with_(fact=s.fact.withColumn("day", day), group=(Attr("day"),)), grain=STATUS)
    per = e.df.groupBy("day").agg(F.sum("n_rows").alias("n"), F.sum(F.when(~e.matched(s.fks[0]), F.col("n_rows")).otherwise(0)).alias("bad"))
    week = Window.orderBy("day").rangeBetween(-6, 0)
    return per.select(F.col("day").cast("long").alias("day"), (F.sum("bad").over(week).cast("double") / F.sum("n").over(week)).alias("bad_rate"))


_add(
    "moving_error_rate",
    moving_rate,
    f"select cast(day as bigint) as day, round(cast(sum(bad) over w as double) / sum(n) over w, 6) as bad_rate from (select date_diff('day', date '1990-01-01', cast(l_shipdate as date)) as day, count(*) as n, count(*) filter (l_suppkey is null or not {_exists(_S)}) as bad from {_F1} group by 1) t window w as (order by day range between 6 preceding and current row)",
)

# --- trends, ranks, sets, streams -------------------------------------------------------------


def monthly_trend(spark: SparkSession, d: str) -> DataFrame:
    """Bad rows by ship month, with the month before, a running total and the rank of the month."""
    s = wl.star(spark, d, "w1")
    month = F.date_format("l_shipdate", "yyyy-MM")
    e = evidence.build(s.with_(fact=s.fact.withColumn("month", month), group=(Attr("month"),)), grain=STATUS)
    per = e.df.groupBy("month").agg(F.sum("n_rows").alias("n_rows"), F.sum(F.when(~e.matched(s.fks[0]), F.col("n_rows")).otherwise(0)).cast("long").alias("n_bad"))
    # Windows over months, of which there are few; never over rows.
    by = Window.orderBy("month")
    return per.select("month", "n_rows", "n_bad", F.lag("n_bad").over(by).alias("before"), F.sum("n_bad").over(by.rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"), F.rank().over(Window.orderBy(F.desc("n_bad"))).cast("long").alias("place"), F.ntile(4).over(by).cast("long").alias("quarter"))


_add(
    "monthly_trend",
    monthly_trend,
    f"select month, n_rows, n_bad, lag(n_bad) over (order by month) as before, cast(sum(n_bad) over (order by month rows unbounded preceding) as bigint) as so_far, rank() over (order by n_bad desc) as place, ntile(4) over (order by month) as quarter "
    f"from (select strftime(l_shipdate, '%Y-%m') as month, count(*) as n_rows, count(*) filter (l_suppkey is null or not {_exists(_S)}) as n_bad from {_F1} group by 1) t",
)
_add(
    "worst_groups",
    lambda spark, d: (lambda e: e.df.groupBy("l_returnflag").agg(F.sum("n_rows").alias("n_rows"), F.sum(F.when(~e.all_(e.matched), F.col("n_rows")).otherwise(0)).cast("long").alias("n_bad")).orderBy(F.desc("n_bad"), "l_returnflag").limit(2))(evidence.build(wl.star(spark, d, "w5"), grain=STATUS)),
    f"select l_returnflag, count(*) as n_rows, count(*) filter ({_BAD5}) as n_bad from {_F1} group by 1 order by 3 desc, 1 limit 2",
)
_add(
    "orders_agree",
    lambda spark, d: (lambda a, b: a.exceptAll(b).unionAll(b.exceptAll(a)).agg(F.count("*").alias("differences")))(*(plain(evidence.build(wl.star(spark, d, "w4"), o).df) for o in (JOIN_FIRST, GROUP_FIRST))),
    "select cast(0 as bigint) as differences",
)
_add(
    "clean_event_codes",
    lambda spark, d: load(spark, d, "events")
    .select(clean_code(F.when(F.col("event_id") % 11 == 0, F.lit("  ")).when(F.col("event_id") % 3 == 0, F.concat(F.lit("  "), F.initcap("event_type"), F.lit(" "))).otherwise(F.col("event_type"))).alias("code"), F.get_json_object("props", "$.k").cast("long").alias("k"))
    .groupBy("code")
    .agg(F.count("*").alias("n"), F.count("k").alias("n_k"), F.sum("k").alias("sum_k")),
    "select case when event_id % 11 = 0 then null else upper(event_type) end as code, count(*) as n, count(props ->> '$.k') as n_k, cast(sum(cast(props ->> '$.k' as bigint)) as bigint) as sum_k from events group by 1",
)


def _stream(spark: SparkSession, d: str, slide: str | None = None) -> DataFrame:
    """Windowed counters computed by a finished stream over the events table."""
    path = f"{d}/events.parquet"
    raw = spark.read.parquet(path)
    events = spark.readStream.schema(raw.schema).option("pathGlobFilter", "*.parquet").parquet(path if _is_folder(spark, path) else path.rsplit("/", 1)[0] + "/events*.parquet")
    bad = F.when(F.col("event_id") % 70 == 0, F.lit(None).cast("long")).when(F.col("event_id") % 50 == 0, F.col("user_id") + 1_000_000_000).otherwise(F.col("user_id"))
    events = events.withColumn("user_id", bad).withColumn("ts", F.col("ts").cast("timestamp"))
    counts = audit_stream(events, load(spark, d, "customer"), ForeignKey("customer", "user_id", "customer", "c_custkey"), "1 day", slide)
    name = f"ra_stream_{abs(hash((d, slide))) % 10**9}_{next(_numbers)}"
    where = shared_root(spark)
    query = counts.writeStream.outputMode("complete").format("memory").queryName(name).option("checkpointLocation", f"{where}/{name}").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name).select(F.date_format("window_start", "yyyy-MM-dd HH").alias("start"), "n_rows", "n_absent", "n_dangling", "n_matched")


def _is_folder(spark: SparkSession, path: str) -> bool:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(at).isDirectory()


_numbers = iter(range(10**9))
_STREAM = "select strftime({w}, '%Y-%m-%d %H') as start, count(*) as n_rows, count(*) filter (user_id is null) as n_absent, count(*) filter (user_id is not null and user_id not in (select c_custkey from customer)) as n_dangling, count(*) filter (user_id in (select c_custkey from customer)) as n_matched from {t} e group by 1"
_add("stream_daily", _stream, _STREAM.format(w="date_trunc('day', ts)", t=_EVENTS))
_add("stream_sliding", lambda spark, d: _stream(spark, d, "12 hours"), _STREAM.format(w="w", t=f"(select *, unnest([time_bucket(interval '12 hours', ts), time_bucket(interval '12 hours', ts) - interval '12 hours']) as w from {_EVENTS} x)"))
_add("orders_totals", lambda spark, d: load(spark, d, "orders").agg(F.sum(money(F.col("o_totalprice"))).alias("total"), F.count("*").alias("n")), f"select round(cast(sum({_dec('o_totalprice')}) as double), 6) as total, count(*) as n from orders")
