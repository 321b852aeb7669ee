"""The experiment workloads on the given tables, and the generators of the queries that tools send."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from refaudit.functions.keys import money
from refaudit.operators.inject import Errors, inject
from refaudit.operators.model import Attr, ForeignKey, StarQuery
from refaudit.operators.partials import Measure
from refaudit.sources.tables import load, load_all

ORDERS = ForeignKey("orders", "l_orderkey", "orders", "o_orderkey", (0,))
PART = ForeignKey("part", "l_partkey", "part", "p_partkey", (0,))
SUPPLIER = ForeignKey("supplier", "l_suppkey", "supplier", "s_suppkey", (0,))
SUPPLIER4 = ForeignKey("supplier", "l_supp4", "supplier", "s_suppkey", (0,))

PRICE = tuple(Measure(k, "l_extendedprice", f"{k}_price") for k in ("sum", "avg", "min", "max")) + (Measure("count_star", None, "n"),)
#: Keys, attributes and measures of each workload.
WORKLOADS = {
    "w1": ((SUPPLIER,), (Attr("s_nationkey", "supplier"),), PRICE),
    "w2": ((PART,), (Attr("p_brand", "part"),), (Measure("sum", "l_extendedprice", "sum_price"), Measure("count", "l_quantity", "count_quantity"))),
    "w3": ((ORDERS,), (Attr("o_orderpriority", "orders"),), (Measure("sum", "l_quantity", "sum_quantity"),)),
    "w4": ((SUPPLIER4, PART), (Attr("s_nationkey", "supplier"), Attr("p_brand", "part")), (Measure("sum", "l_extendedprice", "sum_price"),)),
    "w4raw": ((SUPPLIER, PART), (Attr("s_nationkey", "supplier"), Attr("p_brand", "part")), (Measure("sum", "l_extendedprice", "sum_price"),)),
    "w5": (
        (ORDERS, PART, SUPPLIER),
        (Attr("o_orderpriority", "orders"), Attr("p_type", "part"), Attr("s_nationkey", "supplier"), Attr("l_returnflag")),
        (*PRICE, Measure("count", "l_quantity", "count_quantity")),
    ),
}
SUPP4 = "(l_partkey + (l_linenumber % 4) * (n div 4)) % n"


def dirty_lineitem(spark: SparkSession, sf_dir: str, errors: Errors | None, doubled: bool = False, supp4: bool = False) -> DataFrame:
    """lineitem with errors, its measures as exact decimals; `doubled` unites it with itself."""
    t = load_all(spark, sf_dir, "lineitem", "orders", "part", "supplier")
    rows = t["lineitem"]
    rows = rows.unionAll(rows) if doubled else rows
    if supp4:
        # The derived supplier takes the place of the given one before errors go in, so it has them too.
        n = t["supplier"].count()
        rows = rows.withColumn("l_suppkey", F.expr(SUPP4.replace("n div", f"{n} div").replace("% n", f"% {n}")).cast("long"))
    rows = inject(rows, t, errors) if errors else rows
    rows = rows.withColumn("l_supp4", F.col("l_suppkey")) if supp4 else rows
    return rows.withColumns({c: money(F.col(c)) for c in ("l_quantity", "l_extendedprice")})


def star(spark: SparkSession, sf_dir: str, name: str, errors: Errors | None = Errors(), doubled: bool = False) -> StarQuery:
    fks, group, measures = WORKLOADS[name]
    dims = load_all(spark, sf_dir, *(f.parent for f in fks))
    return StarQuery(dirty_lineitem(spark, sf_dir, errors, doubled, name == "w4"), dims, fks, group, measures)


def customer_star(spark: SparkSession, sf_dir: str) -> StarQuery:
    """Orders by the region and segment of their customer: a snowflake made flat."""
    from refaudit.operators.model import flatten_chain

    t = load_all(spark, sf_dir, "customer", "nation", "region")
    dim = flatten_chain(t["customer"], [("c_nationkey", t["nation"], "n_nationkey"), ("n_regionkey", t["region"], "r_regionkey")])
    fact = load(spark, sf_dir, "orders").withColumn("o_totalprice", money(F.col("o_totalprice")))
    return StarQuery(fact, {"customer": dim}, (ForeignKey("customer", "o_custkey", "customer", "c_custkey"),), (Attr("r_name", "customer"), Attr("c_mktsegment", "customer")), (Measure("sum", "o_totalprice", "sum_total"), Measure("count_star", None, "n")))


def event_star(spark: SparkSession, sf_dir: str) -> StarQuery:
    """Events by type and segment; every 50th event has a user beyond the customers, every 70th none."""
    customers = load(spark, sf_dir, "customer")
    events = load(spark, sf_dir, "events").withColumn("value", money(F.col("value")))
    bad = F.when(F.col("event_id") % 70 == 0, F.lit(None).cast("long")).when(F.col("event_id") % 50 == 0, F.col("user_id") + 1_000_000_000).otherwise(F.col("user_id"))
    return StarQuery(events.withColumn("user_id", bad), {"customer": customers}, (ForeignKey("customer", "user_id", "customer", "c_custkey"),), (Attr("event_type"), Attr("c_mktsegment", "customer")), (Measure("sum", "value", "sum_value"), Measure("count_star", None, "n")))


def label_star(spark: SparkSession, sf_dir: str) -> StarQuery:
    """Labels by language and source of their document: most documents have no label."""
    t = load_all(spark, sf_dir, "labels", "documents")
    return StarQuery(t["labels"], {"documents": t["documents"]}, (ForeignKey("documents", "doc_id", "documents", "doc_id"),), (Attr("lang", "documents"), Attr("source", "documents")), (Measure("count_star", None, "n"), Measure("avg", "quality", "avg_quality")))


def unreferenced_parents(s: StarQuery, fk_name: str) -> DataFrame:
    """Parent keys that no fact row refers to."""
    fk = s.fk(fk_name)
    used = s.fact.select(fk.value().alias("__fk")).where("__fk is not null").distinct()
    return s.dims[fk.parent].join(used, fk.value(fk.parent_keys) == F.col("__fk"), "left_anti").select(*fk.parent_keys)


def _q(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def label_sql(fact: str, dim: str, key: str, dim_key: str, columns: list[str]) -> str:
    """The join that tools generate to label rows."""
    return f"SELECT {', '.join(map(_q, columns))} FROM {_q(fact)} JOIN {_q(dim)} ON {_q(fact)}.{_q(key)} = {_q(dim)}.{_q(dim_key)}"


def aggregate_sql(fact: str, joins: list[tuple[str, str, str]], group: list[str], aggregates: list[tuple[str, str, str]]) -> str:
    """The grouped join that tools generate; `aggregates` are (function, column or *, alias)."""
    items = [*map(_q, group), *(f"{f}({c if c == '*' else _q(c)}) AS {_q(a)}" for f, c, a in aggregates)]
    on = " ".join(f"JOIN {_q(d)} ON {_q(fact)}.{_q(k)} = {_q(d)}.{_q(dk)}" for d, k, dk in joins)
    return f"SELECT {', '.join(items)} FROM {_q(fact)} {on}" + (f" GROUP BY {', '.join(map(_q, group))}" if group else "")
