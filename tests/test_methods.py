"""Properties over the given tables with errors put in."""

import os

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

from refaudit import workloads as wl
from refaudit.operators import answers, baselines, diagnostics, estimate, etl, evidence
from refaudit.operators.evidence import GROUP_FIRST, JOIN_FIRST, KEY, STATUS
from refaudit.operators.inject import Errors
from refaudit.operators.model import ForeignKey
from refaudit.plans.engine import Engine
from refaudit.plans.planner import Stats, choose_order, stats
from refaudit.plans.sqlfront import NotApplicable, rewrite
from refaudit.queries import ORACLES, QUERIES, plain
from refaudit.sources import tables

SF = "/root/testdata/sf0.001"


def same(a, b):
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


@pytest.mark.parametrize("name", list(wl.WORKLOADS))
def test_both_orders_give_the_same_evidence(spark, name):
    star = wl.star(spark, SF, name, Errors(100_000))
    for grain in (KEY, STATUS):
        a, b = (plain(evidence.build(star, o, grain).df) for o in (JOIN_FIRST, GROUP_FIRST))
        assert same(a, b)
    spread = plain(evidence.build(star, spread_nulls=True).df)
    assert same(spread, plain(evidence.build(star).df))


@pytest.mark.parametrize("name", list(wl.WORKLOADS))
def test_counters(spark, name):
    star = wl.star(spark, SF, name, Errors(100_000))
    e = evidence.build(star)
    n = star.fact.count()
    assert e.df.agg(F.sum("n_rows")).first()[0] == n
    for fk in star.fks:
        keyed, matched = e.df.agg(F.sum(f"n_keyed_{fk.name}"), F.sum(f"n_matched_{fk.name}")).first()
        assert matched <= keyed <= n
        assert keyed == star.fact.where(F.col(fk.column).isNotNull()).count()


def test_injected_counts_of_the_fixture(spark):
    d = "/root/testdata/sf0.01"
    if not os.path.isdir(d):
        pytest.skip("no sf0.01")
    got = {r.fk: (r.n_rows - r.n_absent, r.n_rows - r.n_absent - r.n_dangling) for r in diagnostics.key_report(evidence.build(wl.star(spark, d, "w5"), grain=STATUS)).collect()}
    assert got == {"orders": (59793, 59584), "part": (59811, 59617), "supplier": (59803, 59595)}


def test_estimates_preserve_totals_and_bounds_hold(spark):
    star = wl.star(spark, SF, "w1", Errors(100_000))
    total = star.fact.agg(F.sum("l_extendedprice").cast("double")).first()[0]
    e = evidence.build(star)
    for kind, over in (("frequency", "seen"), ("uniform", "seen"), ("uniform", "parent")):
        got = estimate.distribute(e, kind, over).agg(F.sum("est_sum_l_extendedprice"), F.sum("est_n_rows")).first()
        assert got[0] == pytest.approx(total) and got[1] == pytest.approx(star.fact.count())
    two = evidence.build(wl.star(spark, SF, "w4", Errors(100_000)))
    for mode in ("independent", "conditional"):
        assert estimate.distribute_star(two, mode).agg(F.sum("est_n_rows")).first()[0] == pytest.approx(star.fact.count())
    clean = wl.star(spark, SF, "w1", None)
    truth = {r.s_nationkey: float(r.sum_price) for r in baselines.inner_grouped(clean.with_(fact=clean.fact.where("l_suppkey <> 0"))).collect()}
    for r in estimate.bounds(e).collect():
        assert r.low_sum_l_extendedprice - 1e-6 <= truth[r.s_nationkey] <= r.high_sum_l_extendedprice + 1e-6


def test_given_vector_must_add_up(spark):
    e = evidence.build(wl.star(spark, SF, "w1"))
    half = tables.load(spark, SF, "supplier").select("s_suppkey", F.lit(0.5).alias("p"))
    with pytest.raises(ValueError, match="add up"):
        estimate.vector(e, half)


def test_save_load_and_merge(spark, tmp_path):
    star = wl.star(spark, SF, "w2")
    whole = evidence.build(star)
    parts = [evidence.build(star.with_(fact=star.fact.where(f"l_linenumber % 3 = {k}"))) for k in range(3)]
    evidence.save(parts[0], f"{tmp_path}/e")
    parts[0] = evidence.load(spark, f"{tmp_path}/e", star)
    assert same(plain(evidence.merge(*parts).df), plain(whole.df))


def test_unkept_answer_becomes_inner_and_kept_does_not(spark):
    star = wl.star(spark, SF, "w1")
    e = evidence.build(star)
    text = answers.consistent(e)._jdf.queryExecution().optimizedPlan().toString()
    assert "LeftOuter" not in text and "Inner" in text
    kept = e.keep()
    text = answers.consistent(kept)._jdf.queryExecution().optimizedPlan().toString()
    assert "InMemoryRelation" in text and "LeftOuter" in text
    kept.df.unpersist()


def test_scan_reads_only_what_is_needed(spark):
    star = wl.star(spark, SF, "w1", None)
    text = evidence.build(star).df._jdf.queryExecution().executedPlan().toString()
    scan = next(line for line in text.split("\n") if "lineitem" in line)
    assert "l_suppkey" in scan and "l_tax" not in scan.split("ReadSchema")[1]


def test_plan_metrics(spark):
    from refaudit.plans.metrics import plan_metrics, pushed_filters

    star = wl.star(spark, SF, "w1", None).with_(where_fact="l_linenumber = 1")
    got = plan_metrics(evidence.build(star).df)
    assert got["python"] == 0 and got["nested_loops"] == 0 and got["broadcast_joins"] + got["sort_merge_joins"] + got["shuffled_hash_joins"] == 1 and got["scans"] == 2
    assert any("l_linenumber" in f for f in pushed_filters(evidence.build(star).df))
    # Grouped first, a single key's summary keeps its partitioning for the join and is shuffled once for the roll-up.
    many = plan_metrics(evidence.build(star, GROUP_FIRST).df)
    assert many["exchanges"] <= 2


def test_planner(spark):
    star = wl.star(spark, SF, "w1")
    small = Stats(6_000_000, 10_000, 60, 80, {"supplier": 1 << 40})
    assert choose_order(star, small).order == GROUP_FIRST
    unique = Stats(6_000_000, 6_000_000, 60, 80, {"supplier": 1 << 40})
    assert choose_order(star, unique).order == JOIN_FIRST
    got = stats(star)
    assert got.rows == star.fact.count() and 1 <= got.distinct_keys <= got.rows


def test_sql_front_end(spark):
    for n, df in tables.load_all(spark, SF, "lineitem", "supplier", "part").items():
        df.createOrReplaceTempView(n)
    keys = (ForeignKey("s", "l_suppkey", "supplier", "s_suppkey"), ForeignKey("p", "l_partkey", "part", "p_partkey"))
    good = "select s_nationkey, sum(l_quantity) q, count(*) n from lineitem join supplier on l_suppkey = s_suppkey group by s_nationkey"
    assert Engine(spark, keys).explain_rewrite(good).startswith("rewritten")
    assert same(plain(Engine(spark, keys).sql(good, ("answer",)).answer), plain(spark.sql(good)))
    for bad, why in {
        "select s_nationkey, median(l_quantity) from lineitem join supplier on l_suppkey = s_suppkey group by s_nationkey": "median",
        "select s_nationkey, count(distinct l_quantity) from lineitem join supplier on l_suppkey = s_suppkey group by s_nationkey": "DISTINCT",
        "select s_nationkey, count(*) from lineitem left join supplier on l_suppkey = s_suppkey group by s_nationkey": "join",
        "select s_nationkey, count(*) from lineitem join supplier on l_suppkey < s_suppkey group by s_nationkey": "equality",
        "select s_nationkey, count(*) from lineitem join supplier on l_linenumber = s_nationkey group by s_nationkey": "no declared key",
        "select s_nationkey, sum(s_acctbal) from lineitem join supplier on l_suppkey = s_suppkey group by s_nationkey": "dimension",
        "select l_suppkey from lineitem join supplier on l_suppkey = s_suppkey": "GROUP BY",
    }.items():
        found = rewrite(spark, bad, keys)
        assert isinstance(found, NotApplicable) and why in found.reason, (bad, found)
        assert "not rewritten" in Engine(spark, keys).explain_rewrite(bad)


def test_engine_bundle(spark):
    star = wl.star(spark, SF, "w1")
    got = Engine(spark).run(star, ("answer", "total", "report", "estimate"), check_parents=True)
    assert same(plain(got.answer), plain(baselines.inner_grouped(star)))
    assert got.report.count() == 1 and got.warnings.count() == 3 and got.estimate.count() > 0
    got.release()


def test_audit_splits_everything_once(spark):
    star = wl.star(spark, SF, "w5", Errors(100_000))
    a = etl.audit(star)
    assert a.clean.count() + a.quarantine.count() == star.fact.count()
    assert a.clean.columns == star.fact.columns
    assert a.quarantine.where("size(reasons) = 0").count() == 0


def test_text_sources(spark, tmp_path):
    (tmp_path / "x.csv").write_text("1,a\nbad,b\n")
    got = tables.read_text_table(spark, f"{tmp_path}/x.csv", "csv", "k int, v string").cache()
    assert got.where("_corrupt_record is not null").count() == 1
    tables.write_table(spark.range(3).withColumn("day", F.lit("d")), f"{tmp_path}/t", ("day",))
    assert spark.read.parquet(f"{tmp_path}/t").count() == 3
    spark.range(3).write.orc(f"{tmp_path}/o")
    assert tables.read_orc(spark, f"{tmp_path}/o", "id long").count() == 3


NAMES = [n for n in QUERIES if n in ORACLES]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"create view {f.removesuffix('.parquet')} as select * from '{SF}/{f}'")
    return con


def keyed(df):
    def cell(v):
        if v is None or pd.isna(v):
            return ""
        return f"{float(v):.6g}" if isinstance(v, (int, float)) and not isinstance(v, bool) or hasattr(v, "dtype") and v.dtype.kind in "iuf" else str(v)

    return sorted(tuple(cell(v) for v in r) for r in df[sorted(df.columns)].astype(object).itertuples(index=False))


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_oracle(spark, duck, name):
    mine, theirs = QUERIES[name](spark, SF).toPandas(), duck.sql(ORACLES[name]).df()
    assert sorted(mine.columns) == sorted(theirs.columns)
    assert keyed(mine) == keyed(theirs)


@pytest.mark.parametrize("name", [n for n in QUERIES if n not in ORACLES])
def test_query_without_oracle_runs(spark, name):
    assert QUERIES[name](spark, SF).count() > 0
