"""Rewritten queries give what Spark gives, whatever the literals, joins and bad keys; what cannot be rewritten is left alone."""

import random

import pytest
from pyspark.sql import functions as F

from refaudit.operators import answers, estimate, evidence
from refaudit.operators.evidence import AUTO, GROUP_FIRST, JOIN_FIRST, KEY, STATUS
from refaudit.operators.model import Attr, ForeignKey, StarQuery
from refaudit.operators.partials import Measure
from refaudit.plans import planner
from refaudit.plans.engine import Engine
from refaudit.plans.metrics import run_metrics, scans_of
from refaudit.plans.sqlfront import NotApplicable, rewrite
from refaudit.queries import plain
from refaudit.sources import tables

KEYS = (
    ForeignKey("x", "kx", "q_x", "kx", (99,)),
    ForeignKey("y", "ky", "q_y", "y_id"),
    ForeignKey("pair", ("p1", "p2"), "q_pair", ("a", "b")),
)


@pytest.fixture(scope="module")
def engine(spark):
    rnd = random.Random(3)
    some = lambda *values: rnd.choice(values)
    fact = [(i, some(1, 2, 3, 7, None, 99), some(10, 20, None, 30), some(1, 2, None), some(1, 2), some(0.1, 0.6, 0.7, 2.4, 6.0, None), some("b", "a.b", "x.m", None), some(1, 2, 3)) for i in range(200)]
    spark.createDataFrame(fact, "a int, kx int, ky int, p1 int, p2 int, m double, c string, g int").createOrReplaceTempView("q_fact")
    spark.createDataFrame([(1, "one", 1), (2, "two", 1), (3, None, 2), (99, "unknown", None)], "kx int, b string, size int").createOrReplaceTempView("q_x")
    # The names b and m stand in several tables.
    spark.createDataFrame([(10, "one", 5.0), (20, "a.b", 0.5)], "y_id int, b string, m double").createOrReplaceTempView("q_y")
    spark.createDataFrame([(1, 1, "p"), (1, 2, "q"), (2, 1, None)], "a int, b int, kind string").createOrReplaceTempView("q_pair")
    return Engine(spark, KEYS)


def rows(df):
    def cell(v):
        return "null" if v is None else f"{v:.9g}" if isinstance(v, float) else str(v)

    return [tuple(map(cell, r)) for r in df.collect()]


def agree(engine, text, rewritten=True):
    found = rewrite(engine.spark, text, KEYS)
    assert isinstance(found, NotApplicable) != rewritten, (text, found)
    got = engine.sql(text, ("answer",))
    mine, theirs = got.answer if rewritten else got, engine.spark.sql(text)
    assert mine.schema.names == theirs.schema.names and [f.dataType for f in mine.schema] == [f.dataType for f in theirs.schema], text
    a, b = rows(mine), rows(theirs)
    assert (a == b) if "order by" in text else (sorted(a) == sorted(b)), (text, a, b)


@pytest.mark.parametrize("text", [
    "select sum(m) from q_fact join q_x using (kx)",
    "select count(*), count(null), count(f.m), avg(f.m) from q_fact f join q_y y on f.ky = y.y_id where f.m > 100",
    "select x.b, y.b, sum(f.m) s from q_fact f join q_x x on f.kx = x.kx join q_y y on f.ky = y.y_id group by x.b, y.b",
    "select x.b as n, sum(f.m) as c from q_fact f, q_x x where x.kx = f.kx and f.c = 'a.b' and f.m > 0.6 group by x.b having sum(f.m) > 0.65 order by c desc nulls first, n",
    "select b, sum(m) filter (where m > 0.6 and c = 'x.m') s, count(*) filter (where c is null) n from q_fact natural join q_x group by 1 order by 1 nulls last",
    "select f.g, max(f.m) + min(f.m) w, sum(case when f.c = 'b' then 1 else 0 end) k from q_fact f join q_x x on f.kx = x.kx and x.size in (1, 2) where x.b like 'o%' or x.b = 'two' group by f.g order by f.g",
    "select g, sum(if(c = 'b', 1, 0)) u, sum(if(c = 'B', 1, 0)) v from q_fact join q_x using (kx) group by g having count(*) > 1 order by 2 desc, g",
    "select kind, count(p1) n from q_fact join q_pair on p1 = q_pair.a and p2 = q_pair.b group by kind",
    "select f.a, x.b, f.m * 2.5 w from q_fact f join q_x x on f.kx = x.kx where f.m < 2.4 and x.size >= 1 order by f.a desc limit 7",
    "select S.B as Name, SUM(F.M) as Total from q_fact F join q_x S on F.KX = S.KX group by S.B",
    "select kx, b from q_fact join q_x using (kx)",
    "select size, sum(m) from q_fact join q_x using (kx) group by size order by sum(m) desc nulls last, size",
])
def test_rewritten_equals_spark(engine, text):
    agree(engine, text)


@pytest.mark.parametrize("text", [
    "select x.b, sum(f.m) from q_fact f join q_x x on f.kx = x.kx where f.m > (select min(m) from q_y) group by x.b",
    "select x.b, sum(f.m) from q_fact f join q_x x on f.kx = x.kx where f.m > x.size group by x.b",
    "select x.b, sum(sum(f.m)) over () from q_fact f join q_x x on f.kx = x.kx group by x.b",
    "select x.b, stddev(f.m) from q_fact f join q_x x on f.kx = x.kx group by x.b",
    "select distinct x.b, sum(f.m) from q_fact f join q_x x on f.kx = x.kx group by x.b",
    "select upper(x.b), sum(f.m) from q_fact f join q_x x on f.kx = x.kx group by upper(x.b)",
    "select f.g, count(*) from q_fact f join q_fact h on f.kx = h.a group by f.g",
    "select * from q_fact join q_x using (kx)",
    "select x.b, sum(f.m) from q_fact f full join q_x x on f.kx = x.kx group by x.b",
    "select kind, count(*) from q_fact join q_pair on p1 = q_pair.a group by kind",
    "select g, sum(m) from q_fact group by g",
])
def test_left_alone_gives_the_same(engine, text):
    agree(engine, text, rewritten=False)


def test_generated_queries(engine):
    rnd = random.Random(11)
    froms = ["q_fact f join q_x x on f.kx = x.kx", "q_fact f join q_x x using (kx)", "q_x x join q_fact f on x.kx = f.kx", "q_fact f natural join q_x x", "q_fact f cross join q_x x on x.kx = f.kx"]
    tests = ["f.m > 0.6", "f.c = 'a.b'", "f.c <> 'x.m'", "x.b is not null", "f.m between 0.1 and 2.4", "x.size = 1", "f.c in ('b', 'a.b')", "not (f.m = 6.0)", "x.b > 'o.n'"]
    values = ["sum(f.m)", "count(*)", "count(f.c)", "avg(f.m)", "min(f.c)", "max(f.m) filter (where f.c = 'b')", "sum(f.g + 1)", "count(f.m) * 2"]
    for _ in range(14):
        group = rnd.sample(["x.b", "f.g", "f.c", "x.size"], rnd.randint(0, 2))
        shown = [*group, *(f"{v} as v{k}" for k, v in enumerate(rnd.sample(values, rnd.randint(1, 3))))]
        where = rnd.sample(tests, rnd.randint(0, 2))
        text = f"select {', '.join(shown)} from {rnd.choice(froms)}" + (f" where {' and '.join(where)}" if where else "") + (f" group by {', '.join(group)}" if group else "")
        if group and rnd.random() < 0.5:
            text += f" having {rnd.choice(['count(*) > 3', 'sum(f.m) > 2.5', 'v0 is not null'])}"
        agree(engine, text)


def star(spark, fact=None):
    t = tables.load_all(spark, "/root/testdata/sf0.001", "lineitem", "supplier")
    key = ForeignKey("supplier", "l_suppkey", "supplier", "s_suppkey", (0,))
    return StarQuery(t["lineitem"] if fact is None else fact, {"supplier": t["supplier"]}, (key,), (Attr("s_nationkey", "supplier"),), (Measure("sum", "l_quantity", "q"), Measure("count_star", None, "n")))


def test_one_pass_over_the_fact(spark):
    s = star(spark)
    with Engine(spark).run(s, ("answer", "total", "report"), JOIN_FIRST) as bundle:
        assert scans_of(bundle.together, "lineitem") == 1
        ran = run_metrics(bundle.together)
        assert ran["stages"] >= 1 and ran["read"] >= 0 and ran["spilled"] == 0
    loose = Engine(spark).run(s, ("answer", "total", "report"), JOIN_FIRST, keep=False)
    assert not loose.kept and scans_of(loose.together, "lineitem") == 1
    e = evidence.build(s).store()
    for df in (estimate.distribute(e), estimate.distribute_star(e), estimate.bounds(e), answers.consistent(e)):
        assert scans_of(df, "lineitem") == 0
    assert e.store() is e
    again = Engine(spark).from_evidence(e)
    assert rows(again.total) == rows(loose.total) and again.estimate.count() > 0


@pytest.mark.parametrize("grain", [KEY, STATUS])
@pytest.mark.parametrize("grouped", [True, False])
def test_together_equals_its_parts(spark, grain, grouped):
    s = star(spark)
    s = s if grouped else s.with_(group=())
    for fact in (s.fact, s.fact.limit(0), s.fact.withColumn("l_suppkey", F.lit(None).cast("long"))):
        e = evidence.build(s.with_(fact=fact), GROUP_FIRST, grain)
        t = answers.together(e)
        assert sorted(rows(plain(t.answer))) == sorted(rows(plain(answers.consistent(e))))
        assert rows(plain(t.total)) == rows(plain(answers.grand_total(e)))
        from refaudit.operators import diagnostics

        assert sorted(rows(t.report)) == sorted(rows(diagnostics.key_report(e)))


def test_statistics_are_reused(spark, tmp_path, monkeypatch):
    s = star(spark)
    known = planner.stats(s)
    known.save(spark, f"{tmp_path}/s")
    assert planner.load_stats(spark, f"{tmp_path}/s") == known
    near = planner.stats_of(evidence.build(s).store())
    assert near.rows == known.rows and abs(near.distinct_keys - known.distinct_keys) <= 2
    monkeypatch.setattr(planner, "stats", lambda star: pytest.fail("a pass for statistics"))
    assert evidence.build(s, AUTO, STATUS, known=known).df.count() > 0


def test_pools_split_what_is_shared_out(spark):
    s = star(spark, tables.load(spark, "/root/testdata/sf0.001", "lineitem").withColumn("l_suppkey", F.expr("case when l_linenumber = 1 then null when l_linenumber = 2 then l_suppkey + 1000 else l_suppkey end")))
    e = evidence.build(s).store()
    shared = {pool: estimate.distribute(e, pool=pool).agg(F.sum("est_n_rows") - F.sum("exact_n_rows")).first()[0] for pool in ("all", "unmatched", "placeholder")}
    assert shared["all"] == pytest.approx(shared["unmatched"] + shared["placeholder"]) and min(shared.values()) > 0
    assert estimate.distribute_star(e, pool="unmatched").agg(F.sum("est_n_rows") - F.sum("exact_n_rows")).first()[0] == pytest.approx(shared["unmatched"])
    with pytest.raises(ValueError, match="pool"):
        estimate.distribute(e, pool="some")


def test_bucketed_tables_join_without_a_shuffle(spark):
    from refaudit.plans.metrics import plan_metrics

    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        for name in ("ra_bucket_a", "ra_bucket_b"):
            tables.write_bucketed(spark.range(50).withColumnRenamed("id", "k"), name, "k", 4)
        joined = spark.table("ra_bucket_a").join(spark.table("ra_bucket_b"), "k")
        assert plan_metrics(joined)["exchanges"] == 0 and joined.count() == 50
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        for name in ("ra_bucket_a", "ra_bucket_b"):
            spark.sql(f"drop table if exists {name}")


def test_jdbc_reads_in_ranges(spark, tmp_path):
    url, driver = f"jdbc:derby:{tmp_path}/db;create=true", "org.apache.derby.iapi.jdbc.AutoloadedDriver"
    try:
        spark._jvm.java.lang.Class.forName(driver)
    except Exception:
        pytest.skip("no Derby driver")
    spark.range(20).withColumnRenamed("id", "K").write.jdbc(url, "NUMBERS", properties={"driver": driver})
    got = tables.read_jdbc(spark, url, "NUMBERS", "K", 0, 20, 3, driver=driver)
    assert got.rdd.getNumPartitions() == 3 and sorted(r.K for r in got.collect()) == list(range(20))
