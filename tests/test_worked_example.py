"""The worked example: every number of the figure and of the pre-aggregate."""

import pytest
from pyspark.sql import functions as F

from refaudit.operators import answers, baselines, diagnostics, estimate, evidence
from refaudit.operators.evidence import GROUP_FIRST, JOIN_FIRST, KEY, STATUS
from refaudit.operators.model import Attr, ForeignKey, StarQuery, assert_parent_keys, check_types
from refaudit.operators.partials import Measure
from refaudit.queries import MINI_FACT, mini_star


def rows(df, *columns):
    return sorted((tuple(r) for r in df.select(*columns).collect()), key=str)


def test_label_join_has_six_rows(spark):
    assert baselines.label_join(mini_star(spark)).count() == 6


@pytest.mark.parametrize("order", [JOIN_FIRST, GROUP_FIRST])
def test_evidence_rows(spark, order):
    e = evidence.build(mini_star(spark), order)
    assert rows(e.df, "pk_k", "n_rows", "n_keyed_k", "n_matched_k", "sum_m") == sorted([(1, 2, 2, 2, 88), (2, 2, 2, 2, 57), (3, 1, 1, 1, 12), (99, 1, 1, 1, 7), (None, 3, 1, 0, 32)], key=str)


@pytest.mark.parametrize("order", [JOIN_FIRST, GROUP_FIRST])
@pytest.mark.parametrize("grain", [KEY, STATUS])
def test_grouped_answer_and_totals(spark, order, grain):
    e = evidence.build(mini_star(spark), order, grain)
    assert rows(answers.consistent(e), "b", "sum_m") == [("Not Avail.", 7), ("One", 88), ("Three", 12), ("Two", 57)]
    assert rows(answers.consistent(e, "drop"), "b", "sum_m") == [("One", 88), ("Three", 12), ("Two", 57)]
    assert answers.grand_total(e).first().sum_m == 157
    assert answers.grand_total(e, "keep").first().sum_m == 164


def test_counts_of_a_nullable_measure(spark):
    bad = evidence.build(mini_star(spark)).df.where("pk_k is null").first()
    assert (bad.n_rows, bad.cnt_m, bad.n_matched_k) == (3, 2, 0)


def test_statuses(spark):
    got = {r["st_k"]: r["n"] for r in diagnostics.classify_rows(mini_star(spark)).groupBy("st_k").agg(F.count("*").alias("n")).collect()}
    assert got == {"ABSENT": 2, "DANGLING": 1, "PLACEHOLDER": 1, "MATCHED": 5}


def test_estimate_of_the_frequency_vector(spark):
    got = {r.b: round(r.est_sum_m, 6) for r in estimate.distribute(evidence.build(mini_star(spark))).collect()}
    assert got == {"One": 103.6, "Two": 72.6, "Three": 19.8}
    assert sum(got.values()) == pytest.approx(sum(m for _, _, m in MINI_FACT if m is not None))


def test_null_description_of_a_matched_row_stays(spark):
    dim = spark.createDataFrame([(1, None), (2, "x")], "k int, b string")
    fact = spark.createDataFrame([(1, 5), (2, 6), (3, 7)], "k int, m int")
    star = StarQuery(fact, {"d": dim}, (ForeignKey("k", "k", "d", "k"),), (Attr("b", "k"),), (Measure("sum", "m", "s"),))
    assert set(rows(answers.consistent(evidence.build(star)), "b", "s")) == {("x", 6), (None, 5)}


def test_repeated_descriptions_need_the_second_aggregation(spark):
    dim = spark.createDataFrame([(1, "x"), (2, "x")], "k int, b string")
    fact = spark.createDataFrame([(1, 5), (2, 6)], "k int, m int")
    star = StarQuery(fact, {"d": dim}, (ForeignKey("k", "k", "d", "k"),), (Attr("b", "k"),), (Measure("sum", "m", "s"),))
    e = evidence.build(star)
    assert answers.consistent(e, unique_attr=True).count() == 2
    assert rows(answers.consistent(e), "b", "s") == [("x", 11)]


def test_repeated_parent_key_and_other_types_are_refused(spark):
    star = mini_star(spark)
    twice = star.with_(dims={"t2": star.dims["t2"].unionAll(star.dims["t2"])})
    with pytest.raises(ValueError, match="repeated"):
        assert_parent_keys(twice)
    with pytest.raises(TypeError):
        check_types(star.with_(fact=star.fact.withColumn("k", F.col("k").cast("long"))))
    with pytest.raises(ValueError, match="median"):
        Measure("median", "m", "x")


@pytest.mark.parametrize("order", [JOIN_FIRST, GROUP_FIRST])
@pytest.mark.parametrize("grain", [KEY, STATUS])
def test_empty_and_all_bad_facts(spark, order, grain):
    star = mini_star(spark)
    for fact, n in ((star.fact.limit(0), 0), (star.fact.withColumn("k", F.lit(None).cast("int")), 9), (star.fact.withColumn("k", F.lit(7)), 9)):
        e = evidence.build(star.with_(fact=fact), order, grain)
        assert answers.consistent(e).count() == 0
        assert answers.grand_total(e).first().n == 0
        report = diagnostics.key_report(e).first()
        assert (report.n_rows, report.n_absent + report.n_dangling) == (n, n)
        assert diagnostics.has_errors(e).first().has_errors == (n > 0)


def test_states(spark):
    star = mini_star(spark)
    state = lambda fact: {r.fk: r.state for r in diagnostics.database_state(evidence.build(star.with_(fact=fact))).collect()}["*"]
    assert state(star.fact) == "VIOLATED"
    assert state(star.fact.where("k in (1, 2, 99)")) == "STRICT"
    assert state(star.fact.where("k in (1, 2)")) == "RIGOROUS"
    assert diagnostics.warnings(evidence.build(star.with_(fact=star.fact.where("k in (1, 2)")))).count() == 0
