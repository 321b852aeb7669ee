import collections
import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parents[2]))

from refaudit.llm import mixing, packing, toxicity  # noqa: E402
from refaudit.llm.queries import ORACLES, QUERIES, tokenizer_path  # noqa: E402

SF = "/root/testdata/sf0.001"


def test_stages_against_brute_force(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns = docs.columns
    seen = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = docs
        docs = stage(spark, docs, SF).cache()
        assert docs.columns == columns, name
        seen[name] = (before.toPandas(), docs.toPandas())
    before, after = seen["toxicity"]
    flagged = toxicity.score(spark.createDataFrame(before), toxicity.fit(spark.createDataFrame(before), spark.read.parquet(f"{SF}/labels.parquet"))).toPandas()
    assert set(after.doc_id) == set(flagged[flagged.predicted == 0].doc_id)
    before, after = seen["exact_dedup"]
    assert set(after.doc_id) == set(before.groupby("text").doc_id.max())
    before, after = seen["near_dedup"]
    from test_dedup import brute

    want = {i for (i, _, c), _ in brute(list(zip(before.doc_id, before.text, strict=True))).items() if i == c}
    assert set(after.doc_id) == want
    before, after = seen["mixing"]
    plan = {r.doc_id: r.copies for r in mixing.mix(spark.createDataFrame(before)).collect()}
    assert collections.Counter(after.doc_id) == collections.Counter({k: v for k, v in plan.items() if v})
    packed = packing.pack(docs, tokenizer_path())
    assert packed.where("start = 0").count() == len(after)


def test_run_gives_the_last_stage(spark):
    import corpus_pipeline

    got = corpus_pipeline.run(spark, SF)
    assert {"doc_id", "start", "length", "ids_crc32", "sequence_id"} <= set(got.columns) and got.count() > 0


@pytest.mark.parametrize("name", list(QUERIES))
def test_queries_run_over_whole_tables(spark, name):
    table = "conversations" if name.startswith("op8") else "documents"
    got = QUERIES[name](spark, SF)
    n = spark.read.parquet(f"{SF}/{table}.parquet").count()
    if not name.startswith(("op8", "op10")):
        assert got.count() == n and got.select("doc_id").distinct().count() == n
    else:
        assert got.count() >= 1


@pytest.mark.parametrize("name", list(ORACLES))
def test_queries_equal_their_oracles(spark, name):
    import duckdb

    con = duckdb.connect()
    for table in ("documents", "conversations"):
        con.sql(f"create view {table} as select * from '{SF}/{table}.parquet'")
    mine, theirs = QUERIES[name](spark, SF).toPandas(), con.sql(ORACLES[name]).df()
    key = lambda d: sorted(map(str, d[sorted(d.columns)].astype(str).itertuples(index=False, name=None)))
    assert key(mine) == key(theirs)
