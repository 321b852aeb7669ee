"""Streams against the same code on a batch frame."""

import datetime as dt

from pyspark.sql import functions as F

from refaudit import workloads as wl
from refaudit.operators.model import ForeignKey
from refaudit.sources.tables import load
from refaudit.streaming import audit

SF = "/root/testdata/sf0.001"
FK = ForeignKey("customer", "user_id", "customer", "c_custkey", (0,))


def finished(counts, name, mode):
    query = counts.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def test_windows_equal_batch(spark, tmp_path):
    rows = wl.event_star(spark, SF).fact.withColumn("ts", F.col("ts").cast("timestamp"))
    rows.repartition(3).write.parquet(f"{tmp_path}/in")
    parent = load(spark, SF, "customer")
    stream = audit.read_events(spark, f"{tmp_path}/in", rows.schema)
    for n, options in enumerate(({"window": "1 day"}, {"window": "1 day", "slide": "12 hours"}, {"session_gap": "30 minutes", "session_by": "event_type"})):
        finished(audit.audit_stream(stream, parent, FK, watermark="365 days", **options), f"s{n}", "complete")
        got, want = spark.table(f"s{n}"), audit.audit_stream(spark.read.parquet(f"{tmp_path}/in"), parent, FK, **options)
        assert want.count() > 0 and got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_appended_windows_and_repeated_events(spark, tmp_path):
    day = dt.datetime(2024, 1, 1)
    rows = spark.createDataFrame([(1, day, 1), (1, day, 1), (2, day, None), (3, day + dt.timedelta(days=3), 5)], "event_id long, ts timestamp, user_id long")
    rows.coalesce(1).write.parquet(f"{tmp_path}/in")
    parent = spark.createDataFrame([(1,)], "c_custkey long")
    stream = audit.read_events(spark, f"{tmp_path}/in", rows.schema)
    audit.write_counts(audit.audit_stream(stream, parent, FK, id_col="event_id"), f"{tmp_path}/out", f"{tmp_path}/cp").awaitTermination()
    got = spark.read.parquet(f"{tmp_path}/out").collect()
    assert [(r.n_rows, r.n_absent, r.n_dangling) for r in got] == [(2, 1, 0)]


def test_late_dimension(spark, tmp_path):
    day = dt.datetime(2024, 1, 1)
    later = day + dt.timedelta(days=2)
    spark.createDataFrame([(1, day, 7), (2, day, 8), (9, later, 7)], "event_id long, ts timestamp, user_id long").coalesce(1).write.parquet(f"{tmp_path}/e")
    spark.createDataFrame([(7, day + dt.timedelta(minutes=5)), (7, later)], "c_custkey long, parent_ts timestamp").coalesce(1).write.parquet(f"{tmp_path}/p")
    events = audit.read_events(spark, f"{tmp_path}/e", "event_id long, ts timestamp, user_id long")
    parents = audit.read_events(spark, f"{tmp_path}/p", "c_custkey long, parent_ts timestamp")
    finished(audit.late_dimension(events, parents, FK), "late", "append")
    assert {(r.event_id, r.status) for r in spark.table("late").collect()} >= {(1, "MATCHED"), (2, "DANGLING")}


def test_running_evidence(spark, tmp_path):
    rows = wl.event_star(spark, SF).fact.select("event_id", "event_type", "user_id")
    rows.repartition(2).write.parquet(f"{tmp_path}/in")
    stream = audit.read_events(spark, f"{tmp_path}/in", rows.schema)
    finished(audit.running_evidence(stream, load(spark, SF, "customer"), FK, "event_type"), "running", "update")
    got = {r.group: (r.n, r.bad) for r in spark.table("running").groupBy("group").agg(F.max("n_rows").alias("n"), F.max("n_bad").alias("bad")).collect()}
    marked = audit._marked(spark.read.parquet(f"{tmp_path}/in"), load(spark, SF, "customer"), FK)
    want = {r.event_type: (r.n, r.bad) for r in marked.groupBy("event_type").agg(F.count("*").alias("n"), F.count_if(~F.col("__status").isin("MATCHED", "PLACEHOLDER")).alias("bad")).collect()}
    assert got == want


def test_python_source_of_dirty_keys(spark):
    from refaudit.sources.dirty_stream import DirtyKeys

    spark.dataSource.register(DirtyKeys)
    stream = spark.readStream.format("dirty_keys").options(rows=300, per_batch=100, parents=50, bad_every=10).load()
    query = stream.writeStream.format("memory").queryName("dirty").outputMode("append").start()
    query.processAllAvailable()
    query.stop()
    got = spark.table("dirty").agg(F.count("*").alias("n"), F.count_if(F.expr("fk is null")).alias("absent"), F.count_if(F.expr("fk >= 50")).alias("dangling")).first()
    assert (got.n, got.absent, got.dangling) == (300, 15, 15)
