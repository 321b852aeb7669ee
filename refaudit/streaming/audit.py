"""Integrity counters over event-time windows of a stream, against static or streamed dimensions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from refaudit.functions.keys import ABSENT, DANGLING, MATCHED, PLACEHOLDER, key_status
from refaudit.operators.model import ForeignKey


def _marked(events: DataFrame, parent: DataFrame, fk: ForeignKey) -> DataFrame:
    keys = parent.select(fk.value(fk.parent_keys).alias("__pk"))
    joined = events.join(keys, fk.value() == F.col("__pk"), "left")
    return joined.withColumn("__status", key_status(fk.value(), F.col("__pk"), fk.placeholder))


def window_counts(marked: DataFrame, by, also: tuple[str, ...] = ()) -> DataFrame:
    counts = [F.count("*").alias("n_rows")] + [F.count_if(F.col("__status") == s).alias(f"n_{s.lower()}") for s in (ABSENT, DANGLING, PLACEHOLDER, MATCHED)]
    return marked.groupBy(by.alias("w"), *also).agg(*counts).select(*also, F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), "n_rows", "n_absent", "n_dangling", "n_placeholder", "n_matched")


def audit_stream(events: DataFrame, parent: DataFrame, fk: ForeignKey, window: str = "1 day", slide: str | None = None, watermark: str = "1 hour", session_gap: str | None = None, session_by: str | None = None, ts_col: str = "ts", id_col: str | None = None) -> DataFrame:
    """Counters per tumbling, sliding (`slide`) or session window (`session_gap`, for each value of `session_by`). The same code serves a batch frame.

    With `id_col`, an event that comes again within the watermark counts once.
    """
    rows = events.withWatermark(ts_col, watermark)
    if id_col:
        rows = rows.dropDuplicatesWithinWatermark([id_col]) if rows.isStreaming else rows.dropDuplicates([id_col])
    by = F.session_window(ts_col, session_gap) if session_gap else F.window(ts_col, window, slide)
    return window_counts(_marked(rows, parent, fk), by, (session_by,) if session_gap else ())


def late_dimension(events: DataFrame, parents: DataFrame, fk: ForeignKey, within: str = "1 hour", watermark: str = "1 hour", ts_col: str = "ts", parent_ts: str = "parent_ts") -> DataFrame:
    """Events with the parent that arrives within a time of them; an event without one comes out as dangling once the watermark has passed."""
    left = events.withWatermark(ts_col, watermark)
    right = parents.select(fk.value(fk.parent_keys).alias("__pk"), F.col(parent_ts).alias("__pts")).withWatermark("__pts", watermark)
    low, high = F.col(ts_col) - F.expr(f"interval {within}"), F.col(ts_col) + F.expr(f"interval {within}")
    joined = left.join(right, (fk.value() == F.col("__pk")) & (F.col("__pts") >= low) & (F.col("__pts") <= high), "left")
    return joined.withColumn("status", key_status(fk.value(), F.col("__pk"), fk.placeholder)).drop("__pk", "__pts")


class _Running(StatefulProcessor):
    """Cumulative counts of one group."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.total = handle.getValueState("total", "n_rows long, n_bad long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802,N803
        n, bad = self.total.get() or (0, 0)
        for part in rows:
            n, bad = n + len(part), bad + int((~part["status"].isin([MATCHED, PLACEHOLDER])).sum())
        self.total.update((n, bad))
        yield pd.DataFrame({"group": [key[0]], "n_rows": [n], "n_bad": [bad]})

    def close(self) -> None:
        pass


def running_evidence(events: DataFrame, parent: DataFrame, fk: ForeignKey, group_col: str) -> DataFrame:
    """Counts since the stream's start for each group, updated with every batch. Needs the RocksDB state store."""
    marked = _marked(events, parent, fk).select(F.col(group_col).cast("string").alias("group"), F.col("__status").alias("status"))
    return marked.groupBy("group").transformWithStateInPandas(_Running(), "group string, n_rows long, n_bad long", "Update", "None")


def read_events(spark: SparkSession, path: str, schema, per_trigger: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def write_counts(counts: DataFrame, path: str, checkpoint: str):
    """Finished windows appended to a Parquet folder by batches, each written once; runs until the source is read."""

    def each(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return counts.writeStream.outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(each).start()
