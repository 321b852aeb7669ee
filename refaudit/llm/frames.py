"""Tables through Python workers in bounded slices, with ids untouched.

An Arrow batch is handed to Python as small frames: texts as bytes, a few megabytes of them at a time
(one longer value is handed over alone), and integers as Python integers, so that a null beside them
changes none. What a task leaves behind is given back to the system before the next task runs in the
same worker. `map_frames` sends this package to the executors itself.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator
from typing import Any

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from refaudit.llm.ship import ship

#: Bytes of texts that a frame holds, one longer text apart, and what each row weighs besides.
SLICE_BYTES, ROW_BYTES = 3 << 20, 64
#: Bytes of the Arrow batches that Spark hands to Python; set for the session, where more is allowed.
BATCH_BYTES = 4 << 20

Frames = Iterator[pd.DataFrame]

#: What one operator leaves in this worker for its next task; another operator's takes its place.
_kept: dict[str, Any] = {}


def kept(key: str, make: Callable[[], Any]) -> Any:
    if key not in _kept:
        _kept.clear()
        _kept[key] = make()
    return _kept[key]


def release() -> None:
    """Gives freed memory back: a worker waits for its next task beside others."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def _weights(batch: pa.RecordBatch) -> np.ndarray:
    """Bytes of each row."""
    total = np.full(batch.num_rows, ROW_BYTES, np.int64)
    for column in batch.columns:
        if pa.types.is_string(column.type) or pa.types.is_binary(column.type) or pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
            total += pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    return total


def spans(weights: np.ndarray, limit: int) -> Iterator[tuple[int, int]]:
    """(start, stop) of runs of rows that weigh `limit` at most; a heavier row is alone."""
    ends = np.cumsum(weights)
    at = 0
    while at < len(weights):
        before = ends[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, before + limit, side="right")))
        yield at, stop
        at = stop


def _column(values: pa.Array | pa.ChunkedArray) -> pd.Series:
    kind = values.type
    if pa.types.is_string(kind) or pa.types.is_large_string(kind):
        values = values.cast(pa.large_binary() if pa.types.is_large_string(kind) else pa.binary())
        return pd.Series(values.to_pylist(), dtype=object)
    if pa.types.is_integer(kind) or pa.types.is_boolean(kind):
        return values.to_pandas() if not values.null_count else pd.Series(values.to_pylist(), dtype=object)
    return values.to_pandas()


def _frame(parts: list[pa.RecordBatch]) -> pd.DataFrame:
    table = pa.Table.from_batches(parts)
    return pd.DataFrame({name: _column(table.column(i)) for i, name in enumerate(table.schema.names)})


def slices(batches: Iterator[pa.RecordBatch], limit: int = SLICE_BYTES) -> Frames:
    """Frames of about `limit` bytes, cut out of larger batches or put together from smaller ones."""
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in batches:
        weights = _weights(batch)
        for at, stop in spans(weights, limit):
            own = int(weights[at:stop].sum())
            if held and size + own > limit:
                yield _frame(held)
                held, size = [], 0
            held.append(batch.slice(at, stop - at))
            size += own
    if held:
        yield _frame(held)


def small_batches(spark: SparkSession) -> None:
    """An Arrow batch is held by the executor and by its Python worker, several times over while it is written."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


def _batch(frame: pd.DataFrame, schema: pa.Schema) -> pa.RecordBatch:
    arrays = [pa.Array.from_pandas(frame[field.name], type=field.type) for field in schema]
    return pa.RecordBatch.from_arrays([a.combine_chunks() if isinstance(a, pa.ChunkedArray) else a for a in arrays], schema=schema)


def map_frames(df: DataFrame, run: Callable[[Frames], Frames], schema: str, limit: int = SLICE_BYTES) -> DataFrame:
    """`df.mapInPandas(run, schema)`, but for slices instead of whole Arrow batches, texts as bytes and exact integers."""
    ship(df.sparkSession)
    small_batches(df.sparkSession)
    arrow = to_arrow_schema(StructType.fromDDL(schema))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for frame in run(slices(batches, limit)):
            if len(frame):
                yield _batch(frame, arrow)
        release()

    return df.mapInArrow(work, schema)


def text_scores(spark: SparkSession, start: Callable[[], Callable[[list], np.ndarray]]):
    """A column function with a double for each text, by the function of a list of texts that `start()` makes in each task."""
    ship(spark)
    small_batches(spark)

    def run(parts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        score = start()
        for part in parts:
            weights = pc.fill_null(pc.binary_length(part), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            done = [score(_column(part.slice(at, stop - at)).tolist()) for at, stop in spans(weights, SLICE_BYTES)]
            yield pa.array(np.concatenate(done) if done else np.empty(0), pa.float64())
        release()

    return F.arrow_udf(run, "double")
