"""A Python data source that streams fact rows with referential errors, for trying audits out.

spark.dataSource.register(DirtyKeys); spark.readStream.format("dirty_keys").option("rows", 1000).load()
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceStreamReader, InputPartition


class _Range(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class _Reader(DataSourceStreamReader):
    def __init__(self, options: dict):
        self.total, self.step = int(options.get("rows", 1000)), int(options.get("per_batch", 100))
        self.parents, self.every = int(options.get("parents", 100)), int(options.get("bad_every", 10))
        self.at = 0

    def initialOffset(self) -> dict:  # noqa: N802
        return {"at": 0}

    def latestOffset(self) -> dict:  # noqa: N802
        self.at = min(self.total, self.at + self.step)
        return {"at": self.at}

    def partitions(self, start: dict, end: dict) -> list[InputPartition]:
        return [_Range(start["at"], end["at"])]

    def commit(self, end: dict) -> None:
        pass

    def read(self, part: _Range) -> Iterator[tuple]:
        for k in range(part.start, part.end):
            bad = k % self.every == 0
            yield k, (None if k % (2 * self.every) == 0 else self.parents + k) if bad else k % self.parents


class DirtyKeys(DataSource):
    """(row_id, fk): every `bad_every`-th key is null or beyond the `parents` valid ones."""

    @classmethod
    def name(cls) -> str:
        return "dirty_keys"

    def schema(self) -> str:
        return "row_id long, fk long"

    def streamReader(self, schema) -> DataSourceStreamReader:  # noqa: N802
        return _Reader(self.options)
