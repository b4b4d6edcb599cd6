"""A Python data source that replays a trace: in a batch a task a file of it (`files`, Parquet with request_id, t, rater_id, read
in Arrow batches); as a stream, or without files, a numbered trace, a fixed number of rows a batch, restartable by offset."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow.fs import FileSystem
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader


class _Reader(DataSourceReader):
    def __init__(self, n: int, parts: int):
        self.n, self.parts = n, parts

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        for i in range(partition.value, self.n, self.parts):
            yield i, i * 1_000_000, f"rater{i % 5}"


class _Files(DataSourceReader):
    def __init__(self, files: list[str]):
        self.files = files

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(f) for f in self.files]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        fs, path = FileSystem.from_uri(partition.value)
        with fs.open_input_file(path) as f:
            for b in pq.ParquetFile(f).iter_batches(columns=["request_id", "t", "rater_id"]):
                yield b


class _Stream(SimpleDataSourceStreamReader):
    def __init__(self, n: int, batch: int):
        self.n, self.batch = n, batch

    def initialOffset(self) -> dict:
        return {"at": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        end = min(self.n, start["at"] + self.batch)
        return self.readBetweenOffsets(start, {"at": end}), {"at": end}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return iter([(i, i * 1_000_000, f"rater{i % 5}") for i in range(start["at"], end["at"])])


class RequestReplay(DataSource):
    """options: files; or rows, partitions, batch."""

    @classmethod
    def name(cls) -> str:
        return "request_replay"

    def schema(self) -> str:
        return "request_id bigint, t bigint, rater_id string"

    def reader(self, schema) -> DataSourceReader:
        if self.options.get("files"):
            return _Files(self.options["files"].split(","))
        return _Reader(int(self.options.get("rows", 1000)), int(self.options.get("partitions", 4)))

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return _Stream(int(self.options.get("rows", 1000)), int(self.options.get("batch", 100)))
