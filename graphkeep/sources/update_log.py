"""A data source of update logs: spark.read or readStream.format("graph_updates").

Option "path" names a folder that driver and executors share, with JSON-lines files whose lines
hold seq, op ("+" or "-"), src, dst and perhaps labels. A stream's offset is the largest seq
handed out; a batch takes up to "rows_per_batch" further ones.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from pathlib import Path

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

SCHEMA = "seq long, op string, src long, dst long, src_label string, dst_label string"


def _lines(file: str | Path) -> Iterator[tuple]:
    with open(file) as f:
        for line in f:
            if line.strip():
                x = json.loads(line)
                yield x["seq"], x["op"], x["src"], x["dst"], x.get("src_label"), x.get("dst_label")


class _Files(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(str(p)) for p in sorted(Path(self.path).glob("*.json"))]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        return _lines(partition.value)


class _Stream(SimpleDataSourceStreamReader):
    def __init__(self, path: str, rows: int):
        self.path, self.rows = path, rows

    def initialOffset(self) -> dict:
        return {"seq": -1}

    def _after(self, seq: int) -> list[tuple]:
        return sorted(x for p in Path(self.path).glob("*.json") for x in _lines(p) if x[0] > seq)

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        found = self._after(start["seq"])[: self.rows]
        return iter(found), {"seq": found[-1][0] if found else start["seq"]}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return iter([x for x in self._after(start["seq"]) if x[0] <= end["seq"]])

    def commit(self, end: dict) -> None:
        pass


class UpdateLog(DataSource):
    @classmethod
    def name(cls) -> str:
        return "graph_updates"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Files(self.options["path"])

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return _Stream(self.options["path"], int(self.options.get("rows_per_batch", "10000")))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(UpdateLog)
