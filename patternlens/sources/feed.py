"""A counter feed as a data source: `spark.read.format("counter_feed")`, batch and stream.

Options: path (a directory of JSON-lines files with device, sample_id, app_id, bytes), or devices, samples and seed for a synthetic feed. With
push=true filters on device are pushed into the reader, which asks for spark.sql.python.filterPushdown.enabled.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from pathlib import Path

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, EqualTo, Filter, InputPartition, SimpleDataSourceStreamReader, WriterCommitMessage

SCHEMA = "device int, sample_id bigint, app_id string, bytes bigint"


def synthetic(device: int, sample: int, seed: int) -> int:
    """Bytes of a device in a sample: a fixed mix of its numbers, low in the second half of each day of 24 samples."""
    x = (device * 0x9E3779B1 ^ sample * 0x85EBCA77 ^ seed * 0xC2B2AE3D) & 0xFFFFFFFF
    x = (x ^ x >> 15) * 0x2C1B3C6D & 0xFFFFFFFF
    x = (x ^ x >> 12) * 0x297A2D39 & 0xFFFFFFFF
    return (x ^ x >> 15) % 1000 // (1 if sample % 24 < 12 else 20)


class DevicePart(InputPartition):
    def __init__(self, device: int):
        self.device = device


class CounterFeedReader(DataSourceReader):
    def __init__(self, options: dict):
        self.options, self.device = options, None

    def partitions(self) -> list[InputPartition]:
        if "path" in self.options:
            return [InputPartition(str(p)) for p in sorted(Path(self.options["path"]).glob("*.json"))]
        n = int(self.options.get("devices", 4))
        return [DevicePart(d) for d in range(n) if self.device in (None, d)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        if isinstance(partition, DevicePart):
            seed = int(self.options.get("seed", 0))
            for s in range(int(self.options.get("samples", 48))):
                yield partition.device, s, "all", synthetic(partition.device, s, seed)
            return
        with open(partition.value, encoding="utf-8") as f:
            for line in f:
                r = json.loads(line)
                if self.device in (None, r["device"]):
                    yield r["device"], r["sample_id"], r.get("app_id", "all"), r["bytes"]


class PushingReader(CounterFeedReader):
    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("device",):
                self.device = f.value
            else:
                yield f


class CounterFeedStream(SimpleDataSourceStreamReader):
    """A batch of `step` samples of all devices at a time."""

    def __init__(self, options: dict):
        self.options = options

    def initialOffset(self) -> dict:
        return {"sample": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        first = start["sample"]
        end = min(first + int(self.options.get("step", 12)), int(self.options.get("samples", 48)))
        return self._rows(first, end), {"sample": end}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return self._rows(start["sample"], end["sample"])

    def _rows(self, first: int, end: int) -> Iterator[tuple]:
        seed = int(self.options.get("seed", 0))
        return iter([(d, s, "all", synthetic(d, s, seed)) for s in range(first, end) for d in range(int(self.options.get("devices", 4)))])


class Written(WriterCommitMessage):
    def __init__(self, file: str, rows: int):
        self.file, self.rows = file, rows


class CounterFeedWriter(DataSourceWriter):
    """JSON lines, a file a task. The path must be one that all executors share."""

    def __init__(self, options: dict, overwrite: bool):
        self.path, self.overwrite = Path(options["path"]), overwrite

    def write(self, rows: Iterator) -> Written:
        from pyspark import TaskContext

        self.path.mkdir(parents=True, exist_ok=True)
        file, n = self.path / f"part-{TaskContext.get().partitionId():05d}.tmp", 0
        with file.open("w", encoding="utf-8") as f:
            for r in rows:
                f.write(json.dumps(r.asDict()) + "\n")
                n += 1
        return Written(str(file), n)

    def commit(self, messages: list[Written]) -> None:
        if self.overwrite:
            for old in self.path.glob("*.json"):
                old.unlink()
        for m in messages:
            if m is not None:
                Path(m.file).rename(Path(m.file).with_suffix(".json"))

    def abort(self, messages: list[Written]) -> None:
        for m in messages:
            if m is not None:
                Path(m.file).unlink(missing_ok=True)


class CounterFeed(DataSource):
    @classmethod
    def name(cls) -> str:
        return "counter_feed"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        options = dict(self.options)
        return (PushingReader if options.get("push") == "true" else CounterFeedReader)(options)

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return CounterFeedStream(dict(self.options))

    def writer(self, schema, overwrite: bool) -> DataSourceWriter:
        return CounterFeedWriter(dict(self.options), overwrite)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(CounterFeed)
