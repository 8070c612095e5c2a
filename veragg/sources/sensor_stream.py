"""A source of made-up sensor readings, for batch and streaming: spark.read.format("sensor_stream")."""

from __future__ import annotations

import hashlib
from datetime import datetime, timedelta, timezone

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

SCHEMA = "sensor_id long, record_id long, ts timestamp, value double, alarm boolean"
START = datetime(2024, 1, 1, tzinfo=timezone.utc)


def reading(sensor: int, number: int) -> tuple:
    d = hashlib.md5(f"{sensor}:{number}".encode()).digest()
    value = int.from_bytes(d[:4], "big") / 2**32 * 100
    return sensor, sensor * 1_000_000 + number, START + timedelta(seconds=number * 60 + sensor % 60), value, d[4] < 51


class SensorPart(InputPartition):
    def __init__(self, first: int, last: int) -> None:
        self.first, self.last = first, last


class SensorReader(DataSourceReader):
    def __init__(self, sensors: int, records: int, parts: int) -> None:
        self.sensors, self.records, self.parts = sensors, records, parts

    def partitions(self) -> list[InputPartition]:
        step = max(1, -(-self.sensors // self.parts))
        return [SensorPart(a, min(a + step, self.sensors)) for a in range(0, self.sensors, step)]

    def read(self, partition: SensorPart):
        for s in range(partition.first, partition.last):
            for n in range(self.records):
                yield reading(s, n)


class SensorStreamReader(SimpleDataSourceStreamReader):
    """Each batch is the next reading of every sensor."""

    def __init__(self, sensors: int, records: int) -> None:
        self.sensors, self.records = sensors, records

    def initialOffset(self) -> dict:
        return {"number": 0}

    def read(self, start: dict):
        n = start["number"]
        if n >= self.records:
            return iter(()), start
        return iter([reading(s, n) for s in range(self.sensors)]), {"number": n + 1}

    def readBetweenOffsets(self, start: dict, end: dict):
        return iter([reading(s, n) for n in range(start["number"], end["number"]) for s in range(self.sensors)])


class SensorSource(DataSource):
    """Options: sensors, records (of each sensor), parts."""

    @classmethod
    def name(cls) -> str:
        return "sensor_stream"

    def schema(self) -> str:
        return SCHEMA

    def _number(self, name: str, default: int) -> int:
        return int(self.options.get(name, default))

    def reader(self, schema) -> DataSourceReader:
        return SensorReader(self._number("sensors", 100), self._number("records", 10), self._number("parts", 8))

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return SensorStreamReader(self._number("sensors", 100), self._number("records", 10))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SensorSource)
