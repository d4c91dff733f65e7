"""The simulated field as a Python data source, for runs without tables: hashed matrices, epoch ranges as partitions."""

from __future__ import annotations

import math

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader


def cell_value(frame: int, gx: int, gy: int) -> float:
    """A fixed value in 0..100 for each frame and cell."""
    h = (frame * 64 + gx * 8 + gy + 1) * 0x9E3779B97F4A7C15 % (1 << 64)
    h = (h ^ (h >> 29)) * 0xBF58476D1CE4E5B9 % (1 << 64)
    return (h >> 40) / (1 << 24) * 100.0


def value_at(x: float, y: float, epoch: int, period: int) -> float:
    frame, w = epoch // period, (epoch % period) / period
    fx, fy = (min(max(c / 125.0 - 0.5, 0.0), 7.0) for c in (x, y))
    i, j = min(int(fx), 6), min(int(fy), 6)
    tx, ty = fx - i, fy - j
    at = lambda a, b: cell_value(frame, i + a, j + b) * (1 - w) + cell_value(frame + 1, i + a, j + b) * w
    return (at(0, 0) * (1 - tx) + at(1, 0) * tx) * (1 - ty) + (at(0, 1) * (1 - tx) + at(1, 1) * tx) * ty


class _Epochs(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


def _rows(first: int, last: int, sensors: int, period: int):
    g = math.ceil(math.sqrt(sensors))
    places = [(((k % g) + (k * 7919 + 13) % 1009 / 1009) * 1000 / g, ((k // g) + (k * 104729 + 29) % 1013 / 1013) * 1000 / g) for k in range(sensors)]
    for e in range(first, last):
        for k, (x, y) in enumerate(places):
            yield (0, e, k, x, y, value_at(x, y, e, period))


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.epochs, self.sensors, self.period, self.size = (int(options.get(k, v)) for k, v in (("epochs", 24), ("sensors", 100), ("period", 24), ("epochsperpartition", 8)))

    def partitions(self):
        return [_Epochs(a, min(a + self.size, self.epochs)) for a in range(0, self.epochs, self.size)]

    def read(self, partition):
        return _rows(partition.first, partition.last, self.sensors, self.period)


class _Stream(SimpleDataSourceStreamReader):
    def __init__(self, options: dict):
        self.epochs, self.sensors, self.period = (int(options.get(k, v)) for k, v in (("epochs", 24), ("sensors", 100), ("period", 24)))

    def initialOffset(self):
        return {"epoch": 0}

    def read(self, start):
        end = min(start["epoch"] + 1, self.epochs)
        return iter(list(_rows(start["epoch"], end, self.sensors, self.period))), {"epoch": end}

    def readBetweenOffsets(self, start, end):
        return _rows(start["epoch"], end["epoch"], self.sensors, self.period)

    def commit(self, end):
        pass


class FieldSource(DataSource):
    """``format("morphing_field")`` with options epochs, sensors, period, epochsPerPartition."""

    @classmethod
    def name(cls) -> str:
        return "morphing_field"

    def schema(self) -> str:
        return "field_id bigint, epoch bigint, sensor_id bigint, x double, y double, value double"

    def reader(self, schema):
        return _Reader({k.lower(): v for k, v in self.options.items()})

    def simpleStreamReader(self, schema):
        return _Stream({k.lower(): v for k, v in self.options.items()})


def register(spark: SparkSession) -> None:
    spark.dataSource.register(FieldSource)
