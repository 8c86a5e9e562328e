"""The planted peak as a Python data source: points dealt over partitions, the same at every read."""

from __future__ import annotations

import hashlib
import math

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

BITS = 1 << 28


def bits(key: int, salt: str) -> int:
    return int(hashlib.md5(f"{key}|{salt}".encode()).hexdigest()[:7], 16)


class PeakSource(DataSource):
    """``spark.read.format("peak").option("rows", n).option("partitions", k)``: id, x0, x1, x2, o."""

    @classmethod
    def name(cls) -> str:
        return "peak"

    def schema(self) -> str:
        return "id long, x0 double, x1 double, x2 double, o int"

    def reader(self, schema) -> DataSourceReader:
        return PeakReader(int(self.options.get("rows", "10000")), int(self.options.get("partitions", "4")))


class Span(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class PeakReader(DataSourceReader):
    def __init__(self, rows: int, parts: int):
        self.rows, self.parts = rows, parts

    def partitions(self):
        return [Span(self.rows * i // self.parts, self.rows * (i + 1) // self.parts) for i in range(self.parts)]

    def read(self, partition: Span):
        for i in range(partition.start, partition.end):
            x = [10 * bits(i, f"x{k}") / BITS - 5 for k in range(3)]
            power = (x[0] - 1) ** 2 + (x[1] - 0.5) ** 2 + (x[2] - 2) ** 2
            yield (i, *x, int(bits(i, "flip") < BITS * math.exp(-power / 2)))
