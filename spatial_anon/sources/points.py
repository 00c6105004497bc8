"""A Python data source of deterministic synthetic points: spark.read.format("lattice_points")."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

# Step of the coordinates' generator.
STEP = (1103515245, 12345, 1 << 31)


class Slice(InputPartition):
    def __init__(self, start: int, stop: int):
        self.start, self.stop = start, stop


class LatticePoints(DataSource):
    """Options: count (rows), partitions. Columns id, x, y and the point as text."""

    @classmethod
    def name(cls) -> str:
        return "lattice_points"

    def schema(self) -> str:
        return "id bigint, x int, y int, wkt string"

    def reader(self, schema) -> DataSourceReader:
        return PointReader(int(self.options.get("count", "1000")), int(self.options.get("partitions", "2")))


class PointReader(DataSourceReader):
    def __init__(self, count: int, parts: int):
        self.count, self.parts = count, max(1, parts)

    def partitions(self) -> list[Slice]:
        return [Slice(self.count * i // self.parts, self.count * (i + 1) // self.parts) for i in range(self.parts)]

    def read(self, part: Slice) -> Iterator[tuple]:
        a, b, m = STEP
        for i in range(part.start, part.stop):
            x = (i * a + b) % m
            y = (x * a + b) % m
            x, y = x >> 15, y >> 15
            yield i, x, y, f"POINT({x} {y})"


def points(spark, count: int, partitions: int = 2):
    spark.dataSource.register(LatticePoints)
    return spark.read.format("lattice_points").option("count", str(count)).option("partitions", str(partitions)).load()


def at_points(spark, rows, count: int):
    """id, x, y, wkt: rows of a table (id) at the point of the source numbered id modulo count."""
    p = points(spark, count, 8).withColumnRenamed("id", "point")
    return rows.withColumn("point", F.col("id") % count).join(F.broadcast(p), "point").select("id", "x", "y", "wkt")
