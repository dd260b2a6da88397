"""Readers and writers: movers from files and streams, a generator as a Spark data source, answers as polygons and lines."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from crowdgrid.schemas import MOVER, require


def read_movers(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """Movers from Parquet, CSV (with header) or JSON lines, under the mover schema."""
    reader = spark.read.schema(MOVER)
    reader = reader.option("header", True) if kind == "csv" else reader
    return require(reader.format(kind).load(path), *MOVER.names)


def stream_table(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def write_layout(df: DataFrame, path: str, *by: str) -> None:
    """Partitioned Parquet; partitions that the table holds replace those of the same values only."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*by).parquet(path)


def as_wkt(answers: DataFrame) -> DataFrame:
    """Answer squares with ``wkt``, a polygon in units."""
    corner = lambda dx, dy: F.concat(((F.col("x0") + dx) / 1000).cast("string"), F.lit(" "), ((F.col("y0") + dy) / 1000).cast("string"))
    s = F.col("side")
    ring = F.concat_ws(", ", corner(F.lit(0), F.lit(0)), corner(s, F.lit(0)), corner(s, s), corner(F.lit(0), s), corner(F.lit(0), F.lit(0)))
    return answers.withColumn("wkt", F.concat(F.lit("POLYGON(("), ring, F.lit("))")))


def write_lines(answers: DataFrame, path: str) -> None:
    """Answers as JSON lines."""
    answers.write.mode("overwrite").json(path)


class _Part(InputPartition):
    def __init__(self, first: int, last: int):
        super().__init__((first, last))
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.parts = int(options.get("movers", 1000)), int(options.get("partitions", 4))
        self.destinations, self.update, self.seed = int(options.get("destinations", 50)), int(options.get("update", 60)), int(options.get("seed", 1))

    def partitions(self) -> list[_Part]:
        step = -(-self.n // self.parts)
        return [_Part(k, min(self.n, k + step)) for k in range(0, self.n, step)]

    def read(self, part: _Part) -> Iterator[tuple]:
        import math
        import random

        place = lambda d: tuple(random.Random(f"{self.seed}/{d}/{axis}").randrange(1_000_000) for axis in "xy")
        spots = [place(d) for d in range(self.destinations)]
        for k in range(part.first, part.last):
            r = random.Random(f"{self.seed}:{k}")
            a, b = r.sample(range(self.destinations), 2)
            (xa, ya), (xb, yb) = spots[a], spots[b]
            done, far = r.random(), math.dist((xa, ya), (xb, yb)) or 1.0
            speed = (750, 1500, 3000)[k % 3] * min(1.0, 4 * done + 0.01, 4 * (1 - done) + 0.01)
            yield k, -r.randrange(self.update), int(xa + (xb - xa) * done), int(ya + (yb - ya) * done), int(speed * (xb - xa) / far), int(speed * (yb - ya) / far)


class MoverGenerator(DataSource):
    """``spark.read.format("movers").option("movers", n)``: objects on a route network, the same for the same seed whatever the partitions."""

    @classmethod
    def name(cls) -> str:
        return "movers"

    def schema(self):
        return MOVER

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


def register_generator(spark: SparkSession) -> None:
    spark.dataSource.register(MoverGenerator)
