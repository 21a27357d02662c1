"""Edge lists in files, and sinks for communities."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

from streamtruss.schema import ARRIVALS


def read_csv(spark: SparkSession, path: str, sep: str = " ", comment: str = "#") -> DataFrame:
    """(src, dst, t, ord) from "src dst [t]" lines; without a time the ends' hash order serves."""
    raw = spark.read.csv(path, sep=sep, comment=comment, schema="src long, dst long, t long")
    mixed = F.pmod(F.xxhash64("src", "dst"), F.lit(2**62))
    t = F.coalesce("t", mixed)
    return raw.select("src", "dst", t.alias("t"), t.alias("ord"))


def read_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(ARRIVALS).json(path)


def write_communities(found: DataFrame, path: str) -> None:
    """One folder a slide; a replay overwrites just the slides that it computed."""
    found.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("slide_id").parquet(path)


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


def _arrival(i: int, vertices: int) -> tuple[int, int, int]:
    """A fixed pseudo-random arrival for each position."""
    x = (i * 6364136223846793005 + 1442695040888963407) % 2**64
    return (x >> 33) % vertices, (x >> 13) % vertices, i


class SyntheticEdges(DataSource):
    """format("synthetic_edges"): arrivals by formula, in batch (rows, vertices) or as a stream (rate a batch)."""

    @classmethod
    def name(cls) -> str:
        return "synthetic_edges"

    def schema(self) -> str:
        return "src long, dst long, t long"

    def reader(self, schema) -> DataSourceReader:
        return _BatchEdges(self.options)

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return _StreamEdges(self.options)


class _BatchEdges(DataSourceReader):
    def __init__(self, options):
        self.rows, self.vertices, self.parts = int(options.get("rows", 1000)), int(options.get("vertices", 100)), int(options.get("partitions", 4))

    def partitions(self):
        step = -(-self.rows // self.parts)
        return [_Range(lo, min(lo + step, self.rows)) for lo in range(0, self.rows, step)]

    def read(self, partition):
        for i in range(partition.lo, partition.hi):
            yield _arrival(i + 1, self.vertices)


class _StreamEdges(SimpleDataSourceStreamReader):
    def __init__(self, options):
        self.rate, self.vertices = int(options.get("rate", 100)), int(options.get("vertices", 100))

    def initialOffset(self):
        return {"at": 0}

    def read(self, start):
        at = start["at"]
        return iter([_arrival(i + 1, self.vertices) for i in range(at, at + self.rate)]), {"at": at + self.rate}

    def readBetweenOffsets(self, start, end):
        return iter([_arrival(i + 1, self.vertices) for i in range(start["at"], end["at"])])
