"""Edge lists in files: text, CSV, JSON, ORC and Parquet, a data source of its own, and the same formats as sinks."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from partflow.functions.hashing import mix_int
from partflow.sources.graphs import canonical

SCHEMA = "u long, v long"
FORMATS = ("text", "csv", "json", "orc", "parquet")


def read_edges(spark: SparkSession, path: str, format: str = "text", separator: str = r"\s+") -> DataFrame:
    """Canonical edges of files with two whole numbers a row (u, v). In text, lines that start with ``#`` are comments.

    Rows that are not two numbers have null ends, and go with the loops.
    """
    if format not in FORMATS:
        raise ValueError(f"format is one of {FORMATS}")
    if format == "text":
        lines = spark.read.text(path).where(~F.ltrim("value").startswith("#") & (F.trim("value") != ""))
        parts = F.split(F.trim("value"), separator)
        rows = lines.select(F.get(parts, F.lit(0)).alias("a"), F.get(parts, F.lit(1)).alias("b"))
        rows = rows.select(F.expr("try_cast(a as bigint)").alias("u"), F.expr("try_cast(b as bigint)").alias("v"))
    elif format == "csv":
        rows = spark.read.csv(path, schema=SCHEMA, comment="#")
    else:
        rows = getattr(spark.read.schema(SCHEMA), format)(path)
    return canonical(rows, "u", "v")


def write_edges(edges: DataFrame, path: str, format: str = "text", mode: str = "error") -> None:
    """The same formats as a sink; ``text`` has a tab between the ends."""
    rows = edges.select("u", "v")
    if format == "text":
        rows.select(F.concat_ws("\t", "u", "v").alias("value")).write.mode(mode).text(path)
    elif format in FORMATS:
        getattr(rows.write.mode(mode), format)(path)
    else:
        raise ValueError(f"format is one of {FORMATS}")


class BucketPartition(InputPartition):
    def __init__(self, bucket: int) -> None:
        self.bucket = bucket


class RingReader(DataSourceReader):
    """Reads the buckets of a generated ring-with-chords graph; the option ``only`` names those wanted, so no other is planned."""

    def __init__(self, options: dict) -> None:
        self.vertices = int(options.get("vertices", "1000"))
        self.chords = int(options.get("chords", "2"))
        self.buckets = int(options.get("buckets", "8"))
        self.only = [int(b) for b in options.get("only", "").split(",") if b]

    def partitions(self) -> list[InputPartition]:
        return [BucketPartition(b) for b in self.only or range(self.buckets)]

    def read(self, partition: BucketPartition) -> Iterator[tuple]:
        # A vertex x lies in bucket x % buckets, with the links that it draws.
        for x in range(partition.bucket, self.vertices, self.buckets):
            ends = {(x + 1) % self.vertices} | {mix_int(x, 42 + i) % self.vertices for i in range(self.chords)}
            for y in sorted(ends - {x}):
                yield min(x, y), max(x, y), partition.bucket


class EdgeListSource(DataSource):
    """``format("edgelist")``: a generated graph as a source of its own, read by bucket (u, v, bkt); for load tests."""

    @classmethod
    def name(cls) -> str:
        return "edgelist"

    def schema(self) -> str:
        return "u long, v long, bkt int"

    def reader(self, schema) -> DataSourceReader:
        return RingReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(EdgeListSource)


def ring(spark: SparkSession, vertices: int, chords: int = 2, buckets: int = 8) -> DataFrame:
    """Canonical edges of the source's graph."""
    register(spark)
    return canonical(spark.read.format("edgelist").option("vertices", vertices).option("chords", chords).option("buckets", buckets).load().select("u", "v"), "u", "v")
