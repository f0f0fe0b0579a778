"""Readers and writers of graphs: edge lists, adjacency lists, JSON lines, tables."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..plans.schema import ARCS, require


def read_edge_list(spark: SparkSession, path: str, sep: str = r"\s+", comment: str = "#") -> DataFrame:
    """Lines `src dst`; blank lines and comments are skipped."""
    lines = spark.read.text(path).select(F.trim("value").alias("l")).where((F.col("l") != "") & ~F.startswith("l", F.lit(comment)))
    ends = F.split("l", sep)
    return require(lines.select(ends[0].cast("long").alias("src"), ends[1].cast("long").alias("dst")), ARCS)


def read_adjacency(spark: SparkSession, path: str) -> DataFrame:
    """Lines `v: n1 n2 ...`."""
    lines = spark.read.text(path).where(F.col("value").contains(":"))
    near = F.explode(F.transform(F.filter(F.split(F.trim(F.substring_index("value", ":", -1)), r"\s+"), lambda x: x != ""), lambda x: x.cast("long")))
    return lines.select(F.trim(F.substring_index("value", ":", 1)).cast("long").alias("src"), near.alias("dst"))


def read_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(ARCS).json(path)


def read_arcs(spark: SparkSession, path: str) -> DataFrame:
    return require(spark.read.parquet(path), ARCS)


def write_edge_list(edges: DataFrame, path: str) -> None:
    edges.select(F.concat_ws(" ", "src", "dst").alias("value")).write.mode("overwrite").text(path)


def write_by_part(arcs_with_parts: DataFrame, path: str, part: str = "part") -> None:
    """One folder per part, so that a machine reads its own part alone."""
    arcs_with_parts.write.mode("overwrite").partitionBy(part).parquet(path)


def write_bucketed(lookup: DataFrame, name: str, buckets: int = 8) -> None:
    """The look-up bucketed and sorted by vertex: joins on v need no exchange."""
    lookup.write.mode("overwrite").bucketBy(buckets, "v").sortBy("v").saveAsTable(name)


class _Range(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class RingReader(DataSourceReader):
    def __init__(self, options):
        self.n = int(options.get("n", "100"))
        self.parts = int(options.get("partitions", "4"))

    def partitions(self):
        return [_Range(i * self.n // self.parts, (i + 1) * self.n // self.parts) for i in range(self.parts)]

    def read(self, partition) -> Iterator[tuple]:
        for v in range(partition.first, partition.last):
            yield (v, (v + 1) % self.n)


class RingSource(DataSource):
    """`spark.read.format("ring").option("n", 1000)`: a cycle, made where it is read."""

    @classmethod
    def name(cls) -> str:
        return "ring"

    def schema(self) -> str:
        return "src bigint, dst bigint"

    def reader(self, schema) -> DataSourceReader:
        return RingReader(self.options)
