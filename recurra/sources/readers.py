"""Edge lists from and to files, generated lists and trees as a data source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from recurra.sources.schema import EdgeSchema


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", key: T.DataType | None = None) -> DataFrame:
    """Edges of CSV, JSON, ORC or Parquet files: the schema is given, never inferred, and a malformed row fails the read."""
    nullable = T.StructType([T.StructField(f.name, f.dataType, True) for f in EdgeSchema.of(key)])
    reader = spark.read.schema(nullable)
    if kind in ("csv", "json"):
        reader = reader.option("mode", "FAILFAST")
    if kind == "csv":
        reader = reader.option("header", "true")
    return reader.format(kind).load(path)


def write_edges(df: DataFrame, path: str, kind: str = "parquet", by: list[str] | None = None) -> None:
    writer = df.write.mode("overwrite").format(kind)
    if kind == "csv":
        writer = writer.option("header", "true")
    (writer.partitionBy(*by) if by else writer).save(path)


class _Range(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class _Reader(DataSourceReader):
    def __init__(self, fanout: int, nodes: int, parts: int):
        self.fanout, self.nodes, self.parts = fanout, nodes, parts

    def partitions(self):
        step = -(-max(1, self.nodes - 1) // self.parts)
        return [_Range(a, min(self.nodes, a + step)) for a in range(1, self.nodes, step)] or [_Range(0, 0)]

    def read(self, part):
        for k in range(part.low, part.high):
            yield (k - 1) // self.fanout, k


class EdgeListSource(DataSource):
    """``format("edge_list")`` with ``fanout`` (1: a list), ``nodes`` and ``parts``: complete trees in heap order, made where they are read."""

    @classmethod
    def name(cls):
        return "edge_list"

    def schema(self):
        return "src long, dst long"

    def reader(self, schema):
        return _Reader(int(self.options.get("fanout", 2)), int(self.options.get("nodes", 0)), int(self.options.get("parts", 8)))
