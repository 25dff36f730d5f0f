"""What an edge relation looks like, and how rows become one."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


class EdgeSchema:
    """``src`` and ``dst`` of one orderable type (atomic or struct), unique pairs, no nulls."""

    @staticmethod
    def of(kind: T.DataType | None = None) -> T.StructType:
        kind = kind or T.LongType()
        return T.StructType([T.StructField("src", kind, False), T.StructField("dst", kind, False)])

    @staticmethod
    def validate(df: DataFrame) -> None:
        fields = {f.name: f.dataType for f in df.schema}
        if "src" not in fields or "dst" not in fields:
            raise ValueError("an edge relation needs the columns src and dst")
        if fields["src"] != fields["dst"]:
            raise ValueError(f"src and dst differ in type: {fields['src'].simpleString()}, {fields['dst'].simpleString()}")
        if isinstance(fields["src"], (T.MapType, T.VariantType)):
            raise ValueError("keys must be of an orderable type")


@dataclass(frozen=True)
class Ingested:
    edges: DataFrame
    rows: DataFrame  # of the input, before anything was dropped

    def dropped(self) -> int:
        """Rows with a null endpoint; a join never matches them."""
        return self.rows.where("src IS NULL OR dst IS NULL").count()


def ingest(df: DataFrame, src: Column | str = "src", dst: Column | str = "dst") -> Ingested:
    """Make a set of edges of any two columns: ``int`` keys widen to ``bigint``, null endpoints and repeats go."""

    def named(c: Column | str, name: str) -> Column:
        c = F.col(c) if isinstance(c, str) else c
        kind = df.select(c.alias("x")).schema[0].dataType
        return (c.cast("bigint") if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType)) else c).alias(name)

    rows = df.select(named(src, "src"), named(dst, "dst"))
    EdgeSchema.validate(rows)
    return Ingested(rows.where("src IS NOT NULL AND dst IS NOT NULL").distinct(), rows)


def reverse(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
