"""User-defined functions, where built-in ones have no form for the job."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf, pandas_udf, udtf


def _schema(**columns: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(name, kind) for name, kind in columns.items()])


def local_closure(edges: DataFrame, group: str) -> DataFrame:
    """Closure within groups whose edges never leave them: one shuffle, each group in memory in one task.

    For many small groups (lists of a user, threads); a group that outgrows a task belongs to ``closure``.
    """

    def kernel(rows: pd.DataFrame) -> pd.DataFrame:
        ahead: dict = {}
        for s, d in zip(rows["src"], rows["dst"], strict=True):
            ahead.setdefault(s, set()).add(d)
        out = []
        for s in ahead:
            seen, todo = set(), list(ahead[s])
            while todo:
                n = todo.pop()
                if n not in seen:
                    seen.add(n)
                    todo += ahead.get(n, ())
            out += [(rows[group].iloc[0], s, n) for n in seen]
        return pd.DataFrame(out, columns=[group, "src", "dst"])

    kinds = {f.name: f.dataType.simpleString() for f in edges.schema}
    schema = f"`{group}` {kinds[group]}, src {kinds['src']}, dst {kinds['dst']}"
    return edges.select(group, "src", "dst").groupBy(group).applyInPandas(kernel, schema)


@pandas_udf(T.DoubleType())
def gini(reach: pd.Series) -> float:
    """Inequality of reach over nodes, a grouped aggregate."""
    x = reach.sort_values().to_numpy(dtype=float)
    n = len(x)
    return float(2 * ((x * range(1, n + 1)).sum()) / (n * x.sum()) - (n + 1) / n) if n and x.sum() else 0.0


@udtf(returnType=_schema(level=T.IntegerType(), base=T.LongType(), power=T.LongType()))
class RadixSchedule:
    """The (level, base, power) rows of a constant radix up to a depth."""

    def eval(self, depth: int, m: int):
        level, base = 0, 1
        while base <= depth:
            for i in range(1, m):
                if i * base <= depth:
                    yield level, base, i * base
            level, base = level + 1, base * m


@udtf(returnType=_schema(src=T.LongType(), dst=T.LongType()))
class TreeEdges:
    """Edges of a complete tree of a fan-out and depth."""

    def eval(self, fanout: int, depth: int):
        nodes = sum(fanout**k for k in range(depth + 1))
        for k in range(1, nodes):
            yield (k - 1) // fanout, k


@arrow_udf(T.LongType())
def tree_parent_udf(key, fanout):
    import pyarrow.compute as pc

    return pc.cast(pc.floor(pc.divide(pc.cast(pc.subtract(key, 1), "double"), pc.cast(fanout, "double"))), "int64")


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL."""
    spark.udf.register("tree_parent", tree_parent_udf)
    spark.udf.register("gini", gini)
    spark.udtf.register("radix_schedule", RadixSchedule)
    spark.udtf.register("tree_edges", TreeEdges)


def reach_gini(closure: DataFrame) -> DataFrame:
    reach = closure.groupBy("src").agg(F.count(F.lit(1)).alias("reach"))
    return reach.agg(gini(F.col("reach")).alias("gini"))
