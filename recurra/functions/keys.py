"""Key arithmetic of lists and trees, fingerprints, and paths, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def tree_parent(key: Column, fanout: int) -> Column:
    """Parent of a node of a heap-ordered complete tree; null for the root."""
    return F.when(key >= 1, F.floor((key - 1) / fanout))


def tree_depth(key: Column, fanout: int, most: int = 62) -> Column:
    """Level of a node: how many complete levels start at or before it. Exact integers, no logarithm."""
    starts, total = [], 0
    for k in range(most):
        starts.append(total)
        total += fanout**k
        if total >= 2**62:
            break
    return sum((F.when(key >= s, 1).otherwise(0) for s in starts[1:]), F.lit(0))


def fingerprint(df: DataFrame) -> DataFrame:
    """One row: count and an order-insensitive hash of the rows."""
    return df.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64(*df.columns)).alias("h"))


def salted(df: DataFrame, key: str, salts: int) -> DataFrame:
    """Deal a hot key over ``salts`` parts by the rest of the row."""
    return df.withColumn("salt", F.pmod(F.xxhash64(*(c for c in df.columns if c != key)), F.lit(salts)).cast("int"))


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int) -> DataFrame:
    """Join on a key of which some values are hot in ``big``: each row of ``small`` meets every salt."""
    copies = small.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return salted(big, key, salts).join(copies, [key, "salt"]).drop("salt")


def step_path(path: Column, node: Column) -> Column:
    """A path with one more node, or null where the node is on it already (no cycles)."""
    return F.when(~F.array_contains(path, node), F.concat(path, F.array(node)))
