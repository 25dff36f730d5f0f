"""Bound queries: the selection is made before the recursion, so that only what it reaches is ever computed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.functions.keys import step_path
from recurra.operators.closure import ClosureResult, closure
from recurra.sources.layout import LayoutPolicy, Rel, Segments, materialise
from recurra.sources.schema import reverse


def descendants(edges: DataFrame, roots: DataFrame | list, policy: LayoutPolicy | None = None, method: str = "semi_naive", **how) -> ClosureResult:
    """Pairs from the given roots. ``roots``: a list of keys, or a DataFrame of one column (joined as a semi join)."""
    if isinstance(roots, list):
        seed = edges.where(F.col("src").isin(roots))
    else:
        seed = edges.join(roots.toDF("src"), "src", "left_semi")
    # The seed's pairs keep their first column in every product, so the selection passes through the recursion.
    return closure(edges, method, seed=seed, policy=policy, **how)


def ancestors(edges: DataFrame, leaves: DataFrame | list, policy: LayoutPolicy | None = None, **how) -> ClosureResult:
    """Pairs into the given nodes: the mirrored rule, on reversed edges."""
    back = descendants(reverse(edges), leaves, policy, **how)
    columns = [F.col("dst").alias("src"), F.col("src").alias("dst"), *([F.col("hops")] if "hops" in back.df.columns else [])]
    return ClosureResult(back.df.select(*columns), back.rows, back.rounds, back.multiplications, back.trace)


def materialise_then_select(edges: DataFrame, roots: list, method: str = "smart", policy: LayoutPolicy | None = None) -> ClosureResult:
    """Baseline: the whole closure, filtered afterwards."""
    whole = closure(edges, method, policy=policy)
    return ClosureResult(whole.df.where(F.col("src").isin(roots)), -1, whole.rounds, whole.multiplications, whole.trace)


def path_length(edges: DataFrame, source, target, most: int | None = None, policy: LayoutPolicy | None = None) -> int | None:
    """Edges of the shortest walk of one or more from ``source`` to ``target``, or None; stops where the target is met."""
    policy = policy or LayoutPolicy()
    answer, last, k = Segments(policy), materialise(edges.where(F.col("src") == source).select("src", "dst").distinct(), policy), 1
    while last.rows and (most is None or k <= most):
        if last.df.where(F.col("dst") == target).limit(1).count():
            return k
        answer.append(last)
        ahead = edges.select(F.col("src").alias("via"), F.col("dst").alias("to"))
        front = last.df.select("src", F.col("dst").alias("via"))
        front = F.broadcast(front) if last.rows <= policy.broadcast_rows else front
        found = materialise(ahead.join(front, "via").select("src", F.col("to").alias("dst")).distinct(), policy)
        last = materialise(answer.without_known(found), policy) if found.rows else found
        k += 1
    return None


def path_length_two_sided(edges: DataFrame, source, target, most: int | None = None, policy: LayoutPolicy | None = None) -> int | None:
    """The same from both ends: the smaller front grows, and the walk is found where the fronts meet."""
    policy = policy or LayoutPolicy()
    ahead, back = edges.select(F.col("src").alias("via"), F.col("dst").alias("node")), edges.select(F.col("dst").alias("via"), F.col("src").alias("node"))

    def grow(front: Rel, known: list[Rel], by: DataFrame) -> Rel:
        near = front.df.select(F.col("node").alias("via"))
        near = F.broadcast(near) if front.rows <= policy.broadcast_rows else near
        found = by.join(near, "via").select("node").distinct()
        for k in known:
            found = found.join(k.df, "node", "left_anti")
        return materialise(found, policy)

    first = lambda by, end: materialise(by.where(F.col("via") == end).select("node").distinct(), policy)
    left, right = [first(ahead, source)], [materialise(edges.sparkSession.createDataFrame([(target,)], edges.select(F.col("dst").alias("node")).schema), policy)]
    steps = 1
    # All nodes found so far stay on each side, so that a cycle ends and no shorter walk is missed.
    while left[-1].rows and right[-1].rows and (most is None or steps <= most):
        met = left[-1].df.join(right[-1].df, "node", "left_semi").limit(1).count()
        if met:
            return steps
        if left[-1].rows <= right[-1].rows:
            left.append(grow(left[-1], left, ahead))
        else:
            right.append(grow(right[-1], right, back))
        steps += 1
    return None


def paths(edges: DataFrame, roots: list, most: int | None = None, policy: LayoutPolicy | None = None) -> DataFrame:
    """``src, dst, path`` of all walks from the roots that meet no node twice, with their nodes in order.

    Every walk is a row, so there may be very many of them in dense relations; ``most`` bounds their edges.
    """
    policy = policy or LayoutPolicy()
    a = edges.select(F.col("src").alias("via"), F.col("dst").alias("to")).distinct()
    last = materialise(edges.where(F.col("src").isin(roots) & (F.col("src") != F.col("dst"))).select("src", "dst").distinct().withColumn("path", F.array("src", "dst")), policy)
    parts, k = [last.df], 1
    while last.rows and (most is None or k < most):
        front = last.df.select("src", F.col("dst").alias("via"), "path")
        front = F.broadcast(front) if last.rows <= policy.broadcast_rows else front
        grown = a.join(front, "via").select("src", F.col("to").alias("dst"), step_path(F.col("path"), F.col("to")).alias("path"))
        last = materialise(grown.where("path IS NOT NULL"), policy)
        parts.append(last.df)
        k += 1
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


def extensible(edges: DataFrame) -> DataFrame:
    """Semi-join reducer: the edges that some other edge continues. Others can only end a walk."""
    return edges.join(edges.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst")
