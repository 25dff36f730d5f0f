"""Iterating on the inner product: the closure of B C by way of that of C B."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.operators.closure import ClosureResult, closure, middle_degrees
from recurra.sources.layout import LayoutPolicy, materialise
from recurra.sources.relations import two_steps


def swap_closure(first: DataFrame, second: DataFrame, method: str = "smart", policy: LayoutPolicy | None = None, **how) -> ClosureResult:
    """Closure of the relation ``first`` then ``second`` (edges each): the loop runs over ``second`` then ``first``.

    All walks of the composed relation are one composed step, or ``first``, any inner walk, and ``second``.
    """
    policy = policy or LayoutPolicy()
    inner = closure(two_steps(second, first), method, policy=policy, **how)
    through = two_steps(two_steps(first, inner.df), second)
    whole = materialise(two_steps(first, second).union(through).distinct(), policy)
    return ClosureResult(whole.df, whole.rows, inner.rounds, inner.multiplications + 2, inner.trace)


def inner_sizes(first: DataFrame, second: DataFrame) -> tuple[int, int]:
    """Estimated pairs of the direct and of the swapped loop relation, from degrees: sums of in x out at the middle keys."""

    def walks(a: DataFrame, b: DataFrame) -> int:
        return middle_degrees(a, b).agg(F.sum("walks")).first()[0] or 0

    return walks(first, second), walks(second, first)
