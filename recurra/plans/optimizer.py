"""Choice between evaluation forms, from bounded samples and from degrees."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.operators.closure import ClosureResult, closure
from recurra.operators.select import descendants
from recurra.operators.swap import inner_sizes, swap_closure
from recurra.plans.cost import CostParams, TupProfile, io
from recurra.sources.layout import LayoutPolicy


class TooLarge(RuntimeError):
    """An unbound closure whose estimated size is beyond the budget."""


@dataclass(frozen=True)
class Stats:
    edges: int
    sources: int
    depth: int  # deepest walk seen from the sample
    fan_out: float  # pairs that a sampled source reaches, on average
    estimate: float  # pairs of the closure


def estimate(edges: DataFrame, sample: int = 20, rounds: int = 32, policy: LayoutPolicy | None = None) -> Stats:
    """Walk from the ``sample`` sources of least hash for at most ``rounds`` steps (a sampling operator: bounded by choice)."""
    sources = edges.select("src").distinct()
    n_edges, n_sources = edges.count(), sources.count()
    roots = [r[0] for r in sources.orderBy(F.xxhash64("src")).limit(sample).collect()]
    if not roots:
        return Stats(0, 0, 0, 0.0, 0.0)
    walked = descendants(edges, roots, policy, max_rounds=rounds)
    reached = walked.rows / len(roots)
    return Stats(n_edges, n_sources, walked.rounds, reached, reached * n_sources)


def choose(stats: Stats, bound: bool, depth_hint: int | None = None, params: CostParams = CostParams()) -> str:
    """Bound queries go step by step. Else the cheapest of a few forms by the page model, on a profile with the sample's shape."""
    if bound or stats.edges == 0:
        return "semi_naive"
    depth = max(1, depth_hint or stats.depth)
    per_level = max(1.0, stats.estimate / depth)
    falling = tuple(max(1, round(2 * per_level * (depth - k) / max(1, depth))) for k in range(depth))
    profile = TupProfile((stats.edges, *falling[1:]))
    costs = {m: sum(io(profile, m, params).values()) for m in ("semi_naive", "smart", "minimal", "radix4")}
    return min(costs, key=costs.get)


def solve(edges: DataFrame, *, roots: list | None = None, budget: float = 1e12, depth_hint: int | None = None, policy: LayoutPolicy | None = None) -> ClosureResult:
    """Closure by the form chosen; refuses an unbound one whose estimate is beyond ``budget`` pairs."""
    if roots is not None:
        return descendants(edges, roots, policy)
    stats = estimate(edges, policy=policy)
    if stats.estimate > budget:
        raise TooLarge(f"about {stats.estimate:.3g} pairs; bind an end or raise the budget of {budget:.3g}")
    return closure(edges, choose(stats, False, depth_hint), policy=policy)


def solve_product(first: DataFrame, second: DataFrame, method: str = "minimal", policy: LayoutPolicy | None = None) -> tuple[str, ClosureResult]:
    """Closure of ``first`` then ``second``: directly, or by the swapped loop where that relation is smaller."""
    from recurra.sources.relations import two_steps

    direct, swapped = inner_sizes(first, second)
    if swapped < direct:
        return "swapped", swap_closure(first, second, method, policy)
    return "direct", closure(two_steps(first, second), method, policy=policy)
