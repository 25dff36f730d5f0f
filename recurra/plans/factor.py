"""Factorisations of the star of an operator as products of levels.

A plan is a sequence of radices. A level of radix m at base b multiplies by 1 + A^b + ... + A^((m-1)b); the next base is m b. With
all radices 2 this is repeated squaring, with all 3 the form with the fewest multiplications, with 3 first and then 2 the form
that starts grouping one step later.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain, islice, repeat


@dataclass(frozen=True)
class RadixPlan:
    """Radices of the first levels; the last one repeats for ever."""

    radices: tuple[int, ...]

    def __post_init__(self):
        if not self.radices or min(self.radices) < 2:
            raise ValueError("every radix is 2 or more")

    @staticmethod
    def constant(m: int) -> RadixPlan:
        return RadixPlan((m,))

    @staticmethod
    def delayed() -> RadixPlan:
        return RadixPlan((3, 2))

    def levels(self) -> Iterator[tuple[int, int]]:
        """(base, radix) of each level."""
        base = 1
        for m in chain(self.radices[:-1], repeat(self.radices[-1])):
            yield base, m
            base *= m

    def reach(self, levels: int) -> int:
        """Exponents below this are covered by so many levels."""
        out = 1
        for _, m in islice(self.levels(), levels):
            out *= m
        return out

    def coverage(self, levels: int) -> list[int]:
        """How often each exponent occurs in the product of the first levels: all ones, if the plan is right."""
        counts = [1]
        for base, m in islice(self.levels(), levels):
            grown = [0] * (len(counts) + base * (m - 1))
            for i in range(m):
                for k, c in enumerate(counts):
                    grown[k + i * base] += c
            counts = grown
        return counts

    def products(self, depth: int) -> int:
        """Multiplications for a relation of this depth: inner powers (up to the first empty one), next bases and one outer product a
        level, without the probe that finds the last next base empty."""
        total = 0
        for level, (base, m) in enumerate(self.levels()):
            if base > depth:
                return total
            total += (1 if level else 0) + sum(1 for i in range(2, m) if (i - 1) * base <= depth) + (1 if m * base <= depth else 0)
        return total


METHODS = {
    # name: (operator applied in each step, relation that it is applied to)
    "naive": ("same", "complete"),
    "semi_naive": ("same", "last"),
    "smart": ("different", "complete"),
    "delayed": ("different", "complete"),
    "minimal": ("different", "complete"),
    "delta_doubling": ("different", "last"),
}


def plan_of(method: str) -> RadixPlan | None:
    """The plan that a method's name stands for: ``smart``, ``delayed``, ``minimal``, ``radix5``, ``radix3,2,2``."""
    named = {"smart": RadixPlan.constant(2), "delayed": RadixPlan.delayed(), "minimal": RadixPlan.constant(3)}
    if method in named:
        return named[method]
    if method.startswith("radix"):
        return RadixPlan(tuple(int(m) for m in method[5:].split(",")))
    return None


def multiplications(method: str, depth: int, exact: bool = False) -> float:
    """Multiplications to depth N: N step by step, m log_m N by levels of radix m; ``exact`` counts them from the levels."""
    if method in ("naive", "semi_naive"):
        return depth - 1 if exact else depth
    plan = plan_of(method)
    if exact:
        return plan.products(depth)
    m = plan.radices[-1]
    return m * math.log(depth, m)


def best_radix(most: int = 16) -> tuple[int, list[int]]:
    """The integer radix of the smallest m / ln m, and those that need no more multiplications than radix 2."""
    cost = {m: m / math.log(m) for m in range(2, most + 1)}
    return min(cost, key=cost.get), [m for m in cost if cost[m] <= cost[2] + 1e-12]
