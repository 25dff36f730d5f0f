"""Operators on relations as an algebra: product, sum, identity, null, powers, star.

An operator maps a relation to more tuples of the same columns. Most are step relations: input tuples paired with output tuples on
some columns, while the other columns pass through. Products of step relations are joins of them, so powers and stars can
be formed without the relation they will be applied to.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.operators.closure import closure, power
from recurra.sources.layout import LayoutPolicy, Rel, materialise


class Operator:
    """Base class. ``A @ B`` applies B, then A; ``A + B`` unites; ``A ** k``; ``A.star()``."""

    def apply(self, p: DataFrame) -> DataFrame:
        raise NotImplementedError

    def __matmul__(self, other: Operator) -> Operator:
        return product(self, other)

    def __add__(self, other: Operator) -> Operator:
        return total(self, other)

    def __pow__(self, k: int) -> Operator:
        if k == 0:
            return ONE
        half = self ** (k // 2) if k > 1 else ONE
        whole = half @ half
        return whole @ self if k % 2 else whole

    def star(self, method: str = "semi_naive", **how) -> Operator:
        return Star(self, method, how)


@dataclass(frozen=True)
class _One(Operator):
    def apply(self, p: DataFrame) -> DataFrame:
        return p

    def star(self, method: str = "semi_naive", **how) -> Operator:
        return self


@dataclass(frozen=True)
class _Zero(Operator):
    def apply(self, p: DataFrame) -> DataFrame:
        return p.where(F.lit(False))

    def star(self, method: str = "semi_naive", **how) -> Operator:
        return ONE


ONE, ZERO = _One(), _Zero()


@dataclass(frozen=True)
class Prod(Operator):
    after: Operator
    first: Operator

    def apply(self, p: DataFrame) -> DataFrame:
        return self.after.apply(self.first.apply(p))


@dataclass(frozen=True)
class Sum(Operator):
    left: Operator
    right: Operator

    def apply(self, p: DataFrame) -> DataFrame:
        return self.left.apply(p).unionByName(self.right.apply(p)).distinct()


@dataclass(frozen=True)
class Permuted(Operator):
    """Each of ``columns`` takes the value of the one at its place in ``source``, where every one of ``conditions`` has a row."""

    columns: tuple[str, ...]
    source: tuple[str, ...]
    conditions: tuple[DataFrame, ...] = ()

    def apply(self, p: DataFrame) -> DataFrame:
        taken = dict(zip(self.columns, self.source, strict=True))
        out = p.select(*(F.col(taken.get(c, c)).alias(c) for c in p.columns))
        for met in self.conditions:  # one row or none
            out = out.crossJoin(F.broadcast(met)).drop("met")
        return out


@dataclass(frozen=True)
class StepRelation(Operator):
    """``steps`` has ``in_c`` and ``out_c`` for every column c in ``columns``; other columns of a relation pass."""

    columns: tuple[str, ...]
    steps: DataFrame

    def apply(self, p: DataFrame) -> DataFrame:
        here = self.steps.select(*(F.col(f"in_{c}").alias(c) for c in self.columns), *(F.col(f"out_{c}") for c in self.columns))
        joined = p.join(here, list(self.columns))
        return joined.select(*((F.col(f"out_{c}").alias(c) if c in self.columns else F.col(c)) for c in p.columns)).distinct()

    def compose(self, first: StepRelation) -> StepRelation:
        """This after ``first``, as one step relation."""
        via = [f"via_{c}" for c in self.columns]
        a = first.steps.select(*(F.col(f"in_{c}") for c in self.columns), *(F.col(f"out_{c}").alias(v) for c, v in zip(self.columns, via, strict=True)))
        b = self.steps.select(*(F.col(f"in_{c}").alias(v) for c, v in zip(self.columns, via, strict=True)), *(F.col(f"out_{c}") for c in self.columns))
        return StepRelation(self.columns, a.join(b, via).drop(*via).distinct())

    def edges(self) -> DataFrame:
        """Inputs and outputs as keys: plain for one column, structs for several."""
        key = lambda kind: F.col(f"{kind}_{self.columns[0]}") if len(self.columns) == 1 else F.struct(*(F.col(f"{kind}_{c}").alias(c) for c in self.columns))
        return self.steps.select(key("in").alias("src"), key("out").alias("dst"))

    def of_edges(self, edges: DataFrame) -> StepRelation:
        part = lambda side, c: F.col(side) if len(self.columns) == 1 else F.col(side)[c]
        return StepRelation(self.columns, edges.select(*(part("src", c).alias(f"in_{c}") for c in self.columns), *(part("dst", c).alias(f"out_{c}") for c in self.columns)))

    def __pow__(self, k: int) -> Operator:
        return ONE if k == 0 else self if k == 1 else self.of_edges(power(self.edges(), k))

    @staticmethod
    def on(column: str, edges: DataFrame) -> StepRelation:
        return StepRelation((column,), edges.select(F.col("src").alias(f"in_{column}"), F.col("dst").alias(f"out_{column}")))


@dataclass(frozen=True)
class ColumnwiseOperator(Operator):
    """Independent steps, each on its own columns, all taken at once (the same-generation rule). Its k-th power takes

    the k-th power of every step, so the product of the steps, which would be a cross product, is never formed.
    """

    steps: tuple[StepRelation, ...]

    def apply(self, p: DataFrame) -> DataFrame:
        return reduce(lambda df, s: s.apply(df), self.steps, p)

    def compose(self, first: ColumnwiseOperator) -> ColumnwiseOperator:
        return ColumnwiseOperator(tuple(a.compose(b) for a, b in zip(self.steps, first.steps, strict=True)))

    def __pow__(self, k: int) -> Operator:
        return ONE if k == 0 else ColumnwiseOperator(tuple(s**k for s in self.steps))


@dataclass(frozen=True)
class Star(Operator):
    """The sum of all powers of an operator, evaluated when applied.

    Step relations go through the closure engine with any of its methods. A sum, product or columnwise operator is iterated on the
    relation itself: ``naive``, ``semi_naive`` (any operator) or ``smart`` (operators that can be composed).
    """

    inner: Operator
    method: str
    how: dict

    def apply(self, p: DataFrame) -> DataFrame:
        if isinstance(self.inner, StepRelation):
            reach = self.inner.of_edges(closure(self.inner.edges(), self.method, **self.how).df)
            return p.distinct().unionByName(reach.apply(p)).distinct()
        policy = self.how.get("policy") or LayoutPolicy()
        if self.method == "smart":
            return _smart(self.inner, p, policy)
        return _iterate(self.inner, p, policy, complete=self.method == "naive")


def _grown(parts: list[Rel], policy: LayoutPolicy) -> DataFrame:
    """The answer so far: segments that are only appended to; many are rewritten as one."""
    if len(parts) > policy.compact > 1:
        parts[:] = [materialise(reduce(DataFrame.unionByName, (p.df for p in parts)), policy, "compact")]
    return reduce(DataFrame.unionByName, (p.df for p in parts))


def _new(found: DataFrame, known: DataFrame) -> DataFrame:
    return found.join(known, found.columns, "left_anti").distinct()


def _iterate(a: Operator, p: DataFrame, policy: LayoutPolicy, complete: bool) -> DataFrame:
    parts = [materialise(p.distinct(), policy)]
    last = parts[0]
    while last.rows:
        known = _grown(parts, policy)
        last = materialise(_new(a.apply(known if complete else last.df), known), policy)
        if last.rows:
            parts.append(last)
    return _grown(parts, policy)


def _smart(a: Operator, p: DataFrame, policy: LayoutPolicy) -> DataFrame:
    """Squares the operator; stops when a level adds nothing."""
    parts, square = [materialise(p.distinct(), policy)], a
    while True:
        known = _grown(parts, policy)
        fresh = materialise(_new(square.apply(known), known), policy)
        if not fresh.rows:
            return known
        parts.append(fresh)
        square = _cut(square.compose(square), policy)


def _cut(a: Operator, policy: LayoutPolicy) -> Operator:
    if isinstance(a, StepRelation):
        return StepRelation(a.columns, materialise(a.steps, policy).df)
    return ColumnwiseOperator(tuple(_cut(s, policy) for s in a.steps))


def product(a: Operator, b: Operator) -> Operator:
    if a is ZERO or b is ZERO:
        return ZERO
    if a is ONE or b is ONE:
        return b if a is ONE else a
    if isinstance(a, StepRelation) and isinstance(b, StepRelation) and a.columns == b.columns:
        return a.compose(b)
    if isinstance(a, ColumnwiseOperator) and isinstance(b, ColumnwiseOperator) and [s.columns for s in a.steps] == [s.columns for s in b.steps]:
        return a.compose(b)
    return Prod(a, b)


def total(a: Operator, b: Operator) -> Operator:
    if a is ZERO or b is ZERO:
        return b if a is ZERO else a
    if isinstance(a, StepRelation) and isinstance(b, StepRelation) and a.columns == b.columns:
        return StepRelation(a.columns, a.steps.unionByName(b.steps).distinct())
    return Sum(a, b)


def residual(a: Operator, r: DataFrame, p: DataFrame) -> DataFrame:
    """Tuples that ``r`` and one more application of ``a`` would add to ``p``, or that ``p`` has without reason."""
    made = a.apply(p).unionByName(r).distinct()
    return made.exceptAll(p.distinct()).unionByName(p.distinct().exceptAll(made))


def is_fixpoint(a: Operator, r: DataFrame, p: DataFrame) -> bool:
    """``P = A P + R`` holds."""
    return residual(a, r, p).limit(1).count() == 0
