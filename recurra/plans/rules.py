"""Linear, immediate Horn rules without functions, compiled to operators."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.operators.algebra import ColumnwiseOperator, Operator, Permuted, Prod, StepRelation


class RuleError(ValueError):
    """A rule that is not linear, immediate and free of functions."""


@dataclass(frozen=True)
class Atom:
    name: str
    variables: tuple[str, ...]


@dataclass(frozen=True)
class Rule:
    head: Atom
    body: tuple[Atom, ...]

    @property
    def recursive(self) -> tuple[Atom, ...]:
        return tuple(a for a in self.body if a.name == self.head.name)

    @property
    def stored(self) -> tuple[Atom, ...]:
        return tuple(a for a in self.body if a.name != self.head.name)

    def validate(self, recursive: bool = True) -> None:
        bound = {v for a in self.body for v in a.variables}
        if len(self.recursive) != int(recursive):
            raise RuleError(f"{len(self.recursive)} recursive atoms where {int(recursive)} are allowed")
        if recursive and len(self.recursive[0].variables) != len(self.head.variables):
            raise RuleError("head and recursive atom differ in length")
        if len(set(self.head.variables)) < len(self.head.variables):
            raise RuleError("a variable is repeated in the head")
        if not set(self.head.variables) <= bound:
            raise RuleError("the head has a variable that the body does not bind")


def parse_rule(text: str) -> Rule:
    """``reach(x, y) :- reach(x, z), edge(z, y)``"""
    head, mark, body = text.partition(":-")
    if not mark:
        raise RuleError("a rule needs :-")

    def atoms(part: str) -> list[Atom]:
        found = re.findall(r"\s*(\w+)\s*\(([^()]*)\)\s*(?:,|$)", part.strip())
        if "".join(f"{n}({v})" for n, v in found).replace(" ", "") != re.sub(r"[\s]|(?<=\)),", "", part):
            raise RuleError(f"cannot read {part.strip()!r}; functions and constants are not allowed")
        out = [Atom(n, tuple(v.strip() for v in vs.split(","))) for n, vs in found]
        if not all(re.fullmatch(r"[A-Za-z_]\w*", v) for a in out for v in a.variables):
            raise RuleError("arguments are variables")
        return out

    (one,), rest = atoms(head), tuple(atoms(body))
    return Rule(one, rest)


def _atom(atom: Atom, tables: dict[str, DataFrame]) -> DataFrame:
    """The rows of a stored relation under the atom's variables; a repeated variable is an equality."""
    df = tables[atom.name]
    if len(df.columns) != len(atom.variables):
        raise RuleError(f"{atom.name} has {len(df.columns)} columns")
    df = df.toDF(*(f"c{k}" for k in range(len(df.columns))))
    first: dict[str, int] = {}
    for k, v in enumerate(atom.variables):
        if v in first:
            df = df.where(F.col(f"c{k}") == F.col(f"c{first[v]}"))
        first.setdefault(v, k)
    return df.select(*(F.col(f"c{k}").alias(v) for v, k in first.items()))


def _connected(atoms: list[Atom]) -> list[list[Atom]]:
    """Groups of atoms that share variables, each in an order in which every atom meets one before it."""
    groups, left = [], list(atoms)
    while left:
        group, known = [left.pop(0)], None
        known = set(group[0].variables)
        while meet := [a for a in left if known & set(a.variables)]:
            group.append(meet[0])
            known |= set(meet[0].variables)
            left.remove(meet[0])
        groups.append(group)
    return groups


def _body(atoms: list[Atom], tables: dict[str, DataFrame]) -> DataFrame:
    def meet(a: DataFrame, b: DataFrame) -> DataFrame:
        return a.join(b, [c for c in b.columns if c in a.columns])

    return reduce(meet, (_atom(a, tables) for a in atoms))


def compile_rule(rule: Rule, tables: dict[str, DataFrame], columns: tuple[str, ...] = ("src", "dst")) -> Operator:
    """The operator of a recursive rule, for relations with these columns.

    A position whose variable is the same in head and recursive atom passes. Each group of connected stored atoms makes a step on the
    positions whose variables it binds on both sides; several groups make a columnwise operator. An atom group without a
    position is a condition and needs a match anywhere. A variable that the head only takes from another position of the recursive
    atom passes there: such a rule first permutes columns and has no step relation, so its star is iterated on the answer.
    """
    rule.validate()
    if len(columns) != len(rule.head.variables):
        raise RuleError("one column for each position of the head is needed")
    before, after = rule.recursive[0].variables, rule.head.variables
    stored = {v for a in rule.stored for v in a.variables}
    order = _permutation(before, after, stored)
    before = tuple(before[j] for j in order)
    moving = [k for k in range(len(columns)) if before[k] != after[k]]
    steps, covered, conditions = [], set(), []
    for group in _connected(list(rule.stored)):
        bound = {v for a in group for v in a.variables}
        own = [k for k in range(len(columns)) if before[k] in bound or (k in moving and after[k] in bound)]
        body = _body(group, tables)
        if not own:
            conditions.append(body.limit(1).select(F.lit(1).alias("met")))
            continue
        if not all(before[k] in bound and after[k] in bound for k in own):
            raise RuleError("a position is not bound on both sides by one group of atoms")
        steps.append(StepRelation(tuple(columns[k] for k in own), body.select(*(F.col(before[k]).alias(f"in_{columns[k]}") for k in own), *(F.col(after[k]).alias(f"out_{columns[k]}") for k in own)).distinct()))
        covered |= set(own)
    if not set(moving) <= covered:
        raise RuleError("a position changes without a stored relation")
    permuted = order != tuple(range(len(columns)))
    if not steps and not permuted:
        raise RuleError("the rule has no stored atom that it steps along")
    for met in conditions:  # one row or none
        steps = [StepRelation(s.columns, s.steps.crossJoin(F.broadcast(met)).drop("met")) for s in steps]
    step = None if not steps else steps[0] if len(steps) == 1 else ColumnwiseOperator(tuple(steps))
    if not permuted:
        return step
    turned = Permuted(tuple(columns), tuple(columns[j] for j in order), tuple(conditions) if step is None else ())
    return turned if step is None else Prod(step, turned)


def _permutation(before: tuple[str, ...], after: tuple[str, ...], stored: set[str]) -> tuple[int, ...]:
    """For each position of the head the one of the recursive atom that it takes: its own, unless its variable comes from another."""
    order: list[int | None] = [None] * len(after)
    for k, v in enumerate(after):
        if v != before[k] and v not in stored and v in before:
            order[k] = before.index(v)
    left = [j for j in range(len(before)) if j not in order]
    for k in range(len(after)):
        if order[k] is None and k in left:
            order[k] = k
            left.remove(k)
    return tuple(left.pop(0) if j is None else j for j in order)


def exit_relation(rules: list[Rule], tables: dict[str, DataFrame], columns: tuple[str, ...] = ("src", "dst")) -> DataFrame:
    """The start relation: what the non-recursive rules give, united."""
    out = None
    for rule in rules:
        rule.validate(recursive=False)
        groups = _connected(list(rule.stored))
        if len(groups) > 1:
            raise RuleError("an exit rule with unconnected atoms would be a cross product")
        one = _body(groups[0], tables).select(*(F.col(v).alias(c) for v, c in zip(rule.head.variables, columns, strict=True)))
        out = one if out is None else out.unionByName(one)
    return out.distinct()


def solve(program: str, tables: dict[str, DataFrame], method: str = "semi_naive", columns: tuple[str, ...] = ("src", "dst"), **how) -> DataFrame:
    """Answer of a program of one recursive rule and some exit rules, one a line."""
    rules = [parse_rule(line) for line in program.strip().splitlines() if line.strip()]
    recursive = [r for r in rules if r.recursive]
    if len(recursive) != 1:
        raise RuleError("a program has one recursive rule")
    start = exit_relation([r for r in rules if not r.recursive], tables, columns)
    return compile_rule(recursive[0], tables, columns).star(method, **how).apply(start)
