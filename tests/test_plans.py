"""Factorisations, the cost model, rules, algebra and the optimizer."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from recurra.operators.algebra import ONE, ZERO, StepRelation, is_fixpoint, residual
from recurra.operators.closure import closure
from recurra.plans import cost, optimizer
from recurra.plans.factor import METHODS, RadixPlan, best_radix, multiplications, plan_of
from recurra.plans.meter import compare, metered, ratios
from recurra.plans.rules import RuleError, compile_rule, parse_rule, solve

EDGE = "src long, dst long"


def test_plans_cover_each_exponent_once():
    r = random.Random(1)
    for _ in range(50):
        plan = RadixPlan(tuple(r.randint(2, 5) for _ in range(r.randint(1, 4))))
        levels = r.randint(1, 4)
        assert plan.coverage(levels) == [1] * plan.reach(levels)
    with pytest.raises(ValueError):
        RadixPlan((2, 1))


def test_multiplications():
    assert [multiplications(m, 256, exact=True) for m in ("semi_naive", "smart", "minimal")] == [255, 16, 16]
    assert [multiplications(m, 1024, exact=True) for m in ("semi_naive", "smart", "minimal")] == [1023, 20, 19]
    assert [multiplications(m, 26, exact=True) for m in ("semi_naive", "smart", "minimal")] == [25, 8, 7]
    assert best_radix() == (3, [2, 3, 4])
    assert multiplications("smart", 1024) == 20 and plan_of("radix3,2").radices == (3, 2) and plan_of("semi_naive") is None


def test_classification():
    assert METHODS["naive"] == ("same", "complete") and METHODS["semi_naive"] == ("same", "last") and METHODS["smart"] == ("different", "complete")
    assert set(itertools.product(("same", "different"), ("last", "complete"))) == set(METHODS.values())


def test_printed_ratios_and_break_even():
    assert round(cost.io_ratio(cost.TupProfile.tree(2, 16)), 2) == 0.61
    assert round(cost.io_ratio(cost.TupProfile.tree(2, 30)), 2) == 1.04
    assert cost.break_even(1) == (2048, 2047) and cost.break_even(3, most=16)[0] == 8
    assert cost.io_ratio(cost.TupProfile.list(1000)) > 1 > cost.io_ratio(cost.TupProfile.list(4096))


def test_comments_on_the_model():
    wide = cost.TupProfile.tree(2, 15)
    buffers = [r for _, r in cost.sweep(wide, "buffers", [10, 50, 1000], params=cost.CostParams(pass_mode="real"))]
    assert buffers == sorted(buffers) and buffers[0] < buffers[-1]
    temporaries = [r for _, r in cost.sweep(cost.TupProfile.list(64), "create", [0, 10, 100])]
    assert temporaries == sorted(temporaries)
    for k in (4, 5, 6, 7, 8, 9):
        assert cost.io_ratio(cost.TupProfile.list(2**k)) < cost.io_ratio(cost.TupProfile.list(2**k - 1))
    for f, k in ((2, 4), (3, 3)):
        assert cost.io_ratio(cost.TupProfile.tree(f, 2**k)) < cost.io_ratio(cost.TupProfile.tree(f, 2**k - 1))
    assert cost.overcompute(cost.TupProfile.list(16)) > 0 == cost.overcompute(cost.TupProfile.list(15))


def test_profiles(spark):
    tree = spark.createDataFrame([((k - 1) // 3, k) for k in range(1, 40)], EDGE)
    assert cost.TupProfile.measured(tree) == cost.TupProfile.tree(3, 3)
    assert cost.TupProfile.tree(2, 16).at(1) == 131_070 and cost.TupProfile.tree(2, 16).below(16) == 1_966_082
    p = cost.TupProfile.list(5)
    assert (p.tup, p.depth, p.levels(), p.below(2), p.at(6)) == ((5, 4, 3, 2, 1), 5, 2, 9, 0)


def test_radix_account_of_radix_two_is_near_the_smart_one():
    p = cost.TupProfile.tree(2, 12)
    a, b = sum(cost.smart_io(p).values()), sum(cost.radix_io(p, RadixPlan.constant(2)).values())
    assert abs(a - b) / a < 0.02


def test_rules(spark):
    rule = parse_rule("reach(x, y) :- reach(x, z), edge(z, y)")
    assert rule.head.variables == ("x", "y") and [a.name for a in rule.stored] == ["edge"]
    for text in ("p(x, y)", "p(x, y) :- q(x, f(y)), p(x, y)", "p(x, y) :- q(x, 3), p(x, y)"):
        with pytest.raises((RuleError, ValueError)):
            parse_rule(text).validate()
    for text in ("p(x, y) :- q(x, y)", "p(x, y) :- p(x, z), p(z, y)", "p(x, w) :- p(x, z), q(z, y)", "p(x, x) :- p(x, z), q(z, y)"):
        with pytest.raises(RuleError):
            parse_rule(text).validate()
    edges = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (3, 4)], EDGE)
    turned = compile_rule(parse_rule("p(y, x) :- p(x, y)"), {})
    assert sorted(map(tuple, turned.apply(edges).collect())) == [(1, 3), (2, 1), (3, 2), (4, 3)]
    # Conditions need a match anywhere, and a step after a permutation is a step of the turned pair.
    program = "r(x, y) :- r(y, z), e(z, x)\nr(x, y) :- e(x, y)"
    found = want = {(1, 2), (2, 3), (3, 1), (3, 4)}
    while found:
        found = {(d, y) for y, z in found for s, d in [(1, 2), (2, 3), (3, 1), (3, 4)] if s == z} - want
        want = want | found
    assert {tuple(x) for x in solve(program, {"e": edges}, "semi_naive").collect()} == want == {tuple(x) for x in solve(program, {"e": edges}, "naive").collect()}
    for some, far in ((edges, True), (edges.limit(0), False)):
        program = "r(x, y) :- r(x, z), e(z, y), c(u, v)\nr(x, y) :- e(x, y)"
        got = {tuple(x) for x in solve(program, {"e": edges, "c": some}, "smart").collect()}
        assert got == ({tuple(x) for x in closure(edges).df.collect()} if far else {(1, 2), (2, 3), (3, 1), (3, 4)})
    want = sorted(map(tuple, closure(edges).df.collect()))
    for program in ("r(x,y) :- r(x,z), e(z,y)\nr(x,y) :- e(x,y)", "r(x,y) :- e(x,z), r(z,y)\nr(x,y) :- e(x,y)", "r(x,y) :- r(x,z), e(z,w), one(w,y)\nr(x,y) :- e(x,w), one(w,y)"):
        for method in ("semi_naive", "minimal"):
            same = spark.createDataFrame([(k, k) for k in range(1, 5)], "a long, b long")
            assert sorted(map(tuple, solve(program, {"e": edges, "one": same}, method).collect())) == want


def test_same_generation(spark):
    up = [(1, 2), (1, 3), (2, 4), (2, 5), (3, 6), (6, 7), (4, 8)]
    want, pairs = set(), {(a, b) for p, a in up for q, b in up if p == q}
    while pairs:
        want |= pairs
        pairs = {(x, y) for u, v in pairs for p, x in up if p == u for q, y in up if q == v} - want
    program = "sg(x, y) :- sg(u, v), up(u, x), down(v, y)\nsg(x, y) :- up(p, x), down(p, y)"
    e = spark.createDataFrame(up, EDGE)
    for method in ("naive", "semi_naive", "smart"):
        assert {tuple(r) for r in solve(program, {"up": e, "down": e}, method).collect()} == want


def test_algebra(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (3, 4), (4, 2)], EDGE)
    other = spark.createDataFrame([(2, 9), (9, 1)], EDGE)
    a, b = StepRelation.on("dst", edges), StepRelation.on("dst", other)
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows((a @ b).apply(edges)) == rows(a.apply(b.apply(edges)))
    assert rows((a + b).apply(edges)) == rows(a.apply(edges).union(b.apply(edges)).distinct())
    assert rows((a**3).apply(edges)) == rows((a @ a @ a).apply(edges)) == rows(a.apply(a.apply(a.apply(edges))))
    assert rows((a @ ONE).apply(edges)) == rows(a.apply(edges)) and (a @ ZERO) is ZERO and rows((a + ZERO).apply(edges)) == rows(a.apply(edges))
    assert rows((a**0).apply(edges)) == rows(edges)
    p = a.star("smart").apply(edges)
    assert is_fixpoint(a, edges, p) and not is_fixpoint(a, edges, edges)
    assert residual(a, edges, p.union(spark.createDataFrame([(77, 78)], EDGE))).count() == 1  # not the least
    assert rows((a + b).star().apply(edges)) == rows(closure(edges.union(other), seed=edges).df)


def test_optimizer(spark):
    tree = spark.createDataFrame([((k - 1) // 2, k) for k in range(1, 255)], EDGE)
    deep = spark.createDataFrame([(k, k + 1) for k in range(60)], EDGE)
    stats = optimizer.estimate(tree)
    assert stats.edges == 254 and optimizer.choose(stats, bound=True) == "semi_naive"
    assert optimizer.choose(optimizer.estimate(deep, rounds=64), bound=False) != "semi_naive"
    with pytest.raises(optimizer.TooLarge):
        optimizer.solve(tree, budget=10)
    assert optimizer.solve(tree).df.count() == closure(tree).rows
    b = spark.createDataFrame([(k, 100 + k % 2) for k in range(30)], EDGE)
    c = spark.createDataFrame([(100 + k % 2, k) for k in range(30)], EDGE)
    assert optimizer.solve_product(b, c)[0] == "swapped"


def test_meter(spark):
    tree = spark.createDataFrame([((k - 1) // 2, k) for k in range(1, 63)], EDGE)
    with metered(spark) as reading:
        tree.repartition(4).groupBy("src").agg(F.count("*")).collect()
    assert reading.stages >= 2 and reading.shuffle_written > 0 and reading.cpu_s > 0
    found = compare(tree, ["semi_naive", "smart"], dedup="none")
    assert found["smart"].more["rows"] == found["semi_naive"].more["rows"] and found["smart"].more["products"] > 0
    assert ratios(found)["smart"][1] > 0
