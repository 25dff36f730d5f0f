"""All evaluation forms against a frontier search, on small graphs of every kind and on random ones."""

import random

import pytest

from recurra.operators import select
from recurra.operators.closure import _Run, chain_closure, closure, depth, power, power_profile, recursive_cte
from recurra.operators.swap import inner_sizes, swap_closure
from recurra.sources.layout import LayoutPolicy

METHODS = ["naive", "semi_naive", "smart", "smart_fused", "delayed", "minimal", "radix4", "radix3,2,4", "delta_doubling"]
EDGE = "src long, dst long"


def search(edges, starts=None):
    """Least number of edges of each walk."""
    ahead = {}
    for s, d in edges:
        if s is not None and d is not None:
            ahead.setdefault(s, set()).add(d)
    out = {}
    for s in ahead if starts is None else starts:
        front, k = {s}, 0
        while front:
            k += 1
            front = {d for n in front for d in ahead.get(n, ())} - {d for a, d in out if a == s}
            out |= {(s, d): k for d in front}
    return out


GRAPHS = {
    "empty": [],
    "one": [(1, 2)],
    "self_loop": [(1, 1)],
    "two_cycle": [(1, 2), (2, 1)],
    "repeated": [(1, 2), (1, 2), (2, 3)],
    "parts": [(1, 2), (2, 3), (10, 11)],
    "diamond": [(1, 2), (1, 3), (2, 4), (3, 4), (4, 5)],
    "shortcut": [(1, 2), (2, 3), (3, 4), (1, 4)],
    "list8": [(k, k + 1) for k in range(8)],
    "list9": [(k, k + 1) for k in range(9)],
    "ring5": [(k, (k + 1) % 5) for k in range(5)],
}


def frame(spark, edges):
    return spark.createDataFrame(edges, EDGE)


@pytest.mark.parametrize("method", METHODS)
def test_all_graphs(spark, method):
    # One run over the disjoint union of all graphs: their keys are set apart.
    edges = [(100 * g + s, 100 * g + d) for g, (_, es) in enumerate(GRAPHS.items()) for s, d in es]
    r = random.Random(5)
    edges += [(9000 + r.randrange(12), 9000 + r.randrange(12)) for _ in range(16)]
    edges += [(9100 + r.randrange(14), 9100 + r.randrange(14)) for _ in range(40)]
    want = search(edges)
    got = closure(frame(spark, edges), method)
    rows = [tuple(x) for x in got.df.collect()]
    assert sorted(rows) == sorted(want) and got.rows == len(want)
    hopped = closure(frame(spark, edges), method, with_hops=True)
    assert {(x.src, x.dst): x.hops for x in hopped.df.collect()} == want


@pytest.mark.parametrize("method", METHODS)
def test_empty_and_nulls(spark, method):
    assert closure(frame(spark, []), method).df.collect() == []
    assert closure(frame(spark, [(1, 1)]), method).df.collect() == [(1, 1)]


@pytest.mark.parametrize("method", ["naive", "semi_naive", "smart", "minimal", "delta_doubling"])
def test_seeded(spark, method):
    edges = [(k, k + 1) for k in range(6)] + [(6, 2), (20, 21)]
    seed = [(-1, 0), (-1, 0), (-2, 20), (-3, 99), (-4, None)]
    want = {(a, b) for a, b in seed if b is not None}
    reach = search(edges)
    want |= {(a, d) for a, b in want for (s, d) in reach if s == b}
    got = closure(frame(spark, edges), method, seed=frame(spark, seed))
    assert sorted(map(tuple, got.df.collect())) == sorted(want)


def test_trees_without_dedup(spark):
    edges = [((k - 1) // 2, k) for k in range(1, 63)]
    want = sorted(search(edges))
    for method in [*METHODS, "semi_naive"]:
        got = closure(frame(spark, edges), method, dedup="none")
        assert sorted(map(tuple, got.df.collect())) == want, method
    powers = closure(frame(spark, edges), "semi_naive", dedup="none", mode="powers")
    assert sorted(map(tuple, powers.df.collect())) == want
    assert {s.empty_product for s in powers.trace} == {False, True}


def test_products_by_method(spark):
    edges = frame(spark, [(k, k + 1) for k in range(26)])
    got = {m: closure(edges, m, dedup="none").multiplications for m in ("smart", "minimal", "delayed")}
    assert got == {"smart": 9, "minimal": 8, "delayed": 10}  # with the probe that finds a power empty
    deep = closure(frame(spark, [(k, (k + 1) % 32) for k in range(32)]), "smart")
    assert deep.rounds <= 5 + 2 and deep.rows == 32 * 32


def test_reflexive_and_keys(spark):
    got = closure(frame(spark, [(1, 2), (2, 1), (3, 3)]), "smart", reflexive=True)
    assert sorted(map(tuple, got.df.collect())) == [(1, 1), (1, 2), (2, 1), (2, 2), (3, 3)]
    text = spark.createDataFrame([("a", "b"), ("b", "c")], "src string, dst string")
    assert sorted(map(tuple, closure(text, "minimal").df.collect())) == [("a", "b"), ("a", "c"), ("b", "c")]
    with pytest.raises(ValueError):
        closure(spark.createDataFrame([(1, "b")], "src long, dst string"))
    with pytest.raises(ValueError):
        closure(frame(spark, []), "clever")


def test_joins_beyond_the_broadcast_test(spark):
    edges = [(k, k + 1) for k in range(12)] + [(12, 4)]
    for policy in (LayoutPolicy(broadcast_rows=0), LayoutPolicy(broadcast_rows=0, hint="shuffle_hash"), LayoutPolicy(broadcast_rows=0, hint="merge", compact=2), LayoutPolicy(store="parquet", compact=2)):
        for method in ("semi_naive", "minimal"):
            assert sorted(map(tuple, closure(frame(spark, edges), method, policy=policy).df.collect())) == sorted(search(edges))


def test_no_broadcast_plan_above_the_bound(spark):
    policy = LayoutPolicy(broadcast_rows=0, hint="merge")
    from recurra.operators.closure import _Run
    from recurra.sources.layout import Rel

    run = _Run("x", policy, True, False)
    a = frame(spark, [(k, k + 1) for k in range(50)])
    plan = run.compose(Rel(a, 50), Rel(a, 50))._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Broadcast" not in plan


def test_powers(spark):
    edges = frame(spark, [(k, k + s) for k in range(12) for s in (1, 2)])
    assert sorted(map(tuple, power(edges, 3).collect())) == sorted({(k, k + t) for k in range(12) for t in range(3, 7) if any(True for _ in [0]) and k + t - 2 <= 11 + 2 and _walk(k, k + t, 3)})
    tree = frame(spark, [((k - 1) // 2, k) for k in range(1, 31)])
    assert power_profile(tree) == [(1, 30), (2, 28), (3, 24), (4, 16)] and depth(tree) == 4
    assert power_profile(frame(spark, [(0, 1), (1, 0)]), most=3) == [(1, 2), (2, 2), (3, 2)]


def _walk(a, b, k):
    front = {a}
    for _ in range(k):
        front = {n + s for n in front if n < 12 for s in (1, 2)}
    return b in front


def test_baselines_and_shortcuts(spark):
    edges = [((k - 1) // 2, k) for k in range(1, 31)]
    assert sorted(map(tuple, recursive_cte(frame(spark, edges), 6).collect())) == sorted(search(edges))
    rows = spark.createDataFrame([(1, 10, 1), (1, 11, 2), (1, 12, 3), (2, 20, 1)], "g long, node long, t long")
    assert sorted(map(tuple, chain_closure(rows, "g", ["t"], "node").collect())) == [(10, 11), (10, 12), (11, 12)]


def test_swap(spark):
    r = random.Random(2)
    b, c = [(r.randrange(20), 100 + r.randrange(4)) for _ in range(25)], [(100 + r.randrange(4), r.randrange(20)) for _ in range(25)]
    both = {(s, d) for s, v in b for w, d in c if v == w}
    for method in ("semi_naive", "smart", "minimal"):
        got = swap_closure(frame(spark, b).distinct(), frame(spark, c).distinct(), method)
        assert sorted(map(tuple, got.df.collect())) == sorted(search(both)) and got.rows == len(search(both))
    direct, swapped = inner_sizes(frame(spark, b).distinct(), frame(spark, c).distinct())
    assert direct >= len(both) and swapped <= direct


def test_selections(spark):
    edges = [((k - 1) // 2, k) for k in range(1, 63)] + [(40, 4)]
    e, reach = frame(spark, edges), search(edges)
    first = select.descendants(e, [3, 5])
    assert sorted(map(tuple, first.df.collect())) == sorted(p for p in reach if p[0] in (3, 5))
    later = select.materialise_then_select(e, [3, 5])
    assert sorted(map(tuple, later.df.collect())) == sorted(map(tuple, first.df.collect()))
    whole = closure(e, "semi_naive")
    assert sum(s.tuples_out for s in first.trace) < sum(s.tuples_out for s in whole.trace)
    assert sorted(map(tuple, select.ancestors(e, [40]).df.collect())) == sorted(p for p in reach if p[1] == 40)
    roots = spark.createDataFrame([(5,), (9,)], "k long")
    assert sorted(map(tuple, select.descendants(e, roots).df.collect())) == sorted(p for p in reach if p[0] in (5, 9))
    assert select.path_length(e, 0, 40) == reach[0, 40] and select.path_length(e, 40, 4) == 1
    assert select.path_length(e, 62, 0) is None and select.path_length(e, 4, 4) == reach[4, 4]


def _exchanges(df):
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")


def test_hub_products_use_many_tasks(spark):
    """A hub of 1500 edges in and out: 2,250,000 pairs, in tasks of a quarter of a million, broadcast or salted."""
    edges = frame(spark, [(k, 0) for k in range(1, 1501)] + [(0, -k) for k in range(1, 1501)])
    for policy in (LayoutPolicy(), LayoutPolicy(broadcast_rows=0)):
        run = _Run("test", policy, False, False)
        a = run.keep(edges)
        assert run.expected(a, a) == (2_250_000, 2_250_000)
        product = run.compose(a, a)
        sizes = [n for n in product.rdd.glom().map(len).collect() if n]
        assert sum(sizes) == 2_250_000 and len(sizes) >= 6 and max(sizes) < 800_000
        run.close(spark)


def test_salted_products_lose_nothing(spark):
    r = random.Random(8)
    edges = [(r.randrange(40), 100) for _ in range(60)] + [(100, 200 + r.randrange(40)) for _ in range(60)] + [(200 + k, 300 + k % 5) for k in range(40)] + [(300, 400)]
    want = sorted(search(edges))
    for method in ("semi_naive", "smart", "minimal", "delta_doubling"):
        got = closure(frame(spark, edges), method, policy=LayoutPolicy(broadcast_rows=0, rows_per_task=20))
        assert sorted(map(tuple, got.df.collect())) == want


def test_keyed_relations_are_shuffled_once(spark):
    """Beyond the broadcast bound: the edges are put into buckets once, a step shuffles its delta only, a square nothing."""
    edges = frame(spark, [(k, k + 1) for k in range(60)])
    run = _Run("test", LayoutPolicy(broadcast_rows=0, hint="merge"), False, False)
    a = run.keep(edges)
    last = run.keep(run.compose(a, a))
    assert len(run.tables) == 2
    assert _exchanges(run.compose(a, a)) == 0
    assert _exchanges(run.compose(last, a)) == 1 and len(run.tables) == 2
    run.close(spark)
    plain = _Run("test", LayoutPolicy(broadcast_rows=0, hint="merge", keyed=False), False, False)
    assert _exchanges(plain.compose(last, a)) == 2
    for method in ("smart", "minimal"):
        got = closure(edges, method, policy=LayoutPolicy(broadcast_rows=0, hint="merge"), dedup="none")
        assert got.rows == 1830


def test_resumed_rounds(spark, tmp_path):
    edges = [(k, k + 1) for k in range(12)] + [(3, 0)]
    policy = LayoutPolicy(resume=str(tmp_path / "rounds"))
    part = closure(frame(spark, edges), "semi_naive", policy=policy, max_rounds=4)
    whole = closure(frame(spark, edges), "semi_naive", policy=policy)
    alone = closure(frame(spark, edges), "semi_naive")
    assert part.rounds == 4 and whole.rounds == alone.rounds - 4
    assert sorted(map(tuple, whole.df.collect())) == sorted(search(edges)) == sorted(map(tuple, alone.df.collect()))


def test_both_ends_bound(spark):
    r = random.Random(21)
    edges = [(r.randrange(25), r.randrange(25)) for _ in range(45)]
    least = search(edges)
    e = frame(spark, edges).cache()
    for a, b in [(0, 5), (3, 3), (7, 21), (24, 1), (2, 99), (98, 2)]:
        assert select.path_length_two_sided(e, a, b) == least.get((a, b)) == select.path_length(e, a, b)


def test_reduced_steps(spark):
    edges = [(0, k) for k in range(1, 30)] + [(1, 50), (50, 51), (51, 1)]
    full, less = closure(frame(spark, edges), "semi_naive"), closure(frame(spark, edges), "semi_naive", reduce=True)
    assert sorted(map(tuple, full.df.collect())) == sorted(map(tuple, less.df.collect())) == sorted(search(edges))
    into = lambda x: sum(rows for kind, _, rows in x.work if kind == "read")
    assert into(less) < into(full)


def test_interval_join(spark):
    from recurra.operators.ranges import interval_join

    r = random.Random(2)
    points = [(k, r.randint(-50, 50)) for k in range(60)] + [(99, None)]
    spans = [(k, a, a + r.randint(-3, 30)) for k in range(30) for a in [r.randint(-60, 50)]] + [(77, None, 3), (78, 3, None)]
    want = sorted((i, k) for i, p in points for k, a, b in spans if None not in (p, a, b) and a <= p <= b)
    left, right = spark.createDataFrame(points, "i int, p long"), spark.createDataFrame(spans, "bucket int, a long, b long")
    for width in (1, 7, 1000):
        got = interval_join(left, right, "p", "a", "b", width).select("i", "bucket").collect()
        assert sorted(map(tuple, got)) == want
