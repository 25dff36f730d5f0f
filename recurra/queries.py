"""The engine's registered queries: every method, variant, baseline, measure and workload on the given tables."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from recurra.functions.keys import fingerprint
from recurra.functions.udfs import RadixSchedule, TreeEdges, local_closure, reach_gini, tree_parent_udf
from recurra.operators import select
from recurra.operators.algebra import ONE, ZERO, StepRelation, residual
from recurra.operators.closure import chain_closure, closure, power, power_profile, recursive_cte
from recurra.operators.ranges import interval_join
from recurra.operators.swap import inner_sizes, swap_closure
from recurra.plans import cost, meter, optimizer
from recurra.plans.factor import METHODS, best_radix, multiplications
from recurra.plans.rules import RuleError, compile_rule, parse_rule, solve
from recurra.shipping import ship
from recurra.sources import relations as rel
from recurra.sources.layout import LayoutPolicy, scratch
from recurra.sources.readers import EdgeListSource, read_edges, write_edges
from recurra.sources.relations import table
from recurra.streaming.incremental import IncrementalClosure, chain_edges, distinct_edges, drained, edge_counts, reached_events, split_late

Query = Callable[[SparkSession, str], DataFrame]

EDGES: dict[str, Query] = {
    "list_part": rel.list_part,
    "tree2_customer": lambda s, d: rel.tree_customer(s, d, 2, 1023),
    "tree3_customer": lambda s, d: rel.tree_customer(s, d, 3, 1093),
    "tree2_customer_all": lambda s, d: rel.tree_customer(s, d, 2, None),
    "tree3_customer_all": lambda s, d: rel.tree_customer(s, d, 3, None),
    "tree2_orders": rel.tree_orders,
    "order_chain": rel.order_chain,
    "event_chain": rel.event_chain,
    "conversation_chain": rel.conversation_chain,
    "containment": rel.containment,
    "nation_trade": rel.nation_trade,
    "part_hop": rel.part_hop,
    "supplier_hop": rel.supplier_hop,
    "ring": rel.ring,
    "skip_list": rel.skip_list,
    "event_type_flow": rel.event_type_flow,
    "url_tree": rel.url_tree,
    "copies": rel.copies,
}

#: (query, method, edges, options). Trees and lists promise that no pair repeats, the rest looks for repeats.
CLOSURES: list[tuple[str, str, str, dict]] = [
    ("naive_tree2", "naive", "tree2_customer", {}),
    ("naive_nation_trade", "naive", "nation_trade", {}),
    ("naive_conversation_chain", "naive", "conversation_chain", {}),
    ("seminaive_power_tree2", "semi_naive", "tree2_customer", {"mode": "powers", "dedup": "none"}),
    ("seminaive_delta_nation_trade", "semi_naive", "nation_trade", {}),
    ("seminaive_order_chain", "semi_naive", "order_chain", {"dedup": "none"}),
    ("seminaive_containment", "semi_naive", "containment", {}),
    ("seminaive_skip_list", "semi_naive", "skip_list", {}),
    ("seminaive_url_tree", "semi_naive", "url_tree", {}),
    ("smart_list", "smart", "list_part", {"dedup": "none"}),
    ("smart_tree2", "smart", "tree2_customer", {"dedup": "none"}),
    ("smart_tree3", "smart", "tree3_customer", {"dedup": "none"}),
    ("smart_order_chain", "smart", "order_chain", {"dedup": "none"}),
    ("smart_event_chain", "smart", "event_chain", {"dedup": "none"}),
    ("smart_nation_trade", "smart", "nation_trade", {}),
    ("smart_ring", "smart", "ring", {}),
    ("smart_skip_list", "smart", "skip_list", {}),
    ("smart_fused_tree2", "smart_fused", "tree2_customer", {"dedup": "none"}),
    ("smart_shuffle_hash_tree2", "smart", "tree2_customer", {"dedup": "none", "policy": LayoutPolicy(broadcast_rows=0, hint="shuffle_hash")}),
    ("smart_merge_tree2", "smart", "tree2_customer", {"dedup": "none", "policy": LayoutPolicy(broadcast_rows=0, hint="merge")}),
    ("smart_tree2_orders", "smart", "tree2_orders", {"dedup": "none"}),
    ("delayed_tree2", "delayed", "tree2_customer", {"dedup": "none"}),
    ("delayed_list", "delayed", "list_part", {"dedup": "none"}),
    ("minimal_list", "minimal", "list_part", {"dedup": "none"}),
    ("minimal_tree2", "minimal", "tree2_customer", {"dedup": "none"}),
    ("minimal_tree3", "minimal", "tree3_customer", {"dedup": "none"}),
    ("minimal_order_chain", "minimal", "order_chain", {"dedup": "none"}),
    ("minimal_part_hop", "minimal", "part_hop", {}),
    ("minimal_event_type_flow", "minimal", "event_type_flow", {}),
    ("minimal_copies", "minimal", "copies", {}),
    ("radix4_list", "radix4", "list_part", {"dedup": "none"}),
    ("radix5_tree2", "radix5", "tree2_customer", {"dedup": "none"}),
    ("mixed_radix_order_chain", "radix3,2,4", "order_chain", {"dedup": "none"}),
    ("delta_doubling_list", "delta_doubling", "list_part", {"dedup": "none"}),
    ("delta_doubling_nation_trade", "delta_doubling", "nation_trade", {}),
    ("hops_nation_trade", "semi_naive", "nation_trade", {"with_hops": True}),
    ("hops_minimal_nation_trade", "minimal", "nation_trade", {"with_hops": True}),
    ("hops_ring", "smart", "ring", {"with_hops": True}),
    ("reflexive_tree3", "minimal", "tree3_customer", {"dedup": "none", "reflexive": True}),
]

#: Every closure of the trees above once more, over the keys of the whole table.
CLOSURES += [(f"{name}_all", method, f"{edges}_all", how) for name, method, edges, how in CLOSURES if edges in ("tree2_customer", "tree3_customer")]


def _closed(method: str, edges: str, how: dict) -> Query:
    return lambda s, d: closure(EDGES[edges](s, d), method, **how).df


def seeded_star_orders(s, d):
    """Start pairs of their own: customers with their first order, continued along the chain."""
    first = table(s, d, "orders").groupBy("o_custkey").agg(F.min(F.struct("o_orderdate", "o_orderkey")).alias("x"))
    seed = first.select((-F.col("o_custkey") - 1).alias("src"), F.col("x.o_orderkey").alias("dst"))
    return closure(rel.order_chain(s, d), "smart", seed=seed).df


def _few(s, d):
    """The complete tree of 31 nodes."""
    return rel.tree_customer(s, d, 2, 31)


def recursive_cte_tree2(s, d):
    return recursive_cte(EDGES["tree2_customer"](s, d), 12)


def chain_rank_event_chain(s, d):
    return chain_closure(table(s, d, "events"), "user_id", ["ts", "event_id"], "event_id")


def local_closure_conversations(s, d):
    rows = table(s, d, "conversations").select("conv_id", "turn")
    following = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    edges = rows.select("conv_id", F.col("turn").alias("src"), following.alias("dst")).where("dst IS NOT NULL")
    out = local_closure(edges, "conv_id")
    return out.select((F.col("conv_id") * 1000 + F.col("src")).alias("src"), (F.col("conv_id") * 1000 + F.col("dst")).alias("dst"))


def struct_keys_conversations(s, d):
    out = closure(rel.conversation_chain_struct(s, d), "minimal", dedup="none").df
    key = lambda c: (F.col(f"{c}.conv_id") * 1000 + F.col(f"{c}.turn")).alias(c)
    return out.select(key("src"), key("dst"))


def power3_skip_list(s, d):
    return power(rel.skip_list(s, d), 3)


def power_profile_tree2(s, d):
    return s.createDataFrame(power_profile(EDGES["tree2_customer"](s, d)), "k long, tup long")


def sum_of_operators(s, d):
    """Orders of one customer forwards, or parent to child in the tree of orders, once."""
    a, b = StepRelation.on("dst", rel.order_chain(s, d)), StepRelation.on("dst", rel.tree_orders(s, d))
    return (a + b).apply(rel.order_chain(s, d))


def product_of_operators(s, d):
    a, b = StepRelation.on("dst", rel.order_chain(s, d)), StepRelation.on("dst", rel.tree_orders(s, d))
    return ((a @ b) @ ONE + ZERO).apply(rel.order_chain(s, d))


def operator_power(s, d):
    return (StepRelation.on("dst", rel.skip_list(s, d)) ** 4).apply(rel.skip_list(s, d))


def fixpoint_residual(s, d):
    """Rows that one more application would change: none."""
    e = rel.nation_trade(s, d)
    p = closure(e, "minimal").df
    return residual(StepRelation.on("dst", e), e, p).agg(F.count(F.lit(1)).alias("n"))


def swap_part_hop_smart(s, d):
    return swap_closure(rel.part_to_supplier(s, d), rel.supplier_to_part(s, d), "smart").df


def swap_part_hop_seminaive(s, d):
    return swap_closure(rel.part_to_supplier(s, d), rel.supplier_to_part(s, d), "semi_naive").df


def descendants_of_region(s, d):
    return select.descendants(rel.containment(s, d), ["R1"]).df


def ancestors_of_order(s, d):
    return select.ancestors(rel.containment(s, d), ["O7", "O9"]).df


def reachable_from_nation_bound(s, d):
    roots = table(s, d, "nation").where("n_regionkey = 2").select(F.col("n_nationkey").cast("bigint").alias("src"))
    return select.descendants(rel.nation_trade(s, d), roots, with_hops=True).df


def select_after_closure(s, d):
    return select.materialise_then_select(rel.tree_orders(s, d), [3, 17]).df


def select_first_orders(s, d):
    return select.descendants(rel.tree_orders(s, d), [3, 17], dedup="none").df


def path_exists_pair(s, d):
    e = rel.tree_orders(s, d)
    pairs = [(0, 1000), (3, 1000), (5, 4)]
    return s.createDataFrame([(a, b, select.path_length(e, a, b)) for a, b in pairs], "source long, target long, hops int")


RIGHT = "reach(x, y) :- reach(x, z), edge(z, y)\nreach(x, y) :- edge(x, y)"
LEFT = "reach(x, y) :- edge(x, z), reach(z, y)\nreach(x, y) :- edge(x, y)"


def rule_right_linear(s, d):
    return solve(RIGHT, {"edge": rel.nation_trade(s, d)}, "minimal")


def rule_left_linear(s, d):
    return solve(LEFT, {"edge": rel.nation_trade(s, d)}, "smart")


def rule_three_atoms(s, d):
    """Nations linked over parts: buyer's nation to part to supplier to its nation, step by step."""
    li = table(s, d, "lineitem").where("l_quantity >= 50 AND l_discount >= 0.1").select("l_orderkey", "l_suppkey")
    tables = {
        "buys": table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select(F.col("c_nationkey").cast("bigint"), "o_orderkey"),
        "line": li,
        "sits": table(s, d, "supplier").select("s_suppkey", F.col("s_nationkey").cast("bigint")),
    }
    program = "trade(x, y) :- trade(x, n), buys(n, o), line(o, p), sits(p, y)\ntrade(x, y) :- buys(x, o), line(o, p), sits(p, y)"
    return solve(program, tables, "semi_naive")


def rule_same_generation(s, d):
    """Cousins in the tree of 31 nodes: pairs whose parents are the same or cousins."""
    e = _few(s, d)
    program = "sg(x, y) :- sg(u, v), up(u, x), down(v, y)\nsg(x, y) :- up(p, x), down(p, y)"
    return solve(program, {"up": e, "down": e}, "smart")


NAMES = {1: "list", 2: "tree2", 3: "tree3"}


def _families(depths: dict[int, list[int]], methods: tuple[str, ...]) -> list[tuple[str, int, int, str]]:
    return [(NAMES[f], f, n, m) for f, all_ in depths.items() for n in all_ for m in methods]


def key_profiles(s, d, depths: dict[int, list[int]]) -> dict[tuple[int, int], cost.TupProfile]:
    """Profiles of the lists and trees that the keys of ``orders`` form, by fan-out and depth, from the keys that are there: a level for
    each key, counted by Spark over the whole table. Depths that the keys do not reach are left out."""
    out = {}
    for f, all_ in depths.items():
        nodes = {r.level: r.nodes for r in rel.key_levels(table(s, d, "orders"), "o_orderkey", f, max(all_)).collect()}  # a row for each level
        out |= {(f, n): p for n in all_ if (p := cost.TupProfile.of_levels(nodes, n))}
    return out


def _key_edges(s, d) -> int:
    """Edges of the list of all keys of ``orders``, which is also its depth."""
    return table(s, d, "orders").where("o_orderkey >= 1").agg(F.count_distinct("o_orderkey")).first()[0]


def cost_tup_profile(s, d):
    rows = [(name, n, k + 1, t) for name, f, n in (("list", 1, 64), ("tree2", 2, 16), ("tree3", 3, 8)) for k, t in enumerate(cost.TupProfile.tree(f, n).tup)]
    return s.createDataFrame(rows, "family string, depth int, k int, tup long")


#: Depths around which the published ratio drops, up to the largest that its figure shows.
RATIO_SWEEP = {1: [8, 16, 64, 255, 256, 511, 512, 1023, 1024, 2047, 2048, 2049, 4095, 4096], 2: [8, 15, 16, 17, 30, 31, 32, 33, 63, 64], 3: [6, 7, 8, 9, 15, 16, 31, 32, 63, 64]}
DROPS = {1: [256, 512, 1024, 2048, 4096], 2: [16, 32, 64], 3: [16, 32, 64]}
BREAK_EVEN = {1: 4096, 2: 64, 3: 64}
OTHERS = ("delayed", "minimal", "radix4", "radix5")
OTHER_SWEEP = {1: [16, 64, 256, 512, 1024], 2: [8, 12, 16, 24, 30], 3: [6, 8, 12]}
RADIX_SWEEP = {1: [64, 256], 2: [8, 12], 3: [6]}
SWEEP = {1: [8, 16, 64, 255, 256, 257, 511, 512], 2: [8, 15, 16, 17, 30], 3: [6, 7, 8, 9]}


def cost_seminaive_io(s, d):
    return cost.cost_table(s, _families(SWEEP, ("semi_naive",)), profiles=key_profiles(s, d, SWEEP))


def cost_smart_io(s, d):
    return cost.cost_table(s, _families(SWEEP, ("smart",)))


def _ratio(fanout: int, name: str) -> Query:
    def query(s, d):
        seen = key_profiles(s, d, {fanout: RATIO_SWEEP[fanout]})
        rows = [(name, n, round(cost.io_ratio(p), 4)) for (_, n), p in seen.items()]
        return s.createDataFrame(rows, "family string, depth int, ratio double")

    return query


def cost_ratio_drops(s, d):
    """The ratio just before each depth and at it: it falls wherever another square has to be made. Of what the keys of ``orders`` form."""
    seen = key_profiles(s, d, {f: sorted({x for n in all_ for x in (n - 1, n)}) for f, all_ in DROPS.items()})
    ratio = lambda f, n: cost.io_ratio(seen[f, n])
    rows = [(NAMES[f], n, round(ratio(f, n - 1), 4), round(ratio(f, n), 4), ratio(f, n) < ratio(f, n - 1)) for f, all_ in DROPS.items() for n in all_ if (f, n) in seen]
    return s.createDataFrame(rows, "family string, depth int, before double, at double, drops boolean")


def cost_break_even(s, d):
    """First depth at which step by step is cheaper, and the last at which it is not, of what the keys of ``orders`` form."""
    seen = key_profiles(s, d, {f: cost.break_even_depths(f, most) for f, most in BREAK_EVEN.items()})
    return s.createDataFrame([(NAMES[f], *cost.break_even(f, most=most, profiles=seen)) for f, most in BREAK_EVEN.items() if any(g == f for g, _ in seen)], "family string, first_below int, last_not_below int")


def cost_ratio_methods(s, d):
    """Step by step over each other form, in expected pages, of what the keys of ``orders`` form."""
    seen = key_profiles(s, d, OTHER_SWEEP)
    rows = [(name, n, m, round(cost.io_ratio(seen[f, n], m), 4)) for name, f, n, m in _families(OTHER_SWEEP, OTHERS) if (f, n) in seen]
    return s.createDataFrame(rows, "family string, depth int, method string, ratio double")


def cost_radix_table(s, d):
    """Products by radix to the end of the list of all keys of ``orders``."""
    (best, no_worse), depth = best_radix(10), _key_edges(s, d)
    rows = [(m, round(multiplications(f"radix{m}", max(1, depth)), 4), m == best, m in no_worse) for m in range(2, 11)]
    return s.createDataFrame(rows, "m int, products double, is_best boolean, no_worse boolean")


def cost_multiplications(s, d):
    """Products to depths of the list of all keys of ``orders``, and to its end."""
    most = _key_edges(s, d)
    rows = [(n, n, round(multiplications("smart", n), 4), round(multiplications("minimal", n), 4)) for n in sorted({8, 16, 64, 256, 1024, 4096, most}) if 0 < n <= most]
    return s.createDataFrame(rows, "depth int, semi_naive int, smart double, minimal double")


def cost_overcompute(s, d):
    """Of lists of the keys of ``orders``."""
    seen = key_profiles(s, d, {1: [15, 16, 17, 31, 32, 33, 255, 256, 257]})
    rows = [(n, round(cost.overcompute(p), 4)) for (_, n), p in seen.items()]
    return s.createDataFrame(rows, "depth int, share double")


def cost_radix_io(s, d):
    return cost.cost_table(s, _families(RADIX_SWEEP, OTHERS), profiles=key_profiles(s, d, RADIX_SWEEP))


#: (parameter, its values, fan-out, depth)
VARIANTS = [("buffers", [10, 50, 200, 1000], 2, 15), ("create", [0, 7, 50, 500], 1, 64), ("destroy", [0, 10, 50, 500], 1, 64), ("buffers", [10, 200], 3, 9), ("create", [50], 2, 15)]


def cost_buffer_sweep(s, d):
    """The ratio by the number of buffers and by what temporaries cost, each with the other parameters as published, of what the keys
    of ``orders`` form."""
    seen = key_profiles(s, d, {f: sorted({n for _, _, g, n in VARIANTS if g == f}) for f in NAMES})
    rows = [(name, NAMES[f], n, float(v), round(r, 4)) for name, values, f, n in VARIANTS if (f, n) in seen for v, r in cost.sweep(seen[f, n], name, values)]
    return s.createDataFrame(rows, "parameter string, family string, depth int, value double, ratio double")


def trace_levels(s, d):
    """Answer sizes after each step for one root of the 31-node tree, by three methods."""
    e = _few(s, d)
    rows = []
    for method in ("naive", "semi_naive", "smart"):
        size = 2
        rows.append((method, 0, size))
        for step in closure(e, method, seed=e.where("src = 0")).trace:
            if step.new_tuples:
                size += step.new_tuples
                rows.append((method, step.round, size))
    return s.createDataFrame(rows, "method string, step int, answer long")


def observed_rounds_by_method(s, d):
    """Rounds, products and new tuples of every method on the binary tree: the same on every run."""
    e = EDGES["tree2_customer"](s, d)
    rows = []
    for m in ("semi_naive", "smart", "delayed", "minimal", "delta_doubling"):
        r = closure(e, m, dedup="none")
        rows.append((m, *METHODS[m], r.rounds, r.multiplications, r.rows))
    return s.createDataFrame(rows, "method string, operator string, operand string, rounds int, products int, tuples long")


#: Relations whose work is counted or timed: (fan-out, depth).
OBSERVED = [(1, 8), (1, 24), (2, 5), (2, 8), (3, 4), (3, 6)]


def _tree_of(s, d, fanout, depth):
    """A list or complete tree of this depth, over the keys of ``orders``."""
    return rel.tree_orders(s, d, fanout, cost.TupProfile.tree(fanout, depth).at(1) + 1)


def observed_io(s, d):
    """Pages of what each form really sorted, read and wrote, beside the model's, by family and depth; and both ratios."""
    rows = []
    for fanout, depth in OBSERVED:
        edges, profile, seen, model = _tree_of(s, d, fanout, depth), cost.TupProfile.tree(fanout, depth), {}, {}
        for m in ("semi_naive", "smart", "minimal"):
            seen[m] = cost.observed_io(closure(edges, m, dedup="none").work)
            model[m] = sum(cost.io(profile, m).values())
        rows += [(NAMES[fanout], depth, m, *(round(float(v), 4) for v in (seen[m], model[m], cost.deviation(seen[m], model[m]), seen["semi_naive"] / seen[m], model["semi_naive"] / model[m]))) for m in seen]
    return s.createDataFrame(rows, "family string, depth int, method string, observed double, expected double, deviation double, observed_ratio double, expected_ratio double")


def observed_cpu(s, d):
    """CPU seconds of each form by family and depth, and the ratio of step by step to it; these differ from run to run."""
    rows = []
    for fanout, depth in OBSERVED:
        readings = meter.compare(_tree_of(s, d, fanout, depth), ["semi_naive", "smart", "minimal"], dedup="none")
        base = max(1e-3, readings["semi_naive"].cpu_s)
        rows += [(NAMES[fanout], depth, m, round(r.cpu_s, 3), round(base / max(1e-3, r.cpu_s), 3)) for m, r in readings.items()]
    return s.createDataFrame(rows, "family string, depth int, method string, cpu_s double, ratio double")


def _below(s, d):
    return closure(rel.tree_orders(s, d), "minimal", dedup="none").df


def descendant_count_topk(s, d):
    return _below(s, d).groupBy("src").agg(F.count(F.lit(1)).alias("reach")).orderBy(F.desc("reach"), "src").limit(10)


def revenue_rollup_containment(s, d):
    """Revenue below every region, nation and customer."""
    tree = rel.containment(s, d).where(~F.startswith("dst", F.lit("L")))
    below = closure(tree, "minimal").df.where(F.startswith("dst", F.lit("O")))
    value = table(s, d, "lineitem").groupBy(F.concat(F.lit("O"), F.col("l_orderkey").cast("string")).alias("dst")).agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).alias("v"))
    return below.join(value, "dst").groupBy("src").agg((F.sum("v") * 100).cast("long").alias("revenue_cents"), F.count(F.lit(1)).alias("orders"))


def cube_reach_by_depth(s, d):
    """Pairs of the customer tree by levels of their ends, with all subtotals."""
    level = lambda c: F.floor(F.log2(F.col(c) + 1)).cast("int")
    pairs = closure(EDGES["tree2_customer"](s, d), "smart", dedup="none").df.select(level("src").alias("a"), level("dst").alias("b"))
    return pairs.cube("a", "b").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("int").alias("g"))


def rank_nodes_by_reach(s, d):
    reach = closure(rel.nation_trade(s, d), "minimal").df.groupBy("src").agg(F.count(F.lit(1)).alias("reach"))
    w = Window.orderBy(F.desc("reach"))  # at most one row for each nation
    return reach.select("src", "reach", F.rank().over(w).alias("rnk"), F.dense_rank().over(w).alias("dense"), F.round(F.percent_rank().over(w), 4).alias("share"))


def roots_and_leaves(s, d):
    e = rel.containment(s, d)
    a, b = e.select(F.col("src").alias("n")).distinct().withColumn("out", F.lit(True)), e.select(F.col("dst").alias("m")).distinct()
    kinds = a.join(b, F.col("n") == F.col("m"), "full").select(F.coalesce("n", "m").alias("node"), F.when(F.col("m").isNull(), "root").when(F.col("n").isNull(), "leaf").otherwise("inner").alias("kind"))
    return kinds.groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.min("node").alias("least"))


def common_descendants(s, d):
    below = lambda k: select.descendants(rel.skip_list(s, d), [k]).df.select("dst")
    return below(3).intersect(below(10))


def unreachable_pairs(s, d):
    """Nations that trade but do not reach each other: at most nations squared."""
    e = rel.nation_trade(s, d)
    nodes = e.select(F.col("src").alias("n")).union(e.select("dst")).distinct()
    pairs = nodes.select(F.col("n").alias("src")).crossJoin(nodes.select(F.col("n").alias("dst")))
    return pairs.join(closure(e, "smart").df, ["src", "dst"], "left_anti")


def reach_asof_event(s, d):
    """For each purchase-like event, the user's latest earlier event of the first type (as-of by window)."""
    e = table(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    kinds = e.agg(F.min("event_type").alias("first_kind"))
    tagged = e.crossJoin(F.broadcast(kinds))  # one row
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == F.col("first_kind"), F.col("event_id")), ignorenulls=True).over(before)
    return tagged.select("event_id", "event_type", "first_kind", last.alias("anchor")).where("event_type <> first_kind").select("event_id", "anchor")


def segment_pivot_by_hops(s, d):
    hops = closure(rel.nation_trade(s, d), "semi_naive", with_hops=True).df
    return hops.groupBy("src").pivot("hops", [1, 2, 3]).agg(F.count(F.lit(1))).select("src", *(F.coalesce(F.col(str(k)), F.lit(0)).cast("long").alias(f"h{k}") for k in (1, 2, 3)))


def json_filtered_chain(s, d):
    """Chain of the events whose property k is even."""
    rows = table(s, d, "events").where(F.get_json_object("props", "$.k").cast("long") % 2 == 0)
    return rel.successors(rows, "user_id", ["ts", "event_id"], "event_id")


def tree_udtf(s, d):
    from pyspark.sql.functions import lit

    ship(s)
    return TreeEdges(lit(3), lit(4))


def radix_schedule_udtf(s, d):
    from pyspark.sql.functions import lit

    ship(s)
    return RadixSchedule(lit(100), lit(3))


def relation_fingerprints(s, d):
    """All forms give one relation: distinct fingerprints over methods."""
    e = rel.nation_trade(s, d)
    out = None
    for m in ("naive", "semi_naive", "smart", "delayed", "minimal", "radix4", "delta_doubling"):
        one = fingerprint(closure(e, m).df.select("src", "dst"))
        out = one if out is None else out.union(one)
    return out.distinct().agg(F.count(F.lit(1)).alias("relations"), F.max("n").alias("pairs"))


def paths_few(s, d):
    return select.paths(_few(s, d), [0, 2]).select("src", "dst", F.array_join(F.transform("path", lambda n: n.cast("string")), ">").alias("path"))


def paths_skip_list(s, d):
    """Numbers of walks in a relation with very many: up to four edges from one node."""
    return select.paths(rel.skip_list(s, d), [5], most=4).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("walks"), F.min(F.size("path") - 1).cast("int").alias("least"))


def extensible_edges(s, d):
    return select.extensible(rel.containment(s, d))


def ntile_reach(s, d):
    reach = closure(rel.nation_trade(s, d), "smart").df.groupBy("src").agg(F.count(F.lit(1)).alias("reach"))
    return reach.select("src", "reach", F.ntile(4).over(Window.orderBy(F.desc("reach"), "src")).alias("quarter"))  # a row for each nation


def order_gaps(s, d):
    """Days between the orders that the order chain links."""
    o = table(s, d, "orders").select("o_orderkey", "o_orderdate")
    a, b = o.toDF("src", "from"), o.toDF("dst", "to")
    return rel.order_chain(s, d).join(a, "src").join(b, "dst").select("src", "dst", F.datediff("to", "from").alias("days"))


def running_tuples(s, d):
    """Tuples of all powers before each, by a framed sum."""
    rows = s.createDataFrame([(k + 1, t) for k, t in enumerate(cost.TupProfile.tree(2, 12).tup)], "k long, tup long")
    before = Window.orderBy("k").rowsBetween(Window.unboundedPreceding, -1)  # a row for each power
    return rows.select("k", "tup", F.coalesce(F.sum("tup").over(before), F.lit(0)).alias("before"))


def optimizer_choices(s, d):
    """What the optimizer says: bound queries, whether a swapped loop is smaller, and what an unbound list and tree would cost."""
    stats = optimizer.estimate(rel.order_chain(s, d))
    direct, swapped = inner_sizes(rel.part_to_supplier(s, d), rel.supplier_to_part(s, d))
    rows = [("bound order chain", optimizer.choose(stats, bound=True)), ("part hop", "swapped" if swapped < direct else "direct")]
    rows += [(f"{NAMES[f]} of {n}", min(("semi_naive", "smart"), key=lambda m: sum(cost.io(cost.TupProfile.tree(f, n), m).values()))) for f, n in ((1, 256), (1, 2048), (2, 15), (2, 16), (3, 6), (3, 8))]
    return s.createDataFrame(rows, "question string, choice string")


def incremental_order_chain(s, d):
    """The closure of the order chain, taken in three batches."""
    edges, follow = rel.order_chain(s, d), IncrementalClosure()
    for k in range(3):
        follow.add(edges.where(F.pmod(F.xxhash64("src"), F.lit(3)) == k))
    return follow.df()


def _edge_events(s, d):
    return table(s, d, "events").select("ts", F.col("user_id").alias("src"), F.col("event_id").alias("dst"))


def tumbling_edge_counts(s, d):
    return edge_counts(_edge_events(s, d)).select("start", "n")


def sliding_edge_counts(s, d):
    return edge_counts(_edge_events(s, d), "sliding", "1 hour", "30 minutes").select("start", "n")


def session_edge_counts(s, d):
    return edge_counts(_edge_events(s, d), "session", "1 hour").select("start", "src", "n")


def stream_event_chain(s, d):
    """The event chain as a stream with state: all files that are there, then the end."""
    ship(s)
    return drained(chain_edges(_event_stream(s, d), "0 seconds"))


def _event_stream(s, d):
    schema = s.read.parquet(f"{d}/events.parquet").schema
    return s.readStream.schema(schema).parquet(f"{d}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def stream_distinct_edges(s, d):
    """Users and kinds of events as edges of a stream, repeats gone."""
    ship(s)
    edges = _event_stream(s, d).select("ts", F.col("user_id").cast("string").alias("src"), F.col("event_type").alias("dst"))
    return drained(distinct_edges(edges, "3650 days").select("src", "dst"))


def stream_reached_events(s, d):
    """Each event of a stream joined with what it reaches in the stored closure of the tree of all customers."""
    ship(s)
    closed = closure(rel.tree_customer(s, d, 2, None), "minimal", dedup="none").df
    return drained(reached_events(_event_stream(s, d).select("event_id"), closed))


def late_edges(s, d):
    """How many events are later than a watermark in the middle of their time, and how many are kept."""
    e = table(s, d, "events").select(F.col("ts").cast("timestamp").alias("ts"))
    low, high = e.agg(F.min(F.unix_millis("ts")), F.max(F.unix_millis("ts"))).first()
    kept, dropped = split_late(e, (low + high) // 2)
    return kept.agg(F.count(F.lit(1)).alias("kept"), F.lit(dropped).cast("long").alias("dropped"))


def reached_events_join(s, d):
    """Events joined with a stored closure of the event tree of their ids."""
    closed = closure(rel.tree_customer(s, d, 2, 255), "minimal", dedup="none").df
    return reached_events(table(s, d, "events").select("event_id"), closed)


def seminaive_reduced_containment(s, d):
    """Only pairs that some edge continues are multiplied: a selection before each join."""
    return closure(rel.containment(s, d), "semi_naive", reduce=True).df


def path_exists_two_sided(s, d):
    e = rel.tree_orders(s, d)
    pairs = [(0, 1000), (3, 1000), (5, 4)]
    return s.createDataFrame([(a, b, select.path_length_two_sided(e, a, b)) for a, b in pairs], "source long, target long, hops int")


def interval_join_parts(s, d):
    """Suppliers' ranges of part numbers and the parts within."""
    spans = table(s, d, "supplier").select("s_suppkey", (F.col("s_suppkey") * 7).alias("low"), (F.col("s_suppkey") * 7 + 20).alias("high"))
    return interval_join(table(s, d, "part").select("p_partkey"), spans, "p_partkey", "low", "high", 32).select("s_suppkey", "p_partkey")


def approx_reach(s, d):
    """Approximate numbers of descendants, and whether they are within their promised error.

    The sketch keeps 64-bit hashes, so it is exact up to 4096 descendants and has a relative error of 1 / 64 beyond: registers without
    their hashes, as in ``approx_count_distinct``, take one collision of few for a missing descendant."""
    about = F.theta_sketch_estimate(F.theta_sketch_agg("dst", 12))
    reach = closure(rel.order_chain(s, d), "smart", dedup="none").df.groupBy("src").agg(about.alias("about"), F.count(F.lit(1)).alias("n"))
    return reach.groupBy((F.abs(F.col("about") - F.col("n")) <= 0.1 * F.col("n") + 1).alias("close")).agg(F.count(F.lit(1)).alias("sources"))


def hop_maps(s, d):
    """A map of hops to reached nations for each nation, and what map functions make of it."""
    hops = closure(rel.nation_trade(s, d), "semi_naive", with_hops=True).df.groupBy("src", "hops").agg(F.count(F.lit(1)).alias("n"))
    maps = hops.groupBy("src").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("hops", "n")))).alias("m"))  # a few hops for each nation
    more = F.map_filter("m", lambda k, v: v > 1)
    twice = F.transform_values("m", lambda k, v: v * k)
    return maps.select("src", F.size(F.map_keys("m")).cast("long").alias("kinds"), F.element_at("m", 1).alias("direct"), F.size(more).cast("long").alias("several"), F.aggregate(F.map_values(twice), F.lit(0).cast("long"), lambda a, v: a + v).alias("total_hops"))


def _leveled(s, d):
    level = lambda c: F.floor(F.log2(F.col(c) + 1)).cast("int")
    return closure(EDGES["tree2_customer_all"](s, d), "smart", dedup="none").df.select(level("src").alias("a"), level("dst").alias("b"))


def rollup_reach_by_depth(s, d):
    return _leveled(s, d).rollup("a", "b").agg(F.count(F.lit(1)).alias("n"))


def grouping_sets_reach_by_depth(s, d):
    return _leveled(s, d).groupingSets([[F.col("a")], [F.col("b")], []], F.col("a"), F.col("b")).agg(F.count(F.lit(1)).alias("n")).select("a", "b", "n")


def orders_in_a_month(s, d):
    """Orders of the same customer in the 30 days up to each: a frame by range."""
    days = F.datediff(F.col("o_orderdate"), F.lit("1970-01-01").cast("date"))
    frame = Window.partitionBy("o_custkey").orderBy("day").rangeBetween(-30, 0)
    return table(s, d, "orders").select("o_orderkey", "o_custkey", days.alias("day")).select("o_orderkey", F.count(F.lit(1)).over(frame).alias("n"))


def sorted_reach(s, d):
    """A global order by range partitions, and one within partitions of a key."""
    reach = closure(rel.order_chain(s, d), "minimal", dedup="none").df.groupBy("src").agg(F.count(F.lit(1)).alias("reach"))
    within = reach.repartition("reach").sortWithinPartitions("reach", "src")
    return within.orderBy(F.desc("reach"), F.asc("src"))


def _round_trip(kind: str) -> Query:
    def query(s, d):
        where = f"{scratch(s)}/edges-{kind}-{uuid.uuid4().hex}"
        write_edges(rel.nation_trade(s, d), where, kind)
        return read_edges(s, where, kind)

    return query


def edge_list_source(s, d):
    """The complete ternary tree of 121 nodes as a data source of its own."""
    ship(s)
    s.dataSource.register(EdgeListSource)
    return s.read.format("edge_list").option("fanout", 3).option("nodes", 121).option("parts", 4).load()


def gini_of_reach(s, d):
    """Inequality of reach by a grouped aggregate function of one's own."""
    ship(s)
    return reach_gini(closure(rel.nation_trade(s, d), "minimal").df).select(F.round("gini", 6).alias("gini"))


def arrow_tree_parents(s, d):
    """Parents in the ternary tree of customers by an Arrow function."""
    ship(s)
    return table(s, d, "customer").where("c_custkey >= 1").select(F.col("c_custkey").alias("dst"), tree_parent_udf(F.col("c_custkey"), F.lit(3).cast("long")).alias("src"))


PROGRAMS = [
    ("right linear", RIGHT, True), ("left linear", LEFT, True),
    ("two recursive atoms", "reach(x, y) :- reach(x, z), reach(z, y)\nreach(x, y) :- edge(x, y)", False),
    ("unbound head", "reach(x, y) :- reach(x, z), edge(z, z)\nreach(x, y) :- edge(x, y)", False),
    ("function", "reach(x, y) :- reach(x, f(z)), edge(z, y)\nreach(x, y) :- edge(x, y)", False),
    ("condition", "reach(x, y) :- reach(x, z), edge(z, y), edge(u, v)\nreach(x, y) :- edge(x, y)", True),
    ("permuted", "reach(x, y) :- reach(y, z), edge(z, x)\nreach(x, y) :- edge(x, y)", True),
    ("repeated head", "reach(x, x) :- reach(x, z), edge(z, x)\nreach(x, y) :- edge(x, y)", False),
]


def rule_legality(s, d):
    """Which programs are one linear, immediate rule without functions."""
    rows, e = [], rel.nation_trade(s, d)
    for name, program, _ in PROGRAMS:
        try:
            rules = [parse_rule(line) for line in program.splitlines()]
            compile_rule(rules[0], {"edge": e})
            rows.append((name, True))
        except RuleError:
            rows.append((name, False))
    return s.createDataFrame(rows, "program string, legal boolean")


def rule_permuted(s, d):
    """Walks that are turned round at every step."""
    return solve(PROGRAMS[6][1], {"edge": rel.nation_trade(s, d)}, "semi_naive")


def rule_condition(s, d):
    """A closure that goes on only where some part is hopped to from another: a condition without a position."""
    program = "reach(x, y) :- reach(x, z), edge(z, y), hop(u, v)\nreach(x, y) :- edge(x, y)"
    return solve(program, {"edge": rel.nation_trade(s, d), "hop": rel.part_hop(s, d)}, "smart")


PLAIN = [
    seminaive_reduced_containment, path_exists_two_sided, interval_join_parts, approx_reach, hop_maps, rollup_reach_by_depth,
    grouping_sets_reach_by_depth, orders_in_a_month, sorted_reach, edge_list_source, gini_of_reach, arrow_tree_parents, rule_legality,
    rule_permuted, rule_condition, stream_distinct_edges, stream_reached_events, late_edges, cost_ratio_drops, cost_break_even, cost_ratio_methods,
    paths_few, paths_skip_list, extensible_edges, ntile_reach, order_gaps, running_tuples, optimizer_choices, incremental_order_chain,
    tumbling_edge_counts, sliding_edge_counts, session_edge_counts, stream_event_chain, reached_events_join,
    seeded_star_orders, recursive_cte_tree2, chain_rank_event_chain, local_closure_conversations, struct_keys_conversations, power3_skip_list,
    power_profile_tree2, sum_of_operators, product_of_operators, operator_power, fixpoint_residual, swap_part_hop_smart, swap_part_hop_seminaive,
    descendants_of_region, ancestors_of_order, reachable_from_nation_bound, select_after_closure, select_first_orders, path_exists_pair,
    rule_right_linear, rule_left_linear, rule_three_atoms, rule_same_generation, cost_tup_profile, cost_seminaive_io, cost_smart_io,
    cost_radix_table, cost_multiplications, cost_overcompute, cost_radix_io, cost_buffer_sweep, trace_levels, observed_rounds_by_method,
    observed_io, observed_cpu, descendant_count_topk, revenue_rollup_containment, cube_reach_by_depth, rank_nodes_by_reach, roots_and_leaves,
    common_descendants, unreachable_pairs, reach_asof_event, segment_pivot_by_hops, json_filtered_chain, tree_udtf, radix_schedule_udtf,
    relation_fingerprints,
]


def queries() -> dict[str, Query]:
    out = {f"edges_{name}": build for name, build in EDGES.items()}
    out |= {name: _closed(method, edges, how) for name, method, edges, how in CLOSURES}
    out |= {"cost_ratio_lists": _ratio(1, "list"), "cost_ratio_tree2": _ratio(2, "tree2"), "cost_ratio_tree3": _ratio(3, "tree3")}
    out |= {f"round_trip_{kind}": _round_trip(kind) for kind in ("csv", "json", "orc", "parquet")}
    return out | {f.__name__: f for f in PLAIN}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Repeated squaring over the tree of all customers."""
    return closure(rel.tree_customer(spark, sf_dir, 2, None), "smart", dedup="none").df
