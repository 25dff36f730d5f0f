"""DuckDB SQL with the results of ``queries``: recursion with set union, walks of bounded length, formulas over ranges."""

from __future__ import annotations

from recurra.plans.cost import break_even_depths
from recurra.plans.factor import plan_of
from recurra.queries import BREAK_EVEN, CLOSURES, DROPS, NAMES, OTHER_SWEEP, OTHERS, PROGRAMS, RADIX_SWEEP, RATIO_SWEEP, SWEEP, VARIANTS


def _successors(rows: str, group: str, order: str, key: str, where: str = "") -> str:
    return f"SELECT DISTINCT src, dst FROM (SELECT {key} AS src, lead({key}) OVER (PARTITION BY {group} ORDER BY {order}) AS dst FROM {rows} {where}) WHERE dst IS NOT NULL"


def _tree(table: str, key: str, fanout: int, nodes: str = "") -> str:
    return f"SELECT ({key} - 1) // {fanout} AS src, {key} AS dst FROM {table} WHERE {key} >= 1 {nodes}"


_P2S = "SELECT DISTINCT l_partkey AS src, l_suppkey AS dst FROM lineitem WHERE l_linenumber = 1 AND l_quantity >= 49"
_S2P = "SELECT DISTINCT l_suppkey AS src, l_partkey AS dst FROM lineitem WHERE l_linenumber = 2 AND l_quantity >= 49"


def _hop(a: str, b: str) -> str:
    return f"SELECT DISTINCT a.src, b.dst FROM ({a}) a JOIN ({b}) b ON a.dst = b.src"


EDGES = {
    "list_part": "SELECT p_partkey AS src, p_partkey + 1 AS dst FROM part WHERE p_partkey < least(256, (SELECT max(p_partkey) FROM part))",
    "tree2_customer": _tree("customer", "c_custkey", 2, "AND c_custkey < 1023"),
    "tree3_customer": _tree("customer", "c_custkey", 3, "AND c_custkey < 1093"),
    "tree2_customer_all": _tree("customer", "c_custkey", 2),
    "tree3_customer_all": _tree("customer", "c_custkey", 3),
    "tree2_orders": _tree("orders", "o_orderkey", 2),
    "order_chain": _successors("orders", "o_custkey", "o_orderdate, o_orderkey", "o_orderkey"),
    "event_chain": _successors("events", "user_id", "ts, event_id", "event_id"),
    "conversation_chain": _successors("conversations", "conv_id", "turn", "conv_id * 1000 + turn"),
    "containment": """SELECT 'R' || n_regionkey AS src, 'N' || n_nationkey AS dst FROM nation
        UNION SELECT 'N' || c_nationkey, 'C' || c_custkey FROM customer
        UNION SELECT 'C' || o_custkey, 'O' || o_orderkey FROM orders
        UNION SELECT 'O' || l_orderkey, 'L' || l_orderkey || '.' || l_linenumber FROM lineitem""",
    "nation_trade": """SELECT DISTINCT c_nationkey::BIGINT AS src, s_nationkey::BIGINT AS dst FROM lineitem
        JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
        WHERE l_quantity >= 50 AND l_discount >= 0.1""",
    "part_hop": _hop(_P2S, _S2P),
    "supplier_hop": _hop(_S2P, _P2S),
    "ring": "SELECT c_custkey AS src, (c_custkey + 1) % 64 AS dst FROM customer WHERE c_custkey < 64",
    "skip_list": "SELECT p_partkey AS src, p_partkey + s AS dst FROM part, (VALUES (1), (2)) v(s) WHERE p_partkey < 64 AND p_partkey + s < 64",
    "event_type_flow": _successors("events", "user_id", "ts, event_id", "event_type"),
    "url_tree": """SELECT DISTINCT array_to_string(p[:k - 1], '/') AS src, array_to_string(p[:k], '/') AS dst FROM (
        SELECT p, unnest(range(2, len(p) + 1)) AS k FROM (
          SELECT string_split(rtrim(regexp_extract(url, '://([^?#]*)', 1), '/'), '/') AS p FROM pages WHERE regexp_extract(url, '://([^?#]*)', 1) <> ''))""",
    "copies": """SELECT l.least AS src, d.doc_id AS dst FROM documents d JOIN (SELECT text, min(doc_id) AS least FROM documents GROUP BY text) l USING (text) WHERE d.doc_id <> l.least
        UNION ALL SELECT d.doc_id, l.least FROM documents d JOIN (SELECT text, min(doc_id) AS least FROM documents GROUP BY text) l USING (text) WHERE d.doc_id <> l.least""",
}


def closed(edges: str, start: str = "SELECT src, dst FROM e", head: str = "") -> str:
    """Recursive set union; ends on cycles."""
    return f"""WITH RECURSIVE e AS ({edges}), reach(src, dst) AS (
        {start} UNION SELECT r.src, e.dst FROM reach r JOIN e ON r.dst = e.src) {head or "SELECT src, dst FROM reach"}"""


def hops(edges: str, start: str = "SELECT src, dst, 1 FROM e", head: str = "", most: str = "(SELECT count(DISTINCT src) + 1 FROM e)") -> str:
    """Walks by length up to the number of nodes, then the least length."""
    return f"""WITH RECURSIVE e AS ({edges}), walk(src, dst, hops) AS (
        {start} UNION SELECT w.src, e.dst, w.hops + 1 FROM walk w JOIN e ON w.dst = e.src WHERE w.hops < {most}),
        least AS (SELECT src, dst, cast(min(hops) AS INTEGER) AS hops FROM walk GROUP BY src, dst) {head or "SELECT src, dst, hops FROM least"}"""


_SORT = "CASE WHEN {p} <= 1 THEN 0.0 ELSE 2 * {p} * ceil(ln({p}) / ln({buffers}) - 1e-12) END"


def _cases(depths: dict[int, list[int]]) -> str:
    return "VALUES " + ", ".join(f"('{NAMES[f]}', {f}, {n})" for f, all_ in depths.items() for n in all_)


def _key_tables(depths: dict[int, list[int]]) -> str:
    """The same as ``_page_tables`` for the trees of the keys of ``orders``, as deep as these go: k edges end in the keys on level k or deeper."""
    return f"""WITH a(family, f, n) AS ({_cases(depths)}),
      lv AS (SELECT f, level, count(DISTINCT o_orderkey) AS nodes FROM (
        SELECT f, o_orderkey, CASE WHEN f = 1 THEN o_orderkey ELSE floor(ln((f - 1) * o_orderkey + 1) / ln(f) + 1e-9)::BIGINT END AS level
        FROM orders, (SELECT f, max(n) AS most FROM a GROUP BY f) WHERE o_orderkey >= 1 AND (f > 1 OR o_orderkey <= most)) GROUP BY f, level),
      c AS (SELECT family, f, n FROM a JOIN (SELECT f, max(level) AS deepest FROM lv GROUP BY f) USING (f) WHERE n <= deepest),
      p AS (SELECT family, f, n, k, tup, ceil(tup / 200.0) AS page, sum(tup) OVER (PARTITION BY family, n ORDER BY k) AS upto FROM (
        SELECT family, f, n, level AS k, sum(nodes) OVER (PARTITION BY family, n ORDER BY level DESC)::DOUBLE AS tup FROM c JOIN lv USING (f) WHERE level <= n))"""


def _page_tables(depths: dict[int, list[int]], keys: bool = False) -> str:
    """Sizes of all powers of the given trees, in tuples and pages, and running sums."""
    if keys:
        return _key_tables(depths)
    return f"""WITH c(family, f, n) AS ({_cases(depths)}),
      p AS (SELECT family, f, n, k, tup, ceil(tup / 200.0) AS page, sum(tup) OVER (PARTITION BY family, n ORDER BY k) AS upto FROM (
        SELECT family, f, n, k, CASE WHEN f = 1 THEN (n + 1 - k)::DOUBLE ELSE floor((pow(f, n + 1) - pow(f, k)) / (f - 1)) END AS tup
        FROM (SELECT *, unnest(range(1, n + 1)) AS k FROM c)))"""


def _semi_naive_terms(depths, buffers=50, create=7, destroy=10, keys=False) -> str:
    page = _SORT.format(p="page", buffers=buffers)
    return f"""{_page_tables(depths, keys)}, t AS (
      SELECT family, n, 'sort_base' AS term, sum({page}) FILTER (k = 1) AS io FROM p GROUP BY family, n
      UNION ALL SELECT family, n, 'read_base', n * sum(page) FILTER (k = 1) FROM p GROUP BY family, n
      UNION ALL SELECT family, n, 'sort_powers', coalesce(sum({page}) FILTER (k < n), 0) FROM p GROUP BY family, n
      UNION ALL SELECT family, n, 'write_powers', sum(page) FROM p GROUP BY family, n
      UNION ALL SELECT family, n, 'read_powers', sum(page) FROM p GROUP BY family, n
      UNION ALL SELECT family, n, 'write_answer', ceil(sum(tup) / 200.0) FROM p GROUP BY family, n
      UNION ALL SELECT family, n, 'temporaries', n * {create + destroy} + {create} FROM c)"""


def _smart_terms(depths, buffers=50, create=7, destroy=10, keys=False) -> str:
    page, below = _SORT.format(p="page", buffers=buffers), _SORT.format(p="below", buffers=buffers)
    return f"""{_page_tables(depths, keys)},
      l AS (SELECT a.*, 2 ** m AS b, m FROM (SELECT *, unnest(range(0, 13)) AS m FROM c) a WHERE 2 ** m <= n),
      q AS (SELECT l.family, l.n, l.m, p.page, p.upto AS upto_b, coalesce((SELECT x.upto FROM p x WHERE x.family = l.family AND x.n = l.n AND x.k = l.b - 1), 0) AS upto_before,
        (SELECT x.upto FROM p x WHERE x.family = l.family AND x.n = l.n AND x.k = least(2 * l.b - 1, l.n)) AS upto_after
        FROM l JOIN p ON p.family = l.family AND p.n = l.n AND p.k = l.b),
      r AS (SELECT *, ceil(upto_before / 200.0) AS below, ceil((upto_after - upto_b) / 200.0) AS made FROM q),
      t AS (
      SELECT family, n, 'sort_powers' AS term, 2 * sum({page}) AS io FROM r GROUP BY family, n
      UNION ALL SELECT family, n, 'write_powers', sum(page) FROM r GROUP BY family, n
      UNION ALL SELECT family, n, 'sort_answer', coalesce(sum({below}) FILTER (m > 0), 0) FROM r GROUP BY family, n
      UNION ALL SELECT family, n, 'read_powers', coalesce(sum(page) FILTER (m > 0), 0) FROM r GROUP BY family, n
      UNION ALL SELECT family, n, 'write_products', coalesce(sum(made) FILTER (m > 0), 0) FROM r GROUP BY family, n
      UNION ALL SELECT family, n, 'append_powers', coalesce(sum(page) FILTER (m > 0), 0) FROM r GROUP BY family, n
      UNION ALL SELECT family, n, 'temporaries', max(m) * {create + destroy} + {create} FROM r GROUP BY family, n)"""


def _terms(body: str, method: str) -> str:
    return f"""{body} SELECT family, n::INTEGER AS depth, '{method}' AS method, term, round(io, 4)::DOUBLE AS io FROM t
      UNION ALL SELECT family, n::INTEGER, '{method}', 'total', round(sum(io), 4)::DOUBLE FROM t GROUP BY family, n"""


def _radix_terms(depths, method: str, keys: bool = False) -> str:
    """Levels (base, radix) of a form up to the largest depth are written out; the rest follows from the sizes of powers."""
    most = max(n for all_ in depths.values() for n in all_)
    levels = []
    for level, (base, m) in enumerate(plan_of(method).levels()):
        if base > most:
            break
        levels.append(f"({level}, {base}, {m})")
    sort = lambda x: _SORT.format(p=x, buffers=50)
    return f"""{_page_tables(depths, keys)},
      plan(level, base, m) AS (VALUES {", ".join(levels)}),
      l AS (SELECT family, n, level, base, m FROM c, plan WHERE base <= n),
      pw AS (SELECT l.*, i * base AS k, i FROM l, range(1, 6) r(i) WHERE i < m AND i * base <= n),
      s AS (SELECT pw.*, p.page, p.upto, (SELECT x.upto FROM p x WHERE x.family = pw.family AND x.n = pw.n AND x.k = least(pw.k + pw.base - 1, pw.n)) AS after,
        (SELECT x.page FROM p x WHERE x.family = pw.family AND x.n = pw.n AND x.k = pw.base) AS base_page FROM pw JOIN p ON p.family = pw.family AND p.n = pw.n AND p.k = pw.k),
      v AS (SELECT family, n, level, base, max(base_page) AS base_page, count(*) FILTER (i > 1) AS inners, coalesce(sum(page + {sort("page")} + base_page) FILTER (i > 1), 0) AS inner_io,
        sum(page) AS pages, coalesce(sum(page) FILTER (i > 1), 0) AS inner_pages, ceil(sum(after - upto) / 200.0) AS made FROM s GROUP BY family, n, level, base),
      w AS (SELECT v.*, ceil(coalesce((SELECT x.upto FROM p x WHERE x.family = v.family AND x.n = v.n AND x.k = v.base - 1), 0) / 200.0) AS below FROM v),
      t AS (
      SELECT family, n, 'sort_powers' AS term, sum(2 * {sort("base_page")}) AS io FROM w GROUP BY family, n
      UNION ALL SELECT family, n, 'write_powers', sum(base_page) FROM w GROUP BY family, n
      UNION ALL SELECT family, n, 'inner_powers', sum(inner_io) FROM w GROUP BY family, n
      UNION ALL SELECT family, n, 'sort_answer', coalesce(sum({sort("below")}) FILTER (level > 0), 0) FROM w GROUP BY family, n
      UNION ALL SELECT family, n, 'read_powers', coalesce(sum(pages) FILTER (level > 0), 0) FROM w GROUP BY family, n
      UNION ALL SELECT family, n, 'write_products', coalesce(sum(made) FILTER (level > 0), 0) FROM w GROUP BY family, n
      UNION ALL SELECT family, n, 'append_powers', sum(CASE WHEN level > 0 THEN pages ELSE inner_pages END) FROM w GROUP BY family, n
      UNION ALL SELECT family, n, 'temporaries', (sum(inners) + max(level)) * 17 + 7 FROM w GROUP BY family, n)"""


def _total(body: str) -> str:
    return f"SELECT family, n, sum(io) AS io FROM ({body} SELECT * FROM t) GROUP BY family, n"


def _ratios(depths, **params) -> str:
    """``family, n, ratio`` of step by step to repeated squaring."""
    return f"SELECT family, n, a.io / b.io AS ratio FROM ({_total(_semi_naive_terms(depths, **params))}) a JOIN ({_total(_smart_terms(depths, **params))}) b USING (family, n)"


def _ratio(fanout: int) -> str:
    return f"SELECT family, n::INTEGER AS depth, round(ratio, 4)::DOUBLE AS ratio FROM ({_ratios({fanout: RATIO_SWEEP[fanout]}, keys=True)})"


def _drops() -> str:
    both = {f: sorted({x for n in all_ for x in (n - 1, n)}) for f, all_ in DROPS.items()}
    at = " OR ".join(f"(b.family = '{NAMES[f]}' AND b.n = {n})" for f, all_ in DROPS.items() for n in all_)
    return f"WITH r AS ({_ratios(both, keys=True)}) SELECT b.family, b.n::INTEGER AS depth, round(a.ratio, 4)::DOUBLE AS before, round(b.ratio, 4)::DOUBLE AS at, b.ratio < a.ratio AS drops FROM r a JOIN r b ON a.family = b.family AND a.n = b.n - 1 WHERE {at}"


def _break_even() -> str:
    depths = {f: break_even_depths(f, most) for f, most in BREAK_EVEN.items()}
    return f"SELECT family, min(n) FILTER (ratio < 1)::INTEGER AS first_below, max(n) FILTER (ratio >= 1)::INTEGER AS last_not_below FROM ({_ratios(depths, keys=True)}) GROUP BY family"


def _method_ratios() -> str:
    semi = _total(_semi_naive_terms(OTHER_SWEEP, keys=True))
    return " UNION ALL ".join(f"SELECT family, n::INTEGER AS depth, '{m}' AS method, round(a.io / b.io, 4)::DOUBLE AS ratio FROM ({semi}) a JOIN ({_total(_radix_terms(OTHER_SWEEP, m, keys=True))}) b USING (family, n)" for m in OTHERS)


def _radix_io() -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({_terms(_radix_terms(RADIX_SWEEP, m, keys=True), m)})" for m in OTHERS)


def _variants() -> str:
    return " UNION ALL ".join(f"SELECT '{name}' AS parameter, family, n::INTEGER AS depth, {v}::DOUBLE AS value, round(ratio, 4)::DOUBLE AS ratio FROM ({_ratios({f: [n]}, keys=True, **{name: v})})" for name, values, f, n in VARIANTS for v in values)


def _choices() -> str:
    walks = lambda a, b: f"(SELECT sum(i * o) FROM (SELECT dst AS k, count(*) AS i FROM ({a}) GROUP BY dst) JOIN (SELECT src AS k, count(*) AS o FROM ({b}) GROUP BY src) USING (k))"
    return f"""SELECT 'bound order chain' AS question, 'semi_naive' AS choice UNION ALL SELECT 'part hop', CASE WHEN {walks(_S2P, _P2S)} < {walks(_P2S, _S2P)} THEN 'swapped' ELSE 'direct' END
      UNION ALL SELECT family || ' of ' || n, CASE WHEN ratio <= 1 THEN 'semi_naive' ELSE 'smart' END FROM ({_ratios({1: [256, 2048], 2: [15, 16], 3: [6, 8]})})"""


#: Rounds and products of each form on a tree of depth n, its last, empty powers included; all make the same pairs.
_ROUNDS = """WITH t AS (SELECT least(count(*), 1023) AS nodes FROM customer), d AS (SELECT floor(log2(nodes))::BIGINT AS n FROM t),
  l AS (SELECT n, floor(log2(n))::BIGINT AS two, floor(ln(n) / ln(3) + 1e-9)::BIGINT AS three, 1 + (SELECT count(*) FROM range(0, 20) r(j) WHERE 3 * 2 ** j <= n) AS late FROM d),
  pairs AS (SELECT sum(floor(log2(c_custkey + 1)))::BIGINT AS tuples FROM customer WHERE c_custkey BETWEEN 1 AND 1022)
  SELECT v.method, v.operator, v.operand, v.rounds::INTEGER AS rounds, v.products::INTEGER AS products, tuples FROM pairs, (
    SELECT 'semi_naive' AS method, 'same' AS operator, 'last' AS operand, n AS rounds, n AS products FROM l
    UNION ALL SELECT 'smart', 'different', 'complete', two + 1, 2 * two + 1 FROM l
    UNION ALL SELECT 'delayed', 'different', 'complete', late, 2 * late FROM l
    UNION ALL SELECT 'minimal', 'different', 'complete', three + 1, 3 * three + 1 + (2 * 3 ** three <= n)::INTEGER FROM l
    UNION ALL SELECT 'delta_doubling', 'different', 'last', two + 1, 3 * two + 2 FROM l) v"""


def _power(edges: str, k: int) -> str:
    joins = " ".join(f"JOIN e x{i} ON {'a' if i == 2 else f'x{i - 1}'}.dst = x{i}.src" for i in range(2, k + 1))
    return f"WITH e AS ({edges}) SELECT DISTINCT a.src, x{k}.dst FROM e a {joins}"


_TREE31 = _tree("customer", "c_custkey", 2, "AND c_custkey < 31")

PLAIN = {
    "cost_ratio_drops": _drops(),
    "cost_break_even": _break_even(),
    "cost_ratio_methods": _method_ratios(),
    "cost_radix_io": _radix_io(),
    "cost_buffer_sweep": _variants(),
    "optimizer_choices": _choices(),
    "observed_rounds_by_method": _ROUNDS,
    "seminaive_reduced_containment": closed(EDGES["containment"]),
    "path_exists_two_sided": hops(EDGES["tree2_orders"], start="SELECT src, dst, 1 FROM e WHERE src IN (0, 3, 5)", head="SELECT p.source::BIGINT AS source, p.target::BIGINT AS target, hops FROM (VALUES (0, 1000), (3, 1000), (5, 4)) p(source, target) LEFT JOIN least ON src = p.source AND dst = p.target"),
    "interval_join_parts": "SELECT s_suppkey, p_partkey FROM supplier JOIN part ON p_partkey BETWEEN s_suppkey * 7 AND s_suppkey * 7 + 20",
    "approx_reach": closed(EDGES["order_chain"], head="SELECT true AS close, count(DISTINCT src) AS sources FROM reach"),
    "hop_maps": hops(EDGES["nation_trade"], head="SELECT src, count(*) AS kinds, max(n) FILTER (hops = 1) AS direct, count(*) FILTER (n > 1) AS several, sum(n * hops)::BIGINT AS total_hops FROM (SELECT src, hops, count(*) AS n FROM least GROUP BY src, hops) GROUP BY src"),
    "rollup_reach_by_depth": closed(EDGES["tree2_customer_all"], head="SELECT a, b, count(*) AS n FROM (SELECT floor(log2(src + 1))::INTEGER AS a, floor(log2(dst + 1))::INTEGER AS b FROM reach) GROUP BY ROLLUP (a, b)"),
    "grouping_sets_reach_by_depth": closed(EDGES["tree2_customer_all"], head="SELECT a, b, count(*) AS n FROM (SELECT floor(log2(src + 1))::INTEGER AS a, floor(log2(dst + 1))::INTEGER AS b FROM reach) GROUP BY GROUPING SETS ((a), (b), ())"),
    "orders_in_a_month": "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate::DATE RANGE BETWEEN INTERVAL 30 DAYS PRECEDING AND CURRENT ROW) AS n FROM orders",
    "sorted_reach": closed(EDGES["order_chain"], head="SELECT src, count(*) AS reach FROM reach GROUP BY src ORDER BY reach DESC, src"),
    "edge_list_source": "SELECT (k - 1) // 3 AS src, k AS dst FROM range(1, 121) t(k)",
    "gini_of_reach": closed(EDGES["nation_trade"], head="SELECT round(2 * sum(reach * i)::DOUBLE / (count(*) * sum(reach)) - (count(*) + 1)::DOUBLE / count(*), 6) AS gini FROM (SELECT reach, row_number() OVER (ORDER BY reach) AS i FROM (SELECT src, count(*) AS reach FROM reach GROUP BY src))"),
    "arrow_tree_parents": "SELECT c_custkey AS dst, (c_custkey - 1) // 3 AS src FROM customer WHERE c_custkey >= 1",
    "rule_legality": "SELECT * FROM (VALUES " + ", ".join(f"('{name}', {str(legal).lower()})" for name, _, legal in PROGRAMS) + ") v(program, legal)",
    "rule_permuted": f"WITH RECURSIVE e AS ({EDGES['nation_trade']}), r(src, dst) AS (SELECT src, dst FROM e UNION SELECT e.dst, r.src FROM r JOIN e ON r.dst = e.src) SELECT src, dst FROM r",
    "rule_condition": closed(EDGES["nation_trade"], head=f"SELECT src, dst FROM reach WHERE EXISTS (SELECT 1 FROM ({EDGES['part_hop']}))"),
    "stream_distinct_edges": "SELECT DISTINCT user_id::VARCHAR AS src, event_type AS dst FROM events",
    "stream_reached_events": closed(EDGES["tree2_customer_all"], head="SELECT event_id, dst FROM events JOIN reach ON event_id = src"),
    "late_edges": "SELECT count(*) FILTER (epoch_ms(ts) >= (SELECT (min(epoch_ms(ts)) + max(epoch_ms(ts))) // 2 FROM events)) AS kept, count(*) FILTER (epoch_ms(ts) < (SELECT (min(epoch_ms(ts)) + max(epoch_ms(ts))) // 2 FROM events)) AS dropped FROM events",
    **{f"round_trip_{kind}": EDGES["nation_trade"] for kind in ("csv", "json", "orc", "parquet")},
    "paths_few": f"""WITH RECURSIVE e AS ({_TREE31}), p(src, dst, path) AS (SELECT src, dst, src || '>' || dst FROM e WHERE src IN (0, 2)
        UNION ALL SELECT p.src, e.dst, p.path || '>' || e.dst FROM p JOIN e ON p.dst = e.src) SELECT src, dst, path FROM p""",
    "paths_skip_list": f"""WITH RECURSIVE e AS ({EDGES['skip_list']}), p(src, dst, path, k) AS (SELECT src, dst, src || '>' || dst, 1 FROM e WHERE src = 5
        UNION ALL SELECT p.src, e.dst, p.path || '>' || e.dst, k + 1 FROM p JOIN e ON p.dst = e.src WHERE k < 4) SELECT src, dst, count(*) AS walks, min(k)::INTEGER AS least FROM p GROUP BY src, dst""",
    "extensible_edges": f"WITH e AS ({EDGES['containment']}) SELECT src, dst FROM e WHERE dst IN (SELECT src FROM e)",
    "ntile_reach": closed(EDGES["nation_trade"], head="SELECT src, reach, ntile(4) OVER (ORDER BY reach DESC, src)::INTEGER AS quarter FROM (SELECT src, count(*) AS reach FROM reach GROUP BY src)"),
    "order_gaps": f"SELECT e.src, e.dst, date_diff('day', a.o_orderdate, b.o_orderdate)::INTEGER AS days FROM ({EDGES['order_chain']}) e JOIN orders a ON a.o_orderkey = e.src JOIN orders b ON b.o_orderkey = e.dst",
    "running_tuples": "SELECT k, tup, coalesce(sum(tup) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before FROM (SELECT k, (2 ** 13 - 2 ** k)::BIGINT AS tup FROM range(1, 13) t(k))",
    "incremental_order_chain": closed(EDGES["order_chain"]),
    "tumbling_edge_counts": "SELECT date_trunc('hour', ts) AS start, count(*) AS n FROM events GROUP BY 1",
    "sliding_edge_counts": "SELECT start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 30 MINUTES, ts), time_bucket(INTERVAL 30 MINUTES, ts) - INTERVAL 30 MINUTES]) AS start FROM events) GROUP BY start",
    "session_edge_counts": """SELECT min(ts) AS start, src, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY src ORDER BY ts, dst) AS session FROM (
        SELECT ts, user_id AS src, event_id AS dst, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY src, session""",
    "stream_event_chain": EDGES["event_chain"],
    "reached_events_join": closed(_tree("customer", "c_custkey", 2, "AND c_custkey < 255"), head="SELECT event_id, dst FROM events JOIN reach ON event_id = src"),
    "seeded_star_orders": closed(EDGES["order_chain"], "SELECT -o_custkey - 1 AS src, arg_min(o_orderkey, {'d': o_orderdate, 'k': o_orderkey}) AS dst FROM orders GROUP BY o_custkey"),
    "recursive_cte_tree2": closed(EDGES["tree2_customer"]),
    "chain_rank_event_chain": closed(EDGES["event_chain"]),
    "local_closure_conversations": closed(EDGES["conversation_chain"]),
    "struct_keys_conversations": closed(EDGES["conversation_chain"]),
    "power3_skip_list": _power(EDGES["skip_list"], 3),
    "power_profile_tree2": hops(EDGES["tree2_customer"], head="SELECT hops::BIGINT AS k, count(*) AS tup FROM walk GROUP BY hops"),
    "sum_of_operators": f"WITH a AS ({EDGES['order_chain']}), t AS ({EDGES['tree2_orders']}) SELECT a.src, b.dst FROM a JOIN a b ON a.dst = b.src UNION SELECT a.src, t.dst FROM a JOIN t ON a.dst = t.src",
    "product_of_operators": f"WITH a AS ({EDGES['order_chain']}), t AS ({EDGES['tree2_orders']}) SELECT DISTINCT a.src, b.dst FROM a JOIN t ON a.dst = t.src JOIN a b ON t.dst = b.src",
    "operator_power": _power(EDGES["skip_list"], 5),
    "fixpoint_residual": "SELECT 0::BIGINT AS n",
    "swap_part_hop_smart": closed(EDGES["part_hop"]),
    "swap_part_hop_seminaive": closed(EDGES["part_hop"]),
    "descendants_of_region": closed(EDGES["containment"], head="SELECT src, dst FROM reach WHERE src = 'R1'"),
    "ancestors_of_order": closed(EDGES["containment"], head="SELECT src, dst FROM reach WHERE dst IN ('O7', 'O9')"),
    # The seed's pairs are bound pairs as given: their continuation is counted from there.
    "reachable_from_nation_bound": hops(EDGES["nation_trade"], start="SELECT src, dst, 0 FROM e WHERE src IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 2)"),
    "select_after_closure": closed(EDGES["tree2_orders"], head="SELECT src, dst FROM reach WHERE src IN (3, 17)"),
    "select_first_orders": closed(EDGES["tree2_orders"], head="SELECT src, dst FROM reach WHERE src IN (3, 17)"),
    "path_exists_pair": hops(EDGES["tree2_orders"], start="SELECT src, dst, 1 FROM e WHERE src IN (0, 3, 5)", head="SELECT p.source::BIGINT AS source, p.target::BIGINT AS target, hops FROM (VALUES (0, 1000), (3, 1000), (5, 4)) p(source, target) LEFT JOIN least ON src = p.source AND dst = p.target"),
    "rule_right_linear": closed(EDGES["nation_trade"]),
    "rule_left_linear": closed(EDGES["nation_trade"]),
    "rule_three_atoms": closed(EDGES["nation_trade"]),
    "rule_same_generation": f"WITH RECURSIVE e AS ({_TREE31}), sg(src, dst) AS (SELECT a.dst, b.dst FROM e a JOIN e b ON a.src = b.src UNION SELECT a.dst, b.dst FROM sg JOIN e a ON a.src = sg.src JOIN e b ON b.src = sg.dst) SELECT src, dst FROM sg",
    "cost_tup_profile": _page_tables({1: [64], 2: [16], 3: [8]}) + " SELECT family, n::INTEGER AS depth, k::INTEGER AS k, tup::BIGINT AS tup FROM p",
    "cost_seminaive_io": _terms(_semi_naive_terms(SWEEP, keys=True), "semi_naive"),
    "cost_smart_io": _terms(_smart_terms(SWEEP), "smart"),
    "cost_ratio_lists": _ratio(1),
    "cost_ratio_tree2": _ratio(2),
    "cost_ratio_tree3": _ratio(3),
    "cost_radix_table": "SELECT m::INTEGER AS m, round(m * ln(greatest(1, (SELECT count(DISTINCT o_orderkey) FROM orders WHERE o_orderkey >= 1))) / ln(m), 4) AS products, m = 3 AS is_best, m / ln(m) <= 2 / ln(2) + 1e-12 AS no_worse FROM range(2, 11) t(m)",
    "cost_multiplications": "SELECT n::INTEGER AS depth, n::INTEGER AS semi_naive, round(2 * ln(n) / ln(2), 4) AS smart, round(3 * ln(n) / ln(3), 4) AS minimal FROM (SELECT n FROM (VALUES (8), (16), (64), (256), (1024), (4096)) v(n) UNION SELECT count(DISTINCT o_orderkey) FROM orders WHERE o_orderkey >= 1) WHERE n > 0 AND n <= (SELECT count(DISTINCT o_orderkey) FROM orders WHERE o_orderkey >= 1)",
    "cost_overcompute": _page_tables({1: [15, 16, 17, 31, 32, 33, 255, 256, 257]}, keys=True) + """,
        l AS (SELECT p.n, p.k AS b, p.tup, p.upto AS upto_b, (SELECT x.upto FROM p x WHERE x.n = p.n AND x.k = least(2 * p.k - 1, p.n)) AS upto_after
          FROM p JOIN (SELECT 2 ** unnest(range(0, 10)) AS b) ON p.k = b)
        SELECT n::INTEGER AS depth, round(coalesce(sum(tup) FILTER (b > 1 AND upto_after = upto_b), 0)::DOUBLE / sum(tup), 4) AS share FROM l GROUP BY n""",
    "trace_levels": """SELECT * FROM (VALUES ('naive', 0, 2::BIGINT), ('naive', 1, 6), ('naive', 2, 14), ('naive', 3, 30),
        ('semi_naive', 0, 2), ('semi_naive', 1, 6), ('semi_naive', 2, 14), ('semi_naive', 3, 30),
        ('smart', 0, 2), ('smart', 1, 6), ('smart', 2, 30)) t(method, step, answer)""",
    "descendant_count_topk": closed(EDGES["tree2_orders"], head="SELECT src, count(*) AS reach FROM reach GROUP BY src ORDER BY reach DESC, src LIMIT 10"),
    "revenue_rollup_containment": closed(f"SELECT * FROM ({EDGES['containment']}) WHERE dst NOT LIKE 'L%'", head="SELECT src, (sum(v) * 100)::BIGINT AS revenue_cents, count(*) AS orders FROM reach JOIN (SELECT 'O' || l_orderkey AS dst, sum(l_extendedprice::DECIMAL(18, 2)) AS v FROM lineitem GROUP BY 1) USING (dst) GROUP BY src"),
    "cube_reach_by_depth": closed(EDGES["tree2_customer"], head="SELECT a, b, count(*) AS n, grouping(a, b)::INTEGER AS g FROM (SELECT floor(log2(src + 1))::INTEGER AS a, floor(log2(dst + 1))::INTEGER AS b FROM reach) GROUP BY CUBE (a, b)"),
    "rank_nodes_by_reach": closed(EDGES["nation_trade"], head="SELECT src, reach, rank() OVER (ORDER BY reach DESC)::INTEGER AS rnk, dense_rank() OVER (ORDER BY reach DESC)::INTEGER AS dense, round(percent_rank() OVER (ORDER BY reach DESC), 4) AS share FROM (SELECT src, count(*) AS reach FROM reach GROUP BY src)"),
    "roots_and_leaves": f"WITH e AS ({EDGES['containment']}) SELECT kind, count(*) AS n, min(node) AS least FROM (SELECT coalesce(a.n, b.n) AS node, CASE WHEN b.n IS NULL THEN 'root' WHEN a.n IS NULL THEN 'leaf' ELSE 'inner' END AS kind FROM (SELECT DISTINCT src AS n FROM e) a FULL JOIN (SELECT DISTINCT dst AS n FROM e) b ON a.n = b.n) GROUP BY kind",
    "common_descendants": closed(EDGES["skip_list"], head="SELECT dst FROM reach WHERE src = 3 INTERSECT SELECT dst FROM reach WHERE src = 10"),
    "unreachable_pairs": closed(EDGES["nation_trade"], head="SELECT a.n AS src, b.n AS dst FROM (SELECT src AS n FROM e UNION SELECT dst FROM e) a, (SELECT src AS n FROM e UNION SELECT dst FROM e) b WHERE NOT EXISTS (SELECT 1 FROM reach WHERE src = a.n AND dst = b.n)"),
    "reach_asof_event": """SELECT event_id, anchor FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = (SELECT min(event_type) FROM events) THEN event_id END IGNORE NULLS)
        OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS anchor FROM events) WHERE event_type <> (SELECT min(event_type) FROM events)""",
    "segment_pivot_by_hops": hops(EDGES["nation_trade"], head="SELECT src, count(*) FILTER (hops = 1) AS h1, count(*) FILTER (hops = 2) AS h2, count(*) FILTER (hops = 3) AS h3 FROM least GROUP BY src"),
    "json_filtered_chain": _successors("events", "user_id", "ts, event_id", "event_id", "WHERE (props::JSON->>'k')::BIGINT % 2 = 0"),
    "tree_udtf": "SELECT (k - 1) // 3 AS src, k AS dst FROM range(1, 121) t(k)",
    "radix_schedule_udtf": "SELECT l::INTEGER AS level, (3 ** l)::BIGINT AS base, (i * 3 ** l)::BIGINT AS power FROM range(0, 5) a(l), range(1, 3) b(i) WHERE i * 3 ** l <= 100",
    "relation_fingerprints": closed(EDGES["nation_trade"], head="SELECT 1::BIGINT AS relations, count(*) AS pairs FROM reach"),
}


def _method(edges: str, how: dict) -> str:
    if how.get("with_hops"):
        return hops(EDGES[edges])
    if how.get("reflexive"):
        return closed(EDGES[edges], head="SELECT src, dst FROM reach WHERE src <> dst UNION ALL SELECT n, n FROM (SELECT src AS n FROM e UNION SELECT dst FROM e)")
    return closed(EDGES[edges])


def oracle_sql() -> dict[str, str]:
    """Without an entry: ``observed_io`` and ``observed_cpu``, which show what runs really did."""
    out = {f"edges_{name}": sql for name, sql in EDGES.items()}
    return out | {name: _method(edges, how) for name, _, edges, how in CLOSURES} | PLAIN
