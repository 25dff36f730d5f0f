"""Materialised closures of an edge relation, by every evaluation form.

Each round is one job: it computes a product, drops repeats, cuts the lineage and counts, all at once. Nothing but counts comes
to the driver. The answer is a list of disjoint segments. A product is dealt to as many tasks as it is expected to need: its size
is bounded by the pairs of a source, and where that says too much, summed up from the degrees of the keys in the middle;
keys that alone would give a task too much are salted. Relations beyond the broadcast bound are sorted into buckets once
for each side on which they are joined, whatever the number of rounds.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from recurra.plans.factor import RadixPlan, plan_of
from recurra.sources.layout import LayoutPolicy, Rel, Segments, SegmentStore, keyed_copy, materialise
from recurra.sources.schema import EdgeSchema


@dataclass(frozen=True)
class Step:
    method: str
    round: int
    products: int
    tuples_out: int
    new_tuples: int
    empty_product: bool


@dataclass
class ClosureResult:
    df: DataFrame
    rows: int
    rounds: int
    multiplications: int
    trace: list[Step] = field(default_factory=list)
    work: list[tuple[str, int, int]] = field(default_factory=list)  # ("sort", "read" or "write", which relation, its rows)


def _product(left: DataFrame, right: DataFrame, hops: bool, salt: tuple[str, ...] = ()) -> DataFrame:
    """Walks of the left relation continued by the right one; repeats go, the least number of hops stays."""
    a = left.select("src", F.col("dst").alias("via"), *salt, *([F.col("hops").alias("hops_a")] if hops else []))
    b = right.select(F.col("src").alias("via"), "dst", *salt, *([F.col("hops").alias("hops_b")] if hops else []))
    joined = a.join(b, ["via", *salt])
    if not hops:
        return joined.select("src", "dst")
    return joined.select("src", "dst", (F.col("hops_a") + F.col("hops_b")).alias("hops"))


def _hinted(df: DataFrame, policy: LayoutPolicy) -> DataFrame:
    return df.hint(policy.hint) if policy.hint else df


def middle_degrees(left: DataFrame, right: DataFrame) -> DataFrame:
    """``via, walks``: how many pairs of rows meet at each key."""
    into = left.groupBy(F.col("dst").alias("via")).agg(F.count(F.lit(1)).alias("i"))
    out = right.groupBy(F.col("src").alias("via")).agg(F.count(F.lit(1)).alias("o"))
    return into.join(out, "via").select("via", (F.col("i") * F.col("o")).alias("walks"))


class _Run:
    """State of one evaluation: policy, counters, trace, tables of its own."""

    def __init__(self, method: str, policy: LayoutPolicy, dedup: bool, hops: bool):
        self.method, self.policy, self.dedup, self.hops = method, policy, dedup, hops
        self.products, self.rounds, self.trace = 0, 0, []
        self.tables: list[str] = []
        self.work: list[tuple[str, int, int]] = []
        self.joined: list[Rel] = []  # held, so that their identities in ``work`` stay their own
        self.reducer: DataFrame | None = None

    def set_of(self, df: DataFrame) -> DataFrame:
        if self.hops:
            return df.groupBy("src", "dst").agg(F.min("hops").cast("int").alias("hops"))
        return df.distinct() if self.dedup else df

    def keep(self, df: DataFrame) -> Rel:
        out = materialise(df, self.policy)
        self.work.append(("write", id(out), out.rows))
        return out

    def by_key(self, rel: Rel, key: str) -> DataFrame:
        """The relation in buckets of a key: written when first asked for. Keys of several fields are joined as they are."""
        if not self.policy.keyed or isinstance(rel.df.schema[key].dataType, StructType):
            return rel.df
        if key not in rel.copies:
            spark = rel.df.sparkSession
            buckets = self.policy.buckets or int(spark.conf.get("spark.sql.shuffle.partitions", "200"))
            self.tables.append(f"recurra_{uuid.uuid4().hex}")
            rel.copies[key] = keyed_copy(rel.df, key, self.tables[-1], buckets)
        return rel.copies[key]

    def close(self, spark: SparkSession) -> None:
        """Products are materialised, so nothing reads the tables any more."""
        for name in self.tables:
            spark.sql(f"DROP TABLE IF EXISTS {name}")
        self.tables = []

    def fan(self, rel: Rel) -> int:
        if not rel.fan:
            rel.fan = rel.df.groupBy("src").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 1
        return rel.fan

    def expected(self, left: Rel, right: Rel) -> tuple[int, int]:
        """Rows to expect of a product, and those of its hottest key where they had to be looked up."""
        room = 8 * self.policy.rows_per_task
        if left.rows * min(right.rows, right.fan or right.rows) <= room:
            return left.rows * min(right.rows, right.fan or right.rows), 0
        if left.rows * self.fan(right) <= room:
            return left.rows * self.fan(right), 0
        total, top = middle_degrees(left.df, right.df).agg(F.sum("walks"), F.max("walks")).first()
        return total or 0, top or 0

    def compose(self, left: Rel, right: Rel) -> DataFrame:
        """The product as a lazy set; the smaller side is broadcast if its count allows."""
        self.products += 1
        if not left.rows or not right.rows:
            return left.df.limit(0)
        self.joined += [left, right]
        # What a merge join does: its left side sorted each time, its right side once, and both read.
        self.work += [("sort", id(left), left.rows), ("read", id(left), left.rows)]
        if not any(kind == "sort" and which == id(right) for kind, which, _ in self.work):
            self.work.append(("sort", id(right), right.rows))
        self.work.append(("read", id(right), right.rows))
        rows, hottest = self.expected(left, right)
        per_task = self.policy.rows_per_task
        tasks = min(-(-rows // per_task), 100_000)
        if min(left.rows, right.rows) <= self.policy.broadcast_rows:
            turned = left.rows <= right.rows
            stream, sent = (right, left) if turned else (left, right)
            # Rows of a hot key lie in different tasks, and each of them meets all of its partners there.
            dealt = stream.df.repartition(tasks) if tasks > stream.df.rdd.getNumPartitions() else stream.df
            pair = (F.broadcast(sent.df), dealt) if turned else (dealt, F.broadcast(sent.df))
            return self.set_of(_product(*pair, self.hops))
        if hottest > 4 * per_task:
            return self.set_of(self._salted(left, right, per_task, tasks))
        mine = self.by_key(left, "dst") if left is right else left.df
        return self.set_of(_product(mine, _hinted(self.by_key(right, "src"), self.policy), self.hops))

    def _salted(self, left: Rel, right: Rel, per_task: int, tasks: int) -> DataFrame:
        """Keys of very many walks are dealt over salts by the left row's source; right rows go to each salt. All others as before.

        The number of tasks is given: by the small inputs alone they would be made one.
        """
        hubs = middle_degrees(left.df, right.df).where(F.col("walks") > per_task)
        # At most one row for each ``rows_per_task`` rows of the product.
        hubs = materialise(hubs.select("via", F.least(F.ceil(F.col("walks") / per_task), F.lit(100_000)).cast("int").alias("salts")), self.policy).df
        salts = F.coalesce("salts", F.lit(1))
        a = left.df.join(F.broadcast(hubs), left.df["dst"] == hubs["via"], "left").withColumn("salt", F.pmod(F.xxhash64("src"), salts).cast("int"))
        b = right.df.join(F.broadcast(hubs), right.df["src"] == hubs["via"], "left").withColumn("salt", F.explode(F.sequence(F.lit(0), salts - 1)))
        a, b = a.repartition(tasks, "dst", "salt"), b.repartition(tasks, "src", "salt")
        return _product(a, _hinted(b, self.policy), self.hops, ("salt",))

    def note(self, tuples: int, new: int) -> None:
        before = sum(s.products for s in self.trace)
        self.rounds += 1
        self.trace.append(Step(self.method, self.rounds, self.products - before, tuples, new, tuples == 0))


def closure(edges: DataFrame, method: str = "semi_naive", *, seed: DataFrame | None = None, dedup: str = "auto", with_hops: bool = False, reflexive: bool = False, max_rounds: int | None = None, policy: LayoutPolicy | None = None, mode: str = "delta", reduce: bool = False) -> ClosureResult:
    """``src, dst`` (and ``hops``) of all pairs joined by a walk of one edge or more, or of ``seed`` continued by any walk.

    ``method``: ``naive``, ``semi_naive`` (``mode`` ``delta`` or ``powers``), ``smart``, ``smart_fused``, ``delayed``, ``minimal``, ``radixM``, ``radixA,B,...``,
    ``delta_doubling``. ``dedup``: ``none`` promises that no pair has two walks (trees, lists) and saves the shuffles that look for
    repeats; ``auto`` and ``prune`` look for them, which also makes every method stop on cycles. ``mode="powers"`` keeps exact powers
    apart and therefore needs an acyclic relation or ``max_rounds``. ``reduce``: step by step, only pairs that some edge continues
    are multiplied (a semi join before each product). ``reflexive`` adds a pair for each node. Empty edges give
    an empty closure (or the seed). ``seed`` rows are kept as given, less repeats and null ends.
    """
    policy = policy or LayoutPolicy()
    EdgeSchema.validate(edges)
    run = _Run(method, policy, dedup != "none", with_hops)
    one = F.lit(1).cast("int").alias("hops")
    a = run.keep(run.set_of(edges.select("src", "dst", *([one] if with_hops else []))))
    if reduce:
        run.reducer = run.keep(edges.select(F.col("src").alias("dst")).where("dst IS NOT NULL").distinct()).df
    if seed is None:
        start, own = a, True
    else:
        EdgeSchema.validate(seed)
        begun = seed.where("src IS NOT NULL AND dst IS NOT NULL").select("src", "dst", *([F.lit(0).cast("int").alias("hops")] if with_hops else [])).distinct()
        start, own = run.keep(begun), False
    if method == "naive":
        answer = _naive(run, a, start, max_rounds)
    elif method == "semi_naive" and mode == "delta" and policy.resume:
        answer = _stored(run, a, start, max_rounds, edges.sparkSession)
    elif method == "semi_naive":
        answer = (_powers if mode == "powers" else _delta)(run, a, start, max_rounds)
    elif method == "delta_doubling":
        answer = _delta_doubling(run, a, start, own, max_rounds)
    elif plan := plan_of("smart" if method == "smart_fused" else method):
        answer = _levels(run, plan, a, start, own, max_rounds, fused=method == "smart_fused")
    else:
        raise ValueError(f"unknown method {method}")
    df, rows = answer.df() if answer.parts else start.df.limit(0), answer.rows
    run.close(edges.sparkSession)
    if reflexive:
        nodes = edges.select(F.col("src").alias("n")).union(edges.select(F.col("dst").alias("n"))).distinct()
        loops = nodes.select(F.col("n").alias("src"), F.col("n").alias("dst"), *([F.lit(0).cast("int").alias("hops")] if with_hops else []))
        df = df.where("src <> dst").union(loops)
        rows = -1
    return ClosureResult(df, rows, run.rounds, run.products, run.trace, run.work)


def _naive(run: _Run, a: Rel, start: Rel, most: int | None) -> Segments:
    """Everything found so far is multiplied again, until nothing is new."""
    now = start
    while most is None or run.rounds < most:
        grown = run.keep(run.set_of(now.df.union(run.compose(now, a)))) if run.hops or run.dedup else run.keep(now.df.union(run.compose(now, a)).distinct())
        run.note(grown.rows, grown.rows - now.rows)
        stop = grown.rows == now.rows
        now = grown
        if stop:
            break
    return Segments(run.policy, [now])


def _delta(run: _Run, a: Rel, start: Rel, most: int | None) -> Segments:
    """Only the last round's new pairs are multiplied."""
    answer, last = Segments(run.policy), start
    answer.append(start)
    while last.rows and (most is None or run.rounds < most):
        if run.reducer is not None:
            last = run.keep(last.df.join(run.reducer, "dst", "left_semi").select(*last.df.columns))
            if not last.rows:
                break
        found = Rel(run.compose(last, a), last.rows)
        if run.dedup or run.hops:
            # One job when the answer can be read in place: the product is not counted before it is compared.
            found = run.keep(found.df)
            last = run.keep(answer.without_known(found)) if found.rows else found
        else:
            found = last = run.keep(found.df)
        run.note(found.rows, last.rows)
        answer.append(last)
    return answer


def _stored(run: _Run, a: Rel, start: Rel, most: int | None, spark: SparkSession) -> Segments:
    """The same with each round in a segment store: a run that was ended goes on behind its last whole round."""
    store, answer = SegmentStore(spark, run.policy.resume), Segments(run.policy)
    # Never compacted: the segments stay as they are in the store.
    for entry in store.manifest():
        last = Rel(store.read([entry["round"]]), entry["rows"])
        answer.parts.append(last)
    if not answer.parts:
        last = store.append(start.df)
        answer.parts.append(last)
    while last.rows and (most is None or run.rounds < most):
        found = run.keep(run.compose(last, a))
        last = store.append(answer.without_known(found) if found.rows else found.df)
        run.note(found.rows, last.rows)
        answer.parts.append(last)
    answer.parts = [p for p in answer.parts if p.rows]
    return answer


def _powers(run: _Run, a: Rel, start: Rel, most: int | None) -> Segments:
    """Exact powers, summed once at the end."""
    powers, last = [start], start
    while last.rows and (most is None or run.rounds < most):
        last = run.keep(run.compose(last, a))
        run.note(last.rows, last.rows)
        powers.append(last)
    df = powers[0].df
    for p in powers[1:]:
        df = df.union(p.df)
    if not run.dedup and not run.hops:
        return Segments(run.policy, [p for p in powers if p.rows] or powers[:1])
    return Segments(run.policy, [run.keep(run.set_of(df))])


def _levels(run: _Run, plan: RadixPlan, a: Rel, start: Rel, own: bool, most: int | None, fused: bool) -> Segments:
    """Level by level. With the edges themselves as start the answer of a level holds all walks shorter than its base, so

    a power needs only pairs that are not in it, and is empty exactly when no longer walk exists. With another start powers
    are kept whole, and the loop ends when a level adds nothing.
    """
    answer = Segments(run.policy)
    prune = own and (run.dedup or run.hops)
    if not own:
        answer.append(start)
    base = a
    for level, (_, m) in enumerate(plan.levels()):
        if not base.rows or (most is not None and level >= most):
            break
        powers = [base]
        for _ in range(2, m):
            inner = run.compose(powers[-1], base)
            more = run.keep(inner)
            if prune and more.rows:
                more = run.keep(answer.without_known(more))
            if not more.rows:
                break
            powers.append(more)
        union = powers[0].df
        for p in powers[1:]:
            union = union.union(p.df)
        several = len(powers) > 1
        united = run.keep(run.set_of(union)) if several and (run.dedup or run.hops) else Rel(union, sum(p.rows for p in powers))
        if not fused or not own:
            following = _next_base(run, powers, base, m, None)
        if own and not level:
            grown, new = Rel(united.df, united.rows), united.rows
            answer.append(run.keep(united.df) if several and not (run.dedup or run.hops) else united)
            outer = 0
        else:
            whole = Rel(answer.df(), answer.rows)
            product = run.compose(whole, united)
            candidates = product.union(united.df) if own else product
            grown = run.keep(run.set_of(candidates) if run.dedup or run.hops else candidates)
            fresh = run.keep(answer.without_known(grown)) if run.dedup or run.hops else grown
            answer.append(fresh)
            new, outer = fresh.rows, 1
        if fused and own:
            following = _next_base(run, powers, base, m, None)
        if prune and following.rows:
            following = run.keep(answer.without_known(following))
        run.note(grown.rows, new)
        if outer and not new and not own:
            break
        base = following
    return answer


def _next_base(run: _Run, powers: list[Rel], base: Rel, m: int, known: Segments | None) -> Rel:
    if len(powers) < m - 1:  # an inner power was empty, so longer ones are
        return Rel(base.df.limit(0), 0)
    return run.keep(run.compose(powers[-1], base))


def _delta_doubling(run: _Run, a: Rel, start: Rel, own: bool, most: int | None) -> Segments:
    """A different operator each time, on the last result only: if that holds walks of b .. 2b - 1 edges beyond the start, then

    A^b and A^2b turn it into those of 2b .. 4b - 1.
    """
    answer = Segments(run.policy)
    answer.append(start)
    # Walks of one edge beyond the start, or the edges themselves as walks 1 .. 1 of b = 1.
    if own:
        last, b = start, a
    else:
        first = run.keep(run.compose(start, a))
        last, b = run.keep(answer.without_known(first)) if first.rows else first, a
        run.note(first.rows, last.rows)
        answer.append(last)
    while last.rows and b.rows and (most is None or run.rounds < most):
        double = run.keep(run.compose(b, b))
        both = run.compose(last, b)
        if double.rows:
            both = both.union(run.compose(last, double))
        found = run.keep(run.set_of(both))
        last = run.keep(answer.without_known(found)) if found.rows and (run.dedup or run.hops) else found
        run.note(found.rows, last.rows)
        answer.append(last)
        b = double
    return answer


def recursive_cte(edges: DataFrame, depth: int = 100) -> DataFrame:
    """Baseline: Spark's own recursion, which knows no set union, so for acyclic relations of at most ``depth`` edges a walk."""
    view = f"edges_{uuid.uuid4().hex}"
    edges.select("src", "dst").createOrReplaceTempView(view)
    query = f"""
        WITH RECURSIVE reach(src, dst) MAX RECURSION LEVEL {depth + 1} AS (
          SELECT src, dst FROM {view}
          UNION ALL
          SELECT reach.src, e.dst FROM reach JOIN {view} e ON reach.dst = e.src
        ) SELECT DISTINCT src, dst FROM reach"""
    return edges.sparkSession.sql(query)


def chain_closure(rows: DataFrame, group: str, order: list[str], key: str) -> DataFrame:
    """Closure of per-group lists without recursion: every earlier row of a group reaches every later one."""
    ranked = rows.select(group, F.col(key).alias("node"), F.row_number().over(Window.partitionBy(group).orderBy(*order)).alias("rank"))
    a = ranked.select(group, F.col("node").alias("src"), F.col("rank").alias("from"))
    b = ranked.select(group, F.col("node").alias("dst"), F.col("rank").alias("to"))
    return a.join(b, group).where(F.col("from") < F.col("to")).select("src", "dst")


def power(edges: DataFrame, k: int, policy: LayoutPolicy | None = None) -> DataFrame:
    """Pairs joined by a walk of exactly k edges, by squaring."""
    if k < 1:
        raise ValueError("the zeroth power is the identity, which needs a node set")
    run = _Run("power", policy or LayoutPolicy(), True, False)
    square, out = run.keep(edges.select("src", "dst").distinct()), None
    while k:
        if k & 1:
            out = square if out is None else run.keep(run.compose(out, square))
        k >>= 1
        if k:
            square = run.keep(run.compose(square, square))
    run.close(edges.sparkSession)
    return out.df


def power_profile(edges: DataFrame, most: int | None = None, policy: LayoutPolicy | None = None) -> list[tuple[int, int]]:
    """(k, number of pairs joined by a walk of exactly k edges) until a power is empty or k is ``most``."""
    run = _Run("profile", policy or LayoutPolicy(), True, False)
    a = last = run.keep(edges.select("src", "dst").distinct())
    out = []
    while last.rows and (most is None or len(out) < most):
        out.append((len(out) + 1, last.rows))
        last = run.keep(run.compose(last, a))
    run.close(edges.sparkSession)
    return out


def depth(edges: DataFrame, most: int | None = None) -> int:
    """The last non-empty power; for cyclic relations give ``most``."""
    return len(power_profile(edges, most))
