"""Exact top-k search by inner product with two cover trees.

Queries and data are indexed together: centres from the top of one cover tree, over a bounded sample, give cells, and every row goes to
the cell of its nearest centre, with its distance from it. So each cell has exact covering radii, one for its queries
and one for its candidates. Queries first meet a block of candidates of their own cell, which gives each a k-th best score. After
that a query is sent on only to cells that centres and radii allow to hold a score as good as that: first tested for all
queries of a cell by the worst of their k-th scores, then for each query. Within a block both sides are arranged as cover
trees, and pairs of nodes are visited best bound first and dropped by the same test. Ties go to smaller ids, so equal
bounds are never dropped.

Data without structure (independent directions in many dimensions) leave nothing to drop: every query then meets every block, a product
of two matrices at a time, in bounded memory.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from recurra.llm.common import put, shuffle_partitions
from recurra.shipping import ship

#: In place of an id where fewer than k candidates exist; no id of a table may be this number.
NONE = np.iinfo(np.int64).max
_LOWEST = np.iinfo(np.int64).min


def _apart(points: np.ndarray, to: np.ndarray) -> np.ndarray:
    return np.sqrt(((points - to) ** 2).sum(axis=1))


class CoverTree:
    """A cover tree in arrays. Points are reordered so that each node has a range of them, its centre first.

    Nesting: the first child of a node has its centre. Covering: a child's points are within its parent's radius / ``base`` of
    its centre. Separation: centres of siblings are farther apart than that. A node of up to ``leaf`` points, of
    equal points, or whose points would need more than one centre for each ``leaf`` / 2 of them (all far apart: nothing to gain
    from going on) is a leaf.
    """

    def __init__(self, points: np.ndarray, leaf: int = 32, base: float = 1.3):
        self.order = np.arange(len(points))
        self.base = base
        radius: list[float] = []
        self.range: list[tuple[int, int]] = []
        self.children: list[list[int]] = []
        todo = [(0, len(points), -1)]
        while todo:
            low, high, parent = todo.pop()
            own = points[self.order[low:high]]
            apart = _apart(own, own[0])
            node = len(radius)
            radius.append(float(apart.max()))
            self.range.append((low, high))
            self.children.append([])
            if parent >= 0:
                self.children[parent].append(node)
            if high - low <= leaf or radius[-1] == 0:
                continue
            which = self._cover(own, apart, radius[-1] / base, max(2, 2 * (high - low) // leaf))
            if which is None:
                continue
            which, first = which
            turn = np.lexsort((~first, which))
            self.order[low:high] = self.order[low:high][turn]
            cuts = np.searchsorted(which[turn], np.arange(which.max() + 2))
            # The last one put on the list is taken first: the child with the node's own centre.
            todo += [(low + int(x), low + int(y), node) for x, y in zip(cuts[:-1], cuts[1:], strict=True)][::-1]
        self.radii = np.array(radius)
        self.heads = np.array([low for low, _ in self.range])
        self.centres = points[self.order[self.heads]]
        self.norms = np.sqrt((self.centres**2).sum(axis=1))

    @staticmethod
    def _cover(own: np.ndarray, apart: np.ndarray, reach: float, most: int) -> tuple[np.ndarray, np.ndarray] | None:
        """Nearest of centres that are more than ``reach`` apart and leave no point farther off, and which points are centres."""
        best, which, first = apart.copy(), np.zeros(len(own), np.int64), np.zeros(len(own), bool)
        first[0] = True
        for k in range(1, most + 1):
            pick = int(best.argmax())
            if best[pick] <= reach:
                return which, first
            first[pick] = True
            d = _apart(own, own[pick])
            nearer = d < best
            best[nearer], which[nearer] = d[nearer], k
        return None

    def cut_at(self, most: int) -> np.ndarray:
        """Positions in ``order`` of the centres of up to ``most`` nodes that cover all points, widest nodes split first."""
        nodes = [0]
        while True:
            inner = [x for x in nodes if self.children[x]]
            if not inner:
                break
            wide = max(inner, key=lambda x: self.radii[x])
            if len(nodes) - 1 + len(self.children[wide]) > most:
                break
            nodes.remove(wide)
            nodes += self.children[wide]
        return self.heads[nodes]


def dual_search(query_ids: np.ndarray, queries: np.ndarray, ids: np.ndarray, points: np.ndarray, k: int, floors: np.ndarray | None = None, leaf: int = 32, tree: CoverTree | None = None) -> tuple[np.ndarray, np.ndarray, int]:
    """The ``k`` best ids and scores of each query, by score and then smaller id, and the number of pairs scored; ``NONE`` fills up.

    Vectors are integers. Sums are taken in floats while they are exact there, else in 64-bit integers. Candidates below a
    query's ``floors`` may be left out. ``tree`` is that of ``points``, where it is at hand.
    """
    wide = float(np.abs(queries).max(initial=0)) * float(np.abs(points).max(initial=0)) * max(1, queries.shape[1])
    exact = np.float64 if wide < 2**53 else np.int64
    q, p = queries.astype(np.float64), points.astype(np.float64)
    left, right = CoverTree(q, leaf), tree or CoverTree(p, leaf)
    q_ids, p_ids = query_ids[left.order], ids[right.order]
    q_exact, p_exact = queries[left.order].astype(exact), points[right.order].astype(exact)
    worst = np.full(len(q_ids), -np.inf) if floors is None else np.where(floors == _LOWEST, -np.inf, floors.astype(np.float64))[left.order]
    best = np.full((len(q_ids), k), _LOWEST, np.int64)
    named = np.full((len(q_ids), k), NONE, np.int64)
    q_float, lengths = q[left.order], np.sqrt((q[left.order] ** 2).sum(axis=1))
    scored = 0

    def bounds(a: int, bs: np.ndarray) -> np.ndarray:
        slack = 1e-6 + 1e-9 * wide
        return right.centres[bs] @ left.centres[a] + left.radii[a] * right.norms[bs] + right.radii[bs] * (left.norms[a] + left.radii[a]) + slack

    def hopeful(a: int, b: int) -> np.ndarray:
        """Queries of a leaf, each as a node without extent, that the other node may still serve."""
        q0, q1 = left.range[a]
        reach = q_float[q0:q1] @ right.centres[b] + right.radii[b] * lengths[q0:q1] + 1e-6 + 1e-9 * wide
        return q0 + np.flatnonzero(reach >= worst[q0:q1])

    def base(b: int, rows: np.ndarray) -> None:
        nonlocal scored
        p0, p1 = right.range[b]
        scored += len(rows) * (p1 - p0)
        scores = (q_exact[rows] @ p_exact[p0:p1].T).astype(np.int64)
        scores[q_ids[rows, None] == p_ids[None, p0:p1]] = _LOWEST
        least = np.where(np.isfinite(worst[rows]), worst[rows], float(_LOWEST)).astype(np.int64)
        if scores.shape[1] > k:  # its own k-th best is a floor, too
            least = np.maximum(least, np.partition(scores, -k, axis=1)[:, -k])
        high = (scores >= least[:, None]) & (scores > _LOWEST)
        for row in np.flatnonzero(high.any(axis=1)):
            at, own = np.flatnonzero(high[row]), int(rows[row])
            all_scores, all_ids = np.concatenate((best[own], scores[row, at])), np.concatenate((named[own], p_ids[p0 + at]))
            turn = np.lexsort((all_ids, ~all_scores))[:k]
            best[own], named[own] = all_scores[turn], all_ids[turn]
            if named[own, -1] != NONE:
                worst[own] = max(worst[own], float(best[own, -1]))

    todo = [(float(bounds(0, np.array([0]))[0]), 0, 0)]
    while todo:
        bound, a, b = todo.pop()
        q0, q1 = left.range[a]
        if bound < worst[q0:q1].min():
            continue
        parts = left.children[a]
        if not parts:
            rows = hopeful(a, b)
            if not len(rows):
                continue
            if not right.children[b]:
                base(b, rows)
                continue
        if parts and (not right.children[b] or left.radii[a] >= right.radii[b]):
            todo += sorted((float(bounds(c, np.array([b]))[0]), c, b) for c in parts)
        else:
            below = np.array(right.children[b])
            todo += sorted(zip(bounds(a, below).tolist(), [a] * len(below), below.tolist(), strict=True))
    back = np.empty(len(q_ids), np.int64)
    back[left.order] = np.arange(len(q_ids))
    return named[back], best[back], scored


def enough(vectors: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Rows, by id, that may be among the ``k`` best of a query of any id: of equal vectors the ``k`` of least id that are not its own."""
    order = np.argsort(ids, kind="stable")
    _, same = np.unique(vectors[order], axis=0, return_inverse=True)
    turn = order[np.argsort(same.ravel(), kind="stable")]
    group, own = np.sort(same.ravel(), kind="stable"), ids[turn]
    at = np.arange(len(turn))
    rank = at - np.searchsorted(group, group)
    fresh = np.concatenate(([True], (group[1:] != group[:-1]) | (own[1:] != own[:-1])))
    nth = at - np.maximum.accumulate(np.where(fresh, at, 0)) + 1
    # The most rows of one id up to here, within the group; those before this row may all be a query's own.
    most = np.maximum.accumulate(group * (len(turn) + 1) + nth) - group * (len(turn) + 1)
    before = np.concatenate(([0], most[:-1]))
    before[rank == 0] = 0
    return np.sort(turn[rank - before < k])


def _floats(column: pa.Array, rows: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(rows, -1)


def _assign(centres):
    """Cell of the nearest centre of the same length, and the distance from it; cell -1 where no centre has that length."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by_dim = centres.value
        for batch in batches:
            lengths = batch.column(1).value_lengths().to_numpy(zero_copy_only=False)
            cell, apart = np.full(batch.num_rows, -1), np.zeros(batch.num_rows)
            for dim in np.unique(lengths):
                if int(dim) in by_dim:
                    first, points = by_dim[int(dim)]
                    rows = np.flatnonzero(lengths == dim)
                    own = _floats(batch.column(1).take(pa.array(rows)), len(rows))
                    for at in range(0, len(rows), 1024):
                        part = own[at : at + 1024]
                        squares = (part**2).sum(axis=1)[:, None] + (points**2).sum(axis=1)[None] - 2 * part @ points.T
                        nearest = squares.argmin(axis=1)
                        cell[rows[at : at + 1024]] = first + nearest
                        apart[rows[at : at + 1024]] = np.sqrt(((part - points[nearest]) ** 2).sum(axis=1))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cell.astype(np.int32)), pa.array(apart)], ["vec_id", "embedding", "cell", "apart"])

    return run


def _bound(queries: np.ndarray, reach: np.ndarray, points: np.ndarray, radii: np.ndarray) -> np.ndarray:
    """Largest inner product of anything within ``reach`` of a query with anything within ``radii`` of a point."""
    lengths, norms = np.sqrt((queries**2).sum(axis=1)), np.sqrt((points**2).sum(axis=1))
    out = queries @ points.T + reach[:, None] * norms[None] + radii[None] * (lengths + reach)[:, None]
    return out + 1e-6 + 1e-9 * (np.abs(out) + lengths[:, None] * norms[None])


def _send(plan):
    """Cells in which a query may still find something, given its floor and those of its cell."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        centres, radii, allowed = plan.value
        for batch in batches:
            lengths = batch.column(1).value_lengths().to_numpy(zero_copy_only=False)
            cell = batch.column(2).to_numpy()
            floors = batch.column(3).to_numpy()
            to = [np.full(1, -1)] * batch.num_rows  # vectors of a length without centres are all in cell -1
            for dim, (first, points) in centres.items():
                rows = np.flatnonzero((lengths == dim) & (cell >= 0))
                if len(rows):
                    own = _floats(batch.column(1).take(pa.array(rows)), len(rows))
                    near = _bound(own, np.zeros(len(rows)), points, radii[first : first + len(points)])
                    good = allowed[dim][cell[rows] - first] & ((near >= floors[rows, None]) | (floors[rows, None] == _LOWEST))
                    for row, one in zip(rows, good, strict=True):
                        to[row] = first + np.flatnonzero(one)
            ends = np.cumsum([0, *map(len, to)]).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([*to, np.zeros(0, int)]).astype(np.int32)))
            yield pa.RecordBatch.from_arrays([*batch.columns, lists], ["vec_id", "embedding", "home", "floor", "own", "cells"])

    return run


def _search(k: int, group: int):
    """Rows sorted by (cell, part, length, candidates before queries): a block is held, its queries pass by ``group`` at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held, block, waiting = None, [], None, []

        def answer() -> Iterator[pa.RecordBatch]:
            nonlocal block, waiting, held
            if waiting and held and block is None:
                whole = pa.Table.from_batches(held).combine_chunks()
                ids = whole.column("vec_id").to_numpy()
                points = _floats(whole.column("embedding").chunk(0), len(ids))
                keep = enough(points, ids, k)
                block, held = (ids[keep], points[keep], CoverTree(points[keep])), held[:1]
            if waiting and block:
                asked = pa.Table.from_batches(waiting).combine_chunks()
                ids, floors = asked.column("vec_id").to_numpy(), asked.column("floor").to_numpy()
                found, scores, _ = dual_search(ids, _floats(asked.column("embedding").chunk(0), len(ids)), block[0], block[1], k, floors, tree=block[2])
                rows = np.nonzero(found != NONE)
                yield pa.RecordBatch.from_arrays([pa.array(ids[rows[0]]), pa.array(found[rows]), pa.array(scores[rows])], ["query_id", "vec_id", "score"])
            waiting = []

        for batch in batches:
            keys = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(4)]
            turn = np.zeros(batch.num_rows, bool)
            for key in keys:
                turn[1:] |= key[1:] != key[:-1]
            cuts = [0, *np.flatnonzero(turn).tolist(), batch.num_rows] if batch.num_rows else [0]
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                key = tuple(int(x[a]) for x in keys[:3])
                if key != at:
                    yield from answer()
                    at, held, block = key, [], None
                if not keys[3][a]:
                    held.append(batch.slice(a, b - a))
                    continue
                for row in range(a, b, group):
                    waiting.append(batch.slice(row, min(group, b - row)))
                    if sum(x.num_rows for x in waiting) >= group:
                        yield from answer()
        yield from answer()

    return run


def top_k(embeddings: DataFrame, *, k: int = 5, every: int = 50, scale: float = 256.0, block: int = 8192, cells: int = 1024, sample: int = 4096, group: int = 512) -> DataFrame:
    """The ``k`` highest integer inner products of each query: ``query_id, rank, vec_id, score``.

    ``embeddings``: ``vec_id`` (long) and ``embedding`` (array of numbers), each component x taken as floor(scale x x). Queries are
    the rows whose id is divisible by ``every``; candidates all rows of another id and of the same length. Ties go to smaller
    ids; fewer candidates give fewer rows. Vectors that are null or hold null or non-finite components, and null ids,
    take no part. Repeated ids are candidates each; a repeated query id asks once, with the least of its vectors. An empty table gives no rows.

    At most ``cells`` centres come from ``sample`` rows (those of least id hash); that bounds what is broadcast and has no influence
    on the result. Cells are parted into blocks of about ``block`` candidates, and ``group`` queries are held at a time.
    """
    spark = embeddings.sparkSession
    ship(spark)
    x = F.col("embedding")
    good = F.col("vec_id").isNotNull() & x.isNotNull() & ~F.exists(x, lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    rows = embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), x.cast("array<double>").alias("embedding")).where(good & (F.size("embedding") > 0))
    rows = rows.withColumn("embedding", F.transform("embedding", lambda v: F.floor(v * F.lit(scale)).cast("double")))
    n = rows.select("vec_id").count()
    some = rows.orderBy(F.xxhash64("vec_id"), "vec_id", "embedding").limit(sample).collect()
    by_dim: dict[int, list] = {}
    for r in some:
        by_dim.setdefault(len(r.embedding), []).append(r.embedding)
    wanted = max(1, min(cells, n // 1024))
    centres, first = {}, 0
    for dim, points in sorted(by_dim.items()):
        own = np.array(points, np.float64)
        tree = CoverTree(own, leaf=4)
        picked = own[tree.order[tree.cut_at(max(1, wanted * len(points) // len(some)))]]
        if len(picked) == 1 and wanted > 1:  # all far apart: any centres are as good
            picked = own[: max(1, wanted * len(points) // len(some))]
        if first + len(picked) <= cells:
            centres[dim] = (first, picked)
            first += len(picked)
    placed = rows.mapInArrow(_assign(spark.sparkContext.broadcast(centres)), "vec_id long, embedding array<double>, cell int, apart double")
    # Candidates are dealt by their place, not by id: one id may be repeated very often.
    placed = put(placed.withColumn("row", F.monotonically_increasing_id()))
    is_query = F.pmod("vec_id", F.lit(every)) == 0
    stats = placed.groupBy("cell").agg(F.count(F.lit(1)).alias("n"), F.max("apart").alias("far"), F.max(F.when(is_query, F.col("apart"))).alias("far_query")).collect()  # one row for each cell
    radii, reach, parts = np.zeros(first), np.full(first, -1.0), {}
    for r in stats:
        parts[r.cell] = max(1, -(-r.n // block))
        if r.cell >= 0:
            radii[r.cell], reach[r.cell] = r.far, -1.0 if r.far_query is None else r.far_query
    sizes = spark.createDataFrame([(c, p) for c, p in parts.items()], "cell int, parts int")
    tasks = max(shuffle_partitions(spark), min(sum(parts.values()), 20_000))

    def meet(asked: DataFrame) -> DataFrame:
        """``asked``: cell, part, vec_id, embedding, home, floor."""
        dim, none = F.size("embedding").alias("dim"), F.lit(_LOWEST).alias("floor")
        own = placed.join(F.broadcast(sizes), "cell").select("cell", F.pmod("row", F.col("parts")).cast("int").alias("part"), dim, F.lit(False).alias("asks"), F.lit(-1).alias("home"), none, "vec_id", "embedding")
        both = own.union(asked.select("cell", "part", dim, F.lit(True), "home", "floor", "vec_id", "embedding"))
        dealt = both.repartition(tasks, "cell", "part").sortWithinPartitions("cell", "part", "dim", "asks", "home")
        return dealt.mapInArrow(_search(k, group), "query_id long, vec_id long, score long")

    queries = placed.where(is_query).groupBy("vec_id").agg(F.min(F.struct(F.size("embedding"), "embedding", "cell")).alias("q")).select("vec_id", "q.embedding", "q.cell")
    homed = put(queries.join(F.broadcast(sizes), "cell").select("cell", F.pmod(F.xxhash64("vec_id"), F.col("parts")).cast("int").alias("part"), "vec_id", "embedding", F.col("cell").alias("home")))
    found = put(meet(homed.withColumn("floor", F.lit(_LOWEST))))
    if sum(parts.values()) > 1:
        reached = found.groupBy("query_id").agg(F.count(F.lit(1)).alias("n"), F.min("score").alias("least")).where(F.col("n") >= k).select(F.col("query_id").alias("vec_id"), "least")
        floored = put(homed.join(reached, "vec_id", "left").select("vec_id", "embedding", "home", F.coalesce("least", F.lit(_LOWEST)).alias("floor"), F.col("part").alias("own")))
        worst = np.full(first, -np.inf)
        for r in floored.where("home >= 0").groupBy("home").agg(F.min("floor").alias("worst")).collect():  # one row for each cell
            worst[r.home] = -np.inf if r.worst == _LOWEST else r.worst
        allowed = {d: _bound(points, np.maximum(reach[at : at + len(points)], 0), points, radii[at : at + len(points)]) >= worst[at : at + len(points), None] for d, (at, points) in centres.items()}
        plan = spark.sparkContext.broadcast((centres, radii, allowed))
        sent = floored.mapInArrow(_send(plan), "vec_id long, embedding array<double>, home int, floor long, own int, cells array<int>")
        wide = sent.withColumn("cell", F.explode("cells")).join(F.broadcast(sizes), "cell").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
        found = found.union(meet(wide.where("cell <> home OR part <> own")))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: cast(floor(256 * x::DOUBLE) AS BIGINT)) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, p.vec_id, cast(list_sum(list_transform(list_zip(q.e, p.e), lambda z: z[1] * z[2])) AS BIGINT) AS score
  FROM (SELECT * FROM v WHERE vec_id % 50 = 0) q JOIN v p ON p.vec_id <> q.vec_id AND len(p.e) = len(q.e)
), r AS (SELECT *, cast(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
