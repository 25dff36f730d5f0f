"""Shared parts: tables, the shared scratch folder, Arrow batches in bounded slices, word hashes, components."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import suppress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from recurra.shipping import ship

#: Bytes of text that one step of a vectorised kernel looks at; bounds the memory of a Python worker.
SLICE_BYTES = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Use the cluster's ``spark.checkpoint.dir``; only where none is set (tests) make a local one."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        configured = spark.conf.get("spark.checkpoint.dir", None)
        if not configured and not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(configured or tempfile.mkdtemp(prefix="recurra-checkpoint-"))


def release(df: DataFrame) -> None:
    """Remove the shuffle files of an action on ``df`` that is over; should they be wanted again, they are computed again. Spark
    does so by itself only when the driver happens to collect its garbage, which it may not do within a whole stage."""
    plan, cleaner = df._jdf.queryExecution().executedPlan(), df.sparkSession.sparkContext._jsc.sc().cleaner()
    if cleaner.isDefined() and plan.getClass().getSimpleName() == "AdaptiveSparkPlanExec":
        for shuffle in list(plan.context().shuffleIds().keySet()):
            cleaner.get().doCleanupShuffle(shuffle, False)


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared checkpoint folder; survives lost executors, unlike a local checkpoint."""
    ensure_checkpoint_dir(df.sparkSession)
    out = df.checkpoint(eager=True)
    release(df)
    return out


def rows_of(df: DataFrame) -> list[Row]:
    """Collect a few rows."""
    rows = df.collect()
    release(df)
    return rows


def write(df: DataFrame, where: str) -> None:
    """Write a Parquet table and remove the shuffle files that it took."""
    conf, name = df.sparkSession.conf, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = conf.get(name, "false")
    conf.set(name, "true")
    try:
        df.write.parquet(where)
    finally:
        conf.set(name, before)


def put(df: DataFrame, made: list[str] | None = None) -> DataFrame:
    """The same as a Parquet table in that folder: for wide rows, which a checkpoint would keep uncompressed. ``made`` gets its path."""
    ensure_checkpoint_dir(df.sparkSession)
    where = f"{df.sparkSession.sparkContext.getCheckpointDir()}/table-{uuid.uuid4().hex}"
    write(df, where)
    if made is not None:
        made.append(where)
    return df.sparkSession.read.schema(df.schema).parquet(where)


def forget(spark: SparkSession, made: list[str]) -> None:
    """Remove tables that ``put`` made; nothing that is still to run may read them. Spark cleans up checkpoints only."""
    for where in made:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(where)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    made.clear()


def drop(*cuts: DataFrame) -> None:
    """Remove checkpoints that ``cut`` made, as ``forget`` does tables."""
    for df in cuts:
        where = df._jdf.queryExecution().analyzed().rdd().getCheckpointFile()
        if where.isDefined():
            forget(df.sparkSession, [where.get()])


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


# --- Arrow text columns -------------------------------------------------------------------------------------------


def text_buffer(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes (UTF-8) and row bounds of a string or binary column without copying; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    bounds = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if data is None or len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[bounds[0] : bounds[-1]], bounds - bounds[0]


def give_back() -> None:
    """Return freed memory to the system: workers stay for later tasks, and several share an executor."""
    with suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut batches so that each slice holds about ``limit`` bytes of text, or one longer row."""
    for batch in batches:
        _, bounds = text_buffer(batch.column(batch.schema.get_field_index(text)))
        row = 0
        while row < batch.num_rows:
            end = max(row + 1, int(np.searchsorted(bounds, bounds[row] + limit, "right")) - 1)
            yield batch.slice(row, end - row)
            row = end
    give_back()


# --- words and shingles -------------------------------------------------------------------------------------------

_MULTIPLIER = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_MULTIPLIER, -1, 1 << 64)
_LANES = np.array([0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3], np.uint64)
_powers: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, applied to each element."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _byte_values(fold: bool) -> np.ndarray:
    codes = np.arange(256, dtype=np.uint64)
    if fold:
        codes[65:91] += np.uint64(32)
    return mix(codes + np.uint64(0x632BE59BD9B4E019))


_FOLDED, _EXACT = _byte_values(True), _byte_values(False)
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def _power(kind: str, base: int, n: int) -> np.ndarray:
    have = _powers.get(kind)
    if have is None or len(have) < n:
        size = 1 << max(12, (n - 1).bit_length())
        out = np.empty(size, np.uint64)
        out[0] = 1
        done = 1
        while done < size:
            out[done : 2 * done] = out[:done] * np.uint64(pow(base, done, 1 << 64))
            done *= 2
        _powers[kind] = have = out
    return have[:n]


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold: bool = True) -> np.ndarray:
    """64-bit hashes of byte spans, equal for equal content; ``fold`` lower-cases A-Z."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    sums = np.empty(len(data) + 1, np.uint64)
    sums[0] = 0
    np.cumsum((_FOLDED if fold else _EXACT)[data] * _power("up", _MULTIPLIER, len(data)), out=sums[1:])
    return mix((sums[ends] - sums[starts]) * _power("down", _INVERSE, len(data) + 1)[starts])


#: All ASCII but letters and digits.
MARKS = np.ones(256, bool)
MARKS[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = False


def word_spans(data: np.ndarray, bounds: np.ndarray, between: np.ndarray = _SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of words ``[^\\x20\\x09-\\x0D]+`` (or of runs without bytes of ``between``) and the number of words of each row."""
    n = len(data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(bounds) - 1, np.int64)
    inside = ~between[data]
    first = np.zeros(n + 1, bool)
    first[bounds] = True
    before = np.concatenate(([False], inside[:-1]))
    after = np.concatenate((inside[1:], [False]))
    starts = np.flatnonzero(inside & (~before | first[:n]))
    ends = np.flatnonzero(inside & (~after | first[1:])) + 1
    counts = np.diff(np.searchsorted(starts, bounds))
    return starts, ends, counts


def shingles(words: np.ndarray, counts: np.ndarray, size: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of ``size``-word shingles in row order (a shorter row: its whole sequence) and their number by row."""
    total = len(words)
    if not total:
        return np.zeros(0, np.uint64), np.zeros(len(counts), np.int64)
    offsets = np.cumsum(counts) - counts
    inside = np.arange(total) - np.repeat(offsets, counts)
    length = np.repeat(counts, counts)
    take = np.flatnonzero(inside <= np.maximum(length - size, 0))
    padded = np.concatenate((words, np.zeros(size, np.uint64)))
    room = (length - inside)[take]
    sums = np.zeros(len(take), np.uint64)
    for k in range(size):
        part = padded[take + k] * _LANES[k % 5] + np.uint64(k // 5)
        sums += part if k == 0 else np.where(room > k, part, np.uint64(0))
    sums += np.where(length[take] < size, length[take].astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0))
    return mix(sums), np.where(counts > 0, np.maximum(counts - size + 1, 1), 0)


# --- connected components -----------------------------------------------------------------------------------------


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Replace the edges of each batch by a forest of stars on their smallest nodes."""
    for batch in batches:
        a, b = (np.asarray(batch.column(k).to_numpy(zero_copy_only=False), np.int64) for k in (0, 1))
        if not len(a):
            continue
        nodes, inverse = np.unique(np.concatenate((a, b)), return_inverse=True)
        root = star_roots(len(nodes), inverse[: len(a)], inverse[len(a) :])
        own = root != np.arange(len(nodes))
        yield pa.RecordBatch.from_arrays([pa.array(nodes[own]), pa.array(nodes[root[own]])], ["a", "b"])


def star_roots(n: int, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Smallest index reachable from each of ``n`` nodes over the given edges (vectorised hooking and jumping)."""
    root = np.arange(n)
    while True:
        low = np.minimum(root[left], root[right])
        before = root.copy()
        np.minimum.at(root, root[left], low)
        np.minimum.at(root, root[right], low)
        while True:
            jumped = root[root]
            if np.array_equal(jumped, root):
                break
            root = jumped
        if np.array_equal(before, root):
            return root


def components(edges: DataFrame, reduced: bool = False) -> DataFrame:
    """Components of an undirected graph: columns ``a``, ``b`` (long) to ``node``, ``root`` (smallest node).

    Alternates the two star operations until nothing changes; each round is a shuffle of at most the edges, pre-reduced
    to a forest within each task (``reduced``: the edges come so already). Nothing is collected. Nodes without an edge do not appear; a self edge gives none.
    """
    forest = "a long, b long"
    given = edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).where("a <> b")
    now = cut(given if reduced else given.mapInArrow(_forest, forest))
    while True:
        # Large star: each node's larger neighbours (and, by the small star, itself) hang on its smallest neighbour.
        both = now.select("a", "b").union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        # Written out, so that the join shuffles both sides and a node with very many neighbours can be split.
        low = cut(both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("low")))
        hung = both.join(low, "a").where("b <> low").select(F.col("b").alias("a"), F.col("low").alias("b"))
        mine = low.where("a <> low").select("a", F.col("low").alias("b"))
        after = cut(hung.union(mine).where("a > b").distinct())
        drop(now, low)
        # Done when every node points to one root, and no root points on.
        stars = after.groupBy("a").agg(F.count(F.lit(1)).alias("n"), F.min("b").alias("b"))
        roots = after.select(F.col("b").alias("a")).distinct()
        bad = stars.join(roots.withColumn("is_root", F.lit(True)), "a", "left").where("n > 1 OR is_root").limit(1)
        now = after
        if not rows_of(bad):
            break
        now = cut(after.mapInArrow(_forest, forest))
        drop(after)
    named = now.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return named.union(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
