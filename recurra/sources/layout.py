"""Where intermediate relations live: materialised rounds with counts, keyed copies, segments, the broadcast test."""

from __future__ import annotations

import json
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class LayoutPolicy:
    """``store``: ``checkpoint`` (files in the shared checkpoint folder) or ``parquet`` (a table per round, resumable).

    A side is broadcast only when its counted rows are at most ``broadcast_rows``; beyond that the join is shuffled with ``hint``
    (``merge``, ``shuffle_hash`` or none), and a relation that serves several products is kept once as a table in ``buckets`` buckets of
    its key (0: as many as shuffle partitions; ``keyed`` turns that off). ``rows_per_task``: rows that a task reads, or that a
    product is expected to give it. ``compact``: segments of an answer that are rewritten as one. ``resume``: a folder in which
    step-by-step closures leave each round with a manifest, and from which they go on.
    """

    store: str = "checkpoint"
    path: str | None = None
    broadcast_rows: int = 200_000
    hint: str | None = None
    compact: int = 8
    rows_per_task: int = 250_000
    keyed: bool = True
    buckets: int = 0
    resume: str | None = None


@dataclass
class Rel:
    """A materialised relation, its number of rows, a bound of the pairs of one source (0: not known), and copies by key."""

    df: DataFrame
    rows: int
    fan: int = 0
    copies: dict[str, DataFrame] = field(default_factory=dict)


def scratch(spark: SparkSession) -> str:
    """The shared checkpoint folder; a local one of our own only where the session names none."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="recurra-"))
    return context.getCheckpointDir()


def materialise(df: DataFrame, policy: LayoutPolicy | None = None, name: str = "round") -> Rel:
    """Compute once, cut the lineage, and count in the same job."""
    policy = policy or LayoutPolicy()
    seen = Observation()
    watched = df.observe(seen, F.count(F.lit(1)).alias("n"))
    home = scratch(df.sparkSession)
    if policy.store == "checkpoint":
        out = watched.checkpoint(eager=True)
    else:
        where = f"{policy.path or home}/{name}-{uuid.uuid4().hex}"
        watched.write.parquet(where)
        out = df.sparkSession.read.schema(df.schema).parquet(where)
    n = int(seen.get["n"])
    # Rounds start small: as many tasks as their rows need, not one for every shuffle partition, read them next time.
    tasks = max(1, -(-n // policy.rows_per_task))
    return Rel(out.coalesce(tasks) if out.rdd.getNumPartitions() > tasks else out, n) if policy.store == "checkpoint" else Rel(out, n)


def small(rel: Rel, policy: LayoutPolicy) -> DataFrame:
    """The relation, marked for broadcast if its counted size allows it, else with the policy's join hint."""
    if rel.rows <= policy.broadcast_rows:
        return F.broadcast(rel.df)
    return rel.df.hint(policy.hint) if policy.hint else rel.df


@dataclass
class Segments:
    """An answer as a list of disjoint segments: appended to, never rewritten but when many are compacted."""

    policy: LayoutPolicy
    parts: list[Rel] = field(default_factory=list)

    def append(self, rel: Rel) -> None:
        if rel.rows:
            self.parts.append(rel)
            if len(self.parts) > self.policy.compact and self.policy.compact > 1:
                self.parts = [materialise(self.df(), self.policy, "compact")]

    def df(self) -> DataFrame:
        out = self.parts[0].df
        for p in self.parts[1:]:
            out = out.union(p.df)
        return out

    @property
    def rows(self) -> int:
        return sum(p.rows for p in self.parts)

    def without_known(self, rel: Rel) -> DataFrame:
        """The rows of ``rel`` whose pair no segment holds. The answer is read, not shuffled, while ``rel`` is small."""
        if not self.parts or not rel.rows:
            return rel.df
        keys = Rel(rel.df.select("src", "dst"), rel.rows)
        if rel.rows <= self.policy.broadcast_rows:
            known = self.df().select("src", "dst").join(small(keys, self.policy), ["src", "dst"], "left_semi")
            return rel.df.join(F.broadcast(known), ["src", "dst"], "left_anti")  # at most rel.rows rows
        return rel.df.join(self.df().select("src", "dst"), ["src", "dst"], "left_anti")


def keyed_copy(edges: DataFrame, key: str, name: str, buckets: int) -> DataFrame:
    """A bucketed and sorted table, one file a bucket: later joins on the key find it in place, also with adaptive execution."""
    spark = edges.sparkSession
    edges.repartition(buckets, key).write.mode("overwrite").format("parquet").bucketBy(buckets, key).sortBy(key).saveAsTable(name)
    return spark.table(name)


def two_way(edges: DataFrame, name: str, buckets: int) -> tuple[DataFrame, DataFrame]:
    """Copies keyed by ``src`` and by ``dst``, for squaring a large power without shuffling it again."""
    return keyed_copy(edges, "src", f"{name}_by_src", buckets), keyed_copy(edges, "dst", f"{name}_by_dst", buckets)


@contextmanager
def co_partitioned(spark: SparkSession) -> Iterator[None]:
    """Within: joins on all columns accept data keyed by some of them."""
    name = "spark.sql.requireAllClusterKeysForCoPartition"
    before = spark.conf.get(name, "true")
    spark.conf.set(name, "false")
    try:
        yield
    finally:
        spark.conf.set(name, before)


class SegmentStore:
    """Segments on reliable storage with a manifest, so a failed run resumes at its last complete round.

    Everything goes through Spark's file readers and writers: the folder may be in any store that Spark reads.
    """

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def _fs(self):
        jvm = self.spark.sparkContext._jvm
        where = jvm.org.apache.hadoop.fs.Path(self.path)
        return jvm, where, where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def append(self, df: DataFrame, **about) -> Rel:
        round_ = len(self.manifest())
        df.write.mode("overwrite").parquet(f"{self.path}/round={round_}")
        back = self.spark.read.schema(df.schema).parquet(f"{self.path}/round={round_}")
        rows = back.count()
        entry = json.dumps({"round": round_, "rows": rows, **about})
        self.spark.createDataFrame([(entry,)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.path}/manifest/{round_:06d}")
        return Rel(back, rows)

    def manifest(self) -> list[dict]:
        jvm, where, fs = self._fs()
        if not fs.exists(jvm.org.apache.hadoop.fs.Path(where, "manifest")):
            return []
        found = self.spark.read.text(f"{self.path}/manifest/*").collect()
        return sorted((json.loads(r.value) for r in found), key=lambda e: e["round"])

    def read(self, rounds: list[int] | None = None) -> DataFrame:
        """All segments, or some of them: the others' files are not listed."""
        every = [e["round"] for e in self.manifest()]
        chosen = every if rounds is None else [r for r in every if r in rounds]
        return self.spark.read.parquet(*(f"{self.path}/round={r}" for r in chosen))
