"""Edges as a stream: chains with state, late edges, windows, repeats, and a closure that follows. Insert only."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from recurra.operators.closure import closure
from recurra.sources.layout import LayoutPolicy, Rel, Segments, materialise, scratch
from recurra.sources.relations import two_steps


class IncrementalClosure:
    """A closure S that takes batches of edges; use ``on_batch`` with ``foreachBatch``.

    New walks alternate between old ones and new edges. Each new edge is first widened to (walk to its start or nothing, edge, walk from its
    end or nothing), of which the closure is the new part: S + D* with D = (1 + S) . edges . (1 + S).
    """

    def __init__(self, policy: LayoutPolicy | None = None, method: str = "minimal"):
        self.policy, self.method = policy or LayoutPolicy(), method
        self.answer = Segments(self.policy)

    def add(self, edges: DataFrame) -> int:
        """Take a batch of edges; the number of pairs that are new."""
        fresh = materialise(edges.where("src IS NOT NULL AND dst IS NOT NULL").select("src", "dst").distinct(), self.policy)
        fresh = materialise(self.answer.without_known(fresh), self.policy) if self.answer.parts else fresh
        if not fresh.rows:
            return 0
        wide = fresh.df
        if self.answer.parts:
            known = self.answer.df()
            wide = wide.union(two_steps(known, wide)).distinct()
            wide = materialise(wide.union(two_steps(wide, known)).distinct(), self.policy).df
        grown = closure(wide, self.method, policy=self.policy)
        new = materialise(self.answer.without_known(Rel(grown.df, grown.rows)), self.policy) if self.answer.parts else Rel(grown.df, grown.rows)
        self.answer.append(new)
        return new.rows

    def on_batch(self, batch: DataFrame, _epoch: int) -> None:
        self.add(batch)

    def df(self) -> DataFrame:
        return self.answer.df()


_DAY_MS = 86_400_000


def chain_edges(events: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """Edges from each user's event to the next, by ``ts`` and then id (``user_id, ts, event_id``), whatever batch they come in.

    State holds the last event that went out and those that the watermark has not passed: an earlier one may still come. They go out in
    order once it has. A user's state ends a day after its last event.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last, times, ids = state.get if state.exists else (None, [], [])
        waiting = list(zip(times, ids, strict=True))
        now = state.getCurrentWatermarkMs()
        if not state.hasTimedOut:
            for rows in batches:
                waiting += zip((rows["ts"].astype("int64") // _unit(rows["ts"])).tolist(), rows["event_id"].tolist(), strict=True)
        waiting.sort()
        ready = [e for t, e in waiting if t // 1000 <= now]
        waiting = waiting[len(ready) :]
        if state.hasTimedOut and not ready and not waiting:
            state.remove()
            return
        chain = ([] if last is None else [last]) + ready
        last = chain[-1] if chain else None
        state.update((last, [t for t, _ in waiting], [e for _, e in waiting]))
        state.setTimeoutTimestamp(max(now + 1, waiting[0][0] // 1000 if waiting else now + _DAY_MS))
        if len(chain) > 1:
            yield pd.DataFrame({"src": chain[:-1], "dst": chain[1:]}, dtype="int64")

    timed = events.select("user_id", "ts", "event_id").withWatermark("ts", watermark)
    return timed.groupBy("user_id").applyInPandasWithState(step, "src long, dst long", "last long, times array<long>, ids array<long>", "append", GroupStateTimeout.EventTimeTimeout)


def _unit(ts: pd.Series) -> int:
    """Ticks of a time column in a microsecond."""
    return {"ns": 1000, "us": 1}[getattr(ts.dtype, "unit", "ns")]


def drained(stream: DataFrame) -> DataFrame:
    """What a stream gives until its sources are read to their end, by way of files in the shared folder."""
    home = f"{scratch(stream.sparkSession)}/stream-{uuid.uuid4().hex}"
    run = stream.writeStream.format("parquet").option("path", f"{home}/rows").option("checkpointLocation", f"{home}/state").outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{home}/rows")


def edge_counts(edges: DataFrame, kind: str = "tumbling", size: str = "1 hour", slide: str = "15 minutes", watermark: str = "1 hour") -> DataFrame:
    """Edges by window of their ``ts``: tumbling, sliding or session (``size`` is then the gap, by ``src``)."""
    late = edges.withWatermark("ts", watermark)
    if kind == "session":
        return late.groupBy(F.session_window("ts", size).alias("w"), "src").agg(F.count(F.lit(1)).alias("n")).select("w.start", "w.end", "src", "n")
    window = F.window("ts", size) if kind == "tumbling" else F.window("ts", size, slide)
    return late.groupBy(window.alias("w")).agg(F.count(F.lit(1)).alias("n")).select("w.start", "w.end", "n")


def distinct_edges(edges: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """Repeats of an edge within the watermark go."""
    return edges.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["src", "dst"])


def reached_events(events: DataFrame, closed: DataFrame) -> DataFrame:
    """Stream-static join: what each arriving event reaches in a stored closure."""
    return events.join(closed, F.col("event_id") == F.col("src")).select("event_id", "dst")


def split_late(batch: DataFrame, watermark_ms: int) -> tuple[DataFrame, int]:
    """For ``foreachBatch``: the rows not later than the watermark, and how many were dropped."""
    ms = F.unix_millis("ts")
    return batch.where(ms >= watermark_ms), batch.where(ms < watermark_ms).count()
