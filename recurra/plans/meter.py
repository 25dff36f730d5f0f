"""What a run really costs: shuffle, input, spill and CPU of its stages, and simulated pages."""

from __future__ import annotations

import time
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from recurra.operators.closure import closure
from recurra.plans.cost import CostParams, simulated_pages


@dataclass
class Reading:
    wall_s: float = 0.0
    cpu_s: float = 0.0
    shuffle_read: int = 0
    shuffle_written: int = 0
    input_bytes: int = 0
    spilled: int = 0
    stages: int = 0
    more: dict = field(default_factory=dict)

    @property
    def io_bytes(self) -> int:
        return self.shuffle_read + self.shuffle_written + self.input_bytes + self.spilled


@contextmanager
def metered(spark: SparkSession) -> Iterator[Reading]:
    """Sum the stage metrics of all jobs started within (classic sessions; by job group)."""
    context, out, group = spark.sparkContext, Reading(), f"meter-{uuid.uuid4().hex}"
    before = context.getLocalProperty("spark.jobGroup.id")
    context.setJobGroup(group, "metered")
    began = time.time()
    try:
        yield out
    finally:
        out.wall_s = time.time() - began
        context._jsc.sc().listenerBus().waitUntilEmpty(10_000)
        tracker, store = context.statusTracker(), context._jsc.sc().statusStore()
        stages = {s for j in tracker.getJobIdsForGroup(group) if (info := tracker.getJobInfo(j)) for s in info.stageIds}
        for s in stages:
            try:
                data = store.lastStageAttempt(s)
            except Exception:  # noqa: BLE001  a skipped stage has no attempt in the store
                continue
            out.stages += 1
            out.cpu_s += data.executorCpuTime() / 1e9
            out.shuffle_read += data.shuffleReadBytes()
            out.shuffle_written += data.shuffleWriteBytes()
            out.input_bytes += data.inputBytes()
            out.spilled += data.diskBytesSpilled()
        if before is None:
            context.setLocalProperty("spark.jobGroup.id", None)
        else:
            context.setJobGroup(before, "")


def compare(edges: DataFrame, methods: list[str], params: CostParams = CostParams(), **how) -> dict[str, Reading]:
    """Run each method on the edges and read the meter; with rounds, products, tuples and simulated pages."""
    out = {}
    for method in methods:
        with metered(edges.sparkSession) as reading:
            result = closure(edges, method, **how)
        tuples = [s.tuples_out for s in result.trace]
        reading.more = {"rounds": result.rounds, "products": result.multiplications, "rows": result.rows, "tuples": sum(tuples), "pages": simulated_pages(tuples, params)}
        out[method] = reading
    return out


def ratios(readings: dict[str, Reading], against: str = "semi_naive") -> dict[str, tuple[float, float]]:
    """(io, cpu) ratios of one method over the others; above 1 the other wins."""
    base = readings[against]
    return {m: (base.io_bytes / max(1, r.io_bytes), base.cpu_s / max(1e-9, r.cpu_s)) for m, r in readings.items() if m != against}
