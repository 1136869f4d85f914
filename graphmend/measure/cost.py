"""Time, bytes and processor use of runs."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import SparkSession

from .outcome import BudgetExceeded, Outcome


def timed(fn: Callable, repeats: int = 5, limit_s: float = 8 * 3600) -> dict:
    """Mean seconds of repeated runs and an outcome code; stops at the time limit or when a budget is exceeded."""
    took, began, outcome, value = [], time.time(), Outcome.OK, None
    for _ in range(repeats):
        start = time.time()
        try:
            value = fn()
        except BudgetExceeded:
            outcome = Outcome.BUDGET
            break
        took.append(time.time() - start)
        if time.time() - began > limit_s:
            outcome = Outcome.TIMEOUT
            break
    return {"seconds": sum(took) / len(took) if took else float("nan"), "runs": len(took), "outcome": outcome.value, "value": value}


def stage_totals(spark: SparkSession, after: int = -1) -> dict[str, float]:
    """Sums over the stages numbered above `after`: bytes read, written, shuffled, spilled, and CPU seconds.

    last: the highest number there is.  complete: 0.0 if Spark has forgotten some of these
    stages (it keeps spark.ui.retainedStages of them), so that the sums are too small.
    """
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(60_000)  # the store hears of a stage a moment after its end
    store = spark.sparkContext._jsc.sc().statusStore()
    gateway = spark.sparkContext._gateway
    stages = store.stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), None)
    out = dict.fromkeys(("input_bytes", "output_bytes", "shuffle_read_bytes", "shuffle_write_bytes", "spill_bytes", "cpu_s"), 0.0)
    seen = set()
    for i in range(stages.size()):
        s = stages.apply(i)
        if s.stageId() <= after:
            continue
        seen.add(s.stageId())
        out["input_bytes"] += s.inputBytes()
        out["output_bytes"] += s.outputBytes()
        out["shuffle_read_bytes"] += s.shuffleReadBytes()
        out["shuffle_write_bytes"] += s.shuffleWriteBytes()
        out["spill_bytes"] += s.diskBytesSpilled()
        out["cpu_s"] += s.executorCpuTime() / 1e9
    last = max(seen, default=after)
    return out | {"last": last, "complete": float(len(seen) == last - after)}


def measured(spark: SparkSession, fn: Callable) -> dict[str, float]:
    """What one call costs: wall seconds, I/O volume, shuffle read, busy share of the cores, from its own stages."""
    before, began = stage_totals(spark)["last"], time.time()
    fn()
    wall = time.time() - began
    cost = stage_totals(spark, before)
    cost |= {"seconds": wall, "io_bytes": cost["input_bytes"] + cost["output_bytes"] + cost["spill_bytes"], "busy": cost["cpu_s"] / max(1e-9, wall * spark.sparkContext.defaultParallelism)}
    return cost


def compression_ratio(flat_bytes: float, compact_bytes: float) -> float:
    return compact_bytes / flat_bytes if flat_bytes else 0.0


def cost_ratio(seconds: float, price_per_hour: float, other_seconds: float, other_price_per_hour: float) -> float:
    """Money of one run over money of another."""
    return seconds * price_per_hour / (other_seconds * other_price_per_hour)
