"""Measured time of slices from finished stores: wall seconds, and bytes that tasks read from files."""

from __future__ import annotations

import time
from collections.abc import Sequence

from pyspark.sql import SparkSession

from gridslice.operators import slicing
from gridslice.operators.store import Store


def bytes_read(spark: SparkSession) -> int:
    """Bytes that all tasks of this application have read from files so far, by Spark's own count."""
    context = spark.sparkContext._jsc.sc()
    context.listenerBus().waitUntilEmpty(10_000)
    executors = context.statusStore().executorList(False)
    return sum(executors.apply(i).totalInputBytes() for i in range(executors.size()))


def slice_time(store: Store, axis: int, alphas: Sequence[int], resolution: str = "full") -> list[dict]:
    """One row per slice: seconds to read it whole, bytes read and bricks opened; nothing is built or kept."""
    out = []
    for alpha in alphas:
        before, began = bytes_read(store.spark), time.perf_counter()
        slicing.slice(store, axis, alpha, resolution).write.format("noop").mode("overwrite").save()
        seconds = time.perf_counter() - began
        out.append({"layout": store.layout.name, "axis": axis, "alpha": alpha, "resolution": resolution, "seconds": seconds, "bytes": bytes_read(store.spark) - before})
    return out


def means(rows: list[dict]) -> dict[str, float]:
    """Mean seconds and bytes of timed slices."""
    return {name: sum(r[name] for r in rows) / len(rows) for name in ("seconds", "bytes")}
