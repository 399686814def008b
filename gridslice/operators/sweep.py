"""Sweeps of slices along an axis, with a cache that holds the slice before."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridslice.functions import lattice
from gridslice.plans import planner
from gridslice.plans.layout import Layout


def queries(layout: Layout, axis: int, step: int | None = None) -> range:
    """Alphas 0, k, 2k, ... of an axis."""
    return range(0, layout.spec.extents[axis], step or layout.spec.k)


def trace(spark: SparkSession, layout: Layout, axis: int, step: int | None = None, resolution: str = "full") -> DataFrame:
    return planner.bricks(spark, layout, axis, queries(layout, axis, step), resolution)


def costs(spark: SparkSession, layout: Layout, axis: int, resolution: str = "full") -> DataFrame:
    """Cold and warm cost of each query of a sweep over multiples of the stride.

    ``bricks``, ``runs`` and ``read`` (voxels) are what a query needs; ``new_*`` what it has to
    fetch with the query before it in the cache: the layers that one did not cut.
    """
    spec, found = layout.spec, []
    for p in layout.for_box({axis: (0, spec.extents[axis] - 1)}, resolution, axis):
        if p.kinds[axis] != "one":
            edge = 1 if p.chunk_owner == axis else p.edges[axis]
            found.append(f"struct({p.component} as component, cast({lattice.to_local_text('alpha', p.kinds[axis], spec.k)} div {edge} as int) as layer)")
    asked = spark.range(len(queries(layout, axis))).selectExpr("cast(id as int) as q_no", f"cast(id * {spec.k} as int) as alpha")
    asked = asked.selectExpr("q_no", "alpha", f"inline(array({', '.join(found)}))")
    before = F.lag("layer").over(Window.partitionBy("component").orderBy("q_no"))
    asked = asked.withColumn("fresh", before.isNull() | (before != F.col("layer")))
    both = asked.join(planner.layers(spark, layout, axis, resolution), ["component", "layer"])
    sums = [F.sum(x).alias(x) for x in ("needed", "bricks", "runs", "read")] + [F.sum(F.when(F.col("fresh"), F.col(x)).otherwise(0)).alias(f"new_{x}") for x in ("bricks", "runs", "read")]
    return both.groupBy("layout", "axis", "q_no", "alpha").agg(*sums)


def fetched(trace: DataFrame, capacity: int = 1) -> DataFrame:
    """Trace rows whose brick no query of the last ``capacity`` ones had: what a warm sweep reads."""
    order = Window.partitionBy("layout", "axis", "component", "brick_ord").orderBy("q_no")
    before = F.lag("q_no").over(order)
    return trace.withColumn("_before", before).filter(F.col("_before").isNull() | (F.col("q_no") - F.col("_before") > capacity)).drop("_before")


def lru(trace: DataFrame, bricks: int) -> DataFrame:
    """Hits and misses of a cache of so many bricks, by reuse distance.

    A brick is a hit if fewer than ``bricks`` distinct others were used since its last use.
    Uses are counted per query, which is exact for sweeps, where a query's bricks come once.
    """
    order = Window.partitionBy("layout", "axis", "component", "brick_ord").orderBy("q_no")
    last = trace.withColumn("last_q", F.lag("q_no").over(order))
    load = trace.groupBy("layout", "axis", "q_no").agg(F.count("*").alias("n"))
    total = load.withColumn("upto", F.sum("n").over(Window.partitionBy("layout", "axis").orderBy("q_no")))
    here = last.join(total.select("layout", "axis", "q_no", F.col("upto").alias("now")), ["layout", "axis", "q_no"])
    then = total.select("layout", "axis", F.col("q_no").alias("last_q"), F.col("upto").alias("then"))
    both = here.join(then, ["layout", "axis", "last_q"], "left")
    hit = F.coalesce(F.col("now") - F.col("then") <= bricks, F.lit(False))
    return both.groupBy("layout", "axis", "q_no").agg(F.sum(hit.cast("long")).alias("hits"), F.sum((~hit).cast("long")).alias("misses"))


def per_query(trace: DataFrame) -> DataFrame:
    """Bricks that each query of a warm sweep fetches; queries that fetch none have 0."""
    every = trace.select("layout", "axis", "q_no", "alpha").distinct()
    counts = fetched(trace).groupBy("layout", "axis", "q_no").agg(F.count("*").alias("fetched"))
    return every.join(counts, ["layout", "axis", "q_no"], "left").fillna({"fetched": 0})


def fluctuation(per_query: DataFrame) -> DataFrame:
    """Period (in alpha) between peaks, and peak over mean, of a sweep's fetches.

    A peak is a query with the greatest number of fetches.
    """
    top = per_query.groupBy("layout", "axis").agg(F.max("fetched").alias("peak"), F.avg("fetched").alias("mean"))
    peaks = per_query.join(top, ["layout", "axis"]).filter("fetched = peak")
    gap = F.col("alpha") - F.lag("alpha").over(Window.partitionBy("layout", "axis").orderBy("alpha"))
    gaps = peaks.withColumn("gap", gap).groupBy("layout", "axis").agg(F.percentile("gap", 0.5).alias("period"))
    return gaps.join(top, ["layout", "axis"]).select("layout", "axis", "period", "peak", "mean", (F.col("peak") / F.col("mean")).alias("peak_over_mean"))
