"""Cost measures of traces: runs, contiguity, effectiveness, bytes, cache, modelled time."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridslice.session import checkpointed

QUERY = ("layout", "axis", "alpha")
RATE = 50e6
SEEK = 0.4e-3


def dense_ordinals(bricks: DataFrame, order: str = "brick_ord", by: str = "component") -> DataFrame:
    """Replace sparse order codes by ranks within ``by``, without a window over everything.

    Rows are range-partitioned and numbered within partitions; offsets come from the
    partitions' counts, one row each.
    """
    spread = checkpointed(bricks.repartitionByRange(F.col(by), F.col(order)).withColumn("_p", F.spark_partition_id()))
    sizes = spread.groupBy(by, "_p").agg(F.count("*").alias("_n"))
    before = F.coalesce(F.sum("_n").over(Window.partitionBy(by).orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = sizes.select(by, "_p", before.alias("_before"))
    place = F.row_number().over(Window.partitionBy(by, "_p").orderBy(order)) - 1
    return spread.withColumn("_r", place).join(offsets, [by, "_p"]).withColumn(order, F.col("_before") + F.col("_r")).drop("_p", "_r", "_before")


def runs(trace: DataFrame) -> DataFrame:
    """Stretches of consecutive ordinals, per query and component.

    A run starts where the ordinal before is not part of the query; each component is its
    own file, so runs never reach from one into another.
    """
    by = [*QUERY, "component"]
    order = Window.partitionBy(*by).orderBy("brick_ord")
    marked = trace.withColumn("island", F.col("brick_ord") - F.row_number().over(order))
    found = marked.groupBy(*by, "klass", "island").agg(F.min("brick_ord").alias("ord_lo"), F.max("brick_ord").alias("ord_hi"), F.count("*").alias("n_bricks"))
    return found.drop("island")


def _measures(bytes_per_point: int) -> list[Column]:
    return [
        F.sum("bricks").alias("bricks"),
        F.sum("runs").alias("runs"),
        (F.lit(1.0) / F.sum("runs")).alias("contiguity"),
        (F.sum("needed") / F.sum("read")).alias("effectiveness"),
        (F.sum("read") * bytes_per_point).alias("bytes"),
        F.sum("needed").alias("points"),
    ]


def _per_component(trace: DataFrame) -> DataFrame:
    by = [*QUERY, "component", "klass"]
    order = Window.partitionBy(*QUERY, "component").orderBy("brick_ord")
    first = F.when(F.col("brick_ord") == F.lag("brick_ord").over(order) + 1, 0).otherwise(1)
    return trace.withColumn("first", first).groupBy(*by).agg(F.count("*").alias("bricks"), F.sum("first").alias("runs"), F.sum("points_needed").alias("needed"), F.sum("page_points").alias("read"))


def io(trace: DataFrame, bytes_per_point: int = 1) -> DataFrame:
    """Bricks, runs, both indices and bytes of each query.

    Contiguity is one over the number of runs: the mean run length over the bricks read.
    """
    return _per_component(trace).groupBy(*QUERY).agg(*_measures(bytes_per_point)).withColumn("cache_bytes", F.col("bytes"))


def by_class(trace: DataFrame, bytes_per_point: int = 1, rate: float = RATE, seek: float = SEEK) -> DataFrame:
    """Each component's part of a query, and its share of the modelled time."""
    parts = _per_component(trace).withColumn("seconds", F.col("read") * bytes_per_point / rate + F.col("runs") * seek)
    return parts.withColumn("share", F.col("seconds") / F.sum("seconds").over(Window.partitionBy(*QUERY)))


def contiguity(trace: DataFrame) -> DataFrame:
    return io(trace).select(*QUERY, "contiguity")


def effectiveness(trace: DataFrame) -> DataFrame:
    return io(trace).select(*QUERY, "effectiveness")


def cache_bytes(trace: DataFrame, bytes_per_point: int = 1) -> DataFrame:
    """Most bytes that one query keeps resident, per layout."""
    return io(trace, bytes_per_point).groupBy("layout").agg(F.max("cache_bytes").alias("cache_bytes"))


def model_time(measures: DataFrame, rate: float = RATE, seek: float = SEEK) -> DataFrame:
    """Add ``t_model``: bytes at the full rate plus one head movement per run."""
    return measures.withColumn("t_model", F.col("bytes") / rate + F.col("runs") * seek)


def speedup(timed: DataFrame, ours: str, baseline: str) -> DataFrame:
    """Mean ratio of modelled times per axis."""
    a = timed.filter(F.col("layout") == ours).select("axis", "alpha", F.col("t_model").alias("t_ours"), F.col("bytes").alias("b_ours"))
    b = timed.filter(F.col("layout") == baseline).select("axis", "alpha", F.col("t_model").alias("t_base"), F.col("bytes").alias("b_base"))
    both = a.join(b, ["axis", "alpha"])
    return both.groupBy("axis").agg(F.avg(F.col("t_base") / F.col("t_ours")).alias("speedup"), F.avg(1 - F.col("b_ours") / F.col("b_base")).alias("cache_saving"))


def scan_stats(df: DataFrame) -> dict[str, object]:
    """Files and partition filters of a scan, from its plan."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {"files": len(df.inputFiles()), "partition_filters": "PartitionFilters: [" in plan and "component" in plan, "exchanges": plan.count("Exchange")}


def equal(a: DataFrame, b: DataFrame) -> bool:
    """Whether two frames have the same rows, repeats included."""
    cols = sorted(a.columns)
    x, y = a.select(cols), b.select(cols)
    return x.exceptAll(y).isEmpty() and y.exceptAll(x).isEmpty()
