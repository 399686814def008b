"""Slice plans without data: the bricks that a query reads, from arithmetic alone."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce
from math import prod

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridslice.functions import curves, lattice
from gridslice.plans.layout import Layout, Part

TRACE = T.StructType(
    [
        T.StructField("layout", T.StringType()),
        T.StructField("axis", T.IntegerType()),
        T.StructField("alpha", T.IntegerType()),
        T.StructField("q_no", T.IntegerType()),
        T.StructField("component", T.IntegerType()),
        T.StructField("klass", T.StringType()),
        T.StructField("brick_ord", T.LongType()),
        T.StructField("points_needed", T.LongType()),
        T.StructField("page_points", T.LongType()),
    ]
)


def _part_bricks(spark: SparkSession, layout: Layout, part: Part, axis: int, queries: DataFrame) -> DataFrame:
    """Trace rows of one part; ``queries`` has (q_no, alpha) for coordinates that the part holds."""
    rows = queries.select("q_no", "alpha")
    for j in range(part.n):
        if j != axis:
            rows = rows.select("*", F.explode(F.sequence(F.lit(0), F.lit(part.bricks[j] - 1))).alias(f"b{j}"))
    local = lattice.to_local_text("alpha", part.kinds[axis], part.k)
    edge = 1 if part.chunk_owner == axis else part.edges[axis]
    rows = rows.withColumn(f"b{axis}", F.expr(f"cast({local} div {edge} as int)"))
    brick = [f"b{j}" for j in range(part.n)]
    known = f"'{layout.name}' as layout, {axis} as axis, cast(alpha as int) as alpha, cast(q_no as int) as q_no, {part.component} as component, '{part.klass}' as klass"
    return rows.select(
        *[F.expr(x) for x in known.split(", ")], part.ordinal(brick).cast("long").alias("brick_ord"), F.expr(part.plane_points(brick, axis)).alias("points_needed"), F.lit(part.page).cast("long").alias("page_points"),
    )


def bricks(spark: SparkSession, layout: Layout, axis: int, alphas: Sequence[int] | range, resolution: str = "full") -> DataFrame:
    """The trace of slices of ``axis`` at ``alphas``: one row per query and brick.

    A range of alphas becomes ``spark.range``, so long sweeps are planned on the executors.
    Alphas out of range meet no brick.
    """
    extent = layout.spec.extents[axis]
    k = layout.spec.k
    if isinstance(alphas, range):
        queries = spark.range(len(alphas)).select(F.col("id").cast("int").alias("q_no"), (F.lit(alphas.start) + F.col("id") * alphas.step).cast("int").alias("alpha"))
    else:
        queries = spark.range(1).select(F.posexplode(F.array(*[F.lit(int(a)) for a in alphas])).alias("q_no", "alpha"))
    queries = queries.filter((F.col("alpha") >= 0) & (F.col("alpha") < extent))
    parts = layout.for_box({axis: (0, extent - 1)}, resolution, axis)
    found = []
    for p in parts:
        mine = queries
        if p.kinds[axis] == "zero":
            mine = queries.filter(F.col("alpha") % k == 0)
        elif p.kinds[axis] == "one":
            mine = queries.filter(F.col("alpha") % k != 0)
        found.append(_part_bricks(spark, layout, p, axis, mine))
    return reduce(DataFrame.unionByName, found) if found else spark.createDataFrame([], TRACE)


def layers(spark: SparkSession, layout: Layout, axis: int, resolution: str = "full") -> DataFrame:
    """What one slice of ``axis`` reads from each layer of bricks: bricks, runs, voxels needed and read.

    All slices that cut a layer read the same bricks, so a sweep needs one row per layer
    instead of one per query and brick.  In a lexicographic part everything follows from
    the priorities: the axes behind ``axis`` make up one run, those before it repeat it.
    Z-order and Hilbert parts list their bricks once and count the gaps in each layer.
    """
    found = []
    for p in layout.for_box({axis: (0, layout.spec.extents[axis] - 1)}, resolution, axis):
        if p.kinds[axis] == "one":  # multiples of the stride never meet it
            continue
        n_bricks, plane = prod(m for j, m in enumerate(p.bricks) if j != axis), prod(x for j, x in enumerate(p.extents) if j != axis)
        if p.order == "lex":
            before = p.priority[: p.priority.index(axis)]
            runs = prod(p.bricks[j] for j in before) if p.bricks[axis] > 1 else 1
            rows = spark.range(p.bricks[axis]).selectExpr("cast(id as int) as layer", f"{runs}L as runs")
        else:
            order = Window.partitionBy("layer").orderBy("brick_ord")
            first = F.when(F.col("brick_ord") == F.lag("brick_ord").over(order) + 1, 0).otherwise(1)
            brick = [f"b{j}" for j in range(p.n)]
            places = spark.range(prod(p.bricks)).selectExpr(*[f"{c} as {b}" for b, c in zip(brick, curves.lexicographic_inverse_text("id", range(p.n), p.bricks))])
            rows = places.select(F.col(f"b{axis}").alias("layer"), p.ordinal(brick).cast("long").alias("brick_ord")).withColumn("first", first).groupBy("layer").agg(F.sum("first").cast("long").alias("runs"))
        found.append(rows.selectExpr(f"'{layout.name}' as layout", f"{axis} as axis", f"{p.component} as component", f"'{p.klass}' as klass", "layer", f"{n_bricks}L as bricks", "runs", f"{plane}L as needed", f"{n_bricks * p.page}L as read"))
    return reduce(DataFrame.unionByName, found)


def all_bricks(spark: SparkSession, layout: Layout) -> DataFrame:
    """Every brick of every part: component, klass, brick coordinates, ordinal and points."""
    found = []
    for p in layout.parts:
        if p.empty:
            continue
        brick = [f"b{j}" for j in range(p.n)]
        rows = spark.range(prod(p.bricks)).selectExpr(*[f"{c} as {b}" for b, c in zip(brick, curves.lexicographic_inverse_text("id", range(p.n), p.bricks))])
        points = p.points_in(brick, range(p.n)) if p.chunk_owner is None else p.plane_points(brick, p.chunk_owner)
        found.append(rows.select(F.lit(p.component).alias("component"), F.lit(p.klass).alias("klass"), *brick, p.ordinal(brick).cast("long").alias("brick_ord"), F.expr(points).alias("n_points"), F.lit(p.page).cast("long").alias("page_points")))
    return reduce(DataFrame.unionByName, found)


def exclusive_interval(part: Part, axis: int, alpha: int) -> tuple[int, int] | None:
    """First and last ordinal of a slice that is one run by construction: the axis is outermost."""
    if part.order != "lex" or part.priority[0] != axis:
        return None
    lo, hi = part.local_range(axis, alpha, alpha)
    if lo > hi:
        return None
    b = part.brick_range(axis, lo, lo)[0]
    plane = prod(part.bricks[j] for j in range(part.n) if j != axis)
    return b * plane, (b + 1) * plane - 1
