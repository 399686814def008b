"""Registered queries of the surrounding operators and of the published workloads."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window, WindowSpec
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridslice import oracles
from gridslice.catalogue import _ALPHAS, _CUBE, _I, _SIDES, _V0_LAYOUTS, _XY, _XY_BITS, _corner, _CORNER_SQL, _from, _traces, _traces_sql, register, stored
from gridslice.functions import curves, lattice
from gridslice.operators import metrics, render, slicing, sweep
from gridslice.operators import store as stores
from gridslice.plans import planner
from gridslice.plans.grid import GridSpec
from gridslice.plans.layout import component_layout, hilbert_layout, lexicographic_layout, replicated_layout, zorder_layout
from gridslice.session import scratch_path
from gridslice.sources import datasource, sqlapi
from gridslice.sources.volumes import VOLUMES, cents, cube, dictionary, paper_shape, table
from gridslice.streaming import feed

V = VOLUMES
LINE, EVENT, EVENT3 = V["line3"].sql, V["evt4"].sql, V["evt3"].sql


def vol(name: str):
    return lambda s, d: V[name].build(s, d)


# Sources and sinks ----------------------------------------------------------------------


def _written_as(fmt: str):
    """The whole volume written in a format and read back."""

    def run(s: SparkSession, d: str) -> DataFrame:
        rows = V["line3"].build(s, d)
        path = scratch_path(s, fmt)
        options = {"header": "true"} if fmt == "csv" else {}
        rows.write.format(fmt).options(**options).save(path)
        return s.read.format(fmt).schema(rows.schema).options(**options).load(path)

    return run


for _fmt in ("parquet", "csv", "json", "orc"):
    register(f"scan_{_fmt}", _written_as(_fmt), _from("line3", "true", n=3))


def _text_scan(s: SparkSession, d: str) -> DataFrame:
    rows = V["line3"].build(s, d)
    path = scratch_path(s, "text")
    rows.select(F.concat_ws(" ", *rows.columns)).write.text(path)
    parts = F.split("value", " ")
    return s.read.text(path).select(*[F.get(parts, j).cast(f.dataType).alias(f.name) for j, f in enumerate(rows.schema.fields)])


register("scan_text", _text_scan, _from("line3", "true", n=3))
register(
    "scan_procedural",
    lambda s, d: s.range(8 * 8 * 8).select(*[c.alias(f"i{j}") for j, c in enumerate(curves.lexicographic_inverse(F.col("id"), (0, 1, 2), (8, 8, 8)))], (F.col("id") % 251).cast("int").alias("v")),
    "SELECT CAST(id // 64 AS INT) AS i0, CAST((id // 8) % 8 AS INT) AS i1, CAST(id % 8 AS INT) AS i2, CAST(id % 251 AS INT) AS v FROM (SELECT unnest(range(512)) AS id)",
)


def _source_scan(s: SparkSession, d: str) -> DataFrame:
    return datasource.open_store(stored(s, d, "line3")).filter("i1 = 4").drop("i1")


register("scan_datasource", _source_scan, _from("line3", "i1 = 4", (1,), 3))


def _by_source(volume: str, where: str, layout=component_layout, **options):
    return lambda s, d: datasource.open_store(stored(s, d, volume, layout, **options)).filter(where)


for _name, _options in {
    "zorder": {"layout": zorder_layout}, "hilbert": {"layout": hilbert_layout}, "lexicographic": {"layout": lexicographic_layout}, "replicated": {"layout": replicated_layout}, "k3": {"k": 3}, "element": {"k": 3, "brick_unit": "element"},
    "edge": {"exclusive": "edge"}, "chunk": {"k": 3, "exclusive": "chunk"}, "odd_edge": {"edge": 3}, "index": {"priority": "index"},
}.items():
    register(f"scan_source_{_name}", _by_source("line3", "i1 = 6", **_options), _from("line3", "i1 = 6", n=3))
register("scan_source_whole", _by_source("line3", "n > 0"), _from("line3", "n > 0", n=3))
register("scan_source_box", _by_source("line3", "i0 in (4, 9, 12) and i1 > 2 and i1 <= 8 and i2 >= 3"), _from("line3", "i0 IN (4, 9, 12) AND i1 > 2 AND i1 <= 8 AND i2 >= 3", n=3))
register("scan_source_double", _by_source("emb3", "i1 = 2"), _from("emb3", "i1 = 2", n=3))


def _raw_scan(s: SparkSession, d: str) -> DataFrame:
    """A raw volume of three bytes a voxel, row by row, read through ``binaryFile`` and unpacked by position."""
    path, size = scratch_path(s, "raw"), 3
    volume = V["bench2"]
    width = volume.extents(s, d)[1]
    rows = render.to_matrix(volume.build(s, d), "i0", "i1", "v", width, 0)
    digits = F.array_join(F.transform("values", lambda v: F.lpad(F.hex(v.cast("long")), 2 * size, "0")), "")
    rows.select("i0", F.unhex(digits).cast("string").alias("value")).write.partitionBy("i0").text(path, lineSep="\n")
    raw = s.read.format("binaryFile").option("recursiveFileLookup", "true").load(path).filter("length > 0")
    lines = raw.select(F.regexp_extract("path", "i0=([0-9]+)", 1).cast("int").alias("i0"), F.hex("content").alias("h"))
    cells = lines.select("i0", F.explode(F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda p: F.struct(p.alias("i1"), F.conv(F.substr("h", p * (2 * size) + 1, F.lit(2 * size)), 16, 10).cast("int").alias("v")))).alias("c"))
    return cells.select("i0", "c.i1", "c.v").filter("v > 0")


register("scan_binary", _raw_scan, f"SELECT i0, i1, v FROM ({V['bench2'].sql})")


def _manifest(s: SparkSession, d: str) -> DataFrame:
    files = stores.manifest(stored(s, d, "line3"))
    return files.groupBy("component").agg(F.sum("bricks").cast("long").alias("bricks"), F.sum("n_points").cast("long").alias("n_points"))


_LAYOUT = component_layout(V["line3"].spec(None, None))


def _bricks_sql() -> str:
    from gridslice.catalogue import _placement_sql

    return _placement_sql(_LAYOUT)


register("sink_manifest", _manifest, f"SELECT component, count(*) AS bricks, CAST(sum(n_points) AS BIGINT) AS n_points FROM ({_bricks_sql()}) GROUP BY component")


def _sink_table(s: SparkSession, d: str) -> DataFrame:
    stores.bricks(stored(s, d, "line3")).createOrReplaceTempView("gridslice_bricks")
    return s.sql("SELECT component, brick_ord, n_points FROM gridslice_bricks")


register("sink_view", _sink_table, f"SELECT component, brick_ord, CAST(n_points AS INT) AS n_points FROM ({_bricks_sql()})")
register(
    "sink_pgm",
    lambda s, d: render.to_pgm(render.to_matrix(V["line3"].build(s, d).filter("i0 = 10"), "i1", "i2", "n", 9), "i1"),
    f"WITH v AS (SELECT i1, i2, n FROM ({LINE}) WHERE i0 = 10), g AS (SELECT a AS i1, b AS i2 FROM (SELECT DISTINCT i1 AS a FROM v), (SELECT unnest(range(9)) AS b)), "
    "r AS (SELECT i1, string_agg(CAST(least(coalesce(n, 0), 255) AS VARCHAR), ' ' ORDER BY i2) AS line FROM g LEFT JOIN v USING (i1, i2) GROUP BY i1) "
    "SELECT 'P2' || chr(10) || '9 ' || count(*) || chr(10) || '255' || chr(10) || string_agg(line, chr(10) ORDER BY i1) || chr(10) AS pgm FROM r",
)

# Projections and filters ----------------------------------------------------------------

register("proj_axes_line3", lambda s, d: V["line3"].build(s, d).select(*_I), f"SELECT i0, i1, i2 FROM ({LINE})")
register("proj_axes_evt4", lambda s, d: V["evt4"].build(s, d).select("i0", "i1", "i2", "i3"), f"SELECT i0, i1, i2, i3 FROM ({EVENT})")
register("proj_axes_part3", vol("part3"), V["part3"].sql)
register("proj_axes_ord3", vol("ord3"), V["ord3"].sql)
register("proj_bucket", lambda s, d: table(s, d, "supplier").select(F.col("s_suppkey"), F.width_bucket("s_acctbal", F.lit(-1000.0), F.lit(10000.0), F.lit(11)).cast("int").alias("bucket")), "SELECT s_suppkey, CAST(CASE WHEN s_acctbal < -1000 THEN 0 WHEN s_acctbal >= 10000 THEN 12 ELSE floor((s_acctbal + 1000) / 1000) + 1 END AS INT) AS bucket FROM supplier")
register("filter_roi", lambda s, d: slicing.read_box(stored(s, d, "line3"), {0: (5, 20), 1: (2, 7), 2: (1, 5)}), _from("line3", "i0 BETWEEN 5 AND 20 AND i1 BETWEEN 2 AND 7 AND i2 BETWEEN 1 AND 5", n=3))
register("filter_iso", lambda s, d: V["line3"].build(s, d).filter("n >= 15"), _from("line3", "n >= 15", n=3))


def _filled(s: SparkSession, d: str) -> DataFrame:
    return slicing.filled(slicing.slice(stored(s, d, "conv2"), 1, 6), {"i0": V["conv2"].extents(s, d)[0]}, {"n": 0})


register("filter_fill", _filled, f"SELECT CAST(g AS INT) AS i0, CAST(coalesce(n, 0) AS BIGINT) AS n FROM (SELECT unnest(range(100)) AS g) LEFT JOIN (SELECT * FROM ({V['conv2'].sql}) WHERE i1 = 6) ON i0 = g")

# Joins --------------------------------------------------------------------------------


def _bcast(s: SparkSession, d: str) -> DataFrame:
    nation, region = table(s, d, "nation"), table(s, d, "region")
    names = nation.join(F.broadcast(region), nation.n_regionkey == region.r_regionkey)
    return V["sup2"].build(s, d).join(F.broadcast(names), F.col("i0") == F.col("n_nationkey")).select("n_name", "r_name", "i1", "n")


register("join_bcast", _bcast, f"SELECT n_name, r_name, i1, n FROM ({V['sup2'].sql}) JOIN nation ON i0 = n_nationkey JOIN region ON n_regionkey = r_regionkey")


def _two(s: SparkSession, d: str, kind: str) -> DataFrame:
    """Flagged returns against all lines, cell by cell."""
    rows = table(s, d, "lineitem")
    axes = [(F.col("l_quantity") - 1).cast("int").alias("i0"), F.round(F.col("l_discount") * 100).cast("int").alias("i1")]
    a = rows.filter("l_returnflag = 'R' and l_linenumber < 3").select(*axes).groupBy("i0", "i1").agg(F.count("*").alias("a"))
    b = rows.filter("l_returnflag = 'A' and l_linenumber > 4").select(*axes).groupBy("i0", "i1").agg(F.count("*").alias("b"))
    hint = b.hint("merge") if kind == "inner" else b
    return a.join(hint, ["i0", "i1"], kind).select("i0", "i1", (F.coalesce("a", F.lit(0)) - F.coalesce("b", F.lit(0))).alias("difference"))


_AX2 = "CAST(l_quantity AS INT) - 1 AS i0, CAST(round(l_discount * 100) AS INT) AS i1"
_TWO_SQL = f"(SELECT {_AX2}, count(*) AS a FROM lineitem WHERE l_returnflag = 'R' AND l_linenumber < 3 GROUP BY 1, 2) {{}} JOIN (SELECT {_AX2}, count(*) AS b FROM lineitem WHERE l_returnflag = 'A' AND l_linenumber > 4 GROUP BY 1, 2) USING (i0, i1)"
register("join_smj", lambda s, d: _two(s, d, "inner"), f"SELECT i0, i1, a - b AS difference FROM {_TWO_SQL.format('INNER')}")
register("join_full", lambda s, d: _two(s, d, "full"), f"SELECT i0, i1, coalesce(a, 0) - coalesce(b, 0) AS difference FROM {_TWO_SQL.format('FULL')}")


def _box_theta(s: SparkSession, d: str) -> DataFrame:
    """Bricks against a few boxes by overlap: a small side joined on a condition without equality."""
    boxes = s.createDataFrame([(0, 0, 3, 0, 1), (1, 2, 9, 1, 2), (2, 12, 12, 0, 0)], "box int, lo0 int, hi0 int, lo1 int, hi1 int")
    bricks = planner.all_bricks(s, zorder_layout(V["line3"].spec(None, None)))
    meets = (F.col("b0").between(F.col("lo0"), F.col("hi0"))) & (F.col("b1").between(F.col("lo1"), F.col("hi1")))
    return bricks.join(F.broadcast(boxes), meets).select("box", "b0", "b1", "b2", "brick_ord")


_BOXES = "(VALUES (0, 0, 3, 0, 1), (1, 2, 9, 1, 2), (2, 12, 12, 0, 0)) AS t(box, lo0, hi0, lo1, hi1)"
_ZLINE = zorder_layout(V["line3"].spec(None, None))
register("join_bnl", _box_theta, f"SELECT box, b0, b1, b2, brick_ord FROM ({oracles.all_bricks(_ZLINE)}) JOIN {_BOXES} ON b0 BETWEEN lo0 AND hi0 AND b1 BETWEEN lo1 AND hi1")


def _range_join(s: SparkSession, d: str) -> DataFrame:
    """Stored bricks met by planned runs: intervals cut into buckets of 64 places, then an equality join."""
    planned = metrics.runs(planner.bricks(s, _LAYOUT, 1, [4]))
    planned = planned.select("component", "ord_lo", "ord_hi", F.explode(F.sequence(F.floor(F.col("ord_lo") / 64), F.floor(F.col("ord_hi") / 64))).alias("bucket"))
    bricks = stores.bricks(stored(s, d, "line3")).select("component", "brick_ord", "n_points", F.floor(F.col("brick_ord") / 64).alias("bucket"))
    both = bricks.join(planned, ["component", "bucket"]).filter("brick_ord between ord_lo and ord_hi")
    return both.select("component", "brick_ord", F.col("n_points").cast("long").alias("n_points"))


_TRACE1 = oracles.trace(_LAYOUT, 1, [4])
register("join_range", _range_join, f"SELECT component, brick_ord, n_points FROM ({_bricks_sql()}) JOIN (SELECT component, brick_ord FROM ({_TRACE1})) USING (component, brick_ord)")


def _asof(s: SparkSession, d: str) -> DataFrame:
    """For each cell and asked day the latest step at or before it: one union, one window, no range join."""
    steps = V["evt3"].build(s, d).filter("i1 = 3").select("i2", F.col("i0").alias("day"), F.col("n"), F.lit(0).alias("asked"))
    asked = steps.select("i2").distinct().select("i2", F.explode(F.array(*[F.lit(x) for x in (5, 12, 29)])).alias("day")).select("i2", "day", F.lit(None).cast("long").alias("n"), F.lit(1).alias("asked"))
    order = Window.partitionBy("i2").orderBy("day", "asked").rowsBetween(Window.unboundedPreceding, 0)
    both = steps.unionByName(asked)
    last = F.last(F.when(F.col("asked") == 0, F.struct("day", "n")), ignorenulls=True).over(order)
    return both.withColumn("last", last).filter("asked = 1").select("i2", "day", F.col("last.day").alias("step"), F.col("last.n").alias("n"))


register(
    "join_asof",
    _asof,
    f"WITH s AS (SELECT i2, i0 AS day, n FROM ({EVENT3}) WHERE i1 = 3), a AS (SELECT DISTINCT i2, d AS day FROM s, (SELECT unnest([5, 12, 29]) AS d)), m AS (SELECT a.i2, a.day, max(s.day) AS step FROM a LEFT JOIN s ON s.i2 = a.i2 AND s.day <= a.day GROUP BY a.i2, a.day) SELECT m.i2, CAST(m.day AS INT) AS day, m.step, s.n FROM m LEFT JOIN s ON s.i2 = m.i2 AND s.day = m.step",
)


def _interval(s: SparkSession, d: str) -> DataFrame:
    slabs = s.createDataFrame([(0, 0, 3), (1, 2, 6), (2, 20, 29)], "slab int, lo int, hi int")
    days = slabs.select("slab", F.explode(F.sequence("lo", "hi")).alias("i0"))
    return V["evt3"].build(s, d).join(F.broadcast(days), "i0").groupBy("slab").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))


register("join_interval", _interval, f"SELECT slab, CAST(sum(n) AS BIGINT) AS n, CAST(sum(s) AS BIGINT) AS s FROM ({EVENT3}) JOIN (VALUES (0, 0, 3), (1, 2, 6), (2, 20, 29)) AS t(slab, lo, hi) ON i0 BETWEEN lo AND hi GROUP BY slab")


def _semi_anti(kind: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        bricks = stores.bricks(stored(s, d, "line3")).select("component", "brick_ord", F.col("n_points").cast("long").alias("n_points"))
        return bricks.join(planner.bricks(s, _LAYOUT, 1, [4]).select("component", "brick_ord"), ["component", "brick_ord"], kind)

    return run


for _kind, _sqlkind in (("left_semi", "SEMI"), ("left_anti", "ANTI")):
    _no = "" if _sqlkind == "SEMI" else "NOT "
    register(f"join_{_sqlkind.lower()}", _semi_anti(_kind), f"SELECT component, brick_ord, n_points FROM ({_bricks_sql()}) AS b WHERE {_no}EXISTS (SELECT 1 FROM ({_TRACE1}) AS t WHERE t.component = b.component AND t.brick_ord = b.brick_ord)")
register(
    "join_cross",
    lambda s, d: slicing.filled(V["lab2"].build(s, d), {"i0": 2, "i1": 4}, {"n": 0}),
    f"SELECT CAST(a AS INT) AS i0, CAST(b AS INT) AS i1, CAST(coalesce(n, 0) AS BIGINT) AS n FROM (SELECT unnest(range(2)) AS a), (SELECT unnest(range(4)) AS b) LEFT JOIN ({V['lab2'].sql}) ON i0 = a AND i1 = b",
)

# Aggregates -----------------------------------------------------------------------------

register(
    "agg_voxel",
    lambda s, d: table(s, d, "lineitem").groupBy((F.col("l_quantity") - 1).cast("int").alias("i0"), F.round(F.col("l_discount") * 100).cast("int").alias("i1")).agg(F.count("*").alias("n"), cents("l_extendedprice").alias("s"), F.min("l_extendedprice").alias("lo"), F.max("l_extendedprice").alias("hi")),
    f"SELECT {_AX2}, count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS s, min(l_extendedprice) AS lo, max(l_extendedprice) AS hi FROM lineitem GROUP BY 1, 2",
)
_SETS = {"cube": "CUBE (i1, i2)", "rollup": "ROLLUP (i1, i2)"}
for _name, _by in _SETS.items():
    register(f"agg_{_name}", lambda s, d, how=_name: getattr(V["line3"].build(s, d), how)("i1", "i2").agg(F.sum("n").alias("n")), f"SELECT i1, i2, CAST(sum(n) AS BIGINT) AS n FROM ({LINE}) GROUP BY {_by}")
register("agg_gsets", lambda s, d: V["line3"].build(s, d).groupingSets([["i0"], ["i1"], ["i2"], []], "i0", "i1", "i2").agg(F.sum("n").alias("n")), f"SELECT i0, i1, i2, CAST(sum(n) AS BIGINT) AS n FROM ({LINE}) GROUP BY GROUPING SETS ((i0), (i1), (i2), ())")
register("agg_mip", lambda s, d: V["line3"].build(s, d).groupBy("i1", "i2").agg(F.max("n").alias("n_max"), F.round(F.avg("n"), 9).alias("n_mean")), f"SELECT i1, i2, max(n) AS n_max, round(avg(n), 9) AS n_mean FROM ({LINE}) GROUP BY i1, i2")
register("agg_hist", lambda s, d: V["text4"].build(s, d).groupBy((F.floor(F.col("v") / 16)).cast("int").alias("bin")).agg(F.count("*").alias("n")), f"SELECT CAST(v // 16 AS INT) AS bin, count(*) AS n FROM ({V['text4'].sql}) GROUP BY 1")
register("agg_distinct", lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("suppliers")), "SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
register(
    "agg_distinct_approx",
    lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg((F.abs(F.approx_count_distinct("l_orderkey", 0.02) - F.countDistinct("l_orderkey")) <= 0.08 * F.countDistinct("l_orderkey")).alias("within_four_deviations")),
    "SELECT l_returnflag, true AS within_four_deviations FROM lineitem GROUP BY 1",
)
register("agg_percentile", lambda s, d: V["line3"].build(s, d).groupBy("i2").agg(F.percentile("n", 0.5).alias("median")), f"SELECT i2, CAST(quantile_cont(n, 0.5) AS DOUBLE) AS median FROM ({LINE}) GROUP BY i2")
register(
    "agg_pivot",
    lambda s, d: V["line3"].build(s, d).filter("i0 = 10").groupBy("i1").pivot("i2", [0, 4, 8]).agg(F.sum("n")).withColumnsRenamed({"0": "t0", "4": "t4", "8": "t8"}),
    f"SELECT i1, {', '.join(f'CAST(sum(n) FILTER (WHERE i2 = {t}) AS BIGINT) AS t{t}' for t in (0, 4, 8))} FROM ({LINE}) WHERE i0 = 10 GROUP BY i1",
)

# Windows --------------------------------------------------------------------------------



def _along() -> WindowSpec:
    return Window.partitionBy("i1", "i2").orderBy("i0")


def _busiest() -> WindowSpec:
    return Window.partitionBy("i2").orderBy(F.desc("n"), "i0", "i1")


_WSQL = "OVER (PARTITION BY i1, i2 ORDER BY i0"
register("win_runs", lambda s, d: metrics.runs(_traces([_SIDES["zorder"]])(s)), oracles.runs(_traces_sql([_SIDES["zorder"]])))
register("win_gradient", lambda s, d: V["line3"].build(s, d).select(*_I, (F.lead("n").over(_along()) - F.lag("n").over(_along())).alias("gradient")), f"SELECT i0, i1, i2, lead(n) {_WSQL}) - lag(n) {_WSQL}) AS gradient FROM ({LINE})")
register("win_prefix", lambda s, d: V["line3"].build(s, d).select(*_I, F.sum("n").over(_along().rowsBetween(Window.unboundedPreceding, 0)).alias("upto")), f"SELECT i0, i1, i2, CAST(sum(n) {_WSQL} ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto FROM ({LINE})")
register("win_smooth", lambda s, d: V["line3"].build(s, d).select(*_I, F.round(F.avg("n").over(_along().rangeBetween(-2, 2)), 9).alias("smooth")), f"SELECT i0, i1, i2, round(avg(n) {_WSQL} RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING), 9) AS smooth FROM ({LINE})")
register("win_rank", lambda s, d: V["line3"].build(s, d).select(*_I, F.dense_rank().over(Window.partitionBy("i2").orderBy(F.desc("n"))).alias("rank"), F.round(F.percent_rank().over(Window.partitionBy("i2").orderBy("n")), 9).alias("share")), f"SELECT i0, i1, i2, CAST(dense_rank() OVER (PARTITION BY i2 ORDER BY n DESC) AS INT) AS rank, round(percent_rank() OVER (PARTITION BY i2 ORDER BY n), 9) AS share FROM ({LINE})")
register("win_ntile", lambda s, d: V["line3"].build(s, d).select(*_I, F.ntile(4).over(_busiest()).alias("quarter")), f"SELECT i0, i1, i2, CAST(ntile(4) OVER (PARTITION BY i2 ORDER BY n DESC, i0, i1) AS INT) AS quarter FROM ({LINE})")
register("win_first_last", lambda s, d: V["evt3"].build(s, d).groupBy("i2").agg(F.min_by("n", F.col("i0") * 24 + F.col("i1")).alias("first"), F.max_by("n", F.col("i0") * 24 + F.col("i1")).alias("last")), f"SELECT i2, arg_min(n, i0 * 24 + i1) AS first, arg_max(n, i0 * 24 + i1) AS last FROM ({EVENT3}) GROUP BY i2")
register("topk_slice", lambda s, d: V["line3"].build(s, d).withColumn("place", F.row_number().over(_busiest())).filter("place <= 3").select(*_I, "n", "place"), f"SELECT i0, i1, i2, n, CAST(place AS INT) AS place FROM (SELECT *, row_number() OVER (PARTITION BY i2 ORDER BY n DESC, i0, i1) AS place FROM ({LINE})) WHERE place <= 3")
register("sort_global", lambda s, d: V["line3"].build(s, d).orderBy(F.desc("n"), "i0", "i1", "i2").limit(25).select(*_I, "n"), f"SELECT i0, i1, i2, n FROM ({LINE}) ORDER BY n DESC, i0, i1, i2 LIMIT 25")

# Set operations -------------------------------------------------------------------------


def _parts_union(s: SparkSession, d: str) -> DataFrame:
    rows = V["line3"].build(s, d).withColumn("component", lattice.code(_I, 2))
    return reduce(DataFrame.unionByName, [rows.filter(F.col("component") == c) for c in lattice.components_for(1, 3)]).select(*_I, "component")


register("set_union", _parts_union, f"SELECT i0, i1, i2, {oracles.code(['i0', 'i1', 'i2'], 2)} AS component FROM ({LINE}) WHERE i1 % 2 = 0")
_T0, _T1 = oracles.trace(_LAYOUT, 0, [10]), oracles.trace(_LAYOUT, 1, [4])
for _name, _op, _sqlop in (("set_intersect", "intersect", "INTERSECT"), ("set_except", "exceptAll", "EXCEPT ALL")):
    register(
        _name,
        lambda s, d, op=_op: getattr(planner.bricks(s, _LAYOUT, 0, [10]).select("component", "brick_ord"), op)(planner.bricks(s, _LAYOUT, 1, [4]).select("component", "brick_ord")),
        f"(SELECT component, brick_ord FROM ({_T0})) {_sqlop} (SELECT component, brick_ord FROM ({_T1}))",
    )
register("set_distinct", lambda s, d: planner.bricks(s, _LAYOUT, 0, list(range(0, 50, 2))).select("component", "brick_ord").distinct(), f"SELECT DISTINCT component, brick_ord FROM ({oracles.trace(_LAYOUT, 0, list(range(0, 50, 2)))})")

# Text, dates, numbers, arrays, maps, JSON, structs --------------------------------------

register("text_voxel", vol("bench2"), V["bench2"].sql)
register("text_code_bits", lambda s, d: V["line3"].build(s, d).select(*_I, F.lpad(F.bin(lattice.code(_I, 2)), 3, "0").alias("bits")), f"SELECT i0, i1, i2, concat(CAST(CAST(i0 % 2 <> 0 AS INT) AS VARCHAR), CAST(CAST(i1 % 2 <> 0 AS INT) AS VARCHAR), CAST(CAST(i2 % 2 <> 0 AS INT) AS VARCHAR)) AS bits FROM ({LINE})")
register("text_brand", lambda s, d: table(s, d, "part").select("p_partkey", F.regexp_extract("p_brand", "([0-9]+)", 1).cast("int").alias("brand_no"), F.upper(F.element_at(F.split("p_type", " "), -1)).alias("material")), "SELECT p_partkey, CAST(regexp_extract(p_brand, '([0-9]+)', 1) AS INT) AS brand_no, upper(string_split(p_type, ' ')[-1]) AS material FROM part")
register(
    "date_axes",
    lambda s, d: table(s, d, "orders").select("o_orderkey", F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).alias("day"), ((F.year("o_orderdate") - 1995) * 12 + F.month("o_orderdate") - 1).cast("int").alias("month"), F.quarter("o_orderdate").alias("quarter"), F.trunc("o_orderdate", "month").alias("first_day")),
    "SELECT o_orderkey, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INT) AS day, CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS INT) AS month, CAST(quarter(o_orderdate) AS INT) AS quarter, CAST(date_trunc('month', o_orderdate) AS DATE) AS first_day FROM orders",
)
register("math_morton", lambda s, d: V["line3"].build(s, d).select(*_I, curves.morton(_I, 6).alias("code")), f"SELECT i0, i1, i2, {oracles.morton(['i0', 'i1', 'i2'], 6)} AS code FROM ({LINE})")
register("math_lex", lambda s, d: V["line3"].build(s, d).select(*_I, curves.lexicographic(_I, (1, 2, 0), (50, 11, 9)).alias("code")), f"SELECT i0, i1, i2, CAST((i1 * 9 + i2) * 50 + i0 AS BIGINT) AS code FROM ({LINE})")
register("math_hilbert", lambda s, d: V["line3"].build(s, d).select(*_I, curves.hilbert(_I, 6).alias("code")), oracles.hilbert(f"SELECT i0, i1, i2 FROM ({LINE})", _I, 6, "code"))
register("math_code", lambda s, d: V["evt4"].build(s, d).select("i0", "i1", "i2", "i3", lattice.code(["i0", "i1", "i2", "i3"], 3).alias("component")), f"SELECT i0, i1, i2, i3, {oracles.code(['i0', 'i1', 'i2', 'i3'], 3)} AS component FROM ({EVENT})")


def _packed(s: SparkSession, d: str) -> DataFrame:
    packed = stores.bricks(stored(s, d, "line3", zorder_layout))
    return packed.select("b0", "b1", "b2", F.transform("cells", lambda c: c["off"]).alias("offs"), F.aggregate("cells", F.lit(0).cast("long"), lambda a, c: a + c["n"]).alias("n"))


_CELL = "CAST((i0 % 4) * 16 + (i1 % 4) * 4 + i2 % 4 AS INT)"
_PACK_SQL = f"SELECT CAST(i0 // 4 AS INT) AS b0, CAST(i1 // 4 AS INT) AS b1, CAST(i2 // 4 AS INT) AS b2, list({_CELL} ORDER BY {_CELL}) AS offs, CAST(sum(n) AS BIGINT) AS n FROM ({LINE}) GROUP BY 1, 2, 3"
register("arr_pack", _packed, _PACK_SQL)
register("arr_unpack", lambda s, d: slicing.read_box(stored(s, d, "line3"), {}), _from("line3", "true", n=3))
register(
    "map_sparse",
    lambda s, d: stores.bricks(stored(s, d, "line3", zorder_layout)).select("b0", "b1", "b2", F.map_filter(F.map_from_entries(F.transform("cells", lambda c: F.struct(c["off"], c["n"]))), lambda k, v: v >= 15).alias("m")).select("b0", "b1", "b2", F.size("m").cast("long").alias("busy")),
    f"SELECT CAST(i0 // 4 AS INT) AS b0, CAST(i1 // 4 AS INT) AS b1, CAST(i2 // 4 AS INT) AS b2, count(*) FILTER (WHERE n >= 15) AS busy FROM ({LINE}) GROUP BY 1, 2, 3",
)
register("json_channel", lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("channel")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS channel FROM events")
register("struct_channels", lambda s, d: V["line3"].build(s, d).select("i0", "i1", "i2", F.struct("n", "s").alias("c")).groupBy("i2").agg(F.max("c").alias("c")).select("i2", "c.n", "c.s"), f"SELECT i2, n, s FROM (SELECT i2, n, s, row_number() OVER (PARTITION BY i2 ORDER BY n DESC, s DESC) AS r FROM ({LINE})) WHERE r = 1")
register("sample_lattice", lambda s, d: V["line3"].build(s, d).filter(lattice.code(_I, 2) == 0), _from("line3", "i0 % 2 = 0 AND i1 % 2 = 0 AND i2 % 2 = 0", n=3))
register("sample_rows", lambda s, d: V["line3"].build(s, d).sample(0.1, seed=1))

# Python functions, table functions, SQL -------------------------------------------------


def _udf_pack(s: SparkSession, d: str) -> DataFrame:
    """Dense bytes of each text brick, made by a vectorised function, and their sum."""

    @F.pandas_udf(T.BinaryType())
    def pack(offs: pd.Series, values: pd.Series) -> pd.Series:
        out = []
        for o, v in zip(offs, values):
            page = bytearray(64)
            for i, x in zip(o, v):
                page[i] = min(int(x), 255)
            out.append(bytes(page))
        return pd.Series(out)

    packed = stores.bricks(stored(s, d, "page3", lambda spec: zorder_layout(spec.with_edge(4))))
    dense = packed.select("b0", "b1", "b2", pack(F.col("cells")["off"], F.col("cells")["v"]).alias("page"))
    return dense.select("b0", "b1", "b2", F.hex("page").alias("page"))


register(
    "udf_pack",
    _udf_pack,
    f"WITH v AS (SELECT CAST(i0 // 4 AS INT) AS b0, CAST(i1 // 4 AS INT) AS b1, CAST(i2 // 4 AS INT) AS b2, (i0 % 4) * 16 + (i1 % 4) * 4 + i2 % 4 AS o, least(v, 255) AS v FROM ({V['page3'].sql})), "
    "g AS (SELECT b0, b1, b2, o FROM (SELECT DISTINCT b0, b1, b2 FROM v), (SELECT unnest(range(64)) AS o)) "
    "SELECT b0, b1, b2, string_agg(printf('%02X', CAST(coalesce(v, 0) AS INT)), '' ORDER BY o) AS page FROM g LEFT JOIN v USING (b0, b1, b2, o) GROUP BY b0, b1, b2",
)


def _udaf_brick(s: SparkSession, d: str) -> DataFrame:
    """A grouped aggregate in Python: the weighted centre of each brick's counts."""

    @F.pandas_udf(T.DoubleType())
    def centre(off: pd.Series, n: pd.Series) -> float:
        return float((off * n).sum() / n.sum())

    placed = stores.place(V["line3"].build(s, d), _ZLINE)
    return placed.groupBy("b0", "b1", "b2").agg(F.round(centre("off", "n"), 9).alias("centre"))


register("udaf_brick", _udaf_brick, f"SELECT CAST(i0 // 4 AS INT) AS b0, CAST(i1 // 4 AS INT) AS b1, CAST(i2 // 4 AS INT) AS b2, round(CAST(sum({_CELL} * n) AS DOUBLE) / CAST(sum(n) AS DOUBLE), 9) AS centre FROM ({LINE}) GROUP BY 1, 2, 3")


def _udtf_plan(s: SparkSession, d: str) -> DataFrame:
    sqlapi.register_table_functions(s)
    return s.sql("SELECT component, b_axis, lo, hi FROM slice_plan(1, 4, 11, 3, 2, 4)")


register("udtf_plan", _udtf_plan, "SELECT CAST(c AS INT) AS component, CAST(CASE WHEN c = 5 THEN 2 ELSE 0 END AS INT) AS b_axis, 2 AS lo, 2 AS hi FROM (SELECT unnest(range(8)) AS c) WHERE ((c >> 1) & 1) = 0")


def _udtf_unpack(s: SparkSession, d: str) -> DataFrame:
    sqlapi.register_table_functions(s)
    stores.bricks(stored(s, d, "line3", zorder_layout)).createOrReplaceTempView("gridslice_zbricks")
    return s.sql("SELECT b0, b1, b2, u.off, u.n FROM gridslice_zbricks, LATERAL unpack_brick(transform(cells, c -> c.off), transform(cells, c -> c.n)) AS u")


register("udtf_unpack", _udtf_unpack, f"SELECT CAST(i0 // 4 AS INT) AS b0, CAST(i1 // 4 AS INT) AS b1, CAST(i2 // 4 AS INT) AS b2, {_CELL} AS off, n FROM ({LINE})")


def _sql(text: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        sqlapi.register_functions(s)
        V["line3"].build(s, d).createOrReplaceTempView("gridslice_line3")
        return s.sql(text)

    return run


register("sql_lattice_code", _sql("SELECT i0, i1, i2, lattice_code(i0, i1, i2, 2) AS component FROM gridslice_line3"), f"SELECT i0, i1, i2, {oracles.code(['i0', 'i1', 'i2'], 2)} AS component FROM ({LINE})")
register("sql_morton", _sql("SELECT i0, i1, i2, morton3(i0, i1, i2) AS code FROM gridslice_line3"), f"SELECT i0, i1, i2, {oracles.morton(['i0', 'i1', 'i2'], 6)} AS code FROM ({LINE})")
register("sql_brick_of", _sql("SELECT brick_of(i0, 4) AS b0, count(*) AS voxels FROM gridslice_line3 GROUP BY 1"), f"SELECT CAST(i0 // 4 AS INT) AS b0, count(*) AS voxels FROM ({LINE}) GROUP BY 1")

# Streams --------------------------------------------------------------------------------


def _events_stream(s: SparkSession, d: str) -> DataFrame:
    folder = feed.split_events(s, d, scratch_path(s, "events"))
    feed.with_end_mark(s, folder)
    return feed.read_events(s, folder)


def _stream(make, name: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        result = feed.run_to_table(make(_events_stream(s, d)), name).drop("batch")
        return result.filter("event_type <> 'end'") if "event_type" in result.columns else result.filter("user_id is not null")

    return run


register("stream_tumbling", _stream(lambda e: feed.steps(e), "tumbling"), "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
register(
    "stream_sliding",
    _stream(lambda e: feed.steps(e, "2 days", "1 day"), "sliding"),
    "SELECT start, event_type, count(*) AS n FROM (SELECT date_trunc('day', ts) - to_days(CAST(k AS INT)) AS start, event_type FROM events, (SELECT unnest([0, 1]) AS k)) GROUP BY 1, 2",
)
register(
    "stream_session",
    _stream(lambda e: feed.sessions(e), "session"),
    "SELECT min(ts) AS start, user_id, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS part FROM (SELECT *, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, part",
)


def _append(s: SparkSession, d: str) -> DataFrame:
    """Closed days appended to a brick store of (day, type); then one day is sliced from the store."""
    kinds = dictionary(feed.events_table(s, d), "event_type", "i1")
    spec = GridSpec("feed", (366, max(1, kinds.count())), 2, 4)
    voxels = feed.steps(_events_stream(s, d)).join(F.broadcast(kinds), "event_type").select(F.datediff("start", F.lit("2024-01-01").cast("date")).alias("i0"), "i1", "n")
    return slicing.slice(feed.run_to_store(voxels, component_layout(spec), ("n",)), 0, 12)


register("stream_append", _append, "SELECT t AS i1, count(*) AS n FROM events JOIN (SELECT event_type, CAST(dense_rank() OVER (ORDER BY event_type) - 1 AS INT) AS t FROM (SELECT DISTINCT event_type FROM events WHERE event_type IS NOT NULL)) USING (event_type) WHERE CAST(ts AS DATE) = DATE '2024-01-13' GROUP BY t")


def _late(s: SparkSession, d: str) -> DataFrame:
    """Rows that come after their window closed are dropped: rows again after the end change nothing."""
    folder = feed.split_events(s, d, scratch_path(s, "late"), 2)
    feed.with_end_mark(s, folder)
    feed.after(s, folder, feed.events_table(s, d).filter("event_id % 7 = 0 and ts < '2024-01-20'"))
    return feed.run_to_table(feed.steps(feed.read_events(s, folder)), "late").drop("batch").filter("event_type <> 'end'").groupBy().agg(F.sum("n").alias("kept"))


register("stream_late", _late, "SELECT count(*) AS kept FROM events")

# Published workloads --------------------------------------------------------------------

_PLANE = cube(64, 2, edge=4)
_FLAT = [zorder_layout(_PLANE), hilbert_layout(_PLANE), lexicographic_layout(_PLANE, (1, 0)), component_layout(_PLANE)]
_UNIT = [zorder_layout(_PLANE.with_edge(1)), lexicographic_layout(_PLANE.with_edge(1), (1, 0))]
register("w1_runs_2d", lambda s, d: metrics.io(_traces(_FLAT, [32], (0, 1))(s)), oracles.io(_traces_sql(_FLAT, [32], (0, 1))))
register("w1_runs_2d_unbricked", lambda s, d: metrics.io(_traces(_UNIT, [32], (0, 1))(s)), oracles.io(_traces_sql(_UNIT, [32], (0, 1))))
for _k in (2, 3):
    _layout = component_layout(cube(16, 2, _k, 2))
    register(f"w{_k}_map_k{_k}", lambda s, d, x=_layout: planner.all_bricks(s, x), oracles.all_bricks(_layout))
register("w4_zorder_indices", lambda s, d: metrics.io(_traces([_SIDES["zorder"]])(s)), oracles.io(_traces_sql([_SIDES["zorder"]])))
_CLASS_SQL = oracles.per_component(_traces_sql([_SIDES["component"]]))
register(
    "w5_class_indices",
    lambda s, d: metrics.by_class(_traces([_SIDES["component"]])(s)).select("axis", "alpha", "component", "klass", (F.lit(1.0) / F.col("runs")).alias("contiguity"), (F.col("needed") / F.col("read")).alias("effectiveness")),
    f"SELECT axis, alpha, component, klass, 1.0::DOUBLE / CAST(runs AS DOUBLE) AS contiguity, CAST(needed AS DOUBLE) / CAST(read AS DOUBLE) AS effectiveness FROM ({_CLASS_SQL})",
)


def _sweeps(layouts, axis: int, resolution: str = "full"):
    """Cold and warm bricks of each query of a sweep."""

    def run(s: SparkSession, d: str) -> DataFrame:
        trace = reduce(DataFrame.unionByName, [sweep.trace(s, x, axis, resolution=resolution if len(x.parts) > 1 else "full") for x in layouts])
        return metrics.io(trace).select("layout", "axis", "alpha", "bricks", "runs").join(sweep.per_query(trace).drop("q_no"), ["layout", "axis", "alpha"])

    return run


def _sweeps_sql(layouts, axis: int, resolution: str = "full") -> str:
    traced = " UNION ALL ".join(oracles.trace(x, axis, list(sweep.queries(x, axis)), resolution if len(x.parts) > 1 else "full") for x in layouts)
    return f"SELECT layout, axis, alpha, bricks, runs, fetched FROM ({oracles.io(traced)}) JOIN (SELECT layout, axis, alpha, fetched FROM ({oracles.per_query(traced)})) USING (layout, axis, alpha)"


for _axis, _name in enumerate("xyz"):
    register(f"w9_sweep_{_name}", _sweeps([_SIDES["component"], _SIDES["zorder"]], _axis), _sweeps_sql([_SIDES["component"], _SIDES["zorder"]], _axis))
    _half = [_SIDES["component"], zorder_layout(_CUBE, "common")]
    register(f"w11_half_{_name}", _sweeps(_half, _axis, "exclusive"), _sweeps_sql(_half, _axis, "exclusive"))
_V0_HALF = [_V0_LAYOUTS[0], zorder_layout(_V0_LAYOUTS[0].spec, "common")]


def _cache(layouts, resolution: str = "full"):
    def run(s: SparkSession, d: str) -> DataFrame:
        traces = [planner.bricks(s, x, a, [512], resolution if len(x.parts) > 1 else "full") for x in layouts for a in range(3)]
        return metrics.cache_bytes(reduce(DataFrame.unionByName, traces))

    return run


def _cache_sql(layouts, resolution: str = "full") -> str:
    traced = " UNION ALL ".join(oracles.trace(x, a, [512], resolution if len(x.parts) > 1 else "full") for x in layouts for a in range(3))
    return f"SELECT layout, max(cache_bytes) AS cache_bytes FROM ({oracles.io(traced)}) GROUP BY layout"


register("w10_cache_full", _cache(_V0_LAYOUTS), _cache_sql(_V0_LAYOUTS))
register("w12_cache_half", _cache(_V0_HALF, "exclusive"), _cache_sql(_V0_HALF, "exclusive"))
_BOTH = [_SIDES["component"], _SIDES["zorder"]]


def _gains(s: SparkSession, d: str) -> DataFrame:
    """Modelled speed-up and cache saving on the published shape, one slice per axis."""
    timed = metrics.model_time(metrics.io(_traces(_V0_LAYOUTS, [512])(s)))
    return metrics.speedup(timed, "component", "zorder").select("axis", F.round("speedup", 6).alias("speedup"), F.round("cache_saving", 6).alias("cache_saving"))


_TIMED = f"SELECT *, bytes / 50e6::DOUBLE + runs * 0.4e-3::DOUBLE AS t FROM ({oracles.io(_traces_sql(_V0_LAYOUTS, [512]))})"
register("w9_speedup_paper_shape", _gains, f"WITH t AS ({_TIMED}) SELECT a.axis, round(avg(b.t / a.t), 6) AS speedup, round(avg(1 - a.bytes / CAST(b.bytes AS DOUBLE)), 6) AS cache_saving FROM t a JOIN t b ON a.axis = b.axis AND a.alpha = b.alpha WHERE a.layout = 'component' AND b.layout = 'zorder' GROUP BY a.axis")


def _fluctuation(s: SparkSession, d: str) -> DataFrame:
    rows = [sweep.fluctuation(sweep.per_query(sweep.trace(s, x, 0))) for x in _BOTH]
    return reduce(DataFrame.unionByName, rows)


_FETCH = " UNION ALL ".join(f"SELECT * FROM ({oracles.per_query(oracles.trace(x, 0, list(range(0, 64, 2))))})" for x in _BOTH)
register(
    "w14_fluctuation",
    _fluctuation,
    f"WITH f AS ({_FETCH}), t AS (SELECT layout, axis, max(fetched) AS peak, avg(fetched) AS mean FROM f GROUP BY layout, axis), g AS (SELECT layout, axis, alpha - lag(alpha) OVER (PARTITION BY layout, axis ORDER BY alpha) AS gap FROM f JOIN t USING (layout, axis) WHERE fetched = peak) "
    "SELECT layout, axis, CAST(quantile_cont(gap, 0.5) AS DOUBLE) AS period, peak, mean, peak / mean AS peak_over_mean FROM g JOIN t USING (layout, axis) GROUP BY layout, axis, peak, mean",
)
register("image_line3", lambda s, d: render.to_matrix(slicing.slice(stored(s, d, "line3"), 0, 10), "i1", "i2", "n"), f"SELECT i1, list(n ORDER BY i2) AS \"values\" FROM ({LINE}) WHERE i0 = 10 GROUP BY i1")
register("image_text", lambda s, d: render.to_matrix(slicing.cut(stored(s, d, "text4"), {0: 6, 1: 4}), "i2", "i3", "v"), f"SELECT i2, list(v ORDER BY i3) AS \"values\" FROM ({V['text4'].sql}) WHERE i0 = 6 AND i1 = 4 GROUP BY i2")


def _tagged(layouts, tag):
    def run(s: SparkSession, d: str) -> DataFrame:
        return reduce(DataFrame.unionByName, [metrics.io(_traces([x], [32])(s)).withColumn(tag, F.lit(value)).select(tag, "layout", "axis", "bricks", "runs", "bytes") for value, x in layouts])

    return run


def _tagged_sql(layouts, tag) -> str:
    return " UNION ALL ".join(f"SELECT CAST({value} AS INT) AS {tag}, layout, axis, bricks, runs, bytes FROM ({oracles.io(_traces_sql([x], [32]))})" for value, x in layouts)


for _name, _tag, _cases in (
    ("w15_edge", "edge", [(e, x(cube(64, edge=e))) for e in (4, 8) for x in (component_layout, zorder_layout)]),
    ("w17_scaling", "size", [(n, x(cube(n))) for n in (32 + 32, 128) for x in (component_layout, zorder_layout)]),
    ("w7_strides", "k", [(k, component_layout(cube(96, k=k))) for k in (2, 4, 8)]),
    ("w7_strides_k3", "k", [(k, component_layout(cube(66, k=k))) for k in (2, 3, 6)]),
):
    register(_name, _tagged(_cases, _tag), _tagged_sql(_cases, _tag))
register("w16_timestep", lambda s, d: slicing.slice(stored(s, d, "evt4"), 0, 20), _from("evt4", "i0 = 20", (0,), 4))


def _storage(s: SparkSession, d: str) -> DataFrame:
    found = []
    for layout in (component_layout, zorder_layout, lexicographic_layout, lambda x: replicated_layout(x, "two"), replicated_layout):
        kept = stored(s, d, "line3", layout)
        found.append(stores.replication(kept).withColumn("layout", F.lit(kept.layout.name)))
    return reduce(DataFrame.unionByName, found)


register(
    "w19_storage",
    _storage,
    f"SELECT layout, CAST(copies * c AS BIGINT) AS stored, c AS voxels, CAST(copies AS DOUBLE) AS factor FROM (SELECT count(*) AS c FROM ({LINE})), (VALUES ('component', 1), ('zorder', 1), ('lexicographic', 1), ('replicated_two', 2), ('replicated_per_axis', 3)) AS t(layout, copies)",
)


def _reads(s: SparkSession, d: str) -> DataFrame:
    """Stored bricks and voxels that a slice of each axis opens, in two layouts."""
    found = []
    for layout in (component_layout, zorder_layout):
        kept = stored(s, d, "line3", layout)
        for axis, alpha in enumerate((10, 4, 4)):
            met = stores.bricks_met(kept, {axis: (alpha, alpha)}, axis=axis)
            found.append(met.agg(F.count("*").alias("bricks"), F.sum("n_points").cast("long").alias("voxels")).select(F.lit(kept.layout.name).alias("layout"), F.lit(axis).alias("axis"), "bricks", "voxels"))
    return reduce(DataFrame.unionByName, found)


def _reads_sql() -> str:
    from gridslice.catalogue import _placement_sql

    return " UNION ALL ".join(
        f"SELECT '{x.name}' AS layout, CAST({axis} AS INT) AS axis, count(*) AS bricks, CAST(sum(n_points) AS BIGINT) AS voxels FROM ({_placement_sql(x)}) JOIN (SELECT component, brick_ord FROM ({oracles.trace(x, axis, [alpha])})) USING (component, brick_ord)"
        for x in (_LAYOUT, _ZLINE)
        for axis, alpha in enumerate((10, 4, 4))
    )


register("c13_slice_reads", _reads, _reads_sql())
register("replication_check", lambda s, d: stores.replication(stored(s, d, "line3")), f"SELECT count(*) AS stored, count(*) AS voxels, 1.0::DOUBLE AS factor FROM ({LINE})")


def _verify(s: SparkSession, d: str) -> DataFrame:
    """Rows that only the slice or only the brute-force filter has: none."""
    ours = slicing.slice(stored(s, d, "line3"), 1, 4)
    brute = V["line3"].build(s, d).filter("i1 = 4").drop("i1")
    return ours.exceptAll(brute).withColumn("side", F.lit("slice")).unionByName(brute.exceptAll(ours).withColumn("side", F.lit("filter")))


register("verify_slice", _verify, f"SELECT i0, i2, n, s, 'slice' AS side FROM ({LINE}) WHERE false")
_ZSWEEP = oracles.trace(_SIDES["zorder"], 0, list(range(0, 64, 2)))
register(
    "lru_sweep",
    lambda s, d: sweep.lru(sweep.trace(s, _SIDES["zorder"], 0), 256),
    f"WITH t AS ({_ZSWEEP}), u AS (SELECT layout, axis, q_no, (SELECT count(*) FROM t AS x WHERE x.q_no > p.last_q AND x.q_no <= p.q_no) AS apart FROM (SELECT layout, axis, q_no, lag(q_no) OVER (PARTITION BY component, brick_ord ORDER BY q_no) AS last_q FROM t) AS p) "
    "SELECT layout, axis, q_no, count(*) FILTER (WHERE apart <= 256 AND apart > 0) AS hits, count(*) FILTER (WHERE NOT (apart <= 256 AND apart > 0)) AS misses FROM u GROUP BY layout, axis, q_no",
)
register("corner_code_pairs", lambda s, d: _corner(s, d).select(*_XY, curves.morton(_XY, _XY_BITS).alias("morton"), curves.lexicographic(_XY, (0, 1), (1 << _XY_BITS, 64)).alias("lex")), f"SELECT x, y, {oracles.morton(['x', 'y'], _XY_BITS)} AS morton, CAST(x * 64 + y AS BIGINT) AS lex FROM ({_CORNER_SQL})")


# Whole sweeps on the published shape, by layers of bricks ---------------------------------

_SHAPES = {e: {"component": component_layout(paper_shape(e)), "zorder": zorder_layout(paper_shape(e))} for e in (8, 16)}
_HALVES = [_SHAPES[8]["component"], zorder_layout(paper_shape(), "common")]


def _costs(layouts, axes=(0, 1, 2), resolution: str = "full"):
    return lambda s, d: reduce(DataFrame.unionByName, [sweep.costs(s, x, a, resolution if len(x.parts) > 1 else "full") for x in layouts for a in axes])


def _costs_sql(layouts, axes=(0, 1, 2), resolution: str = "full") -> str:
    return " UNION ALL ".join(oracles.sweep(x, a, resolution if len(x.parts) > 1 else "full") for x in layouts for a in axes)


def _gain_columns(seek: str = "0.0004") -> dict[str, str]:
    cold, warm = f"(read / 5e7 + runs * {seek})", f"(new_read / 5e7 + new_runs * {seek})"
    return {"cold": cold, "warm": warm}


def _gain_sql(rows: str, ours: str, theirs: str) -> str:
    """Per axis: ratio of modelled seconds over the sweep, cold and warm, and of the most voxels held."""
    t = _gain_columns()
    sums = ", ".join(f"sum({x}) AS {n}" for n, x in t.items())
    totals = f"SELECT layout, axis, {sums}, max(read) AS held FROM rows GROUP BY layout, axis"
    return (
        f"WITH rows AS ({rows}), totals AS ({totals}) SELECT a.axis, round(b.cold / a.cold, 4) AS cold_speedup, round(b.warm / a.warm, 4) AS warm_speedup, round(CAST(a.held AS DOUBLE) / b.held, 6) AS cache_share "
        f"FROM totals AS a JOIN totals AS b ON a.axis = b.axis WHERE a.layout = '{ours}' AND b.layout = '{theirs}'"
    )


def _gains_of(costs, ours: str, theirs: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        t = _gain_columns()
        totals = costs(s, d).groupBy("layout", "axis").agg(*[F.sum(F.expr(x)).alias(n) for n, x in t.items()], F.max("read").alias("held"))
        a = totals.filter(F.col("layout") == ours).select("axis", *[F.col(x).alias(f"a_{x}") for x in ("cold", "warm", "held")])
        both = a.join(totals.filter(F.col("layout") == theirs), "axis")
        return both.select("axis", F.round(F.col("cold") / F.col("a_cold"), 4).alias("cold_speedup"), F.round(F.col("warm") / F.col("a_warm"), 4).alias("warm_speedup"), F.round(F.col("a_held") / F.col("held"), 6).alias("cache_share"))

    return run


_FULL = list(_SHAPES[8].values())
for _axis, _name in enumerate("xyz"):
    register(f"w9_paper_sweep_{_name}", _costs(_FULL, (_axis,)), _costs_sql(_FULL, (_axis,)))
    register(f"w11_paper_half_{_name}", _costs(_HALVES, (_axis,), "exclusive"), _costs_sql(_HALVES, (_axis,), "exclusive"))
register("w9_paper_speedup", _gains_of(_costs(_FULL), "component", "zorder"), _gain_sql(_costs_sql(_FULL), "component", "zorder"))
register("w11_paper_speedup", _gains_of(_costs(_HALVES, resolution="exclusive"), "component", "zorder_common"), _gain_sql(_costs_sql(_HALVES, resolution="exclusive"), "component", "zorder_common"))


def _paper_period(s: SparkSession, d: str) -> DataFrame:
    """Stretch of alphas between the fetches of a warm sweep's peaks, per layout and axis."""
    return sweep.fluctuation(_costs(_FULL)(s, d).select("layout", "axis", "alpha", F.col("new_bricks").alias("fetched"))).select("layout", "axis", "period", "peak", F.round("peak_over_mean", 6).alias("peak_over_mean"))


register(
    "w14_paper_fluctuation",
    _paper_period,
    f"WITH f AS (SELECT layout, axis, alpha, new_bricks AS fetched FROM ({_costs_sql(_FULL)})), t AS (SELECT layout, axis, max(fetched) AS peak, avg(fetched) AS mean FROM f GROUP BY layout, axis), g AS (SELECT layout, axis, alpha - lag(alpha) OVER (PARTITION BY layout, axis ORDER BY alpha) AS gap FROM f JOIN t USING (layout, axis) WHERE fetched = peak) "
    "SELECT layout, axis, CAST(quantile_cont(gap, 0.5) AS DOUBLE) AS period, peak, round(peak / mean, 6) AS peak_over_mean FROM g JOIN t USING (layout, axis) GROUP BY layout, axis, peak, mean",
)
_EDGES_SQL = " UNION ALL ".join(f"SELECT CAST({e} AS INT) AS edge, * FROM ({_costs_sql(list(x.values()))})" for e, x in _SHAPES.items())


def _edge_ablation(s: SparkSession, d: str) -> DataFrame:
    """Warm sweeps of all axes at edges 8 and 16: modelled seconds, the most that one query fetches, and cache."""
    rows = reduce(DataFrame.unionByName, [_costs(list(x.values()))(s, d).withColumn("edge", F.lit(e)) for e, x in _SHAPES.items()])
    warm = F.expr(_gain_columns()["warm"])
    return rows.groupBy("edge", "layout").agg(F.round(F.sum(warm), 4).alias("warm_seconds"), F.round(F.max(warm), 6).alias("peak_seconds"), F.max("read").alias("cache_bytes"))


register("w15_paper_edges", _edge_ablation, f"SELECT edge, layout, round(sum({_gain_columns()['warm']}), 4) AS warm_seconds, round(max({_gain_columns()['warm']}), 6) AS peak_seconds, max(read) AS cache_bytes FROM ({_EDGES_SQL}) GROUP BY edge, layout")


def _class_costs(s: SparkSession, d: str) -> DataFrame:
    """Modelled seconds of each component in a cold slice, at edges 8 and 16: how far shared ones stay below the common one."""
    found = [planner.layers(s, x["component"], a).withColumn("edge", F.lit(e)) for e, x in _SHAPES.items() for a in range(3)]
    rows = reduce(DataFrame.unionByName, found)
    return rows.groupBy("edge", "axis", "component", "klass").agg(F.round(F.avg(F.expr(_gain_columns()["cold"])), 6).alias("seconds"))


_LAYERS_SQL = " UNION ALL ".join(f"SELECT CAST({e} AS INT) AS edge, * FROM ({oracles.layers(x['component'], a)})" for e, x in _SHAPES.items() for a in range(3))
register("w15_paper_classes", _class_costs, f"SELECT edge, axis, component, klass, round(avg({_gain_columns()['cold']}), 6) AS seconds FROM ({_LAYERS_SQL}) GROUP BY edge, axis, component, klass")
_SIZES = [(n, x(cube(n))) for n in (32, 64, 128, 256) for x in (component_layout, zorder_layout)]


def _sizes(s: SparkSession, d: str) -> DataFrame:
    """Mean runs and bytes of a slice on cubes of four sizes: the gap widens."""
    rows = reduce(DataFrame.unionByName, [_costs([x])(s, d).withColumn("size", F.lit(n)) for n, x in _SIZES])
    return rows.groupBy("size", "layout", "axis").agg(F.round(F.avg("runs"), 6).alias("runs"), F.round(F.avg("read"), 6).alias("bytes"))


_SIZES_SQL = " UNION ALL ".join(f"SELECT CAST({n} AS INT) AS size, * FROM ({_costs_sql([x])})" for n, x in _SIZES)
register("w17_sizes", _sizes, f"SELECT size, layout, axis, round(avg(runs), 6) AS runs, round(avg(read), 6) AS bytes FROM ({_SIZES_SQL}) GROUP BY size, layout, axis")


def _closed_forms(s: SparkSession, d: str) -> DataFrame:
    """Z-order slices of cubes: measured contiguity and effectiveness beside the closed forms (axis 2 varies fastest)."""
    found = []
    for size in (32, 64, 128, 256):
        layout = zorder_layout(cube(size))
        m = size // 4
        found.append(_costs([layout])(s, d).groupBy("axis").agg(F.round(F.avg(F.lit(1.0) / F.col("runs")), 12).alias("contiguity"), F.round(F.sum("needed") / F.sum("read"), 12).alias("effectiveness")).select(F.lit(m).alias("m"), "*", F.round(F.pow(F.lit(2.0), 2 - F.col("axis")) / (m * m), 12).alias("closed_contiguity"), F.lit(0.25).alias("closed_effectiveness")))
    return reduce(DataFrame.unionByName, found)


register(
    "w4_closed_forms",
    _closed_forms,
    " UNION ALL ".join(
        f"SELECT CAST({n // 4} AS INT) AS m, axis, round(avg(1.0::DOUBLE / runs), 12) AS contiguity, round(CAST(sum(needed) AS DOUBLE) / CAST(sum(read) AS DOUBLE), 12) AS effectiveness, round(power(2.0::DOUBLE, 2 - axis) / {(n // 4) ** 2}, 12) AS closed_contiguity, 0.25::DOUBLE AS closed_effectiveness FROM ({_costs_sql([zorder_layout(cube(n))])}) GROUP BY axis"
        for n in (32, 64, 128, 256)
    ),
)


def _class_forms(s: SparkSession, d: str) -> DataFrame:
    """Classes of the component layout on a cube: measured runs and effectiveness beside the closed forms' bounds."""
    rows = reduce(DataFrame.unionByName, [planner.layers(s, component_layout(cube(128)), a) for a in range(3)])
    m = 16  # bricks per axis of a component
    bound = F.when(F.col("klass") == "exclusive", 1.0).when(F.col("klass") == "shared", 1.0 / m).otherwise((2.0 / m) ** 2)
    means = rows.groupBy("axis", "component", "klass").agg(F.round(F.avg(F.lit(1.0) / F.col("runs")), 12).alias("contiguity"), F.round(F.sum("needed") / F.sum("read"), 12).alias("effectiveness"))
    return means.withColumn("closed_bound", F.round(bound, 12))


register(
    "w5_closed_forms",
    _class_forms,
    "SELECT axis, component, klass, round(avg(1.0::DOUBLE / CAST(runs AS DOUBLE)), 12) AS contiguity, round(CAST(sum(needed) AS DOUBLE) / CAST(sum(read) AS DOUBLE), 12) AS effectiveness, round(CASE klass WHEN 'exclusive' THEN 1.0::DOUBLE WHEN 'shared' THEN 1.0::DOUBLE / 16 ELSE power(2.0::DOUBLE / 16, 2) END, 12) AS closed_bound FROM ("
    + " UNION ALL ".join(oracles.layers(component_layout(cube(128)), a) for a in range(3))
    + ") GROUP BY axis, component, klass",
)
