"""Registered queries of the slicing engine and their SQL.

``QUERIES`` maps a name to ``(spark, sf_dir) -> DataFrame``; ``SQL`` has the same result as
SQL over the base tables, for all but a few queries that SQL cannot express.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridslice import oracles
from gridslice.functions import analytic, curves, lattice
from gridslice.operators import baselines, metrics, render, slicing, sweep
from gridslice.operators import store as stores
from gridslice.plans import planner
from gridslice.plans.layout import component_layout, hilbert_layout, lexicographic_layout, replicated_layout, zorder_layout
from gridslice.session import scratch_path
from gridslice.sources.volumes import VOLUMES, cube, paper_shape, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def register(name: str, run: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"{name} is registered twice")
    QUERIES[name] = run
    if sql is not None:
        SQL[name] = sql


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    from gridslice import operators_catalogue  # noqa: F401  (registers the surrounding operators)

    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    queries()
    return dict(SQL)


def stored(spark: SparkSession, sf_dir: str, volume: str, layout=component_layout, **options) -> stores.Store:
    """A volume written as bricks to the shared folder, anew from its tables for each query."""
    v = VOLUMES[volume]
    made, path = layout(v.spec(spark, sf_dir, **options)), scratch_path(spark, volume)
    if v.texts is not None:
        return stores.write_texts(v.texts(spark, sf_dir), v.inner, made, path, v.measures[0])
    return stores.write(v.build(spark, sf_dir), made, path, v.measures)


def _from(volume: str, where: str, drop: tuple[int, ...] = (), n: int | None = None, select: str | None = None) -> str:
    v = VOLUMES[volume]
    dims = n or len([c for c in ("i0", "i1", "i2", "i3") if f" AS {c}" in v.sql or f" {c}," in v.sql])
    cols = select or ", ".join([f"i{j}" for j in range(dims) if j not in drop] + list(v.measures))
    return f"SELECT {cols} FROM ({v.sql}) WHERE {where}"


# Slices through the packed store ------------------------------------------------------


def _slice(name: str, volume: str, axis: int, alpha: int, n: int = 3, layout=component_layout, read: dict | None = None, where: str | None = None, **options) -> None:
    register(
        name,
        lambda spark, d: slicing.slice(stored(spark, d, volume, layout, **options), axis, alpha, **(read or {})),
        _from(volume, where or f"i{axis} = {alpha}", (axis,), n),
    )


for _axis, _alpha in ((0, 10), (1, 4), (2, 4)):
    _slice(f"slice_axis{_axis}_line3", "line3", _axis, _alpha)
    _others = [j for j in range(3) if j != _axis]
    _slice(f"half_exclusive_axis{_axis}", "line3", _axis, _alpha, read={"resolution": "exclusive"}, where=f"i{_axis} = {_alpha} AND " + " AND ".join(f"i{j} % 2 = 1" for j in _others))
    _slice(f"half_common_axis{_axis}", "line3", _axis, _alpha, read={"resolution": "common"}, where=f"i{_axis} = {_alpha} AND " + " AND ".join(f"i{j} % 2 = 0" for j in _others))
_slice("slice_k3_line3", "line3", 0, 12, k=3)
_slice("slice_k4_line3", "line3", 2, 4, k=4)
_slice("slice_chunk_k3_line3", "line3", 1, 6, k=3, exclusive="chunk")
_slice("slice_element_k3_line3", "line3", 0, 9, k=3, brick_unit="element")
_slice("slice_edge_bricks_line3", "line3", 0, 10, exclusive="edge")
_slice("slice_odd_edge_line3", "line3", 0, 10, edge=3)
_slice("slice_index_rule_line3", "line3", 2, 4, priority="index")
_slice("reduced_k3_exclusive", "line3", 0, 12, k=3, read={"resolution": "exclusive"}, where="i0 = 12 AND i1 % 3 <> 0 AND i2 % 3 <> 0")
_slice("reduced_k3_common", "line3", 0, 12, k=3, read={"resolution": "common"}, where="i0 = 12 AND i1 % 3 = 0 AND i2 % 3 = 0")
_slice("slice_2d_row", "emb2", 0, 40, n=2)
_slice("slice_2d_col", "emb2", 1, 32, n=2)
_slice("slice_2d_k3", "emb2", 1, 33, n=2, k=3)
_slice("slice_3d_emb", "emb3", 1, 2)
_slice("slice_4d_emb", "emb4", 2, 2, n=4)
_slice("slice_4d_line", "line4", 1, 4, n=4)
_slice("slice_timestep_events", "evt4", 0, 12, n=4)
_slice("slice_hour_events", "evt4", 1, 6, n=4)
_slice("slice_ship_day", "ship3", 0, 400)
_slice("slice_part_brand", "part3", 1, 6)
_slice("slice_orders_month", "ord3", 0, 24)
_slice("slice_text_document", "text4", 0, 6, n=4)
_slice("slice_text_plane", "text4", 1, 4, n=4)
_slice("slice_page", "page3", 0, 6)
_slice("slice_conversation_turn", "conv2", 1, 2, n=2)
_slice("slice_labels", "lab2", 0, 0, n=2)
_slice("slice_benchmark", "bench2", 0, 10, n=2)
_slice("slice_suppliers", "sup2", 1, 4, n=2)
_slice("slice_offstride", "line3", 0, 11, read={"off_stride": "allow"})
_slice("slice_roi", "line3", 0, 10, read={"roi": {1: (2, 7), 2: (1, 5)}}, where="i0 = 10 AND i1 BETWEEN 2 AND 7 AND i2 BETWEEN 1 AND 5")
_slice("slice_out_of_range", "line3", 0, 50, where="i0 = 50")
_slice("zorder_slice", "line3", 0, 10, layout=zorder_layout)
_slice("hilbert_slice", "line3", 1, 4, layout=hilbert_layout)
_slice("lexicographic_slice", "line3", 2, 4, layout=lexicographic_layout)
_slice("replicated_slice", "line3", 2, 4, layout=replicated_layout)
_slice("replicated_two_slice", "line3", 2, 4, layout=lambda spec: replicated_layout(spec, "two"))
_slice("unbricked_slice", "line3", 0, 10, layout=lambda spec: lexicographic_layout(spec.with_edge(1)))
_slice("half_zorder_common", "line3", 0, 10, layout=lambda spec: zorder_layout(spec, "common"), where="i0 = 10 AND i1 % 2 = 0 AND i2 % 2 = 0")
register("slice_slab", lambda s, d: slicing.slab(stored(s, d, "ship3"), 0, 100, 131), _from("ship3", "i0 BETWEEN 100 AND 131", n=3))
register("slice_cut", lambda s, d: slicing.cut(stored(s, d, "line3"), {0: 10, 2: 4}), _from("line3", "i0 = 10 AND i2 = 4", (0, 2), 3))
register("slice_progressive", lambda s, d: reduce(DataFrame.unionByName, slicing.progressive(stored(s, d, "line3"), 0, 10)), _from("line3", "i0 = 10", (0,), 3))
register("timestep_any", lambda s, d: slicing.timestep(stored(s, d, "evt3"), 7), _from("evt3", "i0 = 7", (0,), 3))


def _plain(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch_path(spark, "plain")
    baselines.write_plain(VOLUMES["line3"].build(spark, sf_dir), path, 3)
    return baselines.plain_slice(spark, path, 1, 4)


register("plain_slice", _plain, _from("line3", "i1 = 4", (1,), 3))

# Codes, components, classes -----------------------------------------------------------

_I = [f"i{j}" for j in range(3)]
for _k in (2, 3):
    register(
        f"lattice_code_k{_k}",
        lambda s, d, k=_k: VOLUMES["line3"].build(s, d).select(*_I, lattice.code(_I, k).alias("component")),
        f"SELECT i0, i1, i2, {oracles.code(['i0', 'i1', 'i2'], _k)} AS component FROM ({VOLUMES['line3'].sql})",
    )

    def _stats(s, d, k=_k):
        rows = VOLUMES["line3"].build(s, d).withColumn("component", lattice.code(_I, k))
        c = F.col("component")
        return rows.groupBy("component").agg(F.count("*").alias("voxels"), F.sum("n").alias("rows")).select("component", lattice.klass(c, 3).alias("klass"), lattice.sharing(c, 3).alias("p"), "voxels", "rows")

    register(
        f"component_stats_k{_k}",
        _stats,
        f"SELECT component, {oracles.klass('component', 3)} AS klass, CAST(3 - {oracles.bits('component', 3)} AS INT) AS p, count(*) AS voxels, CAST(sum(n) AS BIGINT) AS rows "
        f"FROM (SELECT *, {oracles.code(['i0', 'i1', 'i2'], _k)} AS component FROM ({VOLUMES['line3'].sql})) GROUP BY component",
    )

    def _round_trip(s, d, k=_k):
        rows = VOLUMES["line3"].build(s, d).select(*_I)
        local = [F.when(x % k == 0, lattice.to_local(x, "zero", k)).otherwise(lattice.to_local(x, "one", k)) for x in map(F.col, _I)]
        rows = rows.select(*_I, *[y.alias(f"l{j}") for j, y in enumerate(local)])
        back = [F.when(F.col(f"i{j}") % k == 0, lattice.to_global(F.col(f"l{j}"), "zero", k)).otherwise(lattice.to_global(F.col(f"l{j}"), "one", k)).alias(f"g{j}") for j in range(3)]
        return rows.select("*", *back)

    register(
        f"local_coords_roundtrip_k{_k}",
        _round_trip,
        f"SELECT i0, i1, i2, {', '.join(f'{oracles.local_by_residue(f"i{j}", _k)} AS l{j}' for j in range(3))}, i0 AS g0, i1 AS g1, i2 AS g2 FROM ({VOLUMES['line3'].sql})",
    )

register(
    "needed_components",
    lambda s, d: lattice.components_df(s, 3).unionByName(lattice.components_df(s, 4)),
    " UNION ALL ".join(f"SELECT CAST({n} AS INT) AS n, CAST(a AS INT) AS axis, CAST(c AS INT) AS component FROM (SELECT unnest(range({n})) AS a), (SELECT unnest(range({1 << n})) AS c) WHERE ((c >> ({n - 1} - a)) & 1) = 0" for n in (3, 4)),
)


#: Axes of order lines, for volumes of two to five axes.
_LINE_AXES = {"i0": "CAST(l_quantity AS INT) - 1", "i1": "CAST(round(l_discount * 100) AS INT)", "i2": "CAST(round(l_tax * 100) AS INT)", "i3": "CAST(l_linenumber - 1 AS INT)", "i4": "CAST(l_suppkey % 32 AS INT)"}


def _line_rows(s: SparkSession, d: str, n: int) -> DataFrame:
    return table(s, d, "lineitem").selectExpr(*[f"{x} AS {name}" for name, x in list(_LINE_AXES.items())[:n]])


def _line_rows_sql(n: int) -> str:
    return f"SELECT {', '.join(f'{x} AS {name}' for name, x in list(_LINE_AXES.items())[:n])} FROM lineitem"


def _class_counts(s: SparkSession, d: str) -> DataFrame:
    """Components that hold order lines, by class, for the first two to five axes of the lines."""
    found, rows = [], _line_rows(s, d, 5)
    for n in range(2, 6):
        held = rows.groupBy(lattice.code(list(_LINE_AXES)[:n], 2).alias("c")).agg(F.count("*").alias("lines"))
        found.append(held.select(F.lit(n).alias("n"), lattice.sharing(F.col("c"), n).alias("p"), lattice.klass(F.col("c"), n).alias("klass"), "lines").groupBy("n", "p", "klass").agg(F.count("*").alias("components"), F.sum("lines").alias("lines")))
    return reduce(DataFrame.unionByName, found)


register(
    "class_counts",
    _class_counts,
    " UNION ALL ".join(
        f"SELECT CAST({n} AS INT) AS n, CAST({n} - {oracles.bits('c', n)} AS INT) AS p, {oracles.klass('c', n)} AS klass, count(*) AS components, CAST(sum(lines) AS BIGINT) AS lines FROM (SELECT {oracles.code(list(_LINE_AXES)[:n], 2)} AS c, count(*) AS lines FROM ({_line_rows_sql(n)}) GROUP BY 1) GROUP BY 1, 2, 3"
        for n in range(2, 6)
    ),
)


def _element_shapes(s: SparkSession, d: str) -> DataFrame:
    """Edges of the elements of the components that hold order lines, at three strides."""
    rows = _line_rows(s, d, 3)
    held = reduce(DataFrame.unionByName, [rows.groupBy(lattice.code(_I, k).alias("component")).agg(F.count("*").alias("lines")).select(F.lit(k).alias("k"), "component", "lines") for k in (2, 3, 4)])
    edges = [F.when(F.shiftright("component", 2 - j).bitwiseAND(F.lit(1)) == 1, F.col("k") - 1).otherwise(1).cast("int").alias(f"e{j}") for j in range(3)]
    return held.select("k", "component", *edges, "lines").withColumn("size", F.col("e0") * F.col("e1") * F.col("e2"))


_E = [f"CASE WHEN ((c >> {2 - j}) & 1) = 1 THEN k - 1 ELSE 1 END" for j in range(3)]
_LINE_CODES = " UNION ALL ".join(f"SELECT {k} AS k, {oracles.code(_I, k)} AS c, count(*) AS lines FROM ({_line_rows_sql(3)}) GROUP BY 2" for k in (2, 3, 4))
register("element_shape", _element_shapes, f"SELECT CAST(k AS INT) AS k, CAST(c AS INT) AS component, {', '.join(f'CAST({e} AS INT) AS e{j}' for j, e in enumerate(_E))}, lines, CAST(({_E[0]}) * ({_E[1]}) * ({_E[2]}) AS INT) AS size FROM ({_LINE_CODES})")


def _examples(s: SparkSession, d: str) -> DataFrame:
    rows = s.range(1).select(F.explode(F.array(*[F.struct(*[F.lit(x).alias(f"i{j}") for j, x in enumerate(p)]) for p in ((3, 2, 5), (0, 1, 0), (2, 4, 6), (1, 1, 1))])).alias("p")).select("p.*")
    code = lattice.code(_I, 2)
    axes = F.array_join(F.filter(F.array(*[F.when(x % 2 == 0, F.lit(str(j))) for j, x in enumerate(map(F.col, _I))]), lambda a: a.isNotNull()), ",")
    return rows.select(*_I, code.alias("component"), F.lpad(F.bin(code), 3, "0").alias("bits"), axes.alias("axes"), lattice.klass(code, 3).alias("klass"))


register(
    "worked_examples",
    _examples,
    "SELECT * FROM (VALUES (3, 2, 5, 5, '101', '1', 'exclusive'), (0, 1, 0, 2, '010', '0,2', 'shared'), (2, 4, 6, 0, '000', '0,1,2', 'common'), (1, 1, 1, 7, '111', '', 'idle')) AS t(i0, i1, i2, component, bits, axes, klass)",
)

# Bricks, orders, plans ----------------------------------------------------------------

_LINE = VOLUMES["line3"].extents(None, None)


def _spec(k: int = 2, edge: int = 4, **options):
    from gridslice.plans.grid import GridSpec

    return GridSpec("line3", _LINE, k, edge, **options)


def _placement(layout):
    """Bricks that hold voxels, with their places and how many they hold."""

    def run(s: SparkSession, d: str) -> DataFrame:
        placed = stores.place(VOLUMES["line3"].build(s, d), layout)
        return placed.groupBy("component", "b0", "b1", "b2", "brick_ord").agg(F.count("*").alias("n_points"))

    return run


def _placement_sql(layout) -> str:
    """Voxels of each brick by joining coordinates to the listed bricks."""
    found = []
    for p in layout.parts:
        if p.empty:
            continue
        own = f"{oracles.code(['i0', 'i1', 'i2'], p.k)} = {p.component}" if len(layout.parts) > 1 else "true"
        cells = ", ".join(f"CAST({oracles.local(f'i{j}', p.kinds[j], p.k)} // {p.edges[j]} AS INT) AS b{j}" for j in range(3))
        found.append(
            f"SELECT CAST({p.component} AS INT) AS component, b0, b1, b2, brick_ord, count(*) AS n_points FROM (SELECT {cells} FROM ({VOLUMES['line3'].sql}) WHERE {own}) JOIN ({oracles.part_bricks(p)}) USING (b0, b1, b2) GROUP BY b0, b1, b2, brick_ord"
        )
    return " UNION ALL ".join(found)


for _name, _layout in (("component", component_layout(_spec())), ("component_k3", component_layout(_spec(3))), ("zorder", zorder_layout(_spec())), ("lex", lexicographic_layout(_spec()))):
    register(f"brick_placement_{_name}", _placement(_layout), _placement_sql(_layout))
register("brick_placement_hilbert", _placement(hilbert_layout(_spec())), _placement_sql(hilbert_layout(_spec())))


def _corner(s: SparkSession, d: str) -> DataFrame:
    return VOLUMES["emb2"].build(s, d).select(F.col("i0").alias("x"), F.col("i1").alias("y"))


_CORNER_SQL = f"SELECT i0 AS x, i1 AS y FROM ({VOLUMES['emb2'].sql})"
_XY = ["x", "y"]
#: Bits of a vector's number in the two-dimensional codes: up to two million vectors.
_XY_BITS = 21
register("morton_code", lambda s, d: _corner(s, d).withColumn("code", curves.morton(_XY, _XY_BITS)), f"SELECT x, y, {oracles.morton(['x', 'y'], _XY_BITS)} AS code FROM ({_CORNER_SQL})")
register("lex_code", lambda s, d: _corner(s, d).withColumn("code", curves.lexicographic(_XY, (1, 0), (1 << _XY_BITS, 64))), f"SELECT x, y, CAST(y * {1 << _XY_BITS} + x AS BIGINT) AS code FROM ({_CORNER_SQL})")
register("hilbert_code", lambda s, d: _corner(s, d).withColumn("code", curves.hilbert(_XY, _XY_BITS)), oracles.hilbert(_CORNER_SQL, _XY, _XY_BITS, "code"))

_CUBE = cube(64)
_SIDES = {"component": component_layout(_CUBE), "zorder": zorder_layout(_CUBE), "lexicographic": lexicographic_layout(_CUBE)}
_ALPHAS = [0, 32, 62]


def _traces(layouts, alphas=_ALPHAS, axes=(0, 1, 2), resolution="full"):
    return lambda s: reduce(DataFrame.unionByName, [planner.bricks(s, x, a, alphas, resolution) for x in layouts for a in axes])


def _traces_sql(layouts, alphas=_ALPHAS, axes=(0, 1, 2), resolution="full") -> str:
    return " UNION ALL ".join(oracles.trace(x, a, list(alphas), resolution) for x in layouts for a in axes)


for _name in ("component", "zorder"):
    register(f"plan_bricks_{_name}", lambda s, d, x=_SIDES[_name]: _traces([x])(s), _traces_sql([_SIDES[_name]]))
register("plan_runs", lambda s, d: metrics.runs(_traces([_SIDES["component"]])(s)), oracles.runs(_traces_sql([_SIDES["component"]])))
register("io_indices_64", lambda s, d: metrics.io(_traces(_SIDES.values())(s)), oracles.io(_traces_sql(_SIDES.values())))


def _hilbert_indices(s: SparkSession, d: str) -> DataFrame:
    """Runs of Hilbert-ordered bricks; a power-of-two cube needs no ranking."""
    return metrics.io(_traces([hilbert_layout(_CUBE)])(s))


register("io_indices_hilbert", _hilbert_indices, oracles.io(_traces_sql([hilbert_layout(_CUBE)])))
_V0 = paper_shape()
_V0_LAYOUTS = [component_layout(_V0), zorder_layout(_V0)]
register("io_indices_paper_shape", lambda s, d: metrics.model_time(metrics.io(_traces(_V0_LAYOUTS, [512])(s))), f"SELECT *, CAST(bytes AS DOUBLE) / 50e6::DOUBLE + runs * 0.4e-3::DOUBLE AS t_model FROM ({oracles.io(_traces_sql(_V0_LAYOUTS, [512]))})")
_PARAMETERS = "(SELECT unnest([2, 3, 4]) AS n), (SELECT unnest([8, 16, 32, 64, 128, 256]) AS m), (SELECT unnest([4, 8, 16]) AS e)"


def _table1(s: SparkSession, d: str) -> DataFrame:
    g = analytic.grid(s, n=[2, 3, 4], m=[8, 16, 32, 64, 128, 256], e=[4, 8, 16]).withColumn("q", F.explode(F.sequence(F.lit(0), F.col("n") - 1)))
    co, ef = analytic.c_zorder(F.col("n"), F.col("m"), F.col("e"), F.col("q"))
    return g.select("n", "m", "e", "q", F.round(co, 12).alias("contiguity"), F.round(ef, 12).alias("effectiveness"))


register("table1", _table1, f"SELECT CAST(n AS INT) AS n, CAST(m AS INT) AS m, CAST(e AS INT) AS e, CAST(q AS INT) AS q, round(power(2.0::DOUBLE, q) / power(m::DOUBLE, n - 1), 12) AS contiguity, round(1.0::DOUBLE / e, 12) AS effectiveness FROM {_PARAMETERS}, (SELECT unnest(range(4)) AS q) WHERE q < n")


def _table2(s: SparkSession, d: str) -> DataFrame:
    g = analytic.grid(s, n=[2, 3, 4], m=[8, 16, 32, 64, 128, 256], e=[4, 8, 16]).withColumn("klass", F.explode(F.array(F.lit("exclusive"), F.lit("shared"), F.lit("common"))))
    own, shared = F.col("klass") == "exclusive", F.col("klass") == "shared"
    co = F.when(own, 1.0).when(shared, 1 / F.pow("m", F.col("n") - 2)).otherwise(F.pow(F.lit(2.0) / F.col("m"), F.col("n") - 1))
    return g.select("n", "m", "e", "klass", F.round(co, 12).alias("contiguity"), F.round(F.when(own, 1.0).otherwise(1.0 / F.col("e")), 12).alias("effectiveness"), F.round(F.col("m") / F.pow(F.lit(2.0), F.col("n") - 1), 12).alias("shared_gain")).filter("n > 2 or klass <> 'shared'")


register(
    "table2",
    _table2,
    "SELECT CAST(n AS INT) AS n, CAST(m AS INT) AS m, CAST(e AS INT) AS e, klass, round(CASE klass WHEN 'exclusive' THEN 1.0::DOUBLE WHEN 'shared' THEN 1.0::DOUBLE / power(m::DOUBLE, n - 2) ELSE power(2.0::DOUBLE / m, n - 1) END, 12) AS contiguity, "
    f"round(CASE klass WHEN 'exclusive' THEN 1.0::DOUBLE ELSE 1.0::DOUBLE / e END, 12) AS effectiveness, round(m / power(2.0::DOUBLE, n - 1), 12) AS shared_gain FROM {_PARAMETERS}, (SELECT unnest(['exclusive', 'shared', 'common']) AS klass) WHERE n > 2 OR klass <> 'shared'",
)


def _combined(ks: list[int], sides: DataFrame | None = None):
    def run(s: SparkSession, d: str) -> DataFrame:
        g = analytic.grid(s, n=[2, 3, 4], m=[8, 32, 128], e=[4, 8, 16], k=ks) if sides is None else analytic.grid(s, n=[2, 3, 4], e=[4, 8, 16], k=ks).crossJoin(F.broadcast(sides))
        co, ef = analytic.c_combined(F.col("n"), F.col("m"), F.col("e"), F.col("k"))
        base = F.pow(F.lit(2.0) / F.col("m"), F.col("n") - 1)
        return g.select("n", "m", "e", "k", F.round(co, 9).alias("contiguity"), F.round(ef, 9).alias("effectiveness"), F.round(co / base, 6).alias("contiguity_gain"), F.round(ef * F.col("e"), 6).alias("effectiveness_gain"), F.round(1 - 1 / (ef * F.col("e")), 6).alias("cache_saving"))

    return run


def _combined_sql(ks: str, sides: str = "SELECT unnest([8, 32, 128]) AS m") -> str:
    r = "(SELECT sum(c.ways * power(k - 1.0::DOUBLE, g.n - c.p)) FROM ways c WHERE c.n = g.n)"
    return f"""
WITH ways(n, p, ways) AS (VALUES (2, 1, 1), (2, 2, 1), (3, 1, 1), (3, 2, 2), (3, 3, 1), (4, 1, 1), (4, 2, 3), (4, 3, 3), (4, 4, 1)),
g AS (SELECT n, m, e, k FROM (SELECT unnest([2, 3, 4]) AS n), ({sides}), (SELECT unnest([4, 8, 16]) AS e), (SELECT unnest({ks}) AS k)),
r AS (SELECT g.n, g.m, g.e, g.k, sum(c.ways * power(k - 1.0::DOUBLE, g.n - c.p)) AS r FROM g JOIN ways c ON c.n = g.n GROUP BY g.n, g.m, g.e, g.k),
x AS (SELECT *, power(2.0::DOUBLE / m, n - 1) AS co_z, (1 + (power(2.0::DOUBLE, n - 1) - 2) * power(m::DOUBLE, n - 2)) / (power(2.0::DOUBLE, n - 1) - 1) AS rest, power(k - 1.0::DOUBLE, n - 1) / r AS own FROM r),
y AS (SELECT *, 1 / (1 / (r * co_z) + (1 - 1 / r) * rest) AS co, 1 / ((1 - own) * e + own) AS ef FROM x)
SELECT CAST(n AS INT) AS n, CAST(m AS INT) AS m, CAST(e AS INT) AS e, CAST(k AS INT) AS k, round(co, 9) AS contiguity, round(ef, 9) AS effectiveness, round(co / co_z, 6) AS contiguity_gain, round(ef * e, 6) AS effectiveness_gain, round(1 - 1 / (ef * e), 6) AS cache_saving FROM y"""


def _sides(s: SparkSession, d: str) -> DataFrame:
    """Bricks along the sides of cubes as long as three axes of the order lines."""
    counts = _line_rows(s, d, 5).agg(*[F.countDistinct(x).cast("int").alias(x) for x in ("i0", "i1", "i4")])
    return counts.select(F.explode(F.array_distinct(F.array("i0", "i1", "i4"))).alias("m"))


_SIDES_SQL = f"SELECT DISTINCT m FROM (SELECT unnest([count(DISTINCT i0), count(DISTINCT i1), count(DISTINCT i4)]) AS m FROM ({_line_rows_sql(5)}))"


def _combined_sides(ks: list[int]):
    return lambda s, d: _combined(ks, _sides(s, d))(s, d)


register("combined_k2", _combined_sides([2]), _combined_sql("[2]", _SIDES_SQL))
register("combined_k", _combined_sides([2, 3, 4, 8]), _combined_sql("[2, 3, 4, 8]", _SIDES_SQL))


def _trend(s: SparkSession, d: str) -> DataFrame:
    """Both indices and their gains as the stride grows, n = 3, m = 128, e = 8."""
    return _combined([2, 3, 4, 5, 6, 7, 8])(s, d).filter("n = 3 and m = 128 and e = 8")


register("trend_k", _trend, f"SELECT * FROM ({_combined_sql('[2, 3, 4, 5, 6, 7, 8]')}) WHERE n = 3 AND m = 128 AND e = 8")
def _bounds(s: SparkSession, d: str) -> DataFrame:
    """Bounds of the gains for volumes of as many axes as orders have lines, from two on, and the orders of each."""
    orders = table(s, d, "lineitem").groupBy("l_orderkey").agg(F.countDistinct("l_linenumber").cast("int").alias("n")).filter("n > 1")
    c = F.pow(F.lit(2.0), F.col("n") - 1)
    return orders.groupBy("n").agg(F.count("*").alias("orders")).select("n", "orders", c.alias("contiguity_gain"), F.round(c / (c - 1), 9).alias("effectiveness_gain"), F.round(1 / c, 9).alias("cache_saving"))


register(
    "bounds",
    _bounds,
    "SELECT n, count(*) AS orders, power(2.0::DOUBLE, n - 1) AS contiguity_gain, round(power(2.0::DOUBLE, n - 1) / (power(2.0::DOUBLE, n - 1) - 1), 9) AS effectiveness_gain, round(1 / power(2.0::DOUBLE, n - 1), 9) AS cache_saving "
    "FROM (SELECT CAST(count(DISTINCT l_linenumber) AS INT) AS n FROM lineitem GROUP BY l_orderkey) WHERE n > 1 GROUP BY n",
)


#: Order lines in a volume of the published shape, by their keys.
_KEY_AXES = {"i0": "CAST(l_orderkey % 2048 AS INT)", "i1": "CAST(l_partkey % 1216 AS INT)", "i2": "CAST(l_suppkey % 800 AS INT)"}


def _key_rows(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "lineitem").selectExpr(*[f"{x} AS {name}" for name, x in _KEY_AXES.items()])


_KEY_ROWS_SQL = f"SELECT {', '.join(f'{x} AS {name}' for name, x in _KEY_AXES.items())} FROM lineitem"


def _class_share(rows, layout, alphas):
    """Shares of the components in the modelled time of slices that read the bricks with rows in them."""

    def run(s: SparkSession, d: str) -> DataFrame:
        cells = ["component", "b0", "b1", "b2"]  # moved before they are grouped: both in one step is too long for compiled code
        bricks = stores.place(rows(s, d), layout).select(*cells).repartition(*cells).distinct()
        held = stores.in_order(bricks, layout).select("component", "brick_ord")
        shares = metrics.by_class(_traces([layout], alphas)(s).join(held, ["component", "brick_ord"], "left_semi"))
        return shares.select("axis", "alpha", "component", "klass", "bricks", "runs", F.round("share", 6).alias("share"))

    return run


def _class_share_sql(rows: str, layout, alphas) -> str:
    t = "(read / 50e6::DOUBLE + runs * 0.4e-3::DOUBLE)"
    cells = [f"SELECT DISTINCT {p.component} AS component, {', '.join(f'{oracles.local(f"i{j}", p.kinds[j], p.k)} // {p.edges[j]} AS b{j}' for j in range(3))} FROM rows WHERE {oracles.code(_I, p.k)} = {p.component}" for p in layout.parts]
    places = [f"SELECT {p.component} AS component, b0, b1, b2, brick_ord FROM ({oracles.part_bricks(p)})" for p in layout.parts]
    held = f"SELECT component, brick_ord FROM ({' UNION ALL '.join(cells)}) JOIN ({' UNION ALL '.join(places)}) USING (component, b0, b1, b2)"
    traced = f"SELECT * FROM ({_traces_sql([layout], alphas)}) SEMI JOIN ({held}) USING (component, brick_ord)"
    return f"WITH rows AS ({rows}) SELECT axis, alpha, component, klass, bricks, CAST(runs AS BIGINT) AS runs, round({t} / sum({t}) OVER (PARTITION BY layout, axis, alpha), 6) AS share FROM ({oracles.per_component(traced)})"


_LINE_LAYOUT = component_layout(_spec())
register("class_share", _class_share(lambda s, d: _line_rows(s, d, 3), _LINE_LAYOUT, [0, 4, 8]), _class_share_sql(_line_rows_sql(3), _LINE_LAYOUT, [0, 4, 8]))
register("class_share_paper_shape", _class_share(_key_rows, _V0_LAYOUTS[0], [512]), _class_share_sql(_KEY_ROWS_SQL, _V0_LAYOUTS[0], [512]))

# Sweeps -------------------------------------------------------------------------------

_SWEEP = range(0, 64, 2)
for _name in ("component", "zorder"):
    register(f"warm_sweep_{_name}", lambda s, d, x=_SIDES[_name]: sweep.per_query(sweep.trace(s, x, 0)), oracles.per_query(oracles.trace(_SIDES[_name], 0, list(_SWEEP))))


def _half_sweep(s: SparkSession, d: str) -> DataFrame:
    """Half resolution along each axis: the exclusive component, and Z-order bricks of the common one."""
    ours = _traces([component_layout(_CUBE)], list(_SWEEP), resolution="exclusive")(s)
    base = _traces([zorder_layout(_CUBE, "common")], list(_SWEEP))(s)
    return metrics.io(ours.unionByName(base)).select("layout", "axis", "alpha", "bricks", "runs", "bytes", "effectiveness")


register(
    "half_sweep_compare",
    _half_sweep,
    f"SELECT layout, axis, alpha, bricks, runs, bytes, effectiveness FROM ({oracles.io(_traces_sql([component_layout(_CUBE)], list(_SWEEP), resolution='exclusive') + ' UNION ALL ' + _traces_sql([zorder_layout(_CUBE, 'common')], list(_SWEEP)))})",
)
