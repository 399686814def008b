"""Descriptions of layouts, slabs of a store, layers of bricks, and expressions as text."""

import itertools

import pytest
from pyspark.sql import functions as F

from gridslice.functions import curves, lattice
from gridslice.operators import metrics, slicing, sweep, timing
from gridslice.operators import store as stores
from gridslice.plans import planner
from gridslice.plans.grid import GridSpec
from gridslice.plans.layout import component_layout, hilbert_layout, lexicographic_layout, replicated_layout, zorder_layout
from gridslice.session import scratch_path
from gridslice.sources import datasource

ODD = GridSpec("odd", (9, 6, 7), 2, 4)
LAYOUTS = [
    component_layout(ODD), zorder_layout(ODD), hilbert_layout(ODD), lexicographic_layout(ODD, (2, 0, 1)), replicated_layout(ODD, "two"), zorder_layout(ODD, "common"),
    component_layout(GridSpec("o", (9, 6, 7), 3, 4, "element", "chunk")), component_layout(GridSpec("o", (9, 6, 7), 2, 3, priority={1: [1, 0], 2: [2, 0], 4: [2, 1]})),
]


def voxels(spark, spec, start=0, stop=None):
    place = curves.lexicographic_inverse_text("id", range(3), spec.extents)
    whole = spark.range(spec.extents[0] * spec.extents[1] * spec.extents[2]).selectExpr(*[f"{p} as i{j}" for j, p in enumerate(place)], "cast(id * 3 as double) as v")
    return whole.filter(F.col("i0").between(start, spec.extents[0] if stop is None else stop))


@pytest.mark.parametrize("layout", LAYOUTS)
def test_descriptions_come_back(layout):
    assert stores.layout_of(stores.describe(layout)) == layout


def test_source_refuses_what_it_cannot_read(spark, tmp_path):
    store = stores.write(voxels(spark, ODD), component_layout(ODD), scratch_path(spark, "s"), ("v",))
    found = datasource.open_store(store).filter("i0 = 4 and i2 >= 3")
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, voxels(spark, ODD).filter("i0 = 4 and i2 >= 3").collect()))
    (tmp_path / "empty").mkdir()
    for path in (tmp_path / "none", tmp_path / "empty"):
        gone = stores.Store(str(path), store.layout, store.measures, spark, store.types)
        with pytest.raises(Exception, match="none|no stored volume"):
            datasource.open_store(gone).count()
    with pytest.raises(Exception, match="needs the option"):
        spark.read.format("gridslice").option("path", store.path).load()


def test_slabs_are_appended_once(spark):
    store = stores.write(voxels(spark, ODD, 0, 3), component_layout(ODD), scratch_path(spark, "slabs"), ("v",))
    for slab, lo, hi in ((1, 4, 6), (2, 7, 8), (2, 7, 8)):
        stores.append(store, voxels(spark, ODD, lo, hi), slab)
    for axis, alpha in ((0, 4), (0, 8), (1, 2), (2, 6)):
        assert metrics.equal(slicing.slice(store, axis, alpha), voxels(spark, ODD).filter(f"i{axis} = {alpha}").drop(f"i{axis}"))
    with pytest.raises(ValueError):
        stores.append(store, voxels(spark, ODD).withColumn("i0", F.lit(9)), 3)
    with pytest.raises(ValueError):
        stores.append(store, voxels(spark, ODD), 0)


def test_layers_cost_what_their_bricks_do(spark):
    spec = GridSpec("c", (22, 13, 10), 2, 4)
    for layout, axis in itertools.product((component_layout(spec), zorder_layout(spec), lexicographic_layout(spec, (1, 0, 2))), range(3)):
        trace = sweep.trace(spark, layout, axis)
        slow = {r.alpha: (r.points, r.bricks, r.runs, r.bytes) for r in metrics.io(trace).collect()}
        fetched = {r.alpha: r.fetched for r in sweep.per_query(trace).collect()}
        rows = sweep.costs(spark, layout, axis).collect()
        assert {r.alpha: (r.needed, r.bricks, r.runs, r.read) for r in rows} == slow
        assert {r.alpha: r.new_bricks for r in rows} == fetched


def test_text_equals_columns(spark):
    spec = GridSpec("t", (11, 6, 5), 3, 2)
    rows = voxels(spark, spec)
    names = [f"i{j}" for j in range(3)]
    both = rows.select(
        curves.morton_rank(names, spec.extents).alias("a"), F.expr(curves.morton_rank_text(names, spec.extents)).alias("b"), curves.morton(names, 5).alias("c"), F.expr(curves.morton_text(names, 5)).alias("d"),
        lattice.code(names, 3).alias("e"), F.expr(lattice.code_text(names, 3)).alias("f"),
    )
    assert both.filter("a <> b or c <> d or e <> f").isEmpty() and both.count() == 330
    assert sorted(r.b for r in both.collect()) == list(range(330))


def test_times_and_bytes_are_measured(spark):
    store = stores.write(voxels(spark, ODD), component_layout(ODD), scratch_path(spark, "timed"), ("v",))
    rows = timing.slice_time(store, 0, [0, 4]) + timing.slice_time(store, 0, [4], "exclusive")
    assert all(r["seconds"] > 0 and r["bytes"] > 0 for r in rows)
    met = {axis: stores.bricks_met(store, {axis: (4, 4)}, axis=axis).count() for axis in range(3)}
    assert met == {axis: planner.bricks(spark, store.layout, axis, [4]).count() for axis in range(3)}
