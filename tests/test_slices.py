import pytest
from pyspark.sql import functions as F

from gridslice.operators import metrics, slicing
from gridslice.operators import store as stores
from gridslice.plans.grid import GridSpec
from gridslice.plans.layout import component_layout, hilbert_layout, lexicographic_layout, replicated_layout, zorder_layout
from gridslice.session import scratch_path


@pytest.fixture(scope="module")
def voxels(spark):
    grid = spark.range(7 * 10 * 5).select((F.col("id") / 50).cast("int").alias("i0"), (F.col("id") / 5 % 10).cast("int").alias("i1"), (F.col("id") % 5).cast("int").alias("i2"), F.col("id").alias("n"))
    return grid.filter("n % 7 <> 3").cache()


LAYOUTS = {
    "component": component_layout,
    "zorder": zorder_layout,
    "hilbert": hilbert_layout,
    "lexicographic": lexicographic_layout,
    "replicated": replicated_layout,
}


def kept(spark, voxels, layout):
    return stores.write(voxels, layout, scratch_path(spark, "t"), ("n",))


@pytest.mark.parametrize("name", LAYOUTS)
@pytest.mark.parametrize("k", [2, 3])
def test_slices_equal_brute_force(spark, voxels, name, k):
    store = kept(spark, voxels, LAYOUTS[name](GridSpec("v", (7, 10, 5), k, 2)))
    for axis, alpha in ((0, 6), (1, 0), (2, k)):
        assert metrics.equal(slicing.slice(store, axis, alpha), voxels.filter(F.col(f"i{axis}") == alpha).drop(f"i{axis}"))
    assert metrics.equal(slicing.slab(store, 1, 3, 5), voxels.filter("i1 between 3 and 5"))


@pytest.mark.parametrize("options", [{"exclusive": "chunk"}, {"exclusive": "edge"}, {"edge": 3}, {"brick_unit": "element"}, {"priority": "index"}])
def test_brick_options(spark, voxels, options):
    store = kept(spark, voxels, component_layout(GridSpec("v", (7, 10, 5), 3, **{"edge": 2, **options})))
    assert metrics.equal(slicing.read_box(store, {}), voxels)
    assert metrics.equal(slicing.slice(store, 1, 6), voxels.filter("i1 = 6").drop("i1"))


def test_resolutions_and_refusals(spark, voxels):
    store = kept(spark, voxels, component_layout(GridSpec("v", (7, 10, 5), 2, 2)))
    odd = voxels.filter("i0 = 4 and i1 % 2 = 1 and i2 % 2 = 1").drop("i0")
    even = voxels.filter("i0 = 4 and i1 % 2 = 0 and i2 % 2 = 0").drop("i0")
    assert metrics.equal(slicing.slice(store, 0, 4, "exclusive"), odd)
    assert metrics.equal(slicing.slice(store, 0, 4, "common"), even)
    with pytest.raises(ValueError):
        slicing.slice(store, 0, 3)
    assert metrics.equal(slicing.slice(store, 0, 3, off_stride="allow"), voxels.filter("i0 = 3").drop("i0"))
    assert slicing.slice(store, 0, 100).isEmpty()
    assert stores.replication(store).first().factor == 1.0


def test_scans_are_pruned_and_need_no_shuffle(spark, voxels):
    store = kept(spark, voxels, component_layout(GridSpec("v", (7, 10, 5), 2, 2)))
    df = slicing.slice(store, 1, 4)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FileScan") == 4 and "Exchange" not in plan
    assert "component" in plan.split("PartitionFilters: [")[1].split("]")[0]


def test_building_takes_one_shuffle_of_the_voxels(spark, voxels):
    placed = stores.pack(stores.place(voxels, component_layout(GridSpec("v", (7, 10, 5), 2, 2))), 3, ("n",), 4)
    assert placed._jdf.queryExecution().executedPlan().toString().count("Exchange rangepartitioning") == 1
    assert "Exchange hashpartitioning" not in placed._jdf.queryExecution().executedPlan().toString()


def test_small_and_empty_volumes(spark):
    for rows in ([], [(0, 0, 5)], [(0, 0, 1), (0, 3, 2)]):
        df = spark.createDataFrame(rows, "i0 int, i1 int, n long")
        store = kept(spark, df, component_layout(GridSpec("v", (1, 4), 2, 4)))
        if rows:
            assert metrics.equal(slicing.slice(store, 0, 0), df.drop("i0"))
