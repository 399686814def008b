"""Golden numbers of the published shape and of cubes, and the claims made about them."""

import pytest
from pyspark.sql import functions as F

from gridslice.operators import metrics, sweep
from gridslice.plans import planner
from gridslice.plans.layout import component_layout, hilbert_layout, replicated_layout, zorder_layout
from gridslice.sources.volumes import cube, paper_shape


def measured(spark, layout, axis, alphas):
    return metrics.io(planner.bricks(spark, layout, axis, alphas)).agg(F.avg("bricks"), F.avg("runs"), F.avg("effectiveness"), F.max("cache_bytes")).first()


@pytest.mark.parametrize(("axis", "bricks", "runs", "z_runs", "megabytes"), [(0, 11875, 1002, 3800, 6.080), (1, 20000, 3330, 12800, 10.240), (2, 30400, 9806, 38912, 15.565)])
def test_published_shape(spark, axis, bricks, runs, z_runs, megabytes):
    ours = measured(spark, component_layout(paper_shape()), axis, [112])
    base = measured(spark, zorder_layout(paper_shape()), axis, [112])
    assert (ours[0], ours[1], base[1]) == (bricks, runs, z_runs)
    assert ours[2] == pytest.approx(0.16) and base[2] == pytest.approx(0.125)
    assert ours[3] / 1e6 == pytest.approx(megabytes, abs=1e-3)
    assert 1 - ours[3] / base[3] == pytest.approx(0.219, abs=1e-3)
    assert base[1] / ours[1] < 4


def test_half_resolution_needs_an_eighth(spark):
    ours = metrics.io(planner.bricks(spark, component_layout(paper_shape()), 2, [400], "exclusive")).first()
    base = metrics.io(planner.bricks(spark, zorder_layout(paper_shape(), "common"), 2, [400])).first()
    assert ours.runs == 1 and ours.effectiveness == 1
    assert base.bytes == 8 * ours.bytes


@pytest.mark.parametrize(("k", "runs", "bricks"), [(2, (26, 42, 74), 208), (3, (17, 26, 44), 204), (4, (10, 14, 22), 148)])
def test_cube_by_stride(spark, k, runs, bricks):
    for axis in range(3):
        m = measured(spark, component_layout(cube(64, k=k)), axis, [0, 12, 24])
        assert (m[0], m[1]) == (bricks, runs[axis])


def test_gap_widens_with_size(spark):
    gains = []
    for size in (32, 64, 128):
        a, b = (measured(spark, x(cube(size)), 2, [size // 2])[1] for x in (zorder_layout, component_layout))
        gains.append(a / b)
    assert gains == sorted(gains) and 2.9 < gains[0] < gains[-1] < 4


def test_warm_sweep_doubles_the_period(spark):
    found = {}
    for layout in (zorder_layout(cube(64)), component_layout(cube(64))):
        found[layout.name] = sweep.fluctuation(sweep.per_query(sweep.trace(spark, layout, 0))).first()
    assert found["component"].period == 2 * found["zorder"].period
    assert found["zorder"]["mean"] == 2 * found["component"]["mean"]


def test_baselines_on_a_cube(spark):
    runs = [measured(spark, hilbert_layout(cube(64)), a, range(0, 64, 4))[1] for a in range(3)]
    assert all(60 < r < 110 for r in runs)
    assert [measured(spark, replicated_layout(cube(64)), a, [32])[1] for a in range(3)] == [1, 1, 1]


def test_dense_ordinals(spark):
    df = spark.createDataFrame([(0, 7), (0, 2), (1, 9), (0, 40), (1, 1)], "component int, brick_ord long")
    rows = {(r.component, r.brick_ord) for r in metrics.dense_ordinals(df).collect()}
    assert rows == {(0, 0), (0, 1), (0, 2), (1, 0), (1, 1)}


def test_alpha_out_of_range_meets_nothing(spark):
    assert planner.bricks(spark, component_layout(cube(16)), 0, [-2, 16]).isEmpty()
