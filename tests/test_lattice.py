import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from gridslice.functions import analytic, curves, lattice
from gridslice.plans.grid import GridSpec
from gridslice.plans.layout import box_edges, component_layout, shared_priority


def test_worked_examples():
    assert lattice.code_of((3, 2, 5)) == 5
    assert lattice.axes_of(0b010, 3) == [0, 2]
    for n in range(2, 6):
        kinds = [lattice.klass_of(c, n) for c in range(1 << n)]
        assert (kinds.count("idle"), kinds.count("exclusive"), kinds.count("common")) == (1, n, 1)
    assert lattice.components_for(1, 3) == [0, 1, 4, 5]


def test_local_coordinates_round_trip(spark):
    for k in (2, 3, 4, 8):
        x = F.col("id").cast("int")
        rows = spark.range(97).select(x.alias("x"), *[lattice.to_global(lattice.to_local(x, kind, k), kind, k).alias(kind) for kind in ("zero", "one")]).collect()
        for r in rows:
            assert r.x == (r.zero if r.x % k == 0 else r.one)
        assert lattice.local_below(97, "zero", k) + lattice.local_below(97, "one", k) == 97


@pytest.mark.parametrize("extents", [(8, 8), (5, 7, 3), (13, 3, 3), (4, 4, 2, 3)])
def test_morton_rank_is_the_place_in_sorted_order(spark, extents):
    n = len(extents)
    size = 1
    for m in extents:
        size *= m
    cols = curves.lexicographic_inverse(F.col("id"), range(n), extents)
    df = spark.range(size).select(*[c.alias(f"b{j}") for j, c in enumerate(cols)])
    b = [F.col(f"b{j}") for j in range(n)]
    rows = df.select(curves.morton(b, curves.bits_for(extents)).alias("z"), curves.morton_rank(b, extents).alias("r")).orderBy("z").collect()
    assert [r.r for r in rows] == list(range(size))


@settings(max_examples=20, deadline=None)
@given(st.integers(2, 4), st.integers(1, 3))
def test_hilbert_is_a_path_through_all_points(n, bits):
    import itertools

    points = list(itertools.product(range(1 << bits), repeat=n))
    by_code = sorted(points, key=lambda p: curves.hilbert_of(p, bits))
    assert len({curves.hilbert_of(p, bits) for p in points}) == len(points)
    for a, b in zip(by_code, by_code[1:]):
        assert sum(abs(x - y) for x, y in zip(a, b)) == 1


def test_hilbert_batch_agrees():
    import itertools

    import numpy as np

    for n, bits in ((2, 4), (3, 3), (4, 2)):
        points = np.array(list(itertools.product(range(1 << bits), repeat=n)))
        assert list(curves.hilbert_batch(points, bits)) == [curves.hilbert_of(p, bits) for p in points.tolist()]


def test_brick_shapes_and_priorities():
    assert box_edges(512, [1, 2], 3) == (1, 32, 16)
    assert box_edges(16, [1], 2) == (1, 16)
    assert box_edges(16, [1, 2, 3], 4) == (1, 4, 2, 2)
    spec = GridSpec("v", (8, 8, 8))
    assert [shared_priority(spec, c) for c in (1, 2, 4)] == [(0, 1, 2), (2, 0, 1), (1, 2, 0)]
    layout = component_layout(GridSpec("v", (16, 16), 3, 4))
    assert [p.klass for p in layout.parts] == ["common", "exclusive", "exclusive", "idle"]


def test_bad_shapes_are_refused():
    for wrong in ({"extents": (8,)}, {"extents": (8, 8), "k": 1}, {"extents": (8, 8), "edge": 0}, {"extents": (0, 8)}):
        with pytest.raises(ValueError):
            GridSpec("v", **wrong)


def test_closed_forms():
    assert analytic.bounds(3) == (4.0, 4 / 3)
    assert analytic.weights(3, 2) == (0.25, 0.25)
    for n in (2, 3, 4):
        gains = [analytic.combined(n, 128, 8, k) for k in range(2, 9)]
        assert gains == sorted(gains)
        co, ef = gains[0]
        assert co / analytic.zorder(n, 128, 8)[0] < analytic.bounds(n)[0]
        assert ef * 8 < analytic.bounds(n)[1]
    assert round(1 - 1 / (analytic.combined(3, 128, 8, 2)[1] * 8), 3) == 0.219
