"""Slices, slabs, regions and cuts of a stored volume.  All are map-only scans."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridslice.operators import store as stores
from gridslice.operators.store import Store


def read_box(store: Store, box: dict[int, tuple[int, int]], resolution: str = "full", axis: int | None = None) -> DataFrame:
    """Voxels with lo <= coordinate <= hi on every axis of ``box``, with all coordinates."""
    parts, rows = store.layout.for_box(box, resolution, axis), stores.bricks(store)
    if not parts:
        some = next(p for p in store.layout.parts if not p.empty)
        return stores.read_part(store, some, {}, rows).filter(F.lit(False))
    return reduce(DataFrame.unionByName, [stores.read_part(store, p, box, rows) for p in parts])


def slice(store: Store, axis: int, alpha: int, resolution: str = "full", roi: dict[int, tuple[int, int]] | None = None, off_stride: str = "error") -> DataFrame:  # noqa: A001
    """The voxels with coordinate ``alpha`` on ``axis``, without that axis.

    ``resolution`` ``exclusive`` reads the one component that only this axis needs: the odd
    neighbours at stride 2, one run, no voxel in vain.  ``common`` reads multiples of the
    stride on all axes.  A coordinate off the stride is legal but not promised fast; it has
    to be asked for with ``off_stride='allow'``.  Out of range gives no rows.
    """
    spec = store.layout.spec
    if not 0 <= axis < spec.n:
        raise ValueError(f"axis {axis} of a volume with {spec.n}")
    if alpha % spec.k and (resolution != "full" or off_stride != "allow"):
        raise ValueError(f"{alpha} is no multiple of the stride {spec.k}; pass off_stride='allow' for a full slice")
    box = {axis: (alpha, alpha), **(roi or {})}
    if not 0 <= alpha < spec.extents[axis]:
        return read_box(store, {axis: (1, 0)}).drop(f"i{axis}")
    return read_box(store, box, resolution, axis).drop(f"i{axis}")


def slab(store: Store, axis: int, lo: int, hi: int, roi: dict[int, tuple[int, int]] | None = None) -> DataFrame:
    """All voxels with lo <= coordinate <= hi on ``axis``; keeps every coordinate."""
    return read_box(store, {axis: (lo, hi), **(roi or {})}, axis=axis)


def cut(store: Store, fixed: dict[int, int]) -> DataFrame:
    """Voxels with several coordinates fixed, without those axes."""
    return read_box(store, {j: (a, a) for j, a in fixed.items()}).drop(*[f"i{j}" for j in fixed])


def timestep(store: Store, t: int, time_axis: int = 0, off_stride: str = "allow") -> DataFrame:
    """One step of a time-varying volume."""
    return slice(store, time_axis, t, off_stride=off_stride)


def progressive(store: Store, axis: int, alpha: int) -> list[DataFrame]:
    """A full slice in refinements: the exclusive component first, then the common, then the rest."""
    box = {axis: (alpha, alpha)}
    rank = {"exclusive": 0, "common": 1}
    parts = sorted(store.layout.for_box(box, axis=axis), key=lambda p: (rank.get(p.klass, 2), p.component))
    return [stores.read_part(store, p, box).drop(f"i{axis}") for p in parts]


def filled(df: DataFrame, extents: dict[str, int], fill: dict[str, float]) -> DataFrame:
    """A slice with its absent voxels put in, at ``fill``; for results small enough to show."""
    grid = df.sparkSession.range(1).select()
    for name, size in extents.items():
        grid = grid.select("*", F.explode(F.sequence(F.lit(0), F.lit(size - 1))).alias(name))
    joined = grid.join(df, list(extents), "left")
    return joined.fillna(fill)
