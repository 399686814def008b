"""Declared shapes of volumes."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class Axis:
    """One axis: its extent and how a column is coded into 0 .. extent - 1.

    ``coder`` is ``identity``, ``affine`` (``(value - origin) / step``), ``date`` (days since
    ``origin``), ``dictionary`` (ascending order of the values) or ``substr`` (position).
    """

    name: str
    extent: int
    coder: str = "identity"
    origin: float | str = 0
    step: float = 1


@dataclass(frozen=True)
class GridSpec:
    """Shape of a volume and how it is to be cut into bricks.

    ``brick_unit`` ``voxel`` keeps every page at ``edge^n`` voxels; ``element`` cuts only on
    element borders, so pages of components with one-bits are larger.  ``exclusive`` says
    how flat bricks of exclusive components are shaped: ``box``, ``chunk`` or ``edge``.
    ``priority`` is the order of slicing axes within shared components: ``cyclic``, ``index``
    or a mapping of code to a list of axes.
    """

    name: str
    extents: tuple[int, ...]
    k: int = 2
    edge: int = 4
    brick_unit: str = "voxel"
    exclusive: str = "box"
    priority: object = "cyclic"
    fill: float | None = 0
    axes: tuple[Axis, ...] = ()

    def __post_init__(self):
        if len(self.extents) < 2:
            raise ValueError("a volume has two axes at least: with one, exclusive and common coincide")
        if self.k < 2:
            raise ValueError("the stride is at least 2: at 1 every voxel is common and the layout is plain Z-order")
        if self.edge < 1 or min(self.extents) < 1:
            raise ValueError("extents and brick edge are at least 1")
        if self.brick_unit not in ("voxel", "element") or self.exclusive not in ("box", "chunk", "edge"):
            raise ValueError("unknown brick unit or exclusive shape")

    @property
    def n(self) -> int:
        return len(self.extents)

    @property
    def page(self) -> int:
        return self.edge**self.n

    def coordinates(self) -> list[str]:
        return [f"i{j}" for j in range(self.n)]

    def with_edge(self, edge: int) -> GridSpec:
        return replace(self, edge=edge)

    def with_stride(self, k: int) -> GridSpec:
        return replace(self, k=k)
