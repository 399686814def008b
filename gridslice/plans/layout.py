"""Layouts: parts of a volume, each with its brick shape and brick order.

A part takes from each axis all coordinates (``whole``), the multiples of the stride
(``zero``) or the others (``one``), numbers them anew, cuts them into bricks and puts the
bricks in one order.  The component layout has one part per lattice code; the layouts it
is compared with have one part, or one per copy.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from math import prod

from pyspark.sql import Column
from pyspark.sql import functions as F

from gridslice.functions import curves, lattice
from gridslice.plans.grid import GridSpec


@dataclass(frozen=True)
class Part:
    component: int
    klass: str
    kinds: tuple[str, ...]
    k: int
    volume: tuple[int, ...]  # extents of the volume
    edges: tuple[int, ...]
    order: str  # z, lex or hilbert
    priority: tuple[int, ...]
    page: int
    chunk_owner: int | None = None  # axis across which row-major chunks are cut

    @property
    def n(self) -> int:
        return len(self.kinds)

    @property
    def extents(self) -> tuple[int, ...]:
        return tuple(lattice.local_below(size, kind, self.k) for size, kind in zip(self.volume, self.kinds))

    @property
    def others(self) -> list[int]:
        return [j for j in range(self.n) if j != self.chunk_owner]

    @property
    def bricks(self) -> tuple[int, ...]:
        """Bricks per axis."""
        if self.chunk_owner is None:
            return tuple(-(-x // e) if x else 0 for x, e in zip(self.extents, self.edges))
        plane = prod(self.extents[j] for j in self.others)
        out = [1] * self.n
        out[self.chunk_owner] = self.extents[self.chunk_owner]
        out[self.others[0]] = -(-plane // self.page)
        return tuple(out)

    @property
    def empty(self) -> bool:
        return 0 in self.extents

    def local_range(self, axis: int, lo: int, hi: int) -> tuple[int, int]:
        """Local coordinates of the part within lo .. hi of the volume; empty if reversed."""
        lo, hi = max(0, lo), min(hi, self.volume[axis] - 1)
        return lattice.local_below(max(lo, 0), self.kinds[axis], self.k), lattice.local_below(hi + 1, self.kinds[axis], self.k) - 1

    def brick_range(self, axis: int, lo: int, hi: int) -> tuple[int, int]:
        """Brick coordinates of ``axis`` that hold local coordinates lo .. hi."""
        if self.chunk_owner is not None and axis != self.chunk_owner:
            return 0, self.bricks[axis] - 1
        edge = 1 if self.chunk_owner == axis else self.edges[axis]
        return lo // edge, hi // edge

    # SQL text over named columns; one text goes to Spark at once, however many operations it has

    def locals_of(self, coordinates: Sequence[str]) -> list[str]:
        return [lattice.to_local_text(c, kind, self.k) for c, kind in zip(coordinates, self.kinds)]

    def _plane_place(self, local: Sequence[str]) -> str:
        return curves.lexicographic_text(local, self.others, self.extents)

    def brick_of(self, local: Sequence[str]) -> list[str]:
        if self.chunk_owner is None:
            return [f"cast({y} div {e} as int)" if e & (e - 1) else f"shiftright({y}, {e.bit_length() - 1})" for y, e in zip(local, self.edges)]
        out = ["0"] * self.n
        out[self.chunk_owner] = local[self.chunk_owner]
        out[self.others[0]] = f"cast({self._plane_place(local)} div {self.page} as int)"
        return out

    def offset_of(self, local: Sequence[str]) -> str:
        if self.chunk_owner is not None:
            return f"cast({self._plane_place(local)} % {self.page} as int)"
        return f"cast({curves.lexicographic_text([f'({y} % {e})' for y, e in zip(local, self.edges)], range(self.n), self.edges)} as int)"

    def local_at(self, brick: Sequence[str], offset: str) -> list[str]:
        """Inverse of ``brick_of`` and ``offset_of``."""
        if self.chunk_owner is not None:
            inner = [self.extents[j] for j in self.others]
            found = dict(zip(self.others, curves.lexicographic_inverse_text(f"({brick[self.others[0]]} * {self.page}L + {offset})", range(len(inner)), inner)))
            return [brick[j] if j == self.chunk_owner else found[j] for j in range(self.n)]
        inside = curves.lexicographic_inverse_text(offset, range(self.n), self.edges)
        return [b if e == 1 else f"({b} * {e} + {y})" for b, e, y in zip(brick, self.edges, inside)]

    def bricks_at(self, coordinates: Sequence):
        """Brick coordinates and offsets, from arrays of this part's coordinates in the volume."""
        k = self.k
        local = [x if kind == "whole" else x // k if kind == "zero" else x // k * (k - 1) + x % k - 1 for x, kind in zip(coordinates, self.kinds)]
        if self.chunk_owner is not None:
            place = 0
            for j in self.others:
                place = place * self.extents[j] + local[j]
            bricks = [0 * place] * self.n
            bricks[self.chunk_owner], bricks[self.others[0]] = local[self.chunk_owner], place // self.page
            return bricks, place % self.page
        offset = 0
        for y, e in zip(local, self.edges):
            offset = offset * e + y % e
        return [y // e for y, e in zip(local, self.edges)], offset

    def voxels_at(self, bricks: Sequence, offsets):
        """Coordinates within the part and in the volume, from arrays of brick coordinates and offsets."""
        if self.chunk_owner is not None:
            place, local = bricks[self.others[0]] * self.page + offsets, [None] * self.n
            for j in reversed(self.others):
                local[j] = place % self.extents[j]
                place = place // self.extents[j]
            local[self.chunk_owner] = bricks[self.chunk_owner]
        else:
            local, step = [None] * self.n, 1
            for j in range(self.n - 1, -1, -1):
                local[j] = bricks[j] * self.edges[j] + offsets // step % self.edges[j]
                step *= self.edges[j]
        k = self.k
        return local, [y if kind == "whole" else y * k if kind == "zero" else y // (k - 1) * k + y % (k - 1) + 1 for y, kind in zip(local, self.kinds)]

    def globals_at(self, local: Sequence[str]) -> list[str]:
        return [lattice.to_global_text(y, kind, self.k) for y, kind in zip(local, self.kinds)]

    def ordinal_text(self, brick: Sequence[str]) -> str:
        """Place of a brick in the order of the part; dense for lexicographic and Z-order parts."""
        if self.order == "hilbert":
            raise ValueError("Hilbert places are no SQL text")
        return curves.lexicographic_text(brick, self.priority, self.bricks) if self.order == "lex" else curves.morton_rank_text(brick, self.bricks)

    def ordinal(self, brick: Sequence[str]) -> Column:
        """As a column.  Hilbert places are codes of the enclosing power-of-two cube; ``metrics.dense_ordinals`` ranks them."""
        if self.order == "hilbert":
            return curves.hilbert([F.col(b) for b in brick], curves.bits_for(self.bricks))
        return F.expr(self.ordinal_text(brick))

    def points_in(self, brick: Sequence[str], axes: Sequence[int]) -> str:
        """Voxels of a brick along ``axes``: the edges, less what hangs over the border."""
        constant, factors = 1, []
        for j in axes:
            if self.extents[j] % self.edges[j]:
                factors.append(f"least({self.edges[j]}, {self.extents[j]} - {brick[j]} * {self.edges[j]})")
            else:
                constant *= self.edges[j]
        return f"cast({' * '.join([f'{constant}L', *factors])} as bigint)"

    def plane_points(self, brick: Sequence[str], axis: int) -> str:
        """Voxels of a brick in one slice of ``axis``."""
        if self.chunk_owner is None:
            return self.points_in(brick, [j for j in range(self.n) if j != axis])
        plane = prod(self.extents[j] for j in self.others)
        return f"least({self.page}L, {plane}L - {brick[self.others[0]]} * {self.page}L)"


def box_edges(page: int, axes: Sequence[int], n: int) -> tuple[int, ...]:
    """Power-of-two edges with ``page`` voxels over ``axes``, earlier axes the longer; 1 for the owner."""
    bits = page.bit_length() - 1
    share, extra = divmod(bits, len(axes))
    edges = [1] * n
    for place, j in enumerate(axes):
        edges[j] = 1 << (share + (place < extra))
    return tuple(edges)


def shared_priority(spec: GridSpec, component: int) -> tuple[int, ...]:
    """Slicing axes first, the others last, so no slicing axis is ever innermost."""
    n = spec.n
    zero = lattice.axes_of(component, n)
    ones = [j for j in range(n) if j not in zero]
    if isinstance(spec.priority, dict):
        first = list(spec.priority.get(component, zero))
        if sorted(first) != zero:
            raise ValueError(f"the priority of component {component} must list the axes {zero}")
    elif spec.priority == "index" or not ones:
        first = zero
    else:  # cyclic: begin behind the last one-bit axis
        first = sorted(zero, key=lambda j: (j - ones[-1] - 1) % n)
    return (*first, *ones)


@dataclass(frozen=True)
class Layout:
    """``parts`` of a volume; ``pick`` names the copies to read for a slice, if not all parts."""

    name: str
    spec: GridSpec
    parts: tuple[Part, ...]
    copies: dict[int, int] | None = None  # axis -> component of the copy that favours it

    def for_box(self, box: dict[int, tuple[int, int]], resolution: str = "full", axis: int | None = None) -> list[Part]:
        """Parts that hold voxels of a box; fewer at a reduced resolution of a slice."""
        parts = [p for p in self.parts if not p.empty]
        if self.copies is not None:
            favoured = next(iter(box), 0) if axis is None else axis
            parts = [p for p in parts if p.component == self.copies[favoured]]
        if resolution != "full":
            if resolution not in ("exclusive", "common") or axis is None:
                raise ValueError("a reduced resolution is exclusive or common, of a slice of one axis")
            wanted = 0 if resolution == "common" else (1 << self.spec.n) - 1 - (1 << (self.spec.n - 1 - axis))
            parts = [p for p in parts if p.component == wanted]
        kept = []
        for p in parts:
            ranges = [p.local_range(j, lo, hi) for j, (lo, hi) in box.items()]
            if all(lo <= hi for lo, hi in ranges):
                kept.append(p)
        return kept


def component_layout(spec: GridSpec) -> Layout:
    """One part per lattice code, shaped and ordered for the slices that can reach it."""
    n, e = spec.n, spec.edge
    parts = []
    for c in range(1 << n):
        kinds = tuple("one" if lattice.bit(c, j, n) else "zero" for j in range(n))
        klass = lattice.klass_of(c, n)
        stretch = [spec.k - 1 if spec.brick_unit == "element" and kinds[j] == "one" else 1 for j in range(n)]
        page = spec.page * prod(stretch)
        owner = None
        if klass == "exclusive":
            axis = lattice.axes_of(c, n)[0]
            others = [j for j in range(n) if j != axis]
            if spec.exclusive == "edge":
                edges = tuple(1 if j == axis else e * stretch[j] for j in range(n))
                page = prod(edges)
            elif spec.exclusive == "chunk" or e & (e - 1):
                edges, owner = tuple(1 if j == axis else e for j in range(n)), axis
            else:
                edges = tuple(x * s for x, s in zip(box_edges(spec.page, others, n), stretch))
            order, priority = "lex", (axis, *others)
        else:
            edges = tuple(e * s for s in stretch)
            order, priority = ("lex", shared_priority(spec, c)) if klass == "shared" else ("z", tuple(range(n)))
        parts.append(Part(c, klass, kinds, spec.k, spec.extents, edges, order, priority, page, owner))
    return Layout("component", spec, tuple(parts))


def _single(spec: GridSpec, name: str, order: str, priority: Sequence[int], kinds: Sequence[str], component: int = 0) -> Part:
    return Part(component, name, tuple(kinds), spec.k, spec.extents, (spec.edge,) * spec.n, order, tuple(priority), spec.page)


def zorder_layout(spec: GridSpec, sublattice: str | None = None) -> Layout:
    """Bricks in Z-order; with ``sublattice='common'`` only voxels at multiples of the stride."""
    kinds = ["zero" if sublattice == "common" else "whole"] * spec.n
    return Layout("zorder" if sublattice is None else "zorder_common", spec, (_single(spec, "zorder", "z", range(spec.n), kinds),))


def hilbert_layout(spec: GridSpec) -> Layout:
    return Layout("hilbert", spec, (_single(spec, "hilbert", "hilbert", range(spec.n), ["whole"] * spec.n),))


def lexicographic_layout(spec: GridSpec, priority: Sequence[int] | None = None) -> Layout:
    order = tuple(priority) if priority is not None else tuple(range(spec.n))
    return Layout("lexicographic", spec, (_single(spec, "lexicographic", "lex", order, ["whole"] * spec.n),))


def replicated_layout(spec: GridSpec, copies: str = "per_axis") -> Layout:
    """Whole copies in lexicographic order: one per axis, or two (the second favours the last axis)."""
    n = spec.n
    favoured = list(range(n)) if copies == "per_axis" else [0, n - 1]
    parts = tuple(_single(spec, "copy", "lex", (a, *[j for j in range(n) if j != a]), ["whole"] * n, number) for number, a in enumerate(favoured))
    chosen = {j: favoured.index(j) if j in favoured else 0 for j in range(n)}
    return Layout(f"replicated_{copies}", spec, parts, chosen)


def named_layouts(spec: GridSpec) -> dict[str, Layout]:
    found = [component_layout(spec), zorder_layout(spec), hilbert_layout(spec), lexicographic_layout(spec), replicated_layout(spec)]
    return {x.name: x for x in found}
