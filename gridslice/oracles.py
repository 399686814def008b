"""SQL text for layouts and traces, written out from a layout's numbers.

Z-order places come from a sort of interleaved bits here, not from the closed form that the
engine uses, and runs from gaps in sorted places.
"""

from __future__ import annotations

from collections.abc import Sequence
from math import prod

from gridslice.functions import curves
from gridslice.plans.layout import Layout, Part


def code(cols: Sequence[str], k: int) -> str:
    n = len(cols)
    return "CAST(" + " + ".join(f"(CASE WHEN {c} % {k} <> 0 THEN {1 << (n - 1 - j)} ELSE 0 END)" for j, c in enumerate(cols)) + " AS INT)"


def bits(value: str, n: int) -> str:
    return "CAST(" + " + ".join(f"(({value} >> {b}) & 1)" for b in range(n)) + " AS INT)"


def klass(component: str, n: int) -> str:
    p = f"({n} - {bits(component, n)})"
    return f"CASE WHEN {p} = 0 THEN 'idle' WHEN {p} = 1 THEN 'exclusive' WHEN {p} = {n} THEN 'common' ELSE 'shared' END"


def local(x: str, kind: str, k: int) -> str:
    if kind == "whole":
        return x
    return f"({x} // {k})" if kind == "zero" else f"(({x} // {k}) * {k - 1} + {x} % {k} - 1)"


def local_by_residue(x: str, k: int) -> str:
    return f"CAST(CASE WHEN {x} % {k} = 0 THEN {local(x, 'zero', k)} ELSE {local(x, 'one', k)} END AS INT)"


def morton(cols: Sequence[str], n_bits: int) -> str:
    n = len(cols)
    return " + ".join(f"((CAST({c} AS BIGINT) >> {b}) & 1) * {1 << (b * n + n - 1 - j)}" for j, c in enumerate(cols) for b in range(n_bits))


def lexicographic(cols: Sequence[str], priority: Sequence[int], extents: Sequence[int]) -> str:
    out = "CAST(0 AS BIGINT)"
    for j in priority:
        out = f"({out} * {extents[j]} + {cols[j]})"
    return out


def hilbert(rows: str, cols: Sequence[str], n_bits: int, name: str) -> str:
    """``rows`` with the Hilbert place of ``cols``: one nested SELECT per bit and axis, from the top bit down."""
    n = len(cols)
    x = [f"h{j}" for j in range(n)]
    out = f"SELECT *, {', '.join(f'CAST({c} AS BIGINT) AS {h}' for c, h in zip(cols, x))} FROM ({rows})"
    for b in range(n_bits - 1, 0, -1):
        low = (1 << b) - 1
        for i in range(n):
            on = f"((h{i} >> {b}) & 1) = 1"
            swap = f"(xor(h0, h{i}) & {low})"
            new = [f"CASE WHEN {on} THEN xor(h0, {low}) ELSE xor(h0, {swap}) END AS h0"] + ([f"CASE WHEN {on} THEN h{i} ELSE xor(h{i}, {swap}) END AS h{i}"] if i else [])
            out = f"SELECT * REPLACE ({', '.join(new)}) FROM ({out})"
    for i in range(1, n):
        out = f"SELECT * REPLACE (xor(h{i}, h{i - 1}) AS h{i}) FROM ({out})"
    flip = "0"
    for b in range(1, n_bits):
        flip = f"xor({flip}, CASE WHEN ((h{n - 1} >> {b}) & 1) = 1 THEN {(1 << b) - 1} ELSE 0 END)"
    out = f"SELECT * REPLACE ({', '.join(f'xor({h}, flip) AS {h}' for h in x)}) FROM (SELECT *, {flip} AS flip FROM ({out}))"
    return f"SELECT * EXCLUDE ({', '.join(x)}, flip), CAST({morton(x, n_bits)} AS BIGINT) AS {name} FROM ({out})"


def part_bricks(p: Part) -> str:
    """All bricks of a part with their places: b0 .., brick_ord."""
    n = p.n
    cols = [f"b{j}" for j in range(n)]
    ranges = ", ".join(f"(SELECT CAST(unnest(range({m})) AS INT) AS b{j}) AS r{j}" for j, m in enumerate(p.bricks))
    if p.order == "hilbert":
        return hilbert(f"SELECT {', '.join(cols)} FROM {ranges}", cols, curves.bits_for(p.bricks), "brick_ord")
    if p.order == "lex":
        place = lexicographic(cols, p.priority, p.bricks)
    else:
        place = f"row_number() OVER (ORDER BY {morton(cols, curves.bits_for(p.bricks))}) - 1"
    return f"SELECT {', '.join(cols)}, CAST({place} AS BIGINT) AS brick_ord FROM {ranges}"


def points(p: Part, axes: Sequence[int]) -> str:
    if p.chunk_owner is not None:
        plane = prod(p.extents[j] for j in p.others)
        return f"CAST(least({p.page}, {plane} - b{p.others[0]} * {p.page}) AS BIGINT)"
    return "CAST(" + (" * ".join(f"least({p.edges[j]}, {p.extents[j]} - b{j} * {p.edges[j]})" for j in axes) or "1") + " AS BIGINT)"


def all_bricks(layout: Layout) -> str:
    found = []
    for p in layout.parts:
        if not p.empty:
            cols = ", ".join(f"b{j}" for j in range(p.n))
            axes = range(p.n) if p.chunk_owner is None else p.others
            found.append(f"SELECT CAST({p.component} AS INT) AS component, '{p.klass}' AS klass, {cols}, brick_ord, {points(p, axes)} AS n_points, CAST({p.page} AS BIGINT) AS page_points FROM ({part_bricks(p)})")
    return " UNION ALL ".join(found)


def trace(layout: Layout, axis: int, alphas: Sequence[int], resolution: str = "full") -> str:
    k, found = layout.spec.k, []
    extent = layout.spec.extents[axis]
    for p in layout.for_box({axis: (0, extent - 1)}, resolution, axis):
        mine = [(q, a) for q, a in enumerate(alphas) if 0 <= a < extent and (p.kinds[axis] == "whole" or (a % k == 0) == (p.kinds[axis] == "zero"))]
        if not mine:
            continue
        asked = " UNION ALL ".join(f"SELECT {q} AS q_no, {a} AS alpha" for q, a in mine)
        edge = 1 if p.chunk_owner == axis else p.edges[axis]
        found.append(
            f"SELECT '{layout.name}' AS layout, CAST({axis} AS INT) AS axis, CAST(alpha AS INT) AS alpha, CAST(q_no AS INT) AS q_no, CAST({p.component} AS INT) AS component, '{p.klass}' AS klass, "
            f"brick_ord, {points(p, [j for j in range(p.n) if j != axis])} AS points_needed, CAST({p.page} AS BIGINT) AS page_points "
            f"FROM ({part_bricks(p)}) JOIN ({asked}) ON b{axis} = {local('alpha', p.kinds[axis], k)} // {edge}"
        )
    return " UNION ALL ".join(found)


def per_component(traced: str) -> str:
    return (
        f"SELECT layout, axis, alpha, component, klass, count(*) AS bricks, sum(CASE WHEN prev = brick_ord - 1 THEN 0 ELSE 1 END) AS runs, sum(points_needed) AS needed, sum(page_points) AS read "
        f"FROM (SELECT *, lag(brick_ord) OVER (PARTITION BY layout, axis, alpha, component ORDER BY brick_ord) AS prev FROM ({traced})) GROUP BY layout, axis, alpha, component, klass"
    )


def io(traced: str) -> str:
    return (
        "SELECT layout, axis, alpha, CAST(sum(bricks) AS BIGINT) AS bricks, CAST(sum(runs) AS BIGINT) AS runs, 1.0::DOUBLE / CAST(sum(runs) AS DOUBLE) AS contiguity, "
        f"CAST(sum(needed) AS DOUBLE) / CAST(sum(read) AS DOUBLE) AS effectiveness, CAST(sum(read) AS BIGINT) AS bytes, CAST(sum(needed) AS BIGINT) AS points, CAST(sum(read) AS BIGINT) AS cache_bytes FROM ({per_component(traced)}) GROUP BY layout, axis, alpha"
    )


def runs(traced: str) -> str:
    return (
        "SELECT layout, axis, alpha, component, klass, min(brick_ord) AS ord_lo, max(brick_ord) AS ord_hi, count(*) AS n_bricks "
        f"FROM (SELECT *, brick_ord - row_number() OVER (PARTITION BY layout, axis, alpha, component ORDER BY brick_ord) AS island FROM ({traced})) GROUP BY layout, axis, alpha, component, klass, island"
    )


def fetched(traced: str) -> str:
    """Trace rows that a warm sweep with a one-slice cache reads."""
    return f"SELECT * EXCLUDE (before_q) FROM (SELECT *, lag(q_no) OVER (PARTITION BY layout, axis, component, brick_ord ORDER BY q_no) AS before_q FROM ({traced})) WHERE before_q IS NULL OR q_no - before_q > 1"


def per_query(traced: str) -> str:
    return (
        f"SELECT layout, axis, q_no, alpha, CAST(coalesce(n, 0) AS BIGINT) AS fetched FROM (SELECT DISTINCT layout, axis, q_no, alpha FROM ({traced})) "
        f"LEFT JOIN (SELECT layout, axis, q_no, count(*) AS n FROM ({fetched(traced)}) GROUP BY layout, axis, q_no) USING (layout, axis, q_no)"
    )


def layers(layout: Layout, axis: int, resolution: str = "full") -> str:
    """Per component and brick layer across ``axis``: bricks, runs, voxels needed by one slice and read."""
    found = []
    for p in layout.for_box({axis: (0, layout.spec.extents[axis] - 1)}, resolution, axis):
        if p.kinds[axis] == "one":
            continue
        needed = points(p, [j for j in range(p.n) if j != axis])
        found.append(
            f"SELECT '{layout.name}' AS layout, CAST({axis} AS INT) AS axis, CAST({p.component} AS INT) AS component, '{p.klass}' AS klass, b{axis} AS layer, count(*) AS bricks, sum(CASE WHEN prev = brick_ord - 1 THEN 0 ELSE 1 END) AS runs, sum({needed}) AS needed, count(*) * {p.page} AS read "
            f"FROM (SELECT *, lag(brick_ord) OVER (PARTITION BY b{axis} ORDER BY brick_ord) AS prev FROM ({part_bricks(p)})) GROUP BY b{axis}"
        )
    return " UNION ALL ".join(found)


def sweep(layout: Layout, axis: int, resolution: str = "full") -> str:
    """Cold and warm cost of each query of a sweep over multiples of the stride."""
    k, asked = layout.spec.k, []
    for p in layout.for_box({axis: (0, layout.spec.extents[axis] - 1)}, resolution, axis):
        if p.kinds[axis] != "one":
            edge = 1 if p.chunk_owner == axis else p.edges[axis]
            asked.append(f"SELECT CAST(q AS INT) AS q_no, CAST(q * {k} AS INT) AS alpha, CAST({p.component} AS INT) AS component, CAST({local(f'(q * {k})', p.kinds[axis], k)} // {edge} AS INT) AS layer FROM (SELECT unnest(range({-(-layout.spec.extents[axis] // k)})) AS q)")
    fresh = "layer IS DISTINCT FROM before_layer"
    sums = ", ".join(f"CAST(sum({c}) AS BIGINT) AS {c}, CAST(coalesce(sum({c}) FILTER (WHERE {fresh}), 0) AS BIGINT) AS new_{c}" for c in ("bricks", "runs", "read"))
    return (
        f"SELECT layout, axis, q_no, alpha, CAST(sum(needed) AS BIGINT) AS needed, {sums} FROM (SELECT *, lag(layer) OVER (PARTITION BY component ORDER BY q_no) AS before_layer FROM ({' UNION ALL '.join(asked)})) "
        f"JOIN ({layers(layout, axis, resolution)}) USING (component, layer) GROUP BY layout, axis, q_no, alpha"
    )
