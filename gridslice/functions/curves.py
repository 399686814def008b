"""Orders of bricks: lexicographic, Z-order and Hilbert, as column expressions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F


def bits_for(extents: Sequence[int]) -> int:
    return max(1, max(int(m - 1).bit_length() for m in extents))


def _columns(cols: Sequence[Column | str]) -> list[Column]:
    return [F.col(c) if isinstance(c, str) else c for c in cols]


def _shift(x: Column, by: int) -> Column:
    return F.shiftleft(x, by) if by >= 0 else F.shiftright(x, -by)


def morton(cols: Sequence[Column], bits: int) -> Column:
    """Interleaved bits, the first column's the most significant of each group."""
    cols = _columns(cols)
    n = len(cols)
    if n * bits > 63:
        raise ValueError("a Morton code has 63 bits at most")
    total = F.lit(0).cast("long")
    for j, c in enumerate(cols):
        for b in range(bits):
            one = F.shiftright(c.cast("long"), b).bitwiseAND(F.lit(1).cast("long"))
            total = total.bitwiseOR(F.shiftleft(one, b * n + n - 1 - j))
    return total


def morton_rank(cols: Sequence[Column], extents: Sequence[int]) -> Column:
    """Place of a brick in Z-order among the bricks of a box, of any extents.

    For each bit set in the code, the bricks that agree above it and have 0 there come
    before.  Per axis these are a stretch of coordinates cut off at the extent, so their
    number is a product; no table of bricks is needed.
    """
    cols = _columns(cols)
    n, bits = len(cols), bits_for(extents)
    if all(m == 1 << bits for m in extents):
        return morton(cols, bits)
    total = F.lit(0).cast("long")
    for b in range(bits - 1, -1, -1):
        for j, c in enumerate(cols):
            c = c.cast("long")
            count = F.lit(1).cast("long")
            for i, (other, m) in enumerate(zip(cols, extents)):
                other = other.cast("long")
                # axes before j have bit b fixed already; j has its prefix above b and 0 at b
                free = b if i <= j else b + 1
                low = _shift(_shift(other, -free), free) if i != j else _shift(_shift(other, -(b + 1)), b + 1)
                count = count * F.greatest(F.lit(0).cast("long"), F.least(F.lit(1 << free).cast("long"), F.lit(m).cast("long") - low))
            total = total + F.when(F.shiftright(c, b).bitwiseAND(F.lit(1).cast("long")) == 1, count).otherwise(0)
    return total


# The same orders as SQL text over named columns: a long expression is handed to Spark at once.


def morton_text(cols: Sequence[str], bits: int) -> str:
    n = len(cols)
    if n * bits > 63:
        raise ValueError("a Morton code has 63 bits at most")
    return "(" + " | ".join(f"shiftleft(shiftright(cast({c} as bigint), {b}) & 1L, {b * n + n - 1 - j})" for b in range(bits) for j, c in enumerate(cols)) + ")"


def morton_rank_text(cols: Sequence[str], extents: Sequence[int]) -> str:
    """As ``morton_rank``; bits that no brick has and factors that no border cuts are left out."""
    bits = bits_for(extents)
    if all(m == 1 << bits for m in extents):
        return morton_text(cols, bits)

    def stretch(i: int, free: int, fixed: int) -> tuple[int, str | None]:
        """Bricks of axis i that share the bits from ``fixed`` on and have ``free`` low ones open."""
        if extents[i] % (1 << fixed) == 0:
            return 1 << free, None
        return 1, f"least({1 << free}L, {extents[i]}L - shiftleft(shiftright(cast({cols[i]} as bigint), {fixed}), {fixed}))"

    terms = []
    for b in range(bits - 1, -1, -1):
        for j, c in enumerate(cols):
            if extents[j] <= 1 << b:
                continue
            factors = [stretch(i, b, b) if i < j else stretch(i, b, b + 1) if i == j else stretch(i, b + 1, b + 1) for i in range(len(cols))]
            constant = 1
            for f, _ in factors:
                constant *= f
            product = " * ".join([f"{constant}L", *[t for _, t in factors if t]])
            terms.append(f"if((shiftright({c}, {b}) & 1) = 1, {product}, 0L)")
    return "(" + (" + ".join(terms) or "0L") + ")"


def lexicographic_text(cols: Sequence[str], priority: Sequence[int], extents: Sequence[int]) -> str:
    out = "0L"
    for j in priority:
        out = f"({out} * {int(extents[j])}L + {cols[j]})" if out != "0L" else f"cast({cols[j]} as bigint)"
    return out


def lexicographic_inverse_text(place: str, priority: Sequence[int], extents: Sequence[int]) -> list[str]:
    out: dict[int, str] = {}
    step = 1
    for j in reversed(priority):
        out[j] = f"cast(({place} div {step}L) % {int(extents[j])}L as int)"
        step *= int(extents[j])
    return [out[j] for j in range(len(extents))]


def lexicographic(cols: Sequence[Column], priority: Sequence[int], extents: Sequence[int]) -> Column:
    """Row-major place with ``priority[0]`` outermost."""
    cols = _columns(cols)
    total = F.lit(0).cast("long")
    for j in priority:
        total = total * F.lit(int(extents[j])).cast("long") + cols[j].cast("long")
    return total


def lexicographic_inverse(place: Column, priority: Sequence[int], extents: Sequence[int]) -> list[Column]:
    out: dict[int, Column] = {}
    for j in reversed(priority):
        out[j] = (place % int(extents[j])).cast("int")
        place = F.floor(place / F.lit(int(extents[j]))).cast("long")
    return [out[j] for j in range(len(extents))]


def hilbert_of(point: Sequence[int], bits: int) -> int:
    """Hilbert index of one point (reference implementation on plain integers)."""
    n, x = len(point), list(point)
    for b in range(bits - 1, 0, -1):
        low = (1 << b) - 1
        for i in range(n):
            if x[i] >> b & 1:
                x[0] ^= low
            else:
                swap = (x[0] ^ x[i]) & low
                x[0] ^= swap
                x[i] ^= swap
    for i in range(1, n):
        x[i] ^= x[i - 1]
    flip = 0
    for b in range(bits - 1, 0, -1):
        if x[n - 1] >> b & 1:
            flip ^= (1 << b) - 1
    x = [v ^ flip for v in x]
    return sum((x[j] >> b & 1) << (b * n + n - 1 - j) for j in range(n) for b in range(bits))


def hilbert_batch(points, bits: int):
    """Hilbert indices of an integer array (rows are points), vectorised over the rows."""
    import numpy as np

    x = [points[:, j].astype(np.int64).copy() for j in range(points.shape[1])]
    n = len(x)
    for b in range(bits - 1, 0, -1):
        low = (1 << b) - 1
        for i in range(n):
            set_bit = (x[i] >> b & 1).astype(bool)
            swap = np.where(set_bit, 0, (x[0] ^ x[i]) & low)
            x[0] ^= np.where(set_bit, low, swap)
            if i:
                x[i] ^= swap
            else:
                x[0] ^= np.where(set_bit, 0, swap)
    for i in range(1, n):
        x[i] ^= x[i - 1]
    flip = np.zeros(len(points), dtype=np.int64)
    for b in range(bits - 1, 0, -1):
        flip ^= np.where(x[n - 1] >> b & 1, (1 << b) - 1, 0)
    out = np.zeros(len(points), dtype=np.int64)
    for j in range(n):
        v = x[j] ^ flip
        for b in range(bits):
            out |= (v >> b & 1) << (b * n + n - 1 - j)
    return out


def hilbert(cols: Sequence[Column], bits: int) -> Column:
    """Hilbert index through a vectorised function; bricks pass it, never voxels."""
    import pandas as pd
    from pyspark.sql import types as T

    def index(*parts: pd.Series) -> pd.Series:
        import numpy as np

        return pd.Series(hilbert_batch(np.stack([p.to_numpy() for p in parts], axis=1), bits))

    index.__annotations__ = {"parts": pd.Series, "return": pd.Series}
    return F.pandas_udf(index, T.LongType())(*[c.cast("long") for c in _columns(cols)])
