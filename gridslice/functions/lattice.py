"""Lattice codes: which slices can ask for a voxel, from its residues modulo the stride.

Axis 0 owns the most significant bit of a code.  A bit is 0 where the coordinate is a
multiple of the stride ``k``, so a slice of axis ``j`` at a multiple of ``k`` needs just
the components whose bit ``j`` is 0.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def _column(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def code(coordinates: Sequence, k: int = 2) -> Column:
    """Lattice code of a voxel, as an int column."""
    n = len(coordinates)
    total = F.lit(0)
    for j, c in enumerate(coordinates):
        total = total + F.when(_column(c) % k != 0, 1 << (n - 1 - j)).otherwise(0)
    return total.cast("int")


def code_of(index: Sequence[int], k: int = 2) -> int:
    return sum((x % k != 0) << (len(index) - 1 - j) for j, x in enumerate(index))


def bit(component: int, axis: int, n: int) -> int:
    return component >> (n - 1 - axis) & 1


def components_for(axis: int, n: int) -> list[int]:
    """Codes that a stride slice of ``axis`` needs."""
    return [c for c in range(1 << n) if not bit(c, axis, n)]


def axes_of(component: int, n: int) -> list[int]:
    """Axes whose stride slices need a component."""
    return [j for j in range(n) if not bit(component, j, n)]


def components_df(spark: SparkSession, n: int) -> DataFrame:
    """(n, axis, component) for every axis and each component that it needs."""
    axes = spark.range(n).select(F.lit(n).alias("n"), F.col("id").cast("int").alias("axis"))
    every = axes.withColumn("component", F.explode(F.sequence(F.lit(0), F.lit((1 << n) - 1))))
    held = F.call_function("shiftright", F.col("component"), F.lit(n - 1) - F.col("axis")).bitwiseAND(F.lit(1))
    return every.filter(held == 0)


def sharing(component: Column, n: int) -> Column:
    """How many axes' slices touch a component."""
    return (F.lit(n) - F.bit_count(component)).cast("int")


def sharing_of(component: int, n: int) -> int:
    return n - component.bit_count()


def klass(component: Column, n: int) -> Column:
    p = sharing(component, n)
    return F.when(p == 0, "idle").when(p == 1, "exclusive").when(p == n, "common").otherwise("shared")


def klass_of(component: int, n: int) -> str:
    p = sharing_of(component, n)
    return "idle" if p == 0 else "common" if p == n else "exclusive" if p == 1 else "shared"


def element_shape(component: int, k: int, n: int) -> tuple[int, ...]:
    """Edges of the largest box of neighbours within one component."""
    return tuple(k - 1 if bit(component, j, n) else 1 for j in range(n))


def to_local(x: Column, kind: str, k: int) -> Column:
    """Coordinate inside a component: ``zero`` counts multiples of k, ``one`` the others, ``whole`` all."""
    if kind == "whole":
        return x.cast("int")
    quotient = F.floor(x / k) if k & (k - 1) else F.call_function("shiftright", x.cast("int"), F.lit(k.bit_length() - 1))
    return (quotient if kind == "zero" else quotient * (k - 1) + x % k - 1).cast("int")


def to_global(y: Column, kind: str, k: int) -> Column:
    if kind == "whole":
        return y.cast("int")
    if kind == "zero":
        return (y * k).cast("int")
    return (F.floor(y / (k - 1)) * k + y % (k - 1) + 1).cast("int")


def local_below(limit: int, kind: str, k: int) -> int:
    """How many coordinates of a kind lie below ``limit``; the local extent if it is the extent."""
    zero = -(-limit // k)
    return limit if kind == "whole" else zero if kind == "zero" else limit - zero


# As SQL text over named columns.


def code_text(coordinates: Sequence[str], k: int) -> str:
    n = len(coordinates)
    return "(" + " + ".join(f"if({c} % {k} <> 0, {1 << (n - 1 - j)}, 0)" for j, c in enumerate(coordinates)) + ")"


def to_local_text(x: str, kind: str, k: int) -> str:
    if kind == "whole":
        return f"cast({x} as int)"
    quotient = f"shiftright({x}, {k.bit_length() - 1})" if k & (k - 1) == 0 else f"({x} div {k})"
    return f"cast({quotient} as int)" if kind == "zero" or k == 2 else f"cast({quotient} * {k - 1} + {x} % {k} - 1 as int)"


def to_global_text(y: str, kind: str, k: int) -> str:
    if kind == "whole":
        return f"cast({y} as int)"
    if kind == "zero" or k == 2:
        return f"cast({y} * {k}{'' if kind == 'zero' else ' + 1'} as int)"
    return f"cast(({y} div {k - 1}) * {k} + {y} % {k - 1} + 1 as int)"
