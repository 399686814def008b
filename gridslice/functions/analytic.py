"""Closed forms of the two I/O indices: contiguity and effectiveness.

``n`` axes, ``m`` bricks per axis, brick edge ``e``, stride ``k``.  Axis ``q`` counts from
the least favoured (0) to the most favoured (n - 1) of the Z-order.
"""

from __future__ import annotations

from math import comb

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def zorder(n: int, m: int, e: int, q: int | None = None) -> tuple[float, float]:
    """(contiguity, effectiveness) of Z-order bricks; without ``q`` the bound over axes."""
    return 2 ** (n - 1 if q is None else q) / m ** (n - 1), 1 / e


def component(n: int, m: int, e: int, klass: str) -> tuple[float, float]:
    """(contiguity, effectiveness) of a class taken at full volume size."""
    if klass == "exclusive":
        return 1.0, 1.0
    return (1 / m ** (n - 2), 1 / e) if klass == "shared" else zorder(n, m, e)


def shared_gain(n: int, m: int) -> float:
    """Least gain in contiguity of a shared over the common component."""
    return m / 2 ** (n - 1)


def weights(n: int, k: int) -> tuple[float, float]:
    """Shares of a slice that its common and its exclusive component make up."""
    r = sum(comb(n - 1, p - 1) * (k - 1) ** (n - p) for p in range(1, n + 1))
    return 1 / r, (k - 1) ** (n - 1) / r


def combined(n: int, m: int, e: int, k: int = 2) -> tuple[float, float]:
    """(contiguity, effectiveness) of a whole slice, mixed harmonically.

    The mean contiguity of the classes but the common one is taken over one exclusive
    and ``2^(n-1) - 2`` shared components.
    """
    common, own = weights(n, k)
    others = 2 ** (n - 1) - 1
    rest = (1 + (others - 1) * m ** (n - 2)) / others
    co_z, ef_z = zorder(n, m, e)
    return 1 / (common / co_z + (1 - common) * rest), 1 / ((1 - own) / ef_z + own)


def bounds(n: int) -> tuple[float, float]:
    """Upper bounds of the gains in contiguity and effectiveness at stride 2."""
    return float(2 ** (n - 1)), 2 ** (n - 1) / (2 ** (n - 1) - 1)


# The same forms over columns, for grids of parameters.


def grid(spark: SparkSession, **values: list[int]) -> DataFrame:
    """All combinations of a few parameter values, one exploded literal per parameter."""
    df = spark.range(1).select()
    for name, some in values.items():
        df = df.select("*", F.explode(F.array(*[F.lit(v) for v in some])).alias(name))
    return df


def c_ratio(n: Column, k: Column) -> Column:
    """The sum over classes of a slice's parts, which is k^(n-1)."""
    return F.pow(k, n - 1)


def c_zorder(n: Column, m: Column, e: Column, q: Column) -> tuple[Column, Column]:
    return F.pow(F.lit(2.0), q) / F.pow(m, n - 1), 1.0 / e


def c_combined(n: Column, m: Column, e: Column, k: Column) -> tuple[Column, Column]:
    r = c_ratio(n, k)
    others = F.pow(F.lit(2.0), n - 1) - 1
    rest = (1 + (others - 1) * F.pow(m, n - 2)) / others
    co_z = F.pow(F.lit(2.0) / m, n - 1)
    own = F.pow(k - 1, n - 1) / r
    return 1 / ((1 / r) / co_z + (1 - 1 / r) * rest), 1 / ((1 - own) * e + own)
