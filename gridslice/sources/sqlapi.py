"""The SQL surface: functions for codes and bricks, and table functions for plans and bricks."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


def register_functions(spark: SparkSession) -> None:
    """``lattice_code(x, y, z, k)``, ``morton3(x, y, z)`` (21 bits each; others raise) and ``brick_of(x, edge)``."""
    bit = "CASE WHEN {c} % k <> 0 THEN {w} ELSE 0 END"
    code = " + ".join(bit.format(c=c, w=w) for c, w in (("x", 4), ("y", 2), ("z", 1)))
    spread = " + ".join(f"(shiftright({c}, {b}) & 1) * {1 << (3 * b + 2 - j)}L" for b in range(21) for j, c in enumerate("xyz"))
    for text in (
        f"CREATE OR REPLACE TEMPORARY FUNCTION lattice_code(x INT, y INT, z INT, k INT) RETURNS INT RETURN {code}",
        f"CREATE OR REPLACE TEMPORARY FUNCTION morton3(x BIGINT, y BIGINT, z BIGINT) RETURNS BIGINT RETURN CASE WHEN least(x, y, z) < 0 OR greatest(x, y, z) >= {1 << 21} THEN CAST(raise_error('a Morton code has 21 bits an axis') AS BIGINT) ELSE {spread} END",
        "CREATE OR REPLACE TEMPORARY FUNCTION brick_of(x INT, edge INT) RETURNS INT RETURN CAST(floor(x / edge) AS INT)",
    ):
        spark.sql(text)


@udtf(returnType="component int, b_axis int, lo int, hi int")
class SlicePlan:
    """``slice_plan(axis, alpha, extent, n, k, edge)``: for each needed component, the brick
    coordinate that the slice cuts and the local range of the axis."""

    def eval(self, axis: int, alpha: int, extent: int, n: int, k: int, edge: int) -> Iterator[tuple]:
        if 0 <= alpha < extent and alpha % k == 0:
            for c in range(1 << n):
                if not c >> (n - 1 - axis) & 1:
                    thick = 1 if n - bin(c).count("1") == 1 else edge
                    yield c, alpha // k // thick, alpha // k, alpha // k


@udtf(returnType="off int, n bigint")
class UnpackBrick:
    """``unpack_brick(offs, ns)``: the voxels of a brick as rows."""

    def eval(self, offs: list, ns: list) -> Iterator[tuple]:
        yield from zip(offs, ns)


def register_table_functions(spark: SparkSession) -> None:
    spark.udtf.register("slice_plan", SlicePlan)
    spark.udtf.register("unpack_brick", UnpackBrick)
