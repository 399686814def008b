"""Two-dimensional slices as rows of numbers or as portable grey maps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def to_matrix(df: DataFrame, row: str, column: str, value: str, width: int | None = None, fill: float = 0) -> DataFrame:
    """(row, values): one array per row of the picture, in order of ``column``.

    With ``width`` absent cells are filled, so every row has that many values.
    """
    pairs = F.map_from_entries(F.collect_list(F.struct(column, value)))
    if width is None:
        ordered = F.sort_array(F.collect_list(F.struct(column, value)))
        return df.groupBy(row).agg(F.transform(ordered, lambda c: c[value]).alias("values"))
    return df.groupBy(row).agg(pairs.alias("m")).select(row, F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda c: F.coalesce(F.try_element_at("m", c), F.lit(fill))).alias("values"))


def to_pgm(matrix: DataFrame, row: str, top: int = 255) -> DataFrame:
    """One row ``pgm``: the picture as plain grey map text; for slices small enough to look at."""
    lines = F.transform("values", lambda v: F.least(F.greatest(F.round(v).cast("int"), F.lit(0)), F.lit(top)).cast("string"))
    rows = matrix.select(F.struct(F.col(row).alias("r"), F.array_join(lines, " ").alias("line")).alias("x"), F.size("values").alias("w"))
    whole = rows.agg(F.sort_array(F.collect_list("x")).alias("x"), F.max("w").alias("w"))
    return whole.select(F.concat(F.lit("P2\n"), F.col("w").cast("string"), F.lit(" "), F.size("x").cast("string"), F.lit(f"\n{top}\n"), F.array_join(F.transform("x", lambda r: r["line"]), "\n"), F.lit("\n")).alias("pgm"))
