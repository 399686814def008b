"""Plain Spark as a control: voxels as rows of sorted Parquet, filtered on an axis."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_plain(voxels: DataFrame, path: str, n: int) -> None:
    """Voxel rows sorted by axis 0, then the others; the order favours slices of axis 0."""
    coordinates = [f"i{j}" for j in range(n)]
    voxels.repartitionByRange(*coordinates).sortWithinPartitions(*coordinates).write.parquet(path)


def plain_slice(spark: SparkSession, path: str, axis: int, alpha: int) -> DataFrame:
    return spark.read.parquet(path).filter(F.col(f"i{axis}") == alpha).drop(f"i{axis}")
