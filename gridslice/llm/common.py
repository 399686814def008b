"""Small helpers shared by the text operators."""

from __future__ import annotations

import gc
import sys
import tempfile
import types
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; ``sf_dir`` may be any path that Spark can read."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_or_empty(name: str) -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def shared_folder(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; a local session without one gets its own."""
    context = spark.sparkContext
    folder = context.getConf().get("spark.checkpoint.dir")
    if folder is None:
        set_before = context._jsc.sc().getCheckpointDir()
        if set_before.isDefined():
            return set_before.get()
        if not context.master.startswith("local") or context.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="gridslice-checkpoint-")
        context.setCheckpointDir(folder)
    return folder


def delete_folder(spark: SparkSession, path: str) -> None:
    """Delete a folder of any file system that the session knows."""
    there = spark._jvm.org.apache.hadoop.fs.Path(path)
    there.getFileSystem(spark._jsc.hadoopConfiguration()).delete(there, True)


def files_for(rows: int, each: int = 20_000) -> int:
    """How many files a table of so many short rows goes to.

    A file is not only its rows: without Hadoop's native library a local file system starts
    a process for the mode of each file and of its checksum.
    """
    return 1 + rows // each


def in_files(df: DataFrame, files: int | None) -> DataFrame:
    """``df`` dealt evenly over ``files`` partitions; as it is without a number."""
    return df if files is None else df.repartition(files)


def cut_lineage(df: DataFrame, files: int | None = None) -> DataFrame:
    """Write ``df`` to the shared checkpoint folder, in ``files`` files if given, and read it back from there."""
    df = in_files(df, files)
    context = df.sparkSession.sparkContext
    folder = shared_folder(df.sparkSession)
    if not context._jsc.sc().getCheckpointDir().isDefined():
        context.setCheckpointDir(folder)
    return df.checkpoint(eager=True)


def new_table(df: DataFrame) -> str:
    """Write ``df`` as a Parquet table of its own in the shared folder; its path."""
    path = f"{shared_folder(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return path


def written(df: DataFrame) -> DataFrame:
    """``df`` as a Parquet table in the shared folder; like ``cut_lineage``, for plans whose
    partitioning a checkpoint cannot carry over (chains of unions)."""
    return df.sparkSession.read.parquet(new_table(df))


def per_worker(name: str, build):
    """``build()`` once for the life of a Python worker process, under ``name``.

    The functions of this package reach workers by value, so a module global would be
    built again in every task; the value hangs on a module of its own instead.  A worker
    keeps the values of one operator, the first word of ``name``: those of others go, so
    operators that follow one another do not add up.
    """
    held = sys.modules.setdefault("_per_worker_values", types.ModuleType("_per_worker_values"))
    kept, operator = held.__dict__.setdefault("values", {}), name.split(" ")[0]
    if name not in kept:
        others = [k for k in kept if k.split(" ")[0] != operator]
        for k in others:
            del kept[k]
        if others:
            give_back()
        kept[name] = build()
    return kept[name]


def alone_in_worker(operator: str) -> None:
    """Values of other operators go from this Python worker, for an operator that keeps none itself."""
    per_worker(f"{operator} alone", lambda: None)


def give_back() -> None:
    """Freed memory goes to the system, which an executor's processes share; allocators keep it otherwise."""
    import ctypes

    import pyarrow

    gc.collect()  # states of machines point at one another
    pyarrow.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of glibc
    if trim is not None:
        trim(0)


def in_slices(batches, rows: int = 256):
    """Arrow batches (of one column, or tuples of several) as lists of few rows each, so that little is held twice."""
    for batch in batches:
        columns = batch if isinstance(batch, tuple) else (batch,)
        for lo in range(0, len(columns[0]), rows):
            part = [c.slice(lo, rows).to_pylist() for c in columns]
            yield part if isinstance(batch, tuple) else part[0]


def replace_columns(df: DataFrame, new: dict[str, Column]) -> DataFrame:
    """``df`` with ``new`` columns; a column of the same name (in any case) gives way."""
    taken = {name.lower() for name in new}
    kept = [F.col(f"`{c}`") for c in df.columns if c.lower() not in taken]
    return df.select(*kept, *[column.alias(name) for name, column in new.items()])


def settled(column: Column) -> Column:
    """``column`` behind a condition that always holds and that the optimizer takes as not repeatable.

    Filters on the result stay above it, so the expression is made once, instead of being
    written out again at every reference to it.
    """
    return F.when(F.spark_partition_id() >= 0, column)


def running_sums(numbers: Column, block: int = 256) -> Column:
    """Running sums of an array in blocks, so that appending stays cheap for long arrays."""

    def running(a: Column) -> Column:
        return F.aggregate(a, F.expr("cast(array() as array<bigint>)"), lambda acc, x: F.concat(acc, F.array(F.coalesce(F.get(acc, F.size(acc) - 1), F.lit(0).cast("long")) + x)))

    n_blocks = F.ceil(F.size(numbers) / F.lit(block)).cast("int")
    blocks = F.when(n_blocks > 0, F.transform(F.sequence(F.lit(0), F.greatest(n_blocks - 1, F.lit(0))), lambda b: running(F.slice(numbers, b * block + 1, block)))).otherwise(F.array(running(numbers)))
    carry = lambda all_blocks: running(F.transform(all_blocks, lambda w: F.coalesce(F.get(w, F.size(w) - 1), F.lit(0).cast("long"))))
    shift = lambda all_blocks, lasts: F.flatten(F.transform(all_blocks, lambda w, b: F.transform(w, lambda x: x + F.coalesce(F.get(lasts, b - 1), F.lit(0).cast("long")))))
    # one-element arrays bind the blocks and their last sums, so each is made once
    return F.get(F.transform(F.array(blocks), lambda all_blocks: F.get(F.transform(F.array(carry(all_blocks)), lambda lasts: shift(all_blocks, lasts)), F.lit(0))), F.lit(0))
