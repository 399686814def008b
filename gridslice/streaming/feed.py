"""A feed of events as a time-varying volume.

A tumbling window is one time step.  Closed steps leave the watermarked aggregate and are
appended as slabs; a step that is appended again (a batch that ran twice) replaces itself,
since every batch has a directory of its own.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StreamingQuery

from gridslice.operators import store as stores
from gridslice.operators.store import Store
from gridslice.plans.layout import Layout
from gridslice.session import scratch_path


def events_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events, their time as a timestamp of the session's zone, as watermarks ask for."""
    return spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def split_events(spark: SparkSession, sf_dir: str, folder: str, pieces: int = 4) -> str:
    """The events table as a directory for ``readStream``: a file per stretch of time, the oldest written first.

    A replay for tests and demonstrations; a live feed brings its own files.
    """
    events = events_table(spark, sf_dir)
    seconds = F.unix_micros("ts")
    cuts = events.agg(F.percentile_approx(seconds, [i / pieces for i in range(1, pieces)], 10_000)).first()[0] or []
    borders = [None, *sorted(set(cuts)), None]
    for lo, hi in zip(borders, borders[1:]):
        piece = events
        piece = piece if lo is None else piece.filter(seconds >= lo)
        piece = piece if hi is None else piece.filter(seconds < hi)
        piece.coalesce(1).sortWithinPartitions("ts").write.mode("append").parquet(folder)
    return folder


def read_events(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    schema = spark.read.parquet(folder).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def run_to_table(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream until its input is used up; its result as a Parquet table."""
    spark = stream.sparkSession
    out = scratch_path(spark, name)

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    query: StreamingQuery = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", scratch_path(spark, f"{name}-state")).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.option("basePath", out).schema(T.StructType([*stream.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(out)


def run_to_store(voxels: DataFrame, layout: Layout, measures: tuple[str, ...]) -> Store:
    """Run a stream of voxels until its input is used up; each batch of closed steps is a slab of a brick store.

    A batch that runs twice writes its own slab again.
    """
    spark, path = voxels.sparkSession, scratch_path(voxels.sparkSession, "feed")
    store = stores.write(spark.createDataFrame([], voxels.schema), layout, path, measures)

    def put(batch: DataFrame, number: int) -> None:
        stores.append(store, batch, number + 1)

    query: StreamingQuery = voxels.writeStream.outputMode("append").foreachBatch(put).option("checkpointLocation", scratch_path(spark, "feed-state")).trigger(availableNow=True).start()
    query.awaitTermination()
    return store


def after(spark: SparkSession, folder: str, rows: DataFrame) -> None:
    """Write ``rows`` to a feed's folder as files newer than all it has: file times order a replay."""
    held = {r["path"] for r in _files(spark, folder)}
    rows.coalesce(1).write.mode("append").parquet(folder)
    system = spark._jvm.org.apache.hadoop.fs.Path(folder).getFileSystem(spark._jsc.hadoopConfiguration())
    newest = max(r["time"] for r in _files(spark, folder))
    for r in _files(spark, folder):
        if r["path"] not in held:
            system.setTimes(spark._jvm.org.apache.hadoop.fs.Path(r["path"]), newest + 1000, -1)


def _files(spark: SparkSession, folder: str) -> list:
    """(path, time in milliseconds) of the Parquet files of a folder."""
    found = spark.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(folder)
    return found.select("path", F.unix_millis("modificationTime").alias("time")).collect()


def steps(events: DataFrame, size: str = "1 day", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Voxels (window, event_type, n) of a stream or a table of events."""
    marked = events.withWatermark("ts", delay) if events.isStreaming else events
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    counted = marked.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n"))
    return counted.select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    marked = events.withWatermark("ts", delay) if events.isStreaming else events
    counted = marked.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return counted.select(F.col("w.start").alias("start"), "user_id", "n")


def with_end_mark(spark: SparkSession, folder: str, days: int = 40) -> None:
    """Append a file with a single event ``days`` later of type ``end``: it moves the watermark."""
    events = spark.read.parquet(folder)
    last = events.agg(F.max("ts").alias("m")).select((F.col("m") + F.expr(f"interval {days} days")).alias("ts"))
    mark = last.select(*[F.col("ts") if f.name == "ts" else F.lit("end" if f.name == "event_type" else None).cast(f.dataType).alias(f.name) for f in events.schema.fields])
    mark.coalesce(1).write.mode("append").parquet(folder)
