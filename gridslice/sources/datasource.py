"""``format('gridslice')``: a stored volume as voxels, with slices pushed into the scan.

The whole layout travels with the reader as JSON, so every layout and brick option is
decoded as it was written; a description that does not fit is refused.  Equality and IN
conditions on coordinates, and bounds on them, choose the parts, row groups and bricks to
read; Spark applies all conditions again to what comes back.  Push-down needs the session
setting ``spark.sql.python.filterPushdown.enabled``.

Files are listed and read through pyarrow's file systems (local, HDFS, object stores); a
path that holds no store raises.  Bricks come in batches of bounded size and are decoded
with array arithmetic into Arrow batches.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.types import IntegerType, StructField, StructType

from gridslice.operators.store import Store, describe, layout_of

#: Bricks decoded at once.
BRICKS = 256


class _File(InputPartition):
    def __init__(self, component: int, path: str):
        self.component, self.path = component, path


def _opened(path: str):
    from pyarrow import fs

    if "://" not in path:
        path = path.removeprefix("file:")
        return fs.LocalFileSystem(), path
    return fs.FileSystem.from_uri(path)


class BrickReader(DataSourceReader):
    def __init__(self, options: dict, schema: StructType):
        self.path, self.layout, self.schema = options["path"], layout_of(options["layout"]), schema
        self.names = schema.names[self.layout.spec.n :]
        self.box: dict[int, tuple[int, int]] = {}

    def _narrow(self, axis: int, lo: int, hi: int) -> None:
        a, b = self.box.get(axis, (0, self.layout.spec.extents[axis] - 1))
        self.box[axis] = (max(a, lo), min(b, hi))

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            name = f.attribute[0] if getattr(f, "attribute", None) else ""
            axis, top = int(name[1:]) if name[:1] == "i" and name[1:].isdigit() else -1, 1 << 31
            value = getattr(f, "value", None)
            if 0 <= axis < self.layout.spec.n and value is not None:
                if isinstance(f, EqualTo):
                    self._narrow(axis, value, value)
                elif isinstance(f, In) and (known := [v for v in value if v is not None]):
                    self._narrow(axis, min(known), max(known))
                elif isinstance(f, (GreaterThan, GreaterThanOrEqual)):
                    self._narrow(axis, value + isinstance(f, GreaterThan), top)
                elif isinstance(f, (LessThan, LessThanOrEqual)):
                    self._narrow(axis, -1, value - isinstance(f, LessThan))
            yield f  # Spark checks every condition again

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        system, root = _opened(self.path)
        found = system.get_file_info(fs.FileSelector(root, recursive=True))  # raises where there is no such folder
        if not any(f.base_name == "_SUCCESS" or f.extension == "parquet" for f in found):
            raise FileNotFoundError(f"no stored volume at {self.path}")
        wanted = {f"component={p.component}": p.component for p in self.layout.for_box(self.box)}
        return [_File(wanted[part], f.path) for f in found if f.extension == "parquet" and (part := f.path.rsplit("/", 2)[-2]) in wanted]

    def read(self, partition: _File) -> Iterator:
        import numpy as np
        import pyarrow as pa
        import pyarrow.dataset as ds

        part = next(p for p in self.layout.parts if p.component == partition.component)
        n, inside, condition = part.n, {}, None
        for axis, (lo, hi) in self.box.items():
            inside[axis] = part.local_range(axis, lo, hi)
            first, last = part.brick_range(axis, *inside[axis])
            here = (ds.field(f"b{axis}") >= first) & (ds.field(f"b{axis}") <= last)
            condition = here if condition is None else condition & here
        system, _ = _opened(self.path)
        columns = [*[f"b{j}" for j in range(n)], "cells"]
        for batch in ds.dataset(partition.path, filesystem=system, format="parquet").to_batches(columns=columns, filter=condition, batch_size=BRICKS):
            cells = batch.column("cells")
            inner, counts = cells.flatten(), cells.value_lengths().to_numpy(zero_copy_only=False)
            bricks = [np.repeat(batch.column(f"b{j}").to_numpy().astype(np.int64), counts) for j in range(n)]
            local, point = part.voxels_at(bricks, inner.field("off").to_numpy().astype(np.int64))
            kept = np.ones(len(inner), dtype=bool)
            for axis, (lo, hi) in inside.items():
                kept &= (local[axis] >= lo) & (local[axis] <= hi)
            mask = pa.array(kept)
            arrays = [pa.array(x[kept].astype(np.int32)) for x in point] + [inner.field(m).filter(mask) for m in self.names]
            yield pa.RecordBatch.from_arrays(arrays, names=[f.name for f in self.schema.fields])


class BrickSource(DataSource):
    """Options: ``path``, ``layout`` (of ``store.describe``) and ``measures`` (their schema as JSON)."""

    @classmethod
    def name(cls) -> str:
        return "gridslice"

    def schema(self) -> StructType:
        for name in ("path", "layout", "measures"):
            if name not in self.options:
                raise ValueError(f"format('gridslice') needs the option {name}; open_store gives all of them")
        n = layout_of(self.options["layout"]).spec.n
        measures = StructType.fromJson(json.loads(self.options["measures"]))
        return StructType([StructField(f"i{j}", IntegerType()) for j in range(n)] + measures.fields)

    def reader(self, schema: StructType) -> DataSourceReader:
        return BrickReader(dict(self.options), schema)


def open_store(store: Store):
    """A reader of a stored volume, of any layout and measures."""
    spark: SparkSession = store.spark
    spark.dataSource.register(BrickSource)
    if spark.conf.get("spark.sql.python.filterPushdown.enabled") != "true":
        spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    measures = StructType.fromDDL(", ".join(f"{m} {t}" for m, t in zip(store.measures, store.types)))
    options = {"path": store.path, "layout": describe(store.layout), "measures": measures.json()}
    return spark.read.format("gridslice").options(**options).load()
