"""Brick stores: voxels packed into ordered bricks, each part its own directory.

Building takes one shuffle of the voxels: a range partitioning by (component, brick order)
serves the grouping into bricks and leaves files in brick order.  Nothing is stored twice
unless the layout says so.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass
from math import prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridslice.functions import lattice
from gridslice.plans.grid import Axis, GridSpec
from gridslice.plans.layout import Layout, Part


@dataclass(frozen=True)
class Store:
    path: str
    layout: Layout
    measures: tuple[str, ...]
    spark: SparkSession
    types: tuple[str, ...] = ()  # of the measures, as SQL; without them the files are asked

    @property
    def schema(self) -> str | None:
        if not self.types:
            return None
        cell = ", ".join(["off: int", *[f"{m}: {t}" for m, t in zip(self.measures, self.types)]])
        return ", ".join(["brick_ord bigint", *[f"b{j} int" for j in range(self.layout.spec.n)], "klass string", f"cells array<struct<{cell}>>", "n_points int", "slab int", "component int"])


def place(voxels: DataFrame, layout: Layout) -> DataFrame:
    """Add ``component``, ``klass``, brick coordinates ``b*``, ``brick_ord`` and ``off`` to voxels.

    Every voxel lands in one part, or in every copy of a replicated layout.
    """
    spec = layout.spec
    coordinates = [f"i{j}" for j in range(spec.n)]
    names = [f"b{j}" for j in range(spec.n)]
    by_code = len(layout.parts) > 1 and layout.copies is None
    if by_code:
        rows = voxels.withColumn("component", F.expr(lattice.code_text(coordinates, spec.k)))
    elif layout.copies is not None:
        rows = voxels.withColumn("component", F.explode(F.array(*[F.lit(p.component) for p in layout.parts])))
    else:
        rows = voxels.withColumn("component", F.lit(layout.parts[0].component))
        if layout.parts[0].kinds[0] == "zero":  # a sub-lattice keeps its own voxels only
            rows = rows.filter(f"{lattice.code_text(coordinates, spec.k)} = 0")
    by_kind = len({p.kinds for p in layout.parts}) > 1
    kind = layout.parts[0].kinds[0]
    local = [f"l{j}" for j in range(spec.n)]
    rows = rows.withColumns({y: F.expr(_local(f"i{j}", spec.k) if by_kind else lattice.to_local_text(f"i{j}", kind, spec.k)) for j, y in enumerate(local)})
    parts = [p for p in layout.parts if not p.empty]
    bricks = [p.brick_of(local) for p in parts]
    made = {name: _by_part(parts, [b[j] for b in bricks]) for j, name in enumerate(names)}
    made |= {"off": _by_part(parts, [p.offset_of(local) for p in parts])}
    return in_order(rows.withColumns({name: F.expr(text) for name, text in made.items()}), layout).drop(*local)


def in_order(rows: DataFrame, layout: Layout) -> DataFrame:
    """Add ``klass`` and ``brick_ord`` to rows with a part and brick coordinates."""
    names = [f"b{j}" for j in range(layout.spec.n)]
    parts = [p for p in layout.parts if not p.empty]
    rows = rows.withColumn("klass", F.expr(_by_part(parts, [f"'{p.klass}'" for p in parts])))
    if any(p.order == "hilbert" for p in parts):
        return rows.withColumn("brick_ord", parts[0].ordinal(names))
    return rows.withColumn("brick_ord", F.expr(_by_part(parts, [p.ordinal_text(names) for p in parts])).cast("long"))


def _local(x: str, k: int) -> str:
    zero, one = lattice.to_local_text(x, "zero", k), lattice.to_local_text(x, "one", k)
    return zero if zero == one else f"if({x} % {k} = 0, {zero}, {one})"


def _by_part(parts: list[Part], texts: list[str]) -> str:
    """An expression that depends on the part; parts with equal ones share a branch."""
    groups: dict[str, list[int]] = {}
    for p, text in zip(parts, texts):
        groups.setdefault(text, []).append(p.component)
    *others, (most, _) = sorted(groups.items(), key=lambda g: len(g[1]))
    if not others:
        return most
    return "case " + " ".join(f"when component in ({', '.join(map(str, members))}) then {text}" for text, members in others) + f" else {most} end"


#: Characters of texts that a task places in bricks at once.
_PLACED_AT_ONCE = 1 << 18


def _pieces(keys: list[int], texts: list[str]):
    """(keys, positions, code points) of about as many characters as are placed at once; long texts are cut."""
    import numpy as np

    held, size = [], 0
    for key, text in zip(keys, texts):
        for lo in range(0, len(text), _PLACED_AT_ONCE):
            v = np.frombuffer(text[lo : lo + _PLACED_AT_ONCE].encode("utf-32-le"), "<u4").astype(np.int64)
            held.append((np.full(len(v), key, dtype=np.int64), np.arange(lo, lo + len(v), dtype=np.int64), v))
            size += len(v)
            if size >= _PLACED_AT_ONCE:
                yield [np.concatenate(x) for x in zip(*held)]
                held, size = [], 0
    if held:
        yield [np.concatenate(x) for x in zip(*held)]


def place_texts(texts: DataFrame, inner: tuple[int, ...], layout: Layout) -> DataFrame:
    """Characters of whole texts (``i0``, ``text``) by part and brick: ``component``, ``b*``, ``cells``.

    A text's characters run through the last axes, ``inner`` long, and then along the axis
    before.  A row holds those of some neighbouring texts in one brick, each as a long:
    offset times 2^32 plus code point.
    """
    spec = layout.spec
    by_code = len(layout.parts) > 1 and layout.copies is None
    parts = [p for p in layout.parts if not p.empty]

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            for key, place, v in _pieces(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                coordinates = []
                for size in reversed(inner):
                    coordinates.append(place % size)
                    place = place // size
                coordinates = [key, place, *reversed(coordinates)]
                code = sum((x % spec.k != 0).astype(np.int8) << (spec.n - 1 - j) for j, x in enumerate(coordinates))
                for p in parts:
                    own = np.flatnonzero(code == p.component) if by_code or p.kinds[0] == "zero" else np.arange(len(v))
                    if not len(own):
                        continue
                    bricks, offset = p.bricks_at([x[own] for x in coordinates])
                    near = 0  # numbers of the bricks among these texts
                    for b in bricks:
                        near = near * (int(b.max() - b.min()) + 1) + (b - b.min())
                    order = np.argsort(near, kind="stable")
                    near, cells = near[order], (offset << 32 | v[own])[order]
                    starts = np.flatnonzero(np.append(True, near[1:] != near[:-1]))
                    lists = pa.ListArray.from_arrays(pa.array(np.append(starts, len(cells)), pa.int32()), pa.array(cells, pa.int64()))
                    columns = [pa.array(np.full(len(starts), p.component), pa.int32()), *[pa.array(b[order[starts]], pa.int32()) for b in bricks], lists]
                    yield pa.RecordBatch.from_arrays(columns, names)

    names = ["component", *[f"b{j}" for j in range(spec.n)], "cells"]
    # a table in one small file would be one task; texts of one brick stay together
    tasks = int(texts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    spread = texts.select("i0", "text").repartition(tasks, F.expr(f"i0 div {8 * spec.k * spec.edge}"))
    return spread.mapInArrow(run, ", ".join([*[f"{name} int" for name in names[:-1]], "cells array<bigint>"]))


def write_texts(texts: DataFrame, inner: tuple[int, ...], layout: Layout, path: str, measure: str) -> Store:
    """``write`` for volumes with a voxel per character: no character is a row of its own."""
    ranges = [F.col("component"), F.col("brick_ord")]
    spread = in_order(place_texts(texts, inner, layout), layout).repartitionByRange(*ranges)
    joined = spread.groupBy("component", "brick_ord").agg(*[F.first(f"b{j}").alias(f"b{j}") for j in range(layout.spec.n)], F.first("klass").alias("klass"), F.sort_array(F.flatten(F.collect_list("cells"))).alias("cells"))
    packed = joined.withColumn("cells", F.transform("cells", lambda c: F.struct(F.shiftright(c, 32).cast("int").alias("off"), c.bitwiseAND(F.lit(0xFFFFFFFF)).cast("int").alias(measure))))
    _save(packed.withColumn("n_points", F.size("cells")).sortWithinPartitions("component", "brick_ord"), path, 0, "errorifexists")
    return Store(path, layout, (measure,), texts.sparkSession, ("int",))


def pack(placed: DataFrame, n: int, measures: tuple[str, ...], partitions: int | None = None) -> DataFrame:
    """One row per brick, its voxels as an array of (off, measures) in order of ``off``."""
    ranges = [F.col("component"), F.col("brick_ord")]
    spread = placed.repartitionByRange(partitions, *ranges) if partitions else placed.repartitionByRange(*ranges)
    cell = F.struct("off", *measures)
    bricks = spread.groupBy("component", "brick_ord").agg(*[F.first(f"b{j}").alias(f"b{j}") for j in range(n)], F.first("klass").alias("klass"), F.sort_array(F.collect_list(cell)).alias("cells"))
    return bricks.withColumn("n_points", F.size("cells")).sortWithinPartitions("component", "brick_ord")


def write(voxels: DataFrame, layout: Layout, path: str, measures: tuple[str, ...], partitions: int | None = None, mode: str = "errorifexists") -> Store:
    """Write voxels (``i0`` .. and measures) as bricks; returns the store.

    Voxels that are absent stay absent.  All of them are slab 0; ``append`` adds others.
    """
    spark = voxels.sparkSession
    _save(pack(place(voxels, layout), layout.spec.n, measures, partitions), path, 0, mode)
    return Store(path, layout, tuple(measures), spark, tuple(voxels.schema[m].dataType.simpleString() for m in measures))


def _save(packed: DataFrame, path: str, slab: int, mode: str, **options: str) -> None:
    packed.withColumn("slab", F.lit(slab)).write.mode(mode).options(**options).partitionBy("slab", "component").option("parquet.block.size", str(8 << 20)).parquet(path)


def append(store: Store, voxels: DataFrame, slab: int, partitions: int | None = None) -> Store:
    """Add voxels that the store does not hold yet, such as closed time steps, as slab ``slab`` (1 or more).

    They must lie within the declared extents, which fix the order of the bricks; a brick
    that gets voxels from two slabs has a row in each.  A slab written again replaces
    itself, so a batch that runs twice adds nothing.
    """
    if slab < 1:
        raise ValueError("slab 0 is the first write of a store")
    beyond = " or ".join(f"i{j} < 0 or i{j} >= {x}" for j, x in enumerate(store.layout.spec.extents))
    if not voxels.filter(beyond).isEmpty():
        raise ValueError(f"voxels beyond the extents {store.layout.spec.extents}")
    _save(pack(place(voxels, store.layout), store.layout.spec.n, store.measures, partitions), store.path, slab, "overwrite", partitionOverwriteMode="dynamic")
    return store


def manifest(store: Store) -> DataFrame:
    """Per part and file: bricks, voxels, and the least and greatest ordinal and brick coordinates."""
    n = store.layout.spec.n
    rows = bricks(store).select("component", "brick_ord", "n_points", *[f"b{j}" for j in range(n)], F.element_at(F.split(F.input_file_name(), "/"), -1).alias("file"))
    lo = F.array(*[F.min(f"b{j}") for j in range(n)]).alias("b_lo")
    hi = F.array(*[F.max(f"b{j}") for j in range(n)]).alias("b_hi")
    return rows.groupBy("component", "file").agg(F.min("brick_ord").alias("ord_lo"), F.max("brick_ord").alias("ord_hi"), lo, hi, F.count("*").alias("bricks"), F.sum("n_points").cast("long").alias("n_points"))


def bricks(store: Store) -> DataFrame:
    """The bricks as rows; with the types known, no file is opened for its schema."""
    reader = store.spark.read if store.schema is None else store.spark.read.schema(store.schema)
    return reader.parquet(store.path)


def describe(layout: Layout) -> str:
    """The whole layout as JSON, for a manifest, a catalogue or another reader."""
    spec = asdict(layout.spec)
    if isinstance(spec["priority"], dict):
        spec["priority"] = sorted([c, list(axes)] for c, axes in spec["priority"].items())
    return json.dumps({"name": layout.name, "spec": spec, "parts": [asdict(p) for p in layout.parts], "copies": sorted(layout.copies.items()) if layout.copies else None})


def layout_of(text: str) -> Layout:
    """Inverse of ``describe``."""
    told = json.loads(text)

    def tuples(x):
        return tuple(map(tuples, x)) if isinstance(x, list) else x

    spec = {k: tuples(v) for k, v in told["spec"].items()}
    if isinstance(spec["priority"], tuple):
        spec["priority"] = {c: list(axes) for c, axes in spec["priority"]}
    spec["axes"] = tuple(Axis(**a) for a in told["spec"]["axes"])
    parts = tuple(Part(**{k: tuples(v) for k, v in p.items()}) for p in told["parts"])
    return Layout(told["name"], GridSpec(**spec), parts, dict(map(tuple, told["copies"])) if told["copies"] else None)


def replication(store: Store) -> DataFrame:
    """(voxels stored, distinct voxels stored, factor): the factor is 1 unless copies are kept."""
    first = [p.component for p in store.layout.parts if store.layout.copies is None or p.component == 0]
    own = F.when(F.col("component").isin(first), F.col("n_points"))
    sums = bricks(store).agg(F.sum("n_points").cast("long").alias("stored"), F.sum(own).cast("long").alias("voxels"))
    return sums.withColumn("factor", F.col("stored") / F.col("voxels"))


def _conditions(part: Part, box: dict[int, tuple[int, int]]) -> str:
    """What the bricks of a part have to meet to hold voxels of a box."""
    tests = [f"component = {part.component}"]
    for axis, (lo, hi) in box.items():
        a, b = part.local_range(axis, lo, hi)
        first, last = part.brick_range(axis, a, b)
        tests.append(f"b{axis} = {first}" if first == last else f"b{axis} between {first} and {last}")
        if a == b and part.order == "lex" and part.priority[0] == axis:
            plane = prod(part.bricks[j] for j in range(part.n) if j != axis)
            tests.append(f"brick_ord between {first * plane} and {(first + 1) * plane - 1}")
    return " and ".join(tests)


def bricks_met(store: Store, box: dict[int, tuple[int, int]], resolution: str = "full", axis: int | None = None) -> DataFrame:
    """The stored bricks that a read of a box opens."""
    parts = store.layout.for_box(box, resolution, axis)
    return bricks(store).filter(" or ".join(f"({_conditions(p, box)})" for p in parts) or "false")


def read_part(store: Store, part: Part, box: dict[int, tuple[int, int]], rows: DataFrame | None = None) -> DataFrame:
    """Voxels of one part inside a box: a pruned scan, a cut of each brick, and a decode.

    ``rows`` are the bricks of the store, if they have been opened already.
    """
    n = part.n
    inside = {axis: part.local_range(axis, lo, hi) for axis, (lo, hi) in box.items()}
    brick = [f"b{j}" for j in range(n)]
    held = part.local_at(brick, "c.off")
    whole = all(part.chunk_owner == j or (part.chunk_owner is None and part.edges[j] == 1) for j in inside)
    cells = "cells" if whole or not inside else f"filter(cells, c -> {' and '.join(f'{held[j]} between {lo} and {hi}' for j, (lo, hi) in inside.items())})"
    found = (bricks(store) if rows is None else rows).filter(_conditions(part, box)).selectExpr(*brick, f"explode({cells}) as c")
    return found.selectExpr(*[f"{x} as i{j}" for j, x in enumerate(part.globals_at(held))], *[f"c.{m} as {m}" for m in store.measures])
