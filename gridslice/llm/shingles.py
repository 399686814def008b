"""Near-duplicate texts by fingerprints and by the word shingles they share, without loss.

Fingerprints link through the anchors of ``simhash``.  Besides, texts link when the Jaccard similarity of their sets of ``words``-word shingles is
``percent`` / 100 or more.  A pair that similar shares one of the first
``n - ceil(n * percent / 100) + 1`` shingles of both sets, whatever the order, so each
text goes to the shingles of its prefix only and no pair is lost.  Shingles that a sample
of texts shows to be common come last in the order; the sample affects the work, never
the result.

Texts at one shingle are first compared with the most central among them, the one with the
fewest rarer shingles: copies that differ from each other still lie near what they were
made of, so a dense family takes one comparison a text.  A copy too far from that text has
so many shingles of its own that its place rules out most other pairs as well.  Where texts
of different classes are left at a shingle, all pairs across these classes are compared,
once for each run of shingles that they have in common, less those that their sizes and
places in the order rule out, or how few shingles of their prefixes any other prefix has.
Their number still grows with the square of a family that has no central text.  Counts of
shingles by their low byte bound what two texts can share; pairs that reach the bound are
checked on the whole sets of both texts, so every link is exact.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridslice.llm.common import alone_in_worker, cut_lineage, delete_folder, files_for, in_files, in_slices, new_table, text_or_empty

WORDS = 5
PERCENT = 80
#: Texts that common shingles are looked for in, and how many of them make one common.
SAMPLE_TEXTS = 10_000
COMMON = 3

_SIGNATURE = T.StructType([T.StructField("key", T.StringType()), T.StructField("n", T.IntegerType()), T.StructField("counts", T.BinaryType()), T.StructField("prefix", T.ArrayType(T.LongType()))])


def shingle_set(text: str, words: int) -> np.ndarray:
    """Distinct hashes of the shingles, ascending; a shorter text is one shingle, one without words none."""
    import xxhash

    found = text.encode().lower().split()
    if not found:
        return np.empty(0, dtype=np.int64)
    digest = xxhash.xxh64_intdigest
    grams = zip(*(found[i:] for i in range(words))) if len(found) > words else [found]
    return np.unique(np.fromiter((digest(b" ".join(g)) for g in grams), dtype=np.uint64).view(np.int64))


def prefix_length(n: int, percent: int) -> int:
    return n + n * percent // -100 + 1 if n else 0


def low_bytes(found: np.ndarray) -> bytes:
    """How many of the hashes have each low byte; nothing where a count is beyond a byte."""
    counts = np.bincount(found & 255, minlength=256)
    return counts.astype(np.uint8).tobytes() if counts.max() < 256 else b""


def most_shared(left: bytes, right: bytes) -> float:
    """No two sets with these counts share more."""
    if not left or not right:
        return float("inf")
    return int(np.minimum(np.frombuffer(left, np.uint8), np.frombuffer(right, np.uint8)).sum())


def _reachable(percent: int):
    @F.arrow_udf(T.BooleanType())
    def run(batches: Iterator[tuple[pa.Array, pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        alone_in_worker("shingles")
        for left, right, both_sizes in in_slices(batches):
            yield pa.array([(100 + percent) * most_shared(a, b) >= percent * n for a, b, n in zip(left, right, both_sizes)], pa.bool_())

    return run


def _all_shingles(words: int):
    @F.arrow_udf(T.ArrayType(T.LongType()))
    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        alone_in_worker("shingles")
        for texts in in_slices(batches):
            yield pa.array([shingle_set(t, words) for t in texts], pa.list_(pa.int64()))

    return run


def _signature(common, words: int, percent: int):
    """Key of the words, size of the set, its counts by low byte and its prefix, rare shingles first."""

    @F.arrow_udf(_SIGNATURE)
    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        import xxhash

        alone_in_worker("shingles")
        known, ranks = common.value
        for texts in in_slices(batches):
            rows = []
            for t in texts:
                found = shingle_set(t, words)
                if len(known) and len(found):
                    at = np.minimum(np.searchsorted(known, found), len(known) - 1)
                    found = found[np.argsort(np.where(known[at] == found, ranks[at], 0), kind="stable")]
                rows.append((xxhash.xxh3_128_hexdigest(b" ".join(t.encode().lower().split())), len(found), low_bytes(found), found[: prefix_length(len(found), percent)]))
            keys, sizes, counts, prefixes = zip(*rows)
            yield pa.StructArray.from_arrays([pa.array(keys, pa.string()), pa.array(sizes, pa.int32()), pa.array(counts, pa.binary()), pa.array(prefixes, pa.list_(pa.int64()))], ["key", "n", "counts", "prefix"])

    return run


def _similar(words: int, percent: int):
    @F.arrow_udf(T.BooleanType())
    def run(batches: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        alone_in_worker("shingles")
        for left, right in in_slices(batches):
            out = []
            for a, b in zip(left, right):
                x, y = shingle_set(a, words), shingle_set(b, words)
                both = len(np.intersect1d(x, y, assume_unique=True))
                out.append(100 * both >= percent * (len(x) + len(y) - both))
            yield pa.array(out, pa.bool_())

    return run


def _common(texts: DataFrame, words: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that several texts of a sample have, ascending, and how often."""
    n = texts.count()
    sample = texts.sample(min(1.0, SAMPLE_TEXTS / max(n, 1)), seed=1).distinct()
    counted = sample.select(F.explode(_all_shingles(words)("body")).alias("h")).groupBy("h").count().filter(F.col("count") >= COMMON)
    rows = sorted((r["h"], r["count"]) for r in counted.collect())
    return np.array([r[0] for r in rows], dtype=np.int64), np.array([r[1] for r in rows], dtype=np.int64)


def _may_be(a: str, b: str, percent: int) -> Column:
    """Whether sizes and places allow a pair whose first common shingle this is."""
    size, other = F.col(f"{a}.n"), F.col(f"{b}.n")
    left = F.least(size - F.col(f"{a}.place"), other - F.col(f"{b}.place"))
    return (100 * F.least(size, other) >= percent * F.greatest(size, other)) & ((100 + percent) * left >= percent * (size + other))


def _share_enough(a: str, b: str, percent: int) -> Column:
    """Whether a pair may be similar, by the shingles ``met`` of each prefix that other prefixes have.

    What both share up to the end of the prefix that ends first lies in both prefixes, so
    both have met it; behind that end one text has no more than the rest of its shingles.
    """
    rest = lambda t: F.ceil(F.col(f"{t}.n") * percent / 100) - 1
    most = F.least(F.col(f"{a}.met"), F.col(f"{b}.met")) + F.greatest(rest(a), rest(b))
    return (100 + percent) * most >= percent * (F.col(f"{a}.n") + F.col(f"{b}.n"))


def classes_of(df: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(doc_id, component_id), one row per row of ``df``.

    Texts link by their fingerprints first, through the anchors; the exact comparison of
    shingles adds the links of near copies that are more than two bits apart.
    ``component_id`` is the smallest id among the rows reachable through links.  Case of
    A-Z and white space do not count; null texts and texts without words are alike.
    """
    from gridslice.llm.simhash import components, fingerprint_classes

    spark = df.sparkSession
    tables: list[str] = []

    def written(some: DataFrame, files: int | None = None) -> DataFrame:
        tables.append(new_table(in_files(some, files)))
        return spark.read.parquet(tables[-1])

    def drop_tables(*but: str) -> None:
        """Delete what later steps do not read; all that they do read lies in the shared folder."""
        for path in [t for t in tables if t not in but]:
            delete_folder(spark, path)
            tables.remove(path)

    rows = df.select(F.col(f"`{doc_id}`").alias("doc"), text_or_empty(text).alias("body"))
    common = df.sparkSession.sparkContext.broadcast(_common(rows.select("body"), words))
    signed = rows.withColumn("s", _signature(common, words, percent)("body")).select("doc", "body", "s.*", F.monotonically_increasing_id().alias("row"))
    signed = written(signed)
    texts = tables[-1]
    files = files_for(signed.count())  # of tables of ids: their rows grow with the texts
    nodes = cut_lineage(signed.groupBy("key").agg(F.min("doc").alias("first"), F.min("row").alias("node")), files)
    by_anchors = fingerprint_classes(nodes.select("node").join(signed.select(F.col("row").alias("node"), "body"), "node"), "node", "body", files)
    by_anchors = cut_lineage(by_anchors.filter("node != component_id").select(F.col("node").alias("a"), F.col("component_id").alias("b")), files)
    # texts go to their shingles in one exchange, which both the count and the join below read
    tasks = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    chosen = signed.join(nodes.select(F.col("node").alias("row")), "row", "left_semi")
    placed = chosen.select(F.col("row").alias("node"), "n", F.posexplode("prefix").alias("place", "h")).repartition(tasks, "h")
    least = placed.groupBy("h").agg(F.min(F.struct("place", "node", "n")).alias("least"), F.count("*").alias("members")).filter("members > 1").select("h", "least")
    met = written(placed.join(least, "h"))
    places = tables[-1]

    def linked(pairs: DataFrame) -> DataFrame:
        pairs = written(pairs, files)
        asked = written(pairs.select(F.explode(F.array("a", "b")).alias("row")).distinct(), files)
        held = written(signed.join(asked, "row", "left_semi").select("row", "n", "counts", "body"))  # all others stay where they are
        bodies, counts = held.select("row", "body"), held.select("row", "n", "counts")
        near = pairs.join(counts.toDF("a", "n_a", "counts_a"), "a").join(counts.toDF("b", "n_b", "counts_b"), "b")
        near = written(near.filter(_reachable(percent)("counts_a", "counts_b", F.col("n_a") + F.col("n_b"))).select("a", "b"), files)
        both = near.join(bodies.toDF("a", "body_a"), "a").join(bodies.toDF("b", "body_b"), "b")
        return written(both.filter(_similar(words, percent)("body_a", "body_b")).select("a", "b"), files)

    starred = met.alias("x").filter((F.col("least.node") != F.col("node")) & _may_be("least", "x", percent))
    first = linked(starred.select(F.least("least.node", "node").alias("a"), F.greatest("least.node", "node").alias("b")).distinct())
    drop_tables(texts, places, tables[-1])
    found = components(first.union(by_anchors), files=files).select("node", "root")
    rooted = written(met.drop("least").join(found, "node", "left").withColumn("root", F.coalesce("root", "node")).withColumn("met", F.count("*").over(Window.partitionBy("node"))).withColumn("before", F.lag("h").over(Window.partitionBy("node").orderBy("place"))))
    drop_tables(texts, tables[-1])
    mixed = rooted.groupBy("h").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).filter("lo < hi").select("h")
    rest = rooted.join(mixed, "h", "left_semi")
    # a pair whose shingles before this one are the same has met there already, with as much left to share
    new = F.coalesce(F.col("x.before") != F.col("y.before"), F.lit(True))
    across = rest.alias("x").join(rest.alias("y"), (F.col("x.h") == F.col("y.h")) & (F.col("x.node") < F.col("y.node")) & (F.col("x.root") != F.col("y.root")) & new & _may_be("x", "y", percent) & _share_enough("x", "y", percent))
    second = linked(across.select(F.col("x.node").alias("a"), F.col("y.node").alias("b")).distinct())
    roots = nodes.join(components(found.toDF("a", "b").union(second), files=files), "node", "left").withColumn("root", F.coalesce("root", "node"))
    named = roots.join(roots.groupBy("root").agg(F.min("first").alias("component_id")), "root").select("key", "component_id")
    classes = written(signed.select("doc", "key").join(named, "key").select(F.col("doc").alias(doc_id), "component_id"), files)
    drop_tables(tables[-1])
    return classes
