"""Near-duplicate documents: SimHash fingerprints linked through covering-code anchors.

Fingerprints of 64 bits link at Hamming distance ``2`` or less.  The bits are cut into
two halves of 32, so a linked pair differs by at most one bit in one half at least
(pigeonhole).  The anchors of a half are the words of a covering code: the [31, 26]
Hamming code on its low 31 bits (covering radius 1) times the free top bit.  Every
fingerprint goes to each anchor within radius + 1 of its half, so a pair that is one bit
apart there meets at the nearest anchor of either one; no pair is lost.

Work per anchor is bounded.  Anchors with one fingerprint end at a count.  Anchors with
up to ``small_anchor`` fingerprints are compared in one row.  Larger ones (dense families,
which no number of anchors thins out) are the exit from the comparison per anchor: their
fingerprints are linked, just as exactly, through their one-bit neighbourhoods.  Two words
are within two bits if and only if they share a word at distance one or less from both,
and at most 65 words can share one.  Only
spanning links leave a comparison, never all pairs.

Copies of a fingerprint collapse before any comparison, and classes are found by
alternating star contractions with a checkpoint after each round.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridslice.llm import shingles
from gridslice.llm.common import cut_lineage, replace_columns, text_or_empty

THRESHOLD = 2
SHINGLE_WORDS = 3
HASH_SEED = 42
_SLICE_SHINGLES = 1 << 15


def fingerprint_bytes(text: bytes) -> int:
    """SimHash of one UTF-8 text as an unsigned integer; a text without words gives 0."""
    import xxhash

    words = text.lower().split()
    n = len(words)
    if n == 0:
        return 0
    digest = xxhash.xxh64_intdigest
    if n <= SHINGLE_WORDS:
        return digest(b" ".join(words), HASH_SEED)
    ones = np.zeros(64, dtype=np.int64)
    total = n - SHINGLE_WORDS + 1
    for lo in range(0, total, _SLICE_SHINGLES):
        hi = min(total, lo + _SLICE_SHINGLES)
        hashes = np.fromiter(
            (digest(b"%b %b %b" % trio, HASH_SEED) for trio in zip(words[lo:hi], words[lo + 1 : hi + 1], words[lo + 2 : hi + 2])),
            dtype=np.dtype("<u8"),
            count=hi - lo,
        )
        bits = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones += bits.sum(axis=0, dtype=np.int64)
    majority = np.packbits(2 * ones > total, bitorder="little")
    return int(majority.view("<u8")[0])


@F.pandas_udf(T.LongType())
def _fingerprint(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
    for texts in batches:
        values = np.fromiter((fingerprint_bytes(t.encode()) for t in texts), dtype=np.uint64, count=len(texts))
        yield pd.Series(values.view(np.int64))


def with_fingerprint(df: DataFrame, text: str = "text", out: str = "fp") -> DataFrame:
    """Add the fingerprint as a signed 64-bit column; a null text counts as empty (0)."""
    return replace_columns(df, {out: _fingerprint(text_or_empty(text))})


def as_hex(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def _parity_mask(bit: int) -> int:
    """Positions 1..31 (bit p-1 of a word) whose number has ``bit`` set."""
    return sum(1 << (p - 1) for p in range(1, 32) if p >> bit & 1)


def _syndrome(half: Column) -> Column:
    """Number of the position to flip for a code word; 0 when ``half`` is one."""
    terms = [F.shiftleft(F.bit_count(half.bitwiseAND(F.lit(_parity_mask(b)))) % 2, b) for b in range(5)]
    total = terms[0]
    for t in terms[1:]:
        total = total + t
    return total.cast("int")


def _bit(place: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), place)


def anchors_of(half: Column) -> Column:
    """All anchors within distance two of a 32-bit half.

    With syndrome s, a word at distance d is reached by flipping d positions whose
    numbers xor to s: the position s itself, or a pair {p, p xor s}.  The free top bit
    costs one flip and leaves one for the nearest word.
    """
    s = _syndrome(half)
    single = F.when(s == 0, half).otherwise(half.bitwiseXOR(_bit(F.greatest(s - 1, F.lit(0)))))
    top = F.lit(1 << 31).cast("long")
    pairs = F.transform(
        F.filter(F.sequence(F.lit(1), F.lit(31)), lambda p: (s != 0) & (p.bitwiseXOR(s) > p)),
        lambda p: half.bitwiseXOR(_bit(p - 1)).bitwiseXOR(
            _bit(p.bitwiseXOR(s) - 1)
        ),
    )
    return F.concat(F.array(single, single.bitwiseXOR(top)), pairs)


def _replicas(fps: DataFrame) -> DataFrame:
    """(half, anchor, fp): each distinct fingerprint at every anchor near either half."""
    low = F.col("fp").bitwiseAND(F.lit(0xFFFFFFFF))
    high = F.shiftrightunsigned(F.col("fp"), 32)
    parts = fps.select("fp", F.explode(F.array(F.struct(F.lit(0).alias("half"), low.alias("v")), F.struct(F.lit(1).alias("half"), high.alias("v")))).alias("h"))
    named = parts.select("fp", F.col("h.half").alias("half"), F.col("h.v").alias("v"))
    return named.select("half", "fp", F.explode(anchors_of(F.col("v"))).alias("anchor"))


def _spanning_links(fps: np.ndarray) -> np.ndarray:
    """Row i linked to the smallest row of its class, over words within two bits."""
    n = len(fps)
    label = np.arange(n)
    for i in range(n):
        near = np.flatnonzero(np.bitwise_count(fps[i + 1 :] ^ fps[i]) <= THRESHOLD) + i + 1
        if len(near):
            merged = np.unique(np.append(label[near], label[i]))
            label[np.isin(label, merged)] = merged[0]
    return label


@F.pandas_udf(T.ArrayType(T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.LongType())])))
def _compare(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
    for groups in batches:
        out = []
        for g in groups:
            fps = np.sort(np.asarray(g, dtype=np.int64))
            label = _spanning_links(fps.view(np.uint64))
            moved = np.flatnonzero(label != np.arange(len(fps)))
            out.append([{"a": int(fps[i]), "b": int(fps[label[i]])} for i in moved])
        yield pd.Series(out)


def links(fps: DataFrame, small_anchor: int = 256) -> DataFrame:
    """Spanning links (a, b) between distinct fingerprints within two bits.

    ``fps`` has one column ``fp`` without repeats.  The transitive closure of the links
    equals that of all pairs within the threshold.
    """
    tasks = int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    replicas = _replicas(fps.repartition(tasks, "fp"))  # a few small partitions would make all replicas
    counts = replicas.groupBy("half", "anchor").agg(F.count("*").alias("members")).filter("members > 1")
    # Spark's estimates don't see how many rows an explode makes: by them a driver may be sent all anchors
    met = replicas.join(counts.hint("merge"), ["half", "anchor"])
    compared = (
        met.filter(F.col("members") <= small_anchor)
        .groupBy("half", "anchor")
        .agg(F.collect_list("fp").alias("group"))
        .select(F.explode(_compare("group")).alias("l"))
        .select("l.a", "l.b")
    )
    dense = met.filter(F.col("members") > small_anchor).select("fp").distinct()
    flips = F.concat(
        F.array(F.col("fp")),
        F.transform(F.sequence(F.lit(0), F.lit(63)), lambda p: F.col("fp").bitwiseXOR(_bit(p))),
    )
    around = dense.select("fp", F.explode(flips).alias("z"))
    shared = around.groupBy("z").agg(F.min("fp").alias("b"), F.collect_set("fp").alias("all")).filter(F.size("all") > 1)
    starred = shared.select(F.explode("all").alias("a"), "b").filter("a != b")
    return compared.union(starred).distinct()


def components(edges: DataFrame, max_rounds: int = 60, files: int | None = None) -> DataFrame:
    """(node, root): the smallest node reachable from each node of ``edges`` (a, b).

    Each round links every node's larger neighbours to its smallest one, then its smaller
    neighbours likewise; labels never leave the cluster, only a count of changes does.
    Each round's edges are written to ``files`` files, or to one a partition.
    """
    current = cut_lineage(edges.select("a", "b").filter("a != b").distinct(), files)
    if current.isEmpty():
        return current.select(F.col("a").alias("node"), F.col("b").alias("root"))
    before = None
    for _ in range(max_rounds):
        both = current.select(F.col("a").alias("u"), F.col("b").alias("v")).union(current.select("b", "a"))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(least, "u").filter("v > u").select(F.col("v").alias("a"), F.col("m").alias("b")).filter("a != b").distinct()
        down = large.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
        least = down.groupBy("u").agg(F.min("v").alias("m"))
        small = (
            down.join(least, "u")
            .select(F.explode(F.array(F.struct(F.col("u").alias("a"), F.col("m").alias("b")), F.struct(F.col("v").alias("a"), F.col("m").alias("b")))).alias("l"))
            .select("l.a", "l.b")
            .filter("a != b")
            .distinct()
        )
        current = cut_lineage(small, files)
        state = current.agg(
            F.count("*").alias("n"), F.countDistinct("a").alias("nodes"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")
        ).first()
        stars = state["n"] == state["nodes"]
        if stars and current.join(current.select(F.col("a").alias("b")), "b", "left_semi").isEmpty():
            return current.select(F.col("a").alias("node"), F.col("b").alias("root"))
        if before == state:
            break
        before = state
    raise RuntimeError("star contraction did not settle")


def near_duplicates(df: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Add ``fp`` (long), ``fingerprint`` (hex) and ``component_id`` to every row of ``df``.

    ``component_id`` is the smallest id among the rows reachable through links.  Null and
    empty texts have fingerprint zero and link like any other.  Rows repeated with one id
    stay repeated; rows with a null id take part in links and never name a class, unless
    the whole class has no id (then null).  An empty table gives an empty result.  Columns
    of ``df`` with these three names give way.
    """
    marked = with_fingerprint(df, text)
    small = cut_lineage(marked.select(F.col(f"`{doc_id}`").alias("doc"), "fp"))
    classes = class_table(small).withColumnRenamed("fp", "_fp")
    joined = marked.drop("component_id").join(classes, F.col("fp") == F.col("_fp")).drop("_fp")
    return replace_columns(joined, {"fingerprint": as_hex(F.col("fp"))})


def class_table(small: DataFrame, files: int | None = None) -> DataFrame:
    """(fp, component_id) for rows (doc, fp)."""
    firsts = cut_lineage(small.groupBy("fp").agg(F.min("doc").alias("first")), files)
    found = components(links(firsts.select("fp")), files=files)
    rooted = firsts.join(found.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    return rooted.join(least, "root").select("fp", "component_id")


def fingerprint_classes(df: DataFrame, doc_id: str = "doc_id", text: str = "text", files: int | None = None) -> DataFrame:
    """(doc_id, fp, component_id) by fingerprints, one row per row of ``df``: texts are read once."""
    small = cut_lineage(with_fingerprint(df.select(F.col(f"`{doc_id}`").alias("doc"), F.col(f"`{text}`").alias("body")), "body").select("doc", "fp"), files)
    return small.join(class_table(small, files), "fp").select(F.col("doc").alias(doc_id), "fp", "component_id")


def classes_of(df: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = shingles.WORDS, percent: int = shingles.PERCENT) -> DataFrame:
    """(doc_id, component_id) by fingerprints through the anchors, then by shared shingles: two bits alone miss most near copies."""
    return shingles.classes_of(df, doc_id, text, words, percent)


def keep_first(df: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = shingles.WORDS, percent: int = shingles.PERCENT) -> DataFrame:
    """The rows of ``df`` whose id is the smallest of their class (``classes_of``), columns unchanged.

    Of rows repeated with one id the one of the smallest text stays (null before others), the
    first by the remaining columns among equal ones; rows with a null id all stay.
    """
    key = F.col(f"`{doc_id}`")
    rest = [F.col(f"`{f.name}`") for f in df.schema.fields if f.name not in (doc_id, text) and isinstance(f.dataType, T.AtomicType)]
    named = classes_of(df, doc_id, text, words, percent)
    keepers = named.filter(key == F.col("component_id")).select(doc_id).distinct()
    first = F.row_number().over(Window.partitionBy(key).orderBy(F.col(f"`{text}`"), *rest))
    kept = df.filter(key.isNotNull()).join(keepers, doc_id, "left_semi").withColumn("_first", first).filter("_first = 1").drop("_first")
    return kept.select(df.columns).union(df.filter(key.isNull()))
