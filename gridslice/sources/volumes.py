"""Volumes on the given tables: each as a DataFrame and as SQL over the same tables.

A volume is a voxel frame: int coordinates ``i0`` .. and measures.  Sums of money are kept
in cents, so they are exact in any order of addition.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from math import prod

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridslice.plans.grid import GridSpec


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@dataclass(frozen=True)
class Volume:
    name: str
    build: Callable[[SparkSession, str], DataFrame]
    sql: str
    extents: Callable[[SparkSession, str], tuple[int, ...]]
    measures: tuple[str, ...]
    k: int = 2
    edge: int = 4
    texts: Callable[[SparkSession, str], DataFrame] | None = None  # (i0, text), if a voxel is a character
    inner: tuple[int, ...] = ()

    def spec(self, spark: SparkSession, sf_dir: str, k: int | None = None, edge: int | None = None, **options) -> GridSpec:
        return GridSpec(self.name, self.extents(spark, sf_dir), k or self.k, edge or self.edge, **options)


def _fixed(*extents: int):
    return lambda spark, sf_dir: extents


def _code(x: Column) -> Column:
    return x.cast("int")


def cents(name: str) -> Column:
    return F.sum(F.round(F.col(name) * 100).cast("long"))


def dictionary(df: DataFrame, value: str, out: str) -> DataFrame:
    """(value, out): codes 0, 1, .. in ascending order of the distinct values.

    The window goes over distinct values only, so its one task is as small as the axis.
    """
    distinct = df.select(value).filter(F.col(value).isNotNull()).distinct()
    return distinct.withColumn(out, (F.dense_rank().over(Window.orderBy(value)) - 1).cast("int"))




def _line_axes() -> list[Column]:
    return [_code(F.col("l_quantity") - 1).alias("i0"), _code(F.round(F.col("l_discount") * 100)).alias("i1"), _code(F.round(F.col("l_tax") * 100)).alias("i2")]


def line3(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").select(*_line_axes(), "l_extendedprice")
    return rows.groupBy("i0", "i1", "i2").agg(F.count("*").alias("n"), cents("l_extendedprice").alias("s"))


def line4(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").select(*_line_axes(), _code(F.col("l_linenumber") - 1).alias("i3"), "l_extendedprice")
    return rows.groupBy("i0", "i1", "i2", "i3").agg(F.count("*").alias("n"), cents("l_extendedprice").alias("s"))


def ship3(spark: SparkSession, sf_dir: str) -> DataFrame:
    day = F.datediff("l_shipdate", F.lit("1995-01-01").cast("date"))
    rows = table(spark, sf_dir, "lineitem").select(day.alias("i0"), F.pmod("l_suppkey", F.lit(32)).cast("int").alias("i1"), _code(F.col("l_quantity") - 1).alias("i2"))
    return rows.filter("i0 between 0 and 2499").groupBy("i0", "i1", "i2").agg(F.count("*").alias("n"))


_EVENT_TYPES = "SELECT event_type, CAST(dense_rank() OVER (ORDER BY event_type) - 1 AS INT) AS t FROM (SELECT DISTINCT event_type FROM events WHERE event_type IS NOT NULL)"


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events")
    kinds = dictionary(events, "event_type", "i2")
    return events.join(F.broadcast(kinds), "event_type").withColumns(
        {"i0": F.datediff("ts", F.lit("2024-01-01").cast("date")), "i1": F.hour("ts"), "i3": F.pmod("user_id", F.lit(16)).cast("int"), "c": F.round(F.col("value") * 100).cast("long")}
    )


def evt4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _events(spark, sf_dir).groupBy("i0", "i1", "i2", "i3").agg(F.count("*").alias("n"), F.sum("c").alias("s"))


def evt3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _events(spark, sf_dir).groupBy("i0", "i1", "i2").agg(F.count("*").alias("n"), F.sum("c").alias("s"))


def part3(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = table(spark, sf_dir, "part")
    brands, types = dictionary(part, "p_brand", "i1"), dictionary(part, "p_type", "i2")
    rows = part.join(F.broadcast(brands), "p_brand").join(F.broadcast(types), "p_type").withColumn("i0", (F.col("p_size") - 1).cast("int"))
    return rows.groupBy("i0", "i1", "i2").agg(F.count("*").alias("n"), cents("p_retailprice").alias("s"))


def ord3(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders, customer = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    levels = dictionary(orders, "o_orderpriority", "i2")
    month = ((F.year("o_orderdate") - 1995) * 12 + F.month("o_orderdate") - 1).cast("int")
    rows = orders.join(customer, orders.o_custkey == customer.c_custkey).join(F.broadcast(levels), "o_orderpriority")
    return rows.select(month.alias("i0"), F.col("c_nationkey").cast("int").alias("i1"), "i2", "o_totalprice").groupBy("i0", "i1", "i2").agg(F.count("*").alias("n"), cents("o_totalprice").alias("s"))


def _embedding(divisors: tuple[tuple[int, int], ...]):
    def build(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("int").alias("i0"), F.posexplode("embedding").alias("d", "x"))
        inner = [(F.floor(F.col("d") / div) % mod).cast("int").alias(f"i{j + 1}") for j, (div, mod) in enumerate(divisors)]
        return rows.select("i0", *inner, F.col("x").cast("double").alias("v"))

    return build


def _embedding_sql(divisors) -> str:
    inner = ", ".join(f"CAST((d // {div}) % {mod} AS INT) AS i{j + 1}" for j, (div, mod) in enumerate(divisors))
    return f"SELECT CAST(vec_id AS INT) AS i0, {inner}, CAST(embedding[d + 1] AS DOUBLE) AS v FROM (SELECT vec_id, embedding, unnest(range(len(embedding))) AS d FROM embeddings)"


def _embedding_extents(*inner: int):
    return lambda spark, sf_dir: ((table(spark, sf_dir, "embeddings").agg(F.max("vec_id")).first()[0] or 0) + 1, *inner)


def _characters(name: str, key: str, text: str, inner: tuple[int, ...]):
    """Whole texts, a voxel per character: ``inner`` are the last axes, and the axis before grows with the longest text."""
    block = prod(inner)

    def build(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = table(spark, sf_dir, name).filter(F.length(text) > 0).select(F.col(key).cast("int").alias("i0"), F.posexplode(F.split(text, "")).alias("p", "c"))
        axes, step = [], 1
        for j in range(len(inner) + 1, 1, -1):
            axes.append(f"cast((p div {step}) % {inner[j - 2]} as int) as i{j}")
            step *= inner[j - 2]
        return rows.selectExpr("i0", f"cast(p div {block} as int) as i1", *reversed(axes), "cast(ascii(c) as int) as v")

    return build


def _texts(name: str, key: str, text: str):
    return lambda spark, sf_dir: table(spark, sf_dir, name).filter(F.length(text) > 0).select(F.col(key).cast("int").alias("i0"), F.col(text).alias("text"))


def _text_volume(volume: str, name: str, key: str, text: str, inner: tuple[int, ...], **options) -> Volume:
    of = (name, key, text)
    return Volume(volume, _characters(*of, inner), _characters_sql(*of, inner), _character_extents(*of, *inner), ("v",), texts=_texts(*of), inner=inner, **options)


def _characters_sql(name: str, key: str, text: str, inner: tuple[int, ...]) -> str:
    axes, step = [], 1
    for j in range(len(inner) + 1, 1, -1):
        axes.append(f"CAST((p // {step}) % {inner[j - 2]} AS INT) AS i{j}")
        step *= inner[j - 2]
    letters = f"SELECT CAST({key} AS INT) AS i0, string_split({text}, '') AS l FROM {name} WHERE length({text}) > 0"
    return f"SELECT {', '.join(['i0', f'CAST(p // {step} AS INT) AS i1', *reversed(axes)])}, CAST(unicode(c) AS INT) AS v FROM (SELECT i0, unnest(range(len(l))) AS p, unnest(l) AS c FROM ({letters}))"


def _character_extents(name: str, key: str, text: str, *inner: int):
    def extents(spark: SparkSession, sf_dir: str) -> tuple[int, ...]:
        last, longest = table(spark, sf_dir, name).agg(F.max(key), F.max(F.length(text))).first()
        return (last or 0) + 1, max(1, -(-(longest or 0) // prod(inner))), *inner

    return extents


def conv2(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("int").alias("i0"), F.col("turn").cast("int").alias("i1"), F.length("text").alias("c"))
    return rows.groupBy("i0", "i1").agg(F.sum("c").alias("n"))


def lab2(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang")
    rows = table(spark, sf_dir, "labels").join(docs, "doc_id").join(F.broadcast(dictionary(docs, "lang", "i1")), "lang")
    return rows.groupBy(F.col("quality").cast("int").alias("i0"), "i1").agg(F.count("*").alias("n"))


def sup2(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "supplier").select(F.col("s_nationkey").cast("int").alias("i0"), (F.floor(F.col("s_acctbal") / 1000) + 1).cast("int").alias("i1"))
    return rows.groupBy("i0", "i1").agg(F.count("*").alias("n"))


_LINE_SQL = "CAST(l_quantity AS INT) - 1 AS i0, CAST(round(l_discount * 100) AS INT) AS i1, CAST(round(l_tax * 100) AS INT) AS i2"
_S = "CAST(sum(CAST(round({} * 100) AS BIGINT)) AS BIGINT) AS s"
_EVENT_SQL = f"CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS INT) AS i0, CAST(hour(ts) AS INT) AS i1, t AS i2, CAST(user_id % 16 AS INT) AS i3, value FROM events JOIN ({_EVENT_TYPES}) USING (event_type)"
_DIMS = {"emb2": ((1, 64),), "emb3": ((8, 8), (1, 8)), "emb4": ((16, 4), (4, 4), (1, 4))}

VOLUMES: dict[str, Volume] = {
    v.name: v
    for v in (
        Volume("line3", line3, f"SELECT {_LINE_SQL}, count(*) AS n, {_S.format('l_extendedprice')} FROM lineitem GROUP BY 1, 2, 3", _fixed(50, 11, 9), ("n", "s")),
        Volume("line4", line4, f"SELECT {_LINE_SQL}, CAST(l_linenumber - 1 AS INT) AS i3, count(*) AS n, {_S.format('l_extendedprice')} FROM lineitem GROUP BY 1, 2, 3, 4", _fixed(50, 11, 9, 7), ("n", "s"), edge=2),
        Volume("ship3", ship3, "SELECT * FROM (SELECT CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS INT) AS i0, CAST(l_suppkey % 32 AS INT) AS i1, CAST(l_quantity AS INT) - 1 AS i2, count(*) AS n FROM lineitem GROUP BY 1, 2, 3) WHERE i0 BETWEEN 0 AND 2499", _fixed(2500, 32, 50), ("n",), edge=8),
        Volume("evt4", evt4, f"SELECT i0, i1, i2, i3, count(*) AS n, {_S.format('value')} FROM (SELECT {_EVENT_SQL}) GROUP BY 1, 2, 3, 4", _fixed(30, 24, 5, 16), ("n", "s"), edge=2),
        Volume("evt3", evt3, f"SELECT i0, i1, i2, count(*) AS n, {_S.format('value')} FROM (SELECT {_EVENT_SQL}) GROUP BY 1, 2, 3", _fixed(30, 24, 5), ("n", "s"), edge=2),
        Volume("part3", part3, f"SELECT CAST(p_size - 1 AS INT) AS i0, b AS i1, y AS i2, count(*) AS n, {_S.format('p_retailprice')} FROM part JOIN (SELECT p_brand, CAST(dense_rank() OVER (ORDER BY p_brand) - 1 AS INT) AS b FROM (SELECT DISTINCT p_brand FROM part)) USING (p_brand) JOIN (SELECT p_type, CAST(dense_rank() OVER (ORDER BY p_type) - 1 AS INT) AS y FROM (SELECT DISTINCT p_type FROM part)) USING (p_type) GROUP BY 1, 2, 3", _fixed(50, 25, 6), ("n", "s")),
        Volume("ord3", ord3, f"SELECT CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS INT) AS i0, CAST(c_nationkey AS INT) AS i1, p AS i2, count(*) AS n, {_S.format('o_totalprice')} FROM orders JOIN customer ON o_custkey = c_custkey JOIN (SELECT o_orderpriority, CAST(dense_rank() OVER (ORDER BY o_orderpriority) - 1 AS INT) AS p FROM (SELECT DISTINCT o_orderpriority FROM orders)) USING (o_orderpriority) GROUP BY 1, 2, 3", _fixed(96, 25, 5), ("n", "s")),
        Volume("emb2", _embedding(_DIMS["emb2"]), _embedding_sql(_DIMS["emb2"]), _embedding_extents(64), ("v",)),
        Volume("emb3", _embedding(_DIMS["emb3"]), _embedding_sql(_DIMS["emb3"]), _embedding_extents(8, 8), ("v",)),
        Volume("emb4", _embedding(_DIMS["emb4"]), _embedding_sql(_DIMS["emb4"]), _embedding_extents(4, 4, 4), ("v",), edge=2),
        _text_volume("text4", "documents", "doc_id", "text", (8, 8)),
        _text_volume("page3", "pages", "page_id", "html", (64,), edge=8),
        _text_volume("bench2", "benchmark", "item_id", "text", (), edge=8),
        Volume("conv2", conv2, "SELECT CAST(conv_id AS INT) AS i0, CAST(turn AS INT) AS i1, CAST(sum(length(text)) AS BIGINT) AS n FROM conversations GROUP BY 1, 2", lambda spark, d: tuple(x + 1 for x in table(spark, d, "conversations").agg(F.max("conv_id"), F.max("turn")).first()), ("n",)),
        Volume("lab2", lab2, "SELECT CAST(quality AS INT) AS i0, c AS i1, count(*) AS n FROM labels JOIN documents USING (doc_id) JOIN (SELECT lang, CAST(dense_rank() OVER (ORDER BY lang) - 1 AS INT) AS c FROM (SELECT DISTINCT lang FROM documents WHERE lang IS NOT NULL)) USING (lang) GROUP BY 1, 2", _fixed(2, 4), ("n",)),
        Volume("sup2", sup2, "SELECT CAST(s_nationkey AS INT) AS i0, CAST(floor(s_acctbal / 1000) + 1 AS INT) AS i1, count(*) AS n FROM supplier GROUP BY 1, 2", _fixed(25, 11), ("n",)),
    )
}


def paper_shape(edge: int = 8) -> GridSpec:
    """The 2 GB byte volume that the published measurements use."""
    return GridSpec("shape", (2048, 1216, 800), 2, edge)


def cube(size: int, n: int = 3, k: int = 2, edge: int = 4, **options) -> GridSpec:
    return GridSpec(f"cube{size}", (size,) * n, k, edge, **options)
