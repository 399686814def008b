"""Chat formatting of reply trees.

Messages reply to messages.  Iterative self-joins double the reach of every message's
link to its ancestors, so a tree of depth d takes about log2(d) joins, however many
messages it has.  Each leaf ends one root-to-leaf path; paths are ranked by the sum of
their messages' scores, and the best ones of a tree are formatted as one conversation each.

A turn is ``<s>role``, a line end, the text and ``</s>``.  Control strings inside a text
get one more backslash behind their first character, which reading takes away again, so
every text comes back as it was, including one that held such a backslash itself.

Turns of one conversation are put together in chunks of ``CHUNK`` before the chunks are,
so a very long one is spread over many tasks until its own row is made.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridslice.llm.common import cut_lineage, running_sums, written

CHUNK = 64
OPEN, CLOSE = "<s>", "</s>"
#: Control strings, with any backslashes that escape them.
_CONTROL = r"([<\[])(\\*)(/?(?:s>|INST\]))"


def escape(text: Column) -> Column:
    return F.regexp_replace(text, _CONTROL, r"$1\\$2$3")


def unescape(text: str) -> str:
    return re.sub(r"([<\[])\\(\\*)(/?(?:s>|INST\]))", r"\1\2\3", text)


def _escape_role(role: Column) -> Column:
    return escape(F.replace(F.replace(role, F.lit("\\"), F.lit("\\\\")), F.lit("\n"), F.lit("\\n")))


def _unescape_role(role: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescape(role), flags=re.DOTALL)


def link_turns(df: DataFrame, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """Messages (tree, node, parent, role, text, score) of a table with one row per turn.

    Rows of a conversation are ordered by turn, then role, then text, and each replies to
    the one before it.  Null turns come first, null texts and roles are empty, and rows
    with a null id are one conversation.  Rows are numbered within chunks of turns and the
    chunks within conversations, so no single task orders a whole long conversation.
    """
    rows = df.select(
        F.col(f"`{conv_id}`").alias("tree"), F.coalesce(F.col(f"`{conv_id}`").cast("string"), F.lit("null")).alias("k"), F.coalesce(F.col(f"`{turn}`").cast("long"), F.lit(-(1 << 62))).alias("t"),
        F.coalesce(F.col(f"`{role}`").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col(f"`{text}`").cast("string"), F.lit("")).alias("text"),
    ).withColumn("part", F.floor(F.col("t") / CHUNK))
    sizes = rows.groupBy("k", "part").agg(F.count("*").alias("n"))
    before = F.sum("n").over(Window.partitionBy("k").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    offsets = sizes.select("k", "part", F.coalesce(before, F.lit(0)).alias("before"))
    ranked = rows.withColumn("r", F.row_number().over(Window.partitionBy("k", "part").orderBy("t", "role", "text")))
    node = F.col("before") + F.col("r") - 1
    return ranked.join(offsets, ["k", "part"]).select("tree", "k", node.alias("node"), F.when(node > 0, node - 1).alias("parent"), "role", "text", F.lit(1.0).alias("score"))


def best_paths(messages: DataFrame, per_tree: int = 1, max_rounds: int = 40) -> DataFrame:
    """(k, path, node, place): messages on the ``per_tree`` best root-to-leaf paths of each tree.

    ``messages`` has a text key ``k``, ``node`` (distinct within a tree), ``parent`` (null,
    or no message of the tree: a root) and ``score``.  Paths rank by total score, then by
    length, then by their leaf; ``path`` counts from 1 and ``place`` from 0 at the root.
    Messages on a cycle of links have no root and are on no path.
    """
    links = messages.select("k", "node", "parent", "score")
    known = links.select("k", F.col("node").alias("parent"), F.lit(True).alias("there"))
    jump = links.join(known, ["k", "parent"], "left").select("k", "node", F.when(F.col("there"), F.col("parent")).alias("up"), F.col("score").alias("total"), F.lit(1).cast("long").alias("steps"))
    jump = cut_lineage(jump)
    jumps = [jump]
    for _ in range(max_rounds):
        if jump.filter("up is not null").isEmpty():
            break
        onward = jump.select("k", F.col("node").alias("up"), F.col("up").alias("up2"), F.col("total").alias("total2"), F.col("steps").alias("steps2"))
        joined = jump.filter("up is not null").join(onward, ["k", "up"])  # messages that have reached their root rest
        further = joined.select("k", "node", F.col("up2").alias("up"), (F.col("total") + F.col("total2")).alias("total"), (F.col("steps") + F.col("steps2")).alias("steps"))
        jump = written(further.unionByName(jump.filter("up is null")))
        jumps.append(jump)
    rooted = jump.filter("up is null")
    parents = jumps[0].filter("up is not null").select("k", F.col("up").alias("node")).distinct()
    leaves = rooted.join(parents, ["k", "node"], "left_anti")
    order = Window.partitionBy("k").orderBy(F.desc("total"), F.desc("steps"), "node")
    chosen = leaves.withColumn("path", F.row_number().over(order)).filter(F.col("path") <= per_tree)
    on_path = written(chosen.select("k", "path", "node", (F.col("steps") - 1).alias("place")))
    for level, table in reversed(list(enumerate(jumps[:-1]))):
        further = on_path.join(table.filter("up is not null"), ["k", "node"]).select("k", "path", F.col("up").alias("node"), (F.col("place") - (1 << level)).alias("place"))
        on_path = on_path.union(further)
        on_path = written(on_path) if level % 3 == 0 else on_path
    return on_path


def format_paths(messages: DataFrame, per_tree: int = 1, loss_role: str = "assistant") -> DataFrame:
    """One row per chosen path: ``tree``, ``path``, ``formatted`` and ``loss_spans``.

    ``loss_spans`` are the code point ranges (end exclusive) of the texts that a model
    learns from, those of ``loss_role``, without the marks around them.
    """
    places = best_paths(messages, per_tree)
    role, text = _escape_role(F.col("role")), escape(F.col("text"))
    turns = messages.join(places, ["k", "node"]).select("tree", "k", "path", "place", (F.col("role") == loss_role).alias("loss"), role.alias("role"), text.alias("text"))
    piece = F.concat(F.lit(OPEN), "role", F.lit("\n"), "text", F.lit(CLOSE))
    turn = F.struct("place", piece.alias("piece"), F.when(F.col("loss"), F.length("role") + len(OPEN) + 1).cast("long").alias("at"), F.length("text").cast("long").alias("size"))
    parts = turns.groupBy("k", "path", F.floor(F.col("place") / CHUNK).alias("part")).agg(F.first("tree").alias("tree"), F.sort_array(F.collect_list(turn)).alias("t"))
    ends = running_sums(F.transform("t", lambda x: F.length(x["piece"]).cast("long")))
    parts = parts.withColumn("ends", ends)
    start = lambda i: F.coalesce(F.get(F.col("ends"), i - 1), F.lit(0).cast("long"))
    spans = F.filter(F.transform("t", lambda x, i: F.when(x["at"].isNotNull(), F.struct((start(i) + x["at"]).alias("start"), (start(i) + x["at"] + x["size"]).alias("end")))), lambda s: s.isNotNull())
    parts = parts.select("k", "path", "tree", F.struct("part", F.array_join(F.col("t")["piece"], "").alias("piece"), spans.alias("spans")).alias("c"))
    whole = parts.groupBy("k", "path").agg(F.first("tree").alias("tree"), F.sort_array(F.collect_list("c")).alias("c"))
    whole = whole.withColumn("ends", running_sums(F.transform("c", lambda x: F.length(x["piece"]).cast("long"))))
    shifted = F.flatten(F.transform("c", lambda x, i: F.transform(x["spans"], lambda s: F.struct((s["start"] + start(i)).alias("start"), (s["end"] + start(i)).alias("end")))))
    return whole.select("tree", "path", F.array_join(F.col("c")["piece"], "").alias("formatted"), shifted.alias("loss_spans"))


def read_back(formatted: str) -> list[tuple[str, str]]:
    """(role, text) of each turn of a formatted conversation."""
    turns = []
    for piece in formatted.split(CLOSE)[:-1]:
        role, _, text = piece[len(OPEN) :].partition("\n")
        turns.append((_unescape_role(role), unescape(text)))
    return turns


_READ = T.StructType(
    [T.StructField("turns", T.ArrayType(T.StructType([T.StructField("role", T.StringType()), T.StructField("text", T.StringType())]))), T.StructField("loss_text", T.StringType())]
)


@F.pandas_udf(_READ)
def _read(batches: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.DataFrame]:
    for formatted, spans in batches:
        turns = [[{"role": r, "text": t} for r, t in read_back(f)] for f in formatted]
        loss = ["".join(unescape(f[s["start"] : s["end"]]) for s in row) for f, row in zip(formatted, spans)]
        yield pd.DataFrame({"turns": pd.Series(turns, dtype=object), "loss_text": pd.Series(loss, dtype=object)})


def with_turns(paths: DataFrame) -> DataFrame:
    """Add ``turns`` and ``loss_text``, read back from ``formatted`` and ``loss_spans``."""
    return paths.withColumn("_r", _read("formatted", "loss_spans")).select(*paths.columns, "_r.*")


def format_conversations(df: DataFrame, **columns: str) -> DataFrame:
    """One formatted conversation per id of a table of turns; see ``link_turns``."""
    return format_paths(cut_lineage(link_turns(df, **columns)))
