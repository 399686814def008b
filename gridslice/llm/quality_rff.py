"""Quality classifier: random Fourier features, ridge regression, isotonic calibration.

A text becomes a few statistics.  Random cosines of the standardised statistics
approximate a Gaussian kernel; each partition sums its part of the normal equations, the
driver adds the sums and solves them.  Scores of labelled rows set apart from the fit are
made monotone chances by pooling adjacent violators.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridslice.llm.common import replace_columns, text_or_empty


@dataclass(frozen=True)
class Settings:
    """``max_rows`` labelled rows, by a hash of their id, bound what a model is fitted on.

    Rows above a bar on the hash that lets a tenth more through are left out before any are
    ordered, so the choice costs the same however many labels there are.
    """

    max_rows: int = 20_000
    features: int = 192
    gamma: float = 0.05
    ridge: float = 1e-3
    seed: int = 7
    partitions: int = 16


NAMES = ("log_words", "word_size", "upper", "symbols", "shouts", "bars", "digits", "distinct", "twice", "dup_lines", "line_words", "endings", "other")
_SYMBOLS = np.frombuffer(b"#*$%&<>", dtype=np.uint8)
_ENDS = (".", "!", "?", ":", '"', "”", "…")


def statistics(text: str) -> list[float]:
    """Statistics of one whole text; a text without words has zeros."""
    words = text.split()
    n = len(words)
    if not n:
        return [0.0] * len(NAMES)
    raw = np.frombuffer(text.encode(), dtype=np.uint8)
    counts = np.zeros(256, dtype=np.int64)
    for lo in range(0, len(raw), 1 << 20):
        counts += np.bincount(raw[lo : lo + (1 << 20)], minlength=256)
    upper, lower = int(counts[65:91].sum()), int(counts[97:123].sum())
    lines = [x for x in map(str.strip, text.split("\n")) if x]
    chars = sum(map(len, words))
    return [
        float(np.log1p(n)),
        min(chars / n, 40.0),
        upper / max(1, upper + lower),
        min(int(counts[_SYMBOLS].sum()) / n, 3.0),
        min(int(counts[33] + counts[63]) / n, 3.0),
        min(int(counts[124]) / n, 1.0),
        int(counts[48:58].sum()) / max(1, chars),
        len(set(words)) / n**0.8,
        sum(map(eq, words, words[1:])) / n,
        1 - len(set(lines)) / len(lines),
        float(np.log1p(n / len(lines))),
        sum(x.endswith(_ENDS) for x in lines) / len(lines),
        int(counts[128:].sum()) / max(1, len(raw)),
    ]


@F.pandas_udf(T.ArrayType(T.FloatType()))
def _statistics(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
    for texts in batches:
        yield pd.Series([np.array(statistics(t), dtype=np.float32) for t in texts], dtype=object)


def with_statistics(df: DataFrame, text: str = "text", out: str = "stats") -> DataFrame:
    """Add ``out``, the statistics of each whole text; null and empty texts have zeros."""
    return replace_columns(df, {out: _statistics(text_or_empty(text))})


@dataclass
class Model:
    mean: np.ndarray
    scale: np.ndarray
    frequencies: np.ndarray
    phases: np.ndarray
    weights: np.ndarray
    steps: np.ndarray  # scores at which the calibrated chance changes
    chances: np.ndarray

    def expand(self, stats: np.ndarray) -> np.ndarray:
        z = np.clip((stats - self.mean) / self.scale, -6, 6)
        return np.c_[np.sqrt(2 / len(self.phases)) * np.cos(z @ self.frequencies + self.phases), np.ones(len(z))]

    def raw(self, stats: np.ndarray) -> np.ndarray:
        return self.expand(stats) @ self.weights

    def score(self, stats: np.ndarray) -> np.ndarray:
        return np.interp(self.raw(stats), self.steps, self.chances)


def isotonic(scores: np.ndarray, labels: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pooled blocks of a non-decreasing fit: mean score and mean label of each.

    Rows of equal scores (to nine decimals) are pooled first, so their order has no part in
    the result.  Half a made-up row of each label in every block keeps chances off 0 and 1.
    """
    values, place = np.unique(np.round(scores, 9), return_inverse=True)
    rows, ones = np.bincount(place, minlength=len(values)), np.bincount(place, labels, minlength=len(values))
    blocks: list[list[float]] = []
    for s, n, y in zip(values, rows, ones):
        blocks.append([float(y), float(n), float(s * n)])
        while len(blocks) > 1 and blocks[-2][0] / blocks[-2][1] >= blocks[-1][0] / blocks[-1][1]:
            y1, n1, s1 = blocks.pop()
            blocks[-1] = [blocks[-1][0] + y1, blocks[-1][1] + n1, blocks[-1][2] + s1]
    steps = np.array([s / n for _, n, s in blocks])
    chances = np.array([(y + 0.5) / (n + 1) for y, n, _ in blocks])
    return steps, np.maximum.accumulate(chances)


def fit(rows: DataFrame, labels: DataFrame, may_learn: Column, stats: str = "stats", doc_id: str = "doc_id", label: str = "quality", settings: Settings = Settings()) -> Model | None:
    """Fit on labelled rows where ``may_learn`` (a condition on the id) holds.

    ``rows`` has the id and statistics, ``labels`` the id and a label 0 or 1.  A quarter of
    the rows, by another hash, calibrates and takes no part in the regression.  None if no
    row may be learned from.
    """
    key = F.col(f"`{doc_id}`")
    known = labels.filter(may_learn & F.col(label).isNotNull() & key.isNotNull()).select(key.alias("_id"), F.col(label).cast("double").alias("y")).groupBy("_id").agg(F.max("y").alias("y"))
    known = known.withColumn("_h", F.xxhash64("_id").bitwiseAND(F.lit((1 << 63) - 1)))
    bar = int((1 << 63) * min(1.0, 1.1 * settings.max_rows / max(1, known.count()))) - 1
    chosen = known.filter(F.col("_h") <= bar).orderBy("_h", "_id").limit(settings.max_rows).drop("_h")
    sample = rows.select(key.alias("_id"), F.col(stats).alias("s")).join(F.broadcast(chosen), "_id").withColumn("apart", F.pmod(F.xxhash64(F.lit("calibrate"), "_id"), F.lit(4)) == 0)
    size = len(NAMES)
    sums = sample.agg(F.count("*").alias("n"), *[F.avg(F.get("s", i)).alias(f"m{i}") for i in range(size)], *[F.stddev_pop(F.get("s", i).cast("double")).alias(f"d{i}") for i in range(size)]).first()
    if not sums["n"]:
        return None
    random = np.random.default_rng(settings.seed)
    model = Model(
        np.array([sums[f"m{i}"] for i in range(size)]),
        np.maximum(np.array([sums[f"d{i}"] for i in range(size)]), 1e-3),
        random.normal(scale=np.sqrt(2 * settings.gamma), size=(size, settings.features)),
        random.uniform(0, 2 * np.pi, settings.features),
        np.zeros(settings.features + 1),
        np.zeros(1),
        np.zeros(1),
    )
    width = settings.features + 1
    shared = df_broadcast(rows, model)

    def normal_equations(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total = np.zeros((width, width + 1))
        for part in batches:
            if len(part):
                x = shared.value.expand(np.stack(part["s"].to_numpy()).astype(np.float64))
                total += x.T @ np.c_[x, part["y"].to_numpy()]
        yield pd.DataFrame({"total": [total.ravel()]})

    learn = sample.filter(~F.col("apart")).select("s", "y").coalesce(settings.partitions)
    total = sum(np.asarray(r["total"]) for r in learn.mapInPandas(normal_equations, T.StructType([T.StructField("total", T.ArrayType(T.DoubleType()))])).toLocalIterator())
    total = np.reshape(total, (width, width + 1))
    n = max(1.0, total[-1, -2])
    penalty = settings.ridge * n * np.eye(width)
    penalty[-1, -1] = 1e-9
    model.weights = np.linalg.solve(total[:, :-1] + penalty, total[:, -1])
    apart = sample.filter("apart").select("s", "y").collect() or sample.select("s", "y").collect()
    raw = model.raw(np.array([r["s"] for r in apart], dtype=np.float64))
    model.steps, model.chances = isotonic(raw, np.array([r["y"] for r in apart]))
    return model


def df_broadcast(df: DataFrame, value):
    return df.sparkSession.sparkContext.broadcast(value)


def score(rows: DataFrame, model: Model | None, stats: str = "stats", out: str = "score") -> DataFrame:
    """Add ``out``, the chance of label 1, to rows with statistics; 0.5 without a model.

    Empty texts are scored by their zeros like any other; repeated rows score alike.
    """
    shared = df_broadcast(rows, model)

    @F.pandas_udf(T.DoubleType())
    def chance(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for part in batches:
            x = np.stack(part.to_numpy()).astype(np.float64) if len(part) else np.zeros((0, len(NAMES)))
            yield pd.Series(shared.value.score(x) if shared.value is not None else np.full(len(x), 0.5))

    return replace_columns(rows, {out: chance(F.col(f"`{stats}`"))})
