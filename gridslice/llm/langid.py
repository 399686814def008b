"""Language identification with a string kernel.

Texts are compared by the blended spectrum of their letters: the set of one- to
three-grams that occur, counted by presence.  The kernel of two texts is the number of
common grams over the geometric mean of their set sizes.  Nystroem features relative to a
few landmark texts of each language turn it into vectors, and one-versus-rest kernel
ridge regression on them gives a score per language.  Scoring a batch is two matrix
products: presence of the landmarks' grams in each text times the landmarks, then the
kernel values times the ridge weights.

A gram that no landmark has adds nothing to any kernel value; set sizes are taken over
the grams of the landmarks, which keeps a text's own vector short.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridslice.llm.common import in_slices, per_worker, text_or_empty

GRAM_SIZES = (1, 2, 3)
#: How many times the rows wanted of a language pass the bar on their hash, before they are ranked.
_SURPLUS = 1.5
UNDETERMINED = "und"
_BATCH = 128


@dataclass(frozen=True)
class Settings:
    """Bounds of the sample that the model is fitted on, per language, and its ridge."""

    rows_per_language: int = 1000
    landmarks_per_language: int = 16
    max_languages: int = 1000
    ridge: float = 1e-2
    sharpness: float = 6.0


def _letter_codes() -> np.ndarray:
    """A byte for each code point: 0 if no letter, itself for Latin-1 letters.

    Other letters share the bytes that no lower-case Latin-1 letter has.
    """
    points = range(0x110000)
    own = [p for p in range(256) if chr(p).isalpha() and chr(p).lower() == chr(p)]
    spare = np.array(sorted(set(range(1, 256)) - set(own)), dtype=np.uint8)
    letters = np.array([chr(p).isalpha() for p in points])
    codes = spare[np.arange(0x110000) % len(spare)]
    codes[own] = own
    codes[~letters] = 0
    return codes


def _codes() -> np.ndarray:
    return per_worker("letter codes", _letter_codes)


def grams_of(text: str) -> list[np.ndarray]:
    """Codes of the grams of each size, in text order; gaps between letters count as one byte."""
    points = np.frombuffer(text.lower().encode("utf-32-le", "replace"), dtype=np.uint32)
    c = _codes()[points].astype(np.uint32)
    out = [c]
    for _ in GRAM_SIZES[1:]:
        out.append(out[-1][:-1] << 8 | c[len(out) :] if len(c) > len(out) else np.zeros(0, np.uint32))
    return out


def gram_set(text: str) -> np.ndarray:
    """The distinct grams with a letter, sizes told apart by the top byte."""
    return np.concatenate([np.unique(g[g > 0]) | np.uint32(n << 24) for n, g in zip(GRAM_SIZES, grams_of(text))]).astype(np.int64)


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


@dataclass
class Model:
    languages: list[str]
    grams: np.ndarray
    landmarks: np.ndarray  # grams x landmarks, presence over the square root of the set size
    weights: np.ndarray = field(default_factory=lambda: np.zeros((0, 0)))  # landmarks + 1 x languages
    sharpness: float = 6.0


class Scorer:
    """A model with its tables from gram code to feature, made once per task."""

    def __init__(self, model: Model):
        self.model = model
        self.tables = []
        for n in GRAM_SIZES:
            table = np.full(1 << 8 * n, len(model.grams), dtype=np.int32 if len(model.grams) > 32000 else np.int16)
            mine = np.flatnonzero(model.grams >> 24 == n)
            table[model.grams[mine] & 0xFFFFFF] = mine
            self.tables.append(table)

    def kernels(self, texts: list[str]) -> np.ndarray:
        """Kernel values of texts (rows) and landmarks."""
        v = len(self.model.grams)
        out = np.zeros((len(texts), self.model.landmarks.shape[1]), dtype=np.float32)
        for lo in range(0, len(texts), _BATCH):
            part = texts[lo : lo + _BATCH]
            here = np.zeros((len(part), v + 1), dtype=np.float32)
            for row, text in zip(here, part):
                for table, g in zip(self.tables, grams_of(text)):
                    row[table[g]] = 1
            here = here[:, :v]
            size = np.sqrt(np.maximum(here.sum(axis=1), 1))
            out[lo : lo + len(part)] = here @ self.model.landmarks / size[:, None]
        return out

    def predict(self, texts: list[str]) -> tuple[list[str], np.ndarray]:
        scores = np.c_[self.kernels(texts), np.ones(len(texts))] @ self.model.weights
        share = np.exp(self.model.sharpness * (scores - scores.max(axis=1, keepdims=True)))
        share /= share.sum(axis=1, keepdims=True)
        best = share.argmax(axis=1)
        known = np.array([has_letter(t) for t in texts], dtype=bool)
        names = [self.model.languages[b] if k else UNDETERMINED for b, k in zip(best, known)]
        return names, np.where(known, share[np.arange(len(texts)), best], 0.0) if len(texts) else np.zeros(0)


@F.arrow_udf(T.ArrayType(T.LongType()))
def _gram_sets(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
    for texts in in_slices(batches, _BATCH):
        yield pa.array([gram_set(t) for t in texts], pa.list_(pa.int64()))


def fit(df: DataFrame, may_learn: Column, text: str = "text", lang: str = "lang", doc_id: str = "doc_id", settings: Settings = Settings()) -> Model | None:
    """Fit on a sample of the rows where ``may_learn`` holds and ``lang`` is not null.

    The sample takes up to ``rows_per_language`` rows of each language, by a hash of the
    id; only ids and languages are read to choose it.  Rows are counted first, and a bar on
    the hash lets through little more than are wanted, so no task ranks a whole language.
    None if there is no row to learn from.
    """
    key = F.col(f"`{doc_id}`")
    label = F.col(f"`{lang}`").cast("string")
    hashed = F.xxhash64(key).bitwiseAND(F.lit((1 << 63) - 1))
    may = df.filter(may_learn & label.isNotNull() & key.isNotNull()).select(key.alias("_id"), label.alias("_lang"), hashed.alias("_h"))
    counts = may.groupBy("_lang").count().limit(settings.max_languages + 1).collect()
    if not counts or len(counts) > settings.max_languages:
        if counts:
            raise ValueError(f"more than {settings.max_languages} languages: a model holds landmarks of each")
        return None
    bars = F.create_map(*[F.lit(x) for r in counts for x in (r["_lang"], int((1 << 63) * min(1.0, _SURPLUS * settings.rows_per_language / r["count"])) - 1)])
    below = may.filter(F.col("_h") <= F.element_at(bars, F.col("_lang")))
    ranked = below.withColumn("_n", F.row_number().over(Window.partitionBy("_lang").orderBy("_h", "_id"))).filter(F.col("_n") <= settings.rows_per_language)
    chosen = ranked.select("_id", "_n").distinct()
    ids = chosen.groupBy("_id").agg(F.min("_n").alias("_n"))
    rows = df.filter(may_learn & label.isNotNull()).select(key.alias("_id"), label.alias("_lang"), text_or_empty(text).alias("_t")).join(F.broadcast(ids), "_id")
    marks = rows.filter(F.col("_n") <= settings.landmarks_per_language).select("_lang", _gram_sets("_t").alias("g")).collect()
    sets = [np.asarray(r["g"], dtype=np.int64) for r in marks if r["g"]]
    languages = sorted({r["_lang"] for r in marks if r["g"]})
    if not sets:
        return None
    grams = np.unique(np.concatenate(sets))
    presence = np.zeros((len(grams), len(sets)), dtype=np.float32)
    for j, s in enumerate(sets):
        presence[np.searchsorted(grams, s), j] = 1 / np.sqrt(len(s))
    model = Model(languages, grams, presence, sharpness=settings.sharpness)
    shared = df.sparkSession.sparkContext.broadcast(model)

    @F.arrow_udf(T.ArrayType(T.FloatType()))
    def kernels(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        scorer = Scorer(shared.value)
        for texts in in_slices(batches, _BATCH):
            yield pa.array(list(scorer.kernels(texts)), pa.list_(pa.float32()))

    learned = rows.select("_lang", kernels("_t").alias("k")).collect()
    learned = [r for r in learned if r["_lang"] in languages]
    k = np.array([r["k"] for r in learned], dtype=np.float64)
    place = {name: i for i, name in enumerate(languages)}
    y = np.full((len(k), len(languages)), -1.0)
    y[np.arange(len(k)), [place[r["_lang"]] for r in learned]] = 1
    values, vectors = np.linalg.eigh(presence.T.astype(np.float64) @ presence)
    keep = values > 1e-6 * values.max()
    whiten = vectors[:, keep] / np.sqrt(values[keep])
    phi = np.c_[k @ whiten, np.ones(len(k))]
    penalty = settings.ridge * len(k) * np.eye(phi.shape[1])
    penalty[-1, -1] = 1e-9
    weights = np.linalg.solve(phi.T @ phi + penalty / phi.shape[1], phi.T @ y)
    model.weights = np.vstack([whiten @ weights[:-1], weights[-1:]])
    return model


_RESULT = T.StructType([T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])


def predict(df: DataFrame, model: Model | None, text: str = "text") -> DataFrame:
    """Add ``lang_pred`` and ``score`` (its share, 0 to 1) to every row of ``df``.

    A null, empty or letterless text, or any text without a model, gives ``und`` and 0.
    Whole texts count; repeated rows get one answer; columns of these names give way.
    """
    shared = df.sparkSession.sparkContext.broadcast(model)

    @F.arrow_udf(_RESULT)
    def score(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        scorer = Scorer(shared.value) if shared.value is not None else None
        for texts in in_slices(batches, _BATCH):
            names, shares = scorer.predict(texts) if scorer else ([UNDETERMINED] * len(texts), np.zeros(len(texts)))
            yield pa.StructArray.from_arrays([pa.array(names, pa.string()), pa.array(np.asarray(shares, dtype=np.float64))], ["lang_pred", "score"])

    kept = [F.col(f"`{c}`") for c in df.columns if c.lower() not in ("lang_pred", "score", "_found")]
    return df.withColumn("_found", score(text_or_empty(text))).select(*kept, "_found.*")
