"""Corpus pipeline: language ID, near-duplicates, decontamination, personal data, tokens.

Each stage takes ``(spark, docs, sf_dir)`` and returns what it keeps; the result is written
as Parquet and read again as the next stage's ``docs``.  All but the last return the
columns of documents.
"""

from __future__ import annotations

from gridslice import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridslice.llm import bpe, decontam, langid, pii, simhash
from gridslice.llm.common import read_table
from gridslice.llm.queries import RANKS

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language that the classifier knows; those without letters (``und``) go."""
    model = langid.fit(docs, F.crc32(F.col("doc_id").cast("string")) % 3 != 1)
    return langid.predict(docs.select(*COLUMNS), model).filter(F.col("lang_pred") != langid.UNDETERMINED).select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of the smallest id of each class of near-duplicates."""
    return simhash.keep_first(docs.select(*COLUMNS))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a window of a benchmark item."""
    items = read_table(spark, sf_dir, "benchmark").select("item_id", "text")
    return decontam.drop_contaminated(docs.select(*COLUMNS), items)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with personal data replaced by the names of its kinds."""
    return pii.redact(docs.select(*COLUMNS)).withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document, and the digest of the text that they decode to."""
    path = _tokenizer_assets.path(RANKS)
    decoded = bpe.round_trip(docs.select("doc_id", "text", "lang", "source"), path, _tokenizer_assets.PATTERN)
    return decoded.select("doc_id", "lang", "source", "token_ids", F.size("token_ids").cast("long").alias("n_tokens"), F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [
    ("language_id", language_id),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("personal_data", personal_data),
    ("tokens", tokens),
]

#: XXH64, learned models and token ranks are beyond SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to ``documents``; the tables between them lie in the checkpoint folder.

    A stage's table is deleted when the stage behind it has written its own.
    """
    import uuid

    from gridslice.llm.common import delete_folder, shared_folder

    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = read_table(spark, sf_dir, "documents")
    for number, (_, stage) in enumerate(STAGES):
        path = f"{folder}/{number}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if number:
            delete_folder(spark, f"{folder}/{number - 1}")
    return docs
