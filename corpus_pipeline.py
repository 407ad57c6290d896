"""The document pipeline: toxicity, exact dedup, near-duplicate join, secret scans, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the
columns of `documents`. `run` writes what a stage returns as Parquet into the shared folder and
reads it again as the next one's input. Each stage first collects the driver's garbage of those
before; stages with Python workers lower the session's rows of an Arrow batch.
"""

from __future__ import annotations

from rankengine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankengine.llm import exact_dedup, jaccard_join, packing, secrets, toxicity
from rankengine.llm.common import bound_batches, fresh, materialize, table, tidy


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that score under 0.5; the classifier learns from the labelled rows among `docs`."""
    tidy(spark)
    bound_batches(spark)
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    own = fresh(docs, "toxicity_score")
    return toxicity.score(docs, model, keep=own).where(F.col(own) < 0.5).drop(own)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the row with the smallest doc_id."""
    tidy(spark)
    bound_batches(spark)
    return exact_dedup.deduplicate(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the row with the smallest doc_id."""
    tidy(spark)
    bound_batches(spark)
    return jaccard_join.keep_one(docs)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows; a marker stands for each secret, and n_chars follows the new text."""
    tidy(spark)
    return secrets.redact(docs, secrets.fit(docs), length_column="n_chars")


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents, packed into sequences of at most 4096 tokens."""
    tidy(spark)
    bound_batches(spark)
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), end=2)


STAGES = [
    ("toxicity", drop_toxic),
    ("exact_dedup", drop_copies),
    ("jaccard_join", drop_near_copies),
    ("secret_scan", redact_secrets),
    ("packing", pack_sequences),
]

#: Subword scores and tokenizers have no SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return docs
