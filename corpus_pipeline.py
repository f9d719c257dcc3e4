"""Corpus pipeline: five stages over ``documents``, each applying one operator.

toxicity -> near duplicates -> decontamination -> redaction -> token ids.  Each
stage is written as Parquet in the session's shared folder and read again as
the next one's input, so a lost executor costs at most one stage.  Rows with
null or empty texts pass the filters as any other text does.
"""

from __future__ import annotations

import functools
import uuid

from widetrees import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from widetrees.llm import bpe, decontaminate, pii, simhash, toxicity
from widetrees.llm.catalog import TOKENIZER
from widetrees.llm.common import bound_batches, read_table, shared_folder


def _like(docs: DataFrame, changed: DataFrame) -> DataFrame:
    return changed.select(*docs.columns)


def _bounded(stage):
    """The stage, in whose session a Python worker gets a few MB of rows at a time."""

    @functools.wraps(stage)
    def bounded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        bound_batches(spark)
        return stage(spark, docs, sf_dir)

    return bounded


@_bounded
def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score below one half; the model learns from the labelled rows of ``documents``."""
    model = toxicity.train(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))
    return docs.where(toxicity.score_column(spark, model)(F.col("text")) < 0.5)


@_bounded
def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of five-word-shingle similarity 0.8 or more."""
    return _like(docs, simhash.keep_one_of_each(docs))


@_bounded
def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage of ``benchmark``."""
    return decontaminate.clean_documents(docs, read_table(spark, sf_dir, "benchmark"))


@_bounded
def redact_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data replaced by its kind; n_chars follows the new text."""
    out = pii.redact_column(docs, pii.train(docs))
    return _like(docs, out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out)


@_bounded
def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of ids and decoded text."""
    return bpe.token_digests(docs, _tokenizer_assets.path(TOKENIZER))


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("personal_data", redact_personal_data),
    ("bpe", encode),
]

#: The stages are models and sketches that SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (name, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}-{name}")
        docs = spark.read.parquet(f"{folder}/{k}-{name}")
    return docs
