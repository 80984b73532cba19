"""A training corpus from raw documents: five stages, each one operator, each written and read again.

Every stage takes all that its predecessor kept.  All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from typedcom.llm import langid, mixing, packing, pii, simhash
from typedcom.plans.durable import cut


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language the byte network knows; null texts, texts without a letter and doubtful ones go."""
    return langid.keep_known(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of least doc_id of each group of texts at least 0.8 similar over five-word shingles; rows without a doc_id stay.

    Of rows with the same doc_id and text one stays.  Null and empty texts are alike.  An empty table stays one.
    """
    return simhash.representatives(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Spans of personal data become their kind in brackets; n_chars follows.

    Null texts stay null; repeated rows stay; an empty table stays one.
    """
    out = pii.redact(docs)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


def mixing_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources at their target weights: a document comes once for each whole round of its source and once more if the last, cut round takes any of its words.

    The document at the cut stays whole.  Null texts have no words and come with those around them; null
    sources are one source; repeated rows count each; an empty table stays one.
    """
    return mixing.repeat(docs)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where each piece of each document lies in sequences of 2048 tokens.

    A null text is an empty one, of one token; repeated rows are packed each; an empty table gives no rows.
    """
    return packing.pack(docs)


STAGES = [("language", language), ("near_duplicates", near_duplicates), ("personal_data", personal_data), ("mixing", mixing_sources), ("packing", best_fit_packing)]
#: Trained models and fingerprints are beyond SQL; tests compare run() with a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir.rstrip('/')}/documents.parquet")
    for name, stage in STAGES:
        docs = cut(stage(spark, docs, sf_dir), name)
    return docs
