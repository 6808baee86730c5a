"""A corpus from raw documents to token ids: STAGES in order, each on all that its predecessor kept.

Every stage but the last returns the columns of documents; each is written as Parquet and read again as the next one's
input.  A row may stand for a repeated document after the mixing stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetpoint.llm import jaccard, mixing, pieces, pii, quality
from meetpoint.llm.common import cut, table

#: Mixing draws at random (by hash) and the classifier is learned: SQL can't express them.
ORACLE_SQL = None


def accept_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, fitted on the labels of these documents, accepts."""
    numbers = quality.fit(docs, table(spark, sf_dir, "labels"))
    return quality.score(docs, numbers, docs.columns).where(F.col("score") >= quality.ACCEPT).select(*docs.columns)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of each group of near-duplicates."""
    return jaccard.keep_one(docs)


def without_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with personal data and terms that reveal it masked."""
    return pii.sanitise(docs)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it: not at all, once or twice."""
    return mixing.copied(docs)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """ids of each document, and whether they decode to its text; written here, so that texts go to Python in small batches."""
    keep = [c for c in docs.columns if c != "text"]
    return cut(pieces.encode_and_check(docs, keep).select(*keep, "ids", "n_tokens", "exact"), "pipeline-pieces")


STAGES = [
    ("quality", accept_quality),
    ("near_duplicates", one_of_each_group),
    ("personal_data", without_personal_data),
    ("mixing", mixed),
    ("pieces", encoded),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
