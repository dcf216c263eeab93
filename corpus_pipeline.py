"""The corpus pipeline: five stages over documents, each written as Parquet and read again as the next one's input.

quality: documents that the classifier rejects go. near_dedup: one document of each near-duplicate group stays.
passages: passages that an earlier document keeps are cut out. pii: personal data is replaced by its kind in brackets.
packing: what is left is packed into token sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from placematch.llm import minmax, packing, passages, pii, quality
from placematch.llm.common import Scratch
from placematch.llm.queries import table, vocabulary

THRESHOLD = 0.5  # below it a document is rejected: more likely bad than good


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Learns from labelled rows of this stage's own input that are not held out."""
    model = quality.fit(docs, table(spark, sf_dir, "labels"))
    return quality.accepted(docs, model, THRESHOLD)


def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return minmax.keep_one(docs, size=5, percent=80)


def passage_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return passages.remove(docs)


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pii.redact(docs, pii.learn(docs))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs, vocabulary(), ids=False).drop("ids")


STAGES = [("quality", quality_stage), ("near_dedup", near_dedup_stage), ("passages", passage_stage), ("pii", pii_stage), ("packing", packing_stage)]

#: Learned scores, hashing and packing are not SQL; tests/llm hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    keep = Scratch(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = keep.keep(docs)
    return docs
