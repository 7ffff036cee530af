"""A training corpus in five stages: each reads what the one before it kept, as Parquet.

Defined cases: a null or empty text is a clean document that has no copy and no tokens; rows that share an id go through
one by one, and the copies among them all stay if their id is kept; rows without an id are never copies; columns beside
``doc_id`` and ``text`` are carried along and play no part, whatever their names; an empty table gives an empty result.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagefold.llm import bpe, common, decontaminate, neardup, pii, toxicity


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Learns from labels of documents that are still there; documents predicted toxic go."""
    return toxicity.clean_rows(docs, toxicity.fit(docs, common.table(spark, sf_dir, "labels")))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate component stays: the one with the smallest id."""
    judged = neardup.deduplicate(docs).filter(~F.col("kept")).select("doc_id").distinct()
    return docs.join(judged, "doc_id", "left_anti").select(docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a benchmark window go."""
    return decontaminate.clean_rows(docs, common.table(spark, sf_dir, "benchmark"))


def redact_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pii.redacted(docs)


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, digests of the ids and of the decoded bytes, n_pieces."""
    return bpe.digests(docs)


STAGES = [("toxicity", reject_toxic), ("near_duplicates", drop_near_copies), ("decontamination", drop_contaminated), ("personal_data", redact_personal_data), ("byte_bpe", encode_tokens)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    home = f"{common.shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (name, stage) in enumerate(STAGES):
        path = f"{home}/{k}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if k:
            common.delete(spark, f"{home}/{k - 1}-{STAGES[k - 1][0]}")  # read to its end
    return docs


#: Stages score texts with a learned model, which SQL cannot express; tests/llm compares run() with plain loops.
ORACLE_SQL = None
