"""Rewriting references: pages whose digest is popular point to its owner."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagefold.model import DedupConfig
from pagefold.operators.collective import publish


def apply_popular(refs: DataFrame, top: DataFrame, cfg: DedupConfig) -> DataFrame:
    """All pages with a popular digest outside its owner refer to the owner, further copies included.

    The owner keeps its first copy, and its further copies refer to itself; others keep their local reference.
    """
    owners = publish(top.select("ckpt_id", "h", F.col("owner").alias("owner")), cfg)
    return refs.join(owners, ["ckpt_id", "h"], "left").withColumn("ref_rank", F.when(F.col("owner") != F.col("rank"), F.col("owner")).otherwise(F.col("ref_rank"))).drop("owner")


def manifest(refs: DataFrame) -> DataFrame:
    return refs.withColumn("stored", F.col("ref_rank").isNull())
