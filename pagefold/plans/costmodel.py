"""Predicted work and transfer times."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagefold.model import DedupConfig
from pagefold.operators import metrics


def predict(pages_per_rank: int, cfg: DedupConfig) -> float:
    """Steps of a checkpoint up to a constant: one for each page, and a partial sort at each level of the tree."""
    t = max(2, cfg.threshold)
    return pages_per_rank + math.log2(max(1, cfg.n_ranks)) * math.log2(t) * t


def io_seconds(stored: DataFrame, cfg: DedupConfig, bytes_per_second: float) -> DataFrame:
    """(seconds): time until the most loaded host has written, its processes sharing one disk."""
    return metrics.per_rank(stored, cfg, "host").agg((F.max("bytes") / F.lit(bytes_per_second)).alias("seconds"))
