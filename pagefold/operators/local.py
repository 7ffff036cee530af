"""Local stage: one copy of each content within a process."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def local_hashes(digests: DataFrame) -> DataFrame:
    """Distinct (ckpt_id, rank, h)."""
    return digests.select("ckpt_id", "rank", "h").distinct()


def first_copies(digests: DataFrame) -> DataFrame:
    """(ckpt_id, rank, h, obj, page_no) of the first page with each digest in a process. One shuffle of digests."""
    return digests.groupBy("ckpt_id", "rank", "h").agg(F.min(F.struct("region", "obj", "page_no")).alias("first")).select("ckpt_id", "rank", "h", "first.*")


def local_dedup(digests: DataFrame) -> DataFrame:
    """The digests with ``ref_rank``: null for the first copy, the process's own rank for further ones.

    The first copies are joined back by the pages' own unique place, so a digest that fills a third of all pages is no
    hot key of the join. The join is merged by name: Spark's estimate is the size of the files, which says nothing about
    the number of pages, and a broadcast of all first copies does not fit the driver.
    """
    keys = ["ckpt_id", "rank", "region", "obj", "page_no"]
    first = first_copies(digests).select(*keys, F.lit(True).alias("is_first")).hint("merge")
    return digests.join(first, keys, "left").withColumn("ref_rank", F.when(F.col("is_first").isNull(), F.col("rank"))).drop("is_first")


def local_dedup_by_window(digests: DataFrame) -> DataFrame:
    """The same by a window; a test compares both."""
    from pyspark.sql import Window

    w = Window.partitionBy("ckpt_id", "rank", "h").orderBy("region", "obj", "page_no")
    return digests.withColumn("ref_rank", F.when(F.row_number().over(w) > 1, F.col("rank")))
