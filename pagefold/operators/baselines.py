"""What the collective approach is compared with: each gives the pages that it would write."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pagefold.operators.local import first_copies

PAGE = ["ckpt_id", "rank", "page_no"]


def full_dump(digests: DataFrame) -> DataFrame:
    return digests


def local_only(digests: DataFrame) -> DataFrame:
    """First copies within each process. (A process's pages of one digest have one size.)"""
    return digests.groupBy("ckpt_id", "rank", "h").agg(F.first("n_bytes").alias("n_bytes"))


def dirty_tracking(digests: DataFrame, writes: DataFrame) -> DataFrame:
    """Pages written to since the last checkpoint; only a page's first write counts."""
    return digests.join(writes.select(*PAGE).distinct(), PAGE, "left_semi")


def changed_tracking(digests: DataFrame) -> DataFrame:
    """Pages whose digest is not that of the checkpoint before: a write of equal content does not count."""
    w = Window.partitionBy("rank", "page_no").orderBy("ckpt_id")
    return digests.withColumn("before", F.lag("h").over(w)).filter(F.col("before").isNotNull() & (F.col("h") != F.col("before"))).drop("before")


def ideal_global(digests: DataFrame) -> DataFrame:
    """One copy of each digest over all processes: the bound that knows every page."""
    return digests.groupBy("ckpt_id", "h").agg(F.min("rank").alias("rank"), F.first("n_bytes").alias("n_bytes"))


def offline_stream(texts: DataFrame, size: int, rank: str = "rank", order: str = "doc_id", content: str = "text") -> DataFrame:
    """Pages of each process's objects written one after the other, so that equal data may lie differently.

    (rank, page_no, content). Where an object falls into the stream follows from the lengths before it; only the
    pieces of objects that share a page are brought together, never a whole stream.
    """
    raw = texts.select(rank, order, F.encode(content, "UTF-8").alias("raw")).filter(F.octet_length("raw") > 0).withColumn("n", F.octet_length("raw"))
    w = Window.partitionBy(rank).orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    placed = raw.withColumn("at", F.coalesce(F.sum("n").over(w), F.lit(0)))
    cut = placed.select(rank, "raw", "at", "n", F.explode(F.expr(f"sequence(at div {size}, (at + n - 1) div {size})")).alias("page_no"))
    low, high = F.greatest(F.col("page_no") * size, F.col("at")), F.least((F.col("page_no") + 1) * size, F.col("at") + F.col("n"))
    piece = F.struct((low).alias("low"), F.substring(F.col("raw"), (low - F.col("at") + 1).cast("int"), (high - low).cast("int")).alias("b"))
    parts = cut.groupBy(rank, "page_no").agg(F.sort_array(F.collect_list(piece)).alias("x"))
    return parts.select(rank, "page_no", F.aggregate("x", F.lit(b"").cast("binary"), lambda a, p: F.concat(a, p["b"])).alias("content"))
