"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagefold.model import DedupConfig

DIGEST_BYTES, RANK_BYTES = 20, 4


def per_rank(stored: DataFrame, cfg: DedupConfig, by: str = "rank") -> DataFrame:
    """(rank or host, pages, bytes) of what is stored, empty processes included."""
    spark = stored.sparkSession
    unit = F.col("rank") if by == "rank" else F.expr(f"cast(rank div {cfg.ranks_per_host} as int)")
    n = cfg.n_ranks if by == "rank" else -(-cfg.n_ranks // cfg.ranks_per_host)
    sums = stored.groupBy(unit.alias(by)).agg(F.count("*").alias("pages"), F.sum("n_bytes").cast("long").alias("bytes"))
    every = spark.range(n).select(F.col("id").cast("int").alias(by))
    return every.join(sums, by, "left").na.fill(0, ["pages", "bytes"])


def summary(stored: DataFrame, approach: str, cfg: DedupConfig, by: str = "rank") -> DataFrame:
    """(approach, total_pages, max_pages, avg_pages, total_bytes, max_bytes, avg_bytes) over processes or hosts."""
    r = per_rank(stored, cfg, by)
    return r.agg(
        F.sum("pages").alias("total_pages"), F.max("pages").alias("max_pages"), F.round(F.avg("pages"), 6).alias("avg_pages"),
        F.sum("bytes").alias("total_bytes"), F.max("bytes").alias("max_bytes"), F.round(F.avg("bytes"), 6).alias("avg_bytes"),
    ).select(F.lit(approach).alias("approach"), "*")


def reduction_table(summaries: DataFrame, ours: str = "collective") -> DataFrame:
    """(approach, saved): the share of each approach's data that ours does without."""
    mine = summaries.filter(F.col("approach") == ours).select(F.col("total_pages").alias("own"))
    return summaries.filter(F.col("approach") != ours).join(F.broadcast(mine)).select("approach", F.round(1 - F.col("own") / F.col("total_pages"), 6).alias("saved"))


def share(summaries: DataFrame, whole: str = "full") -> DataFrame:
    all_ = summaries.filter(F.col("approach") == whole).select(F.col("total_pages").alias("whole"))
    return summaries.join(F.broadcast(all_)).select("approach", F.round(F.col("total_pages") / F.col("whole"), 6).alias("share"))


def balance(summaries: DataFrame) -> DataFrame:
    """(approach, gap, ratio): most loaded process against the mean."""
    return summaries.select("approach", F.round(F.col("max_pages") - F.col("avg_pages"), 6).alias("gap"), F.round(F.try_divide(F.col("max_pages"), F.col("avg_pages")), 6).alias("ratio"))


def meta_bytes(manifest: DataFrame) -> DataFrame:
    """Bytes beside the contents: a digest for each stored page, a digest and a rank for each reference."""
    return manifest.agg(F.count("*").alias("pages"), F.sum(F.when(F.col("stored"), DIGEST_BYTES).otherwise(DIGEST_BYTES + RANK_BYTES)).cast("long").alias("meta_bytes"))


def topk_accuracy(hashes: DataFrame, top: DataFrame, threshold: int) -> DataFrame:
    """(t, recall, count_error, lost_pages) of a popular set against exact counts.

    recall: its part in the exact top; count_error: what its counts miss; lost_pages: copies that the exact top
    would save beyond it.
    """
    df = hashes.groupBy("h").agg(F.count("*").alias("df"))
    best = df.orderBy(F.desc("df"), "h").limit(threshold)
    both = best.select("h", "df", F.lit(1).alias("e")).join(top.select("h", "c", F.lit(1).alias("p")), "h", "full").join(df.select("h", F.col("df").alias("all_df")), "h", "left")
    return both.agg(
        F.lit(threshold).cast("long").alias("t"), F.round(F.count_if(F.col("e").isNotNull() & F.col("p").isNotNull()) / F.count("e"), 6).alias("recall"),
        F.sum(F.when(F.col("p").isNotNull(), F.col("all_df") - F.col("c")).otherwise(0)).cast("long").alias("count_error"),
        (F.sum(F.when(F.col("e").isNotNull(), F.col("df") - 1).otherwise(0)) - F.sum(F.when(F.col("p").isNotNull(), F.col("all_df") - 1).otherwise(0))).cast("long").alias("lost_pages"),
    )


def dup_origin(digests: DataFrame) -> DataFrame:
    """(class, pages): why a page need not be stored - its own process has it, another one has, an earlier checkpoint had."""
    from pyspark.sql import Window

    per = digests.groupBy("ckpt_id", "rank", "h").agg(F.count("*").alias("k"))
    w = Window.partitionBy("h")
    x = per.withColumns({"first_ckpt": F.min("ckpt_id").over(w), "first_rank": F.min("rank").over(Window.partitionBy("h", "ckpt_id"))})
    one = F.when(F.col("ckpt_id") > F.col("first_ckpt"), "over_time").when(F.col("rank") > F.col("first_rank"), "across_ranks").otherwise("unique")
    rows = x.select(one.alias("class"), F.lit(1).cast("long").alias("n")).unionByName(x.select(F.lit("within_rank").alias("class"), (F.col("k") - 1).alias("n")))
    return rows.groupBy("class").agg(F.sum("n").alias("pages"))
