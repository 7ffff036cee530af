"""Restart: pages from the manifest, contents from whoever stored them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagefold.sources import writer

#: Tasks that share the references to one page.
SALT = 16


def restore_pages(manifest: DataFrame, store: DataFrame, ranks: list[int] | None = None) -> DataFrame:
    """The pages (with content) of all or some ranks; folders of other ranks are not read from the manifest."""
    if ranks is not None:
        wanted = manifest.filter(F.col("rank").isin(ranks))
        manifest = wanted.filter(F.col("rank_bucket").isin(sorted({r // writer.RANKS_PER_BUCKET for r in ranks}))) if "rank_bucket" in manifest.columns else wanted
    held = store.select("ckpt_id", F.col("rank").alias("at"), "h", "content")
    names = ["ckpt_id", "rank", "region", "obj", "page_no", "content"]
    own = manifest.filter("stored").withColumn("at", F.col("rank")).join(held, ["ckpt_id", "at", "h"]).select(names)
    # A popular page has a reference in every process: its contents, few, go to several tasks, and the references too.
    refs = manifest.filter("not stored").select("ckpt_id", "rank", "region", "obj", "page_no", "h", F.col("ref_rank").alias("at"))
    refs = refs.withColumn("salt", F.pmod(F.xxhash64("rank", "obj", "page_no"), F.lit(SALT)).cast("int"))
    wanted = refs.select("ckpt_id", "at", "h").distinct()
    copies = held.join(wanted, ["ckpt_id", "at", "h"], "left_semi").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
    return own.unionByName(refs.join(copies, ["ckpt_id", "at", "h", "salt"]).select(names))


def join_objects(pages: DataFrame) -> DataFrame:
    """(ckpt_id, rank, region, obj, content): the pages of each object put together in order."""
    parts = pages.groupBy("ckpt_id", "rank", "region", "obj").agg(F.sort_array(F.collect_list(F.struct("page_no", "content"))).alias("x"))
    whole = F.aggregate("x", F.lit(b"").cast("binary"), lambda a, p: F.concat(a, p["content"]))
    return parts.select("ckpt_id", "rank", "region", "obj", whole.alias("content"))


def restore(spark: SparkSession, path: str, ckpt_id: int, ranks: list[int] | None = None, fmt: str = "parquet") -> DataFrame:
    """The pages of a checkpoint that was written to its end."""
    if not writer.is_whole(spark, path, ckpt_id):
        raise ValueError(f"checkpoint {ckpt_id} in {path} was not written to its end")
    manifest, store = (f(spark, path, fmt).filter(F.col("ckpt_id") == ckpt_id) for f in (writer.read_manifest, writer.read_store))
    return restore_pages(manifest, store, ranks)


def restore_incremental(increments: DataFrame, keys: list[str], upto: int) -> DataFrame:
    """Each page's newest content at or before a checkpoint."""
    rest = [c for c in increments.columns if c not in (*keys, "ckpt_id")]
    new = increments.filter(F.col("ckpt_id") <= upto).groupBy(*keys).agg(*[F.max_by(c, "ckpt_id").alias(c) for c in rest], F.max("ckpt_id").alias("ckpt_id"))
    return new


def dangling(manifest: DataFrame) -> DataFrame:
    """References that point to a process which does not store the content: none, if all is right."""
    stored = manifest.filter("stored").select("ckpt_id", F.col("rank").alias("ref_rank"), "h")
    return manifest.filter("not stored").join(stored, ["ckpt_id", "ref_rank", "h"], "left_anti")
