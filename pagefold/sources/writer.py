"""Checkpoints on storage: a manifest of all pages and a store of the contents that someone keeps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagefold.functions.hashing import digest
from pagefold.model import DedupConfig
from pagefold.operators.collective import publish

#: Ranks per folder of the store, so that a small restart reads few files and a large run writes few folders.
RANKS_PER_BUCKET = 8
MARKS = "whole"
FORMATS = ("parquet", "orc", "json")
KEYS = ["ckpt_id", "rank", "region", "obj", "page_no"]


def bucket(rank):
    return F.expr(f"cast({rank} div {RANKS_PER_BUCKET} as int)")


def page_store(pages: DataFrame, manifest: DataFrame) -> DataFrame:
    """(ckpt_id, rank, h, content) of the stored pages. The content is read again here, narrow up to this join."""
    kept = manifest.filter("stored").select(*KEYS, "h")
    return pages.select(*KEYS, "content").join(kept, KEYS).select("ckpt_id", "rank", "h", "content")


def contents(pages: DataFrame, cfg: DedupConfig, popular: DataFrame | None) -> DataFrame:
    """``page_store`` from the pages and the popular set (None: local copies only), hashing them once more.

    Pages that others store go in the scan, where the popular set is broadcast, and further copies before the shuffle:
    only contents that are stored are shuffled.
    """
    hashed = pages.select("ckpt_id", "rank", digest(F.col("content"), cfg.hash_fn).alias("h"), "content")
    if popular is not None:
        owners = publish(popular.select("ckpt_id", "h", "owner"), cfg)
        hashed = hashed.join(owners, ["ckpt_id", "h"], "left").filter(F.col("owner").isNull() | (F.col("owner") == F.col("rank")))
    return hashed.select("ckpt_id", "rank", "h", "content").dropDuplicates(["ckpt_id", "rank", "h"])


def write_checkpoint(pages: DataFrame, manifest: DataFrame, path: str, cfg: DedupConfig, fmt: str = "parquet", options: dict[str, str] | None = None, store: DataFrame | None = None, ckpts: list[int] | None = None) -> None:
    """Overwrites the checkpoint's own folders only, so a repeated attempt leaves one result.

    The contents come first, then the manifest, last a mark with the checkpoint's numbers of pages: what has no mark is
    not whole. ``fmt`` parquet, orc or json, at any path that Spark writes to; ``options`` are the format's own; ``store`` and ``ckpts``: the contents and
    the checkpoints' numbers, if they are at hand. Spark splits large processes' contents
    over files of its advised size.
    """
    mode = {"partitionOverwriteMode": "dynamic", **(options or {})}
    store = (page_store(pages, manifest) if store is None else store).withColumn("rank_bucket", bucket("rank"))
    if fmt == "json":
        store = store.withColumn("content", F.base64("content")).withColumn("h", F.hex("h"))
        manifest = manifest.withColumn("h", F.hex("h"))
    for df, name in ((store.hint("rebalance", "ckpt_id", "rank_bucket"), "store"), (manifest.withColumn("rank_bucket", bucket("rank")), "manifest")):
        df.write.format(fmt).options(**mode).partitionBy("ckpt_id", "rank_bucket").mode("overwrite").save(f"{path}/{name}")
    ckpts = [r[0] for r in manifest.select("ckpt_id").distinct().collect()] if ckpts is None else ckpts
    written = pages.sparkSession.read.format(fmt).load(f"{path}/manifest") if ckpts else manifest
    done = written.filter(F.col("ckpt_id").isin(ckpts)).groupBy("ckpt_id").agg(F.count("*").alias("pages"), F.count_if("stored").alias("stored"))
    done.coalesce(1).write.option("partitionOverwriteMode", "dynamic").partitionBy("ckpt_id").mode("overwrite").parquet(f"{path}/{MARKS}")


def is_whole(spark, path: str, ckpt_id: int) -> bool:
    """Whether a checkpoint's writing came to its end."""
    p = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/{MARKS}/ckpt_id={ckpt_id}")
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)


def keep_in_memory(pages: DataFrame, manifest: DataFrame, name: str) -> tuple[DataFrame, DataFrame]:
    """A checkpoint in the executors' memory and disks, as views NAME_manifest and NAME_store; unpersist both to drop it."""
    held = manifest.persist(), page_store(pages, manifest).persist()
    for df, part in zip(held, ("manifest", "store")):
        df.createOrReplaceTempView(f"{name}_{part}")
    return held


def write_bucketed(store: DataFrame, table: str, n: int) -> None:
    """The store as a managed table bucketed by digest: joins on the digest need no shuffle of it."""
    store.write.mode("overwrite").bucketBy(n, "h").sortBy("h").saveAsTable(table)


def read_manifest(spark, path: str, fmt: str = "parquet") -> DataFrame:
    df = spark.read.format(fmt).load(f"{path}/manifest")
    return df.withColumn("h", F.unhex("h")) if fmt == "json" else df


def read_store(spark, path: str, fmt: str = "parquet") -> DataFrame:
    df = spark.read.format(fmt).load(f"{path}/store")
    return df.withColumn("content", F.unbase64("content")).withColumn("h", F.unhex("h")) if fmt == "json" else df
