"""The experiments on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagefold.functions.hashing import with_digest
from pagefold.model import DedupConfig
from pagefold.operators import baselines, collective, local, metrics
from pagefold.sources import paging, tables

SMALL_PAGES = DedupConfig(page_size=256)
#: The state grid's checkpoints end before these days of the event table.
EPOCHS = ((1, "2024-01-04"), (2, "2024-01-07"))
START = "2024-01-01"


def document_pages(spark: SparkSession, directory: str, cfg: DedupConfig = SMALL_PAGES, where: str | None = None) -> DataFrame:
    return paging.page_bytes(tables.load(spark, directory, "documents", where=where), cfg, "text", "doc_id", region="documents")


def html_pages(spark: SparkSession, directory: str, cfg: DedupConfig = SMALL_PAGES) -> DataFrame:
    return paging.page_bytes(tables.load(spark, directory, "pages"), cfg, "html", "page_id", region="pages")


def lineitem_pages(spark: SparkSession, directory: str, cfg: DedupConfig = SMALL_PAGES) -> DataFrame:
    """Narrow rows: local duplicates dominate."""
    df = tables.load(spark, directory, "lineitem").withColumn("l_quantity", F.col("l_quantity").cast("long"))
    return paging.page_rows(df, cfg, ["l_quantity", "l_returnflag", "l_linestatus"], "l_suppkey", region="lineitem")


def part_pages(spark: SparkSession, directory: str, cfg: DedupConfig = SMALL_PAGES) -> DataFrame:
    return paging.page_rows(tables.load(spark, directory, "part"), cfg, ["p_brand", "p_type"], "p_partkey", "p_partkey", region="part")


def customer_pages(spark: SparkSession, directory: str, cfg: DedupConfig = SMALL_PAGES) -> DataFrame:
    return paging.page_rows(tables.load(spark, directory, "customer"), cfg, ["c_mktsegment", "c_nationkey"], "c_custkey", "c_custkey", region="customer")


def order_pages(spark: SparkSession, directory: str, cfg: DedupConfig = SMALL_PAGES) -> DataFrame:
    df = tables.load(spark, directory, "orders").withColumn("day", F.date_format("o_orderdate", "yyyy-MM-dd"))
    return paging.page_rows(df, cfg, ["o_orderstatus", "o_orderpriority", "day"], "o_orderkey", "o_orderkey", region="orders")


def conversation_pages(spark: SparkSession, directory: str, cfg: DedupConfig = SMALL_PAGES) -> DataFrame:
    """Negative case: a page for each turn; the texts are all distinct."""
    df = tables.load(spark, directory, "conversations").filter(F.octet_length("text") > 0)
    return paging.page_rows(df, cfg, ["conv_id", "turn", "text"], "conv_id", region="conversations")


def embedding_pages(spark: SparkSession, directory: str, cfg: DedupConfig = SMALL_PAGES) -> DataFrame:
    """Negative case: a page for each vector."""
    return paging.page_array(tables.load(spark, directory, "embeddings"), cfg, "embedding", "vec_id", 64, region="embeddings")


def unique_pages(spark: SparkSession, directory: str, cfg: DedupConfig) -> DataFrame:
    """Worst case: no page has a copy anywhere."""
    return paging.page_rows(tables.load(spark, directory, "events"), cfg, ["event_id", "user_id", "event_type"], "event_id", "event_id", region="events")


def shared_pages(spark: SparkSession, directory: str, cfg: DedupConfig) -> DataFrame:
    """Best case: every process holds the same pages, each once."""
    df = tables.load(spark, directory, "part")
    return paging.replicate(paging.page_rows(df, cfg, df.columns, "p_partkey", "p_partkey", region="part"), cfg.n_ranks)


def shared_document_pages(spark: SparkSession, directory: str, cfg: DedupConfig) -> DataFrame:
    """Best case with contents of a page's size: every process holds the pages of all documents."""
    return paging.replicate(document_pages(spark, directory, cfg), cfg.n_ranks)


def state_grid(spark: SparkSession, directory: str, cfg: DedupConfig = SMALL_PAGES, epochs=EPOCHS, users_per_rank: int | None = None) -> DataFrame:
    """Pages of a computed state: a cell per user and event type, at the end of each epoch and (ckpt 0) at the start.

    A cell's content is its type and its number of events over 50 so far, at most 7; all cells exist from the start.
    """
    events = tables.load(spark, directory, "events", ["user_id", "event_type", "ts", "value"])
    if users_per_rank is not None:
        events = events.filter(F.col("user_id") < users_per_rank * cfg.n_ranks)
    kinds = events.select("event_type").distinct().orderBy("event_type").agg(F.sort_array(F.collect_list("event_type")).alias("kinds"))
    cells = events.select("user_id").distinct().join(F.broadcast(kinds)).select("user_id", F.posexplode("kinds").alias("k", "event_type"))
    sums = events.groupBy("user_id", "event_type").agg(*[F.count_if((F.col("value") > 50) & (F.col("ts") < F.lit(e).cast("timestamp_ntz"))).alias(f"n{i}") for i, e in [(0, START), *epochs]])
    levels = F.array(*[F.struct(F.lit(i).alias("ckpt_id"), F.coalesce(F.col(f"n{i}"), F.lit(0)).alias("n")) for i, _ in [(0, START), *epochs]])
    state = cells.join(sums, ["user_id", "event_type"], "left").select("user_id", "k", "event_type", F.explode(levels).alias("x")).select("user_id", "k", "event_type", "x.*")
    content = F.encode(F.concat("event_type", F.lit("|"), F.least(F.lit(7), F.col("n")).cast("string")), "UTF-8")
    return paging._table(state, "state", paging.rank_of("user_id", cfg.n_ranks), F.lit(0), F.col("user_id") * 5 + F.col("k"), content, F.col("ckpt_id"))


def grid_writes(spark: SparkSession, directory: str, cfg: DedupConfig = SMALL_PAGES, epochs=EPOCHS) -> DataFrame:
    """(ckpt_id, rank, page_no) of every write to the state grid in the epochs."""
    events = tables.load(spark, directory, "events", ["user_id", "event_type", "ts"], where=F.col("ts") < F.lit(epochs[-1][1]).cast("timestamp_ntz"))
    kinds = tables.load(spark, directory, "events", ["event_type"]).distinct().agg(F.sort_array(F.collect_list("event_type")).alias("kinds"))
    ckpt = None
    for i, end in epochs:
        ckpt = F.when(F.col("ts") < F.lit(end).cast("timestamp_ntz"), i) if ckpt is None else ckpt.when(F.col("ts") < F.lit(end).cast("timestamp_ntz"), i)
    at = events.join(F.broadcast(kinds)).withColumn("page_no", F.col("user_id") * 5 + F.array_position("kinds", F.col("event_type")) - 1)
    return at.select(ckpt.cast("int").alias("ckpt_id"), paging.rank_of("user_id", cfg.n_ranks).alias("rank"), F.col("page_no").cast("long").alias("page_no"))


def grid_approaches(spark: SparkSession, directory: str, cfg: DedupConfig) -> dict[str, DataFrame]:
    """What each approach stores of the state grid in its epochs: (ckpt_id, rank, n_bytes, ...)."""
    from pagefold.plans import engine

    pages = state_grid(spark, directory, cfg)
    now = pages.filter("ckpt_id > 0")
    digests = with_digest(now)
    return {
        "full": baselines.full_dump(digests), "dirty": baselines.dirty_tracking(digests, grid_writes(spark, directory, cfg)),
        "local": baselines.local_only(digests), "collective": engine.checkpoint(now, cfg).manifest.filter("stored"),
    }


def compare(approaches: dict[str, DataFrame], cfg: DedupConfig, by: str = "rank") -> DataFrame:
    out = None
    for name, stored in approaches.items():
        s = metrics.summary(stored.select("rank", "n_bytes"), name, cfg, by)
        out = s if out is None else out.unionByName(s)
    return out


def stored_by_policy(pages: DataFrame, cfg: DedupConfig, policies=("least_load", "shared_first", "lowest_rank")) -> DataFrame:
    """(policy, total_pages, max_pages): the owner choices compared."""
    from pagefold.plans import engine

    out = None
    for p in policies:
        s = metrics.summary(engine.checkpoint(pages, cfg.but(owner_policy=p)).manifest.filter("stored").select("rank", "n_bytes"), p, cfg)
        out = s if out is None else out.unionByName(s)
    return out.select(F.col("approach").alias("policy"), "total_pages", "max_pages")


def sweep(pages_of, cfgs: dict[str, DedupConfig]) -> DataFrame:
    """(setting, total_pages, max_pages) over configurations; ``pages_of(cfg)`` gives the pages."""
    from pagefold.plans import engine

    out = None
    for name, cfg in cfgs.items():
        s = metrics.summary(engine.checkpoint(pages_of(cfg), cfg).manifest.filter("stored").select("rank", "n_bytes"), name, cfg)
        out = s if out is None else out.unionByName(s)
    return out.select(F.col("approach").alias("setting"), "total_pages", "max_pages")


def page_size_sweep(spark: SparkSession, directory: str, sizes=(64, 256, 1024, 4096)) -> DataFrame:
    """(page_size, pages, local_unique, global_unique) of the documents."""
    out = None
    for size in sizes:
        d = with_digest(document_pages(spark, directory, DedupConfig(page_size=size)))
        s = local.local_hashes(d).groupBy("h").agg(F.count("*").alias("k")).agg(F.sum("k").alias("local_unique"), F.count("*").alias("global_unique"))
        s = d.agg(F.count("*").alias("pages")).join(s).select(F.lit(size).cast("long").alias("page_size"), "pages", "local_unique", "global_unique")
        out = s if out is None else out.unionByName(s)
    return out


def popular(pages: DataFrame, cfg: DedupConfig) -> DataFrame:
    return collective.popular_set(local.local_hashes(with_digest(pages, cfg.hash_fn)), cfg)
