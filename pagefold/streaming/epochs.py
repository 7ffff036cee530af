"""Periodic checkpoints of a stream of writes, with Structured Streaming."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from pagefold.functions.hashing import with_digest
from pagefold.model import DedupConfig
from pagefold.plans import engine

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """Events of a folder of Parquet files, with ``ts`` as a timestamp that watermarks accept."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def dirty_counts(events: DataFrame, every: str = "1 day", late: str = "1 hour") -> DataFrame:
    """(start, pages): distinct pages (user, type) written in each window; a stream or a batch."""
    seen = (events.withWatermark("ts", late) if events.isStreaming else events).groupBy(F.window("ts", every))
    return seen.agg(F.size(F.collect_set(F.struct("user_id", "event_type"))).alias("pages"), F.count("*").alias("writes")).select(F.col("window.start").alias("start"), "pages", "writes")


def write_rate(events: DataFrame, width: str = "2 days", slide: str = "1 day", late: str = "1 hour") -> DataFrame:
    events = events.withWatermark("ts", late) if events.isStreaming else events
    return events.groupBy(F.window("ts", width, slide)).agg(F.count("*").alias("writes")).select(F.col("window.start").alias("start"), "writes")


def write_sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    events = events.withWatermark("ts", late) if events.isStreaming else events
    return events.groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("writes")).select("user_id", F.col("session_window.start").alias("start"), "writes")


def temporal_dedup(digests: DataFrame, late: str = "10 days") -> DataFrame:
    """The first page of each digest within the watermark's reach."""
    return digests.withWatermark("ts", late).dropDuplicatesWithinWatermark(["h"])


def page_state(events: DataFrame) -> DataFrame:
    """(user_id, event_type, level): emitted whenever a page's quantised state changes, however often it is written."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        level = before = state.get[0] if state.exists else 0
        for f in frames:
            level += int((f["value"] > 50).sum())
        state.update((level,))
        if min(level, 7) != min(before, 7):
            yield pd.DataFrame({"user_id": [key[0]], "event_type": [key[1]], "level": [min(level, 7)]})

    return events.groupBy("user_id", "event_type").applyInPandasWithState(step, "user_id long, event_type string, level int", "level int", "append", GroupStateTimeout.NoTimeout)


def foreach_epoch(pages_of: Callable[[DataFrame, int], DataFrame], cfg: DedupConfig, path: str) -> Callable[[DataFrame, int], None]:
    """A function for ``foreachBatch``: each micro-batch becomes a checkpoint. Repeating a batch rewrites the same folders."""

    def run(batch: DataFrame, batch_id: int) -> None:
        pages = pages_of(batch, batch_id).withColumn("ckpt_id", F.lit(batch_id).cast("int"))
        engine.write(pages, cfg, path)

    return run


def start_epochs(events: DataFrame, pages_of: Callable[[DataFrame, int], DataFrame], cfg: DedupConfig, path: str, checkpoint: str):
    """Checkpoints whenever triggered from outside: everything that has arrived is taken, then the query ends."""
    return events.writeStream.foreachBatch(foreach_epoch(pages_of, cfg, path)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def digest_stream(events: DataFrame) -> DataFrame:
    """Events as row pages with digests, keeping their time."""
    rows = events.select("ts", F.encode(F.concat_ws("|", "event_type", F.floor("value").cast("string")), "UTF-8").alias("content"))
    return with_digest(rows)


def known_pages(digests: DataFrame, store: DataFrame) -> DataFrame:
    """A stream of digests beside a store of earlier checkpoints: ``ckpt_id`` and ``rank`` of the copy, null for new content."""
    held = store.groupBy("h").agg(F.min(F.struct("ckpt_id", "rank")).alias("at"))
    return digests.join(held, "h", "left").select("ts", "h", F.col("at.ckpt_id").alias("ckpt_id"), F.col("at.rank").alias("rank"))


def copies_across(left: DataFrame, right: DataFrame, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """(h, ts, ts_right): pages that two streams write with the same content at most ``within`` apart."""
    a = left.withWatermark("ts", late).select("h", "ts")
    b = right.withWatermark("ts", late).select(F.col("h").alias("h_right"), F.col("ts").alias("ts_right"))
    near = F.expr(f"h = h_right AND ts_right BETWEEN ts - INTERVAL {within} AND ts + INTERVAL {within}")
    return a.join(b, near).select("h", "ts", "ts_right")


def late_rows(query) -> int:
    """Rows that a finished or running query has dropped behind its watermark, as far as its progress reports reach."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])
