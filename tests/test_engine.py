"""Invariants of whole checkpoints, restart, boundary cases, plans and streams."""

from __future__ import annotations

import hashlib
import shutil
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from tests.conftest import SMALL
from pagefold.functions import hashing, sqlfunctions
from pagefold.functions.hashing import digest, with_digest
from pagefold.model import DedupConfig
from pagefold.operators import collective, local, restore
from pagefold.plans import costmodel, engine, methods, workloads
from pagefold.sources import paging, tables, writer
from pagefold.streaming import epochs

C = DedupConfig(n_ranks=5, page_size=64, threshold=40)


def stored(pages, cfg, **kind):
    return engine.checkpoint(pages, cfg, **kind).manifest.filter("stored").count()


def test_invariants(spark):
    pages = workloads.document_pages(spark, SMALL, C)
    done = engine.checkpoint(pages, C)
    manifest, top = done.manifest.persist(), done.popular.persist()
    held = local.local_hashes(done.digests)
    assert top.join(held.withColumnRenamed("rank", "owner"), ["ckpt_id", "h", "owner"], "left_anti").count() == 0
    assert top.count() <= C.threshold
    copies = manifest.filter("stored").groupBy("h").count().join(top.select("h", "owner"), "h", "left").join(held.groupBy("h").agg(F.count("*").alias("df")), "h")
    assert copies.filter("owner IS NOT NULL AND count <> 1 OR owner IS NULL AND count <> df").count() == 0
    assert restore.dangling(manifest).count() == 0
    n = {"full": pages.count(), "local": stored(pages, C, collective_stage=False), "ours": manifest.filter("stored").count(), "ideal": done.digests.select("h").distinct().count()}
    assert n["ideal"] <= n["ours"] <= n["local"] <= n["full"]
    assert stored(pages, C.but(threshold=1 << 20)) == n["ideal"]
    manifest.unpersist(), top.unpersist()


def test_one_process_is_local_only(spark):
    pages = workloads.part_pages(spark, SMALL, C.but(n_ranks=1))
    assert stored(pages, C.but(n_ranks=1)) == stored(pages, C.but(n_ranks=1), collective_stage=False)


def test_levels_and_partitions_do_not_matter(spark):
    e = collective.leaf_entries(local.local_hashes(with_digest(workloads.customer_pages(spark, SMALL, C)))).persist()
    results = [sorted(map(tuple, collective.collective_reduce(x, C.but(levels_per_stage=k)).collect())) for k, x in ((1, e), (2, e.repartition(7)), (3, e.coalesce(1).orderBy(F.desc("h"))))]
    assert results[0] == results[1] == results[2]
    counts = sorted((bytes(h), c) for _, h, c, _ in results[0])
    assert counts == sorted((bytes(r["h"]), r["c"]) for r in collective.reduce_counts(e, C).collect())


@pytest.mark.parametrize("n", [1, 3, 8])
def test_best_case_is_even(spark, n):
    cfg = DedupConfig(n_ranks=n, threshold=1000)
    loads = [r["count"] for r in engine.checkpoint(workloads.shared_pages(spark, SMALL, cfg), cfg).manifest.filter("stored").groupBy("rank").count().collect()]
    assert sum(loads) == 200 and max(loads) == -(-200 // n)


def test_worst_case_saves_nothing(spark):
    cfg = DedupConfig(n_ranks=4, threshold=100)
    pages = workloads.unique_pages(spark, SMALL, cfg)
    done = engine.checkpoint(pages, cfg)
    assert done.popular.count() == 100 and done.manifest.filter("stored").count() == 1000


def test_local_stage_two_ways(spark):
    d = with_digest(workloads.document_pages(spark, SMALL, C))
    cols = ["rank", "obj", "page_no", "ref_rank"]
    assert sorted(map(str, local.local_dedup(d).select(cols).collect())) == sorted(map(str, local.local_dedup_by_window(d).select(cols).collect()))


@pytest.mark.parametrize("fmt", writer.FORMATS)
def test_restart(spark, tmp_path, fmt):
    cfg = C.but(threshold=500)
    docs = tables.load(spark, SMALL, "documents").limit(60).persist()
    pages = paging.page_bytes(docs, cfg, "text", "doc_id")
    for _ in range(2):  # a repeated attempt leaves one result
        engine.write(pages, cfg, str(tmp_path), fmt)
    whole = restore.join_objects(restore.restore(spark, str(tmp_path), 1, fmt=fmt))
    got = {r["obj"]: bytes(r["content"]).decode() for r in whole.collect()}
    assert got == {r["doc_id"]: r["text"] for r in docs.collect()}
    some = restore.restore(spark, str(tmp_path), 1, [2], fmt).select("obj").distinct().collect()
    assert {r[0] for r in some} == {k for k in got if k % 5 == 2}


def test_boundaries(spark):
    rows = [(1, "é" * 40), (2, ""), (3, None), (4, "a" * 64), (9, "a" * 64), (14, "a" * 128)]
    pages = paging.page_bytes(spark.createDataFrame(rows, "k long, t string"), C, "t", "k")
    assert {(r["obj"], r["page_no"]): r["n_bytes"] for r in pages.collect()} == {(1, 0): 64, (1, 1): 16, (4, 0): 64, (9, 0): 64, (14, 0): 64, (14, 1): 64}
    for t in (0, 1):
        done = engine.checkpoint(pages, C.but(threshold=t))
        assert restore.dangling(done.manifest).count() == 0 and done.manifest.count() == 6
    none = engine.checkpoint(pages.limit(0), C)
    assert none.manifest.count() == none.popular.count() == 0


def test_owner_elsewhere_with_local_copies(spark):
    rows = [(0, "x"), (2, "x"), (4, "x"), (1, "x"), (3, "x"), (1, "own")]
    df = spark.createDataFrame([(k, i, t) for i, (k, t) in enumerate(rows)], "rank long, page_no long, t string")
    cfg = DedupConfig(n_ranks=2, threshold=5)
    pages = paging.page_rows(df, cfg, ["t"], "rank", "page_no")
    m = engine.checkpoint(pages, cfg).manifest
    x = m.filter(F.col("n_bytes") == 1).collect()
    owner = {r["rank"] for r in x if r["stored"]}
    assert len(owner) == 1 and sum(r["stored"] for r in x) == 1
    assert all(r["ref_rank"] == next(iter(owner)) for r in x if not r["stored"])


def test_collisions(spark):
    pages = workloads.document_pages(spark, SMALL, C)
    assert hashing.find_collisions(pages, F.sha1("content")).count() == 0
    assert hashing.find_collisions(pages, F.substring(F.sha1("content"), 1, 2)).count() > 0
    engine.checkpoint(pages, C.but(verify_content=True))
    assert round(hashing.birthday(spark, 57, 365).orderBy(F.desc("people")).first()["p"], 4) == 0.9901
    assert abs(hashing.pages_for_probability(0.01, 256) / 4.82e37 - 1) < 0.01


def test_no_content_is_shuffled(spark):
    pages = workloads.document_pages(spark, SMALL, C)
    plan = engine.checkpoint(pages, C).manifest._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning" in plan and not any("content" in line for line in plan.splitlines() if "Exchange" in line)


def test_thresholds_and_costs(spark):
    hashes = local.local_hashes(with_digest(workloads.part_pages(spark, SMALL, C)))
    t = collective.choose_threshold(hashes)
    assert 0 < t and collective.choose_threshold(hashes, most_bytes=400) == min(t, 10)
    assert costmodel.predict(100, C.but(n_ranks=64)) > costmodel.predict(100, C)
    full = with_digest(workloads.part_pages(spark, SMALL, C))
    hosts = C.but(ranks_per_host=2)
    per_rank = {r["rank"]: r["b"] for r in full.groupBy("rank").agg(F.sum("n_bytes").alias("b")).collect()}
    slowest = max(sum(per_rank.get(r, 0) for r in (k, k + 1)) for k in range(0, C.n_ranks, 2))
    assert costmodel.io_seconds(full, hosts, 1e6).first()[0] == pytest.approx(slowest / 1e6)


def test_policies_store_alike(spark):
    pages = workloads.customer_pages(spark, SMALL, C)
    rows = workloads.stored_by_policy(pages, C.but(threshold=1000), ("least_load", "shared_first", "lowest_rank", "hash_mod", "post", "oracle_greedy")).collect()
    assert len({r["total_pages"] for r in rows}) == 1
    most = {r["policy"]: r["max_pages"] for r in rows}
    assert most["least_load"] <= most["lowest_rank"]


def test_streams_equal_their_batches(spark, tmp_path):
    source = tmp_path / "in"
    tables.load(spark, SMALL, "events").coalesce(1).write.parquet(str(source))
    events = epochs.event_stream(spark, str(source))

    def run(df, name, mode):
        q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        q.awaitTermination(120)
        return spark.table(name)

    batch = tables.load(spark, SMALL, "events")
    whole = {str(r["start"]): r["writes"] for r in epochs.dirty_counts(batch).collect()}
    got = {str(r["start"]): r["writes"] for r in run(epochs.dirty_counts(events), "dirty", "append").collect()}
    assert got and all(whole[k] == v for k, v in got.items()) and len(whole) - len(got) <= 1
    states = run(epochs.page_state(events), "states", "append")
    levels = {(r["user_id"], r["event_type"]): r["level"] for r in states.groupBy("user_id", "event_type").agg(F.max("level").alias("level")).collect()}
    truth = batch.filter("value > 50").groupBy("user_id", "event_type").agg(F.least(F.count("*"), F.lit(7)).alias("level")).collect()
    assert levels == {(r["user_id"], r["event_type"]): r["level"] for r in truth}
    once = run(epochs.temporal_dedup(epochs.digest_stream(events)), "once", "append")
    assert once.count() == once.select("h").distinct().count() > 0


def test_epochs_by_trigger(spark, tmp_path):
    source, out = tmp_path / "in", str(tmp_path / "out")
    tables.load(spark, SMALL, "events").coalesce(1).write.parquet(str(source))
    cfg = DedupConfig(n_ranks=3, threshold=50)
    pages = lambda batch, k: paging.page_rows(batch, cfg, ["event_type"], "user_id", "event_id")
    q = epochs.start_epochs(epochs.event_stream(spark, str(source)), pages, cfg, out, str(tmp_path / "state"))
    q.awaitTermination(120)
    assert restore.restore(spark, out, 0).count() == 1000


def _finish(df, tmp_path, name, mode="append", sink="memory"):
    q = df.writeStream.format(sink).queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"state-{name}")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return q


def test_streams_beside_tables_and_streams(spark, tmp_path):
    """A stream joined with a store, two streams joined in time, complete and update modes: all equal their batches."""
    source = tmp_path / "in"
    batch = tables.load(spark, SMALL, "events")
    batch.coalesce(1).write.parquet(str(source))
    events = epochs.event_stream(spark, str(source))
    digests = epochs.digest_stream(batch.withColumn("ts", F.col("ts").cast("timestamp")))
    store = digests.filter("ts < timestamp'2024-01-05'").select(F.lit(1).alias("ckpt_id"), F.lit(0).alias("rank"), "h")
    _finish(epochs.known_pages(epochs.digest_stream(events), store), tmp_path, "known")
    assert sorted(map(str, spark.table("known").collect())) == sorted(map(str, epochs.known_pages(digests, store).collect()))
    other = epochs.event_stream(spark, str(source))
    _finish(epochs.copies_across(epochs.digest_stream(events), epochs.digest_stream(other)), tmp_path, "copies")
    assert spark.table("copies").count() == epochs.copies_across(digests, digests).count() > 0
    for mode in ("complete", "update"):
        _finish(epochs.write_rate(events), tmp_path, mode, mode)
        assert {str(r["start"]): r["writes"] for r in spark.table(mode).collect()} == {str(r["start"]): r["writes"] for r in epochs.write_rate(batch).collect()}


def test_late_rows_are_counted(spark, tmp_path):
    source = tmp_path / "in"
    batch = tables.load(spark, SMALL, "events")
    early, rest = batch.filter("ts < timestamp_ntz'2024-01-02'"), batch.filter("ts >= timestamp_ntz'2024-01-02'")
    rest.coalesce(1).write.parquet(str(source))
    df = epochs.dirty_counts(epochs.event_stream(spark, str(source)))
    assert epochs.late_rows(_finish(df, tmp_path, "late", "update", "noop")) == 0
    early.coalesce(1).write.mode("append").parquet(str(source))
    # Rows are aggregated before the watermark drops them: one for each window and task.
    assert epochs.late_rows(_finish(df, tmp_path, "late", "update", "noop")) > 0


def test_adaptive_threshold(spark):
    """No more entries than save as much as asked; without the demand the configured threshold holds."""
    cfg = DedupConfig(n_ranks=8, page_size=256)
    pages = workloads.customer_pages(spark, SMALL, cfg)
    count = lambda **more: engine.checkpoint(pages, cfg, **more).popular
    whole, chosen = count().collect(), count(adaptive=2).collect()
    assert 0 < len(chosen) <= sum(r["c"] > 2 for r in whole) < len(whole)
    assert count(adaptive=1e9).count() == 0


def test_memory_and_bucketed_back_ends(spark):
    cfg = DedupConfig(n_ranks=4, page_size=256)
    pages = workloads.part_pages(spark, SMALL, cfg)
    held = writer.keep_in_memory(pages, engine.checkpoint(pages, cfg).manifest, "kept")
    back = {(r["rank"], r["page_no"], bytes(r["content"])) for r in restore.restore_pages(spark.table("kept_manifest"), spark.table("kept_store")).collect()}
    assert back == {(r["rank"], r["page_no"], bytes(r["content"])) for r in pages.collect()}
    writer.write_bucketed(spark.table("kept_store"), "kept_bucketed", 4)
    plan = spark.table("kept_bucketed").groupBy("h").count()._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning" not in plan
    for df in held:
        df.unpersist()
    spark.sql("DROP TABLE kept_bucketed")


def test_unfinished_checkpoints_are_refused(spark, tmp_path):
    cfg = DedupConfig(n_ranks=4, page_size=256)
    pages = workloads.part_pages(spark, SMALL, cfg)
    engine.write(pages, cfg, str(tmp_path))
    assert restore.restore(spark, str(tmp_path), 1).count() == pages.count()
    shutil.rmtree(tmp_path / writer.MARKS)
    with pytest.raises(ValueError, match="end"):
        restore.restore(spark, str(tmp_path), 1)


def test_rows_keep_their_numbers(spark):
    """However a scan is split, a row without a key has the same place; rows of no file need a key."""
    cfg = DedupConfig(n_ranks=4)
    place = lambda: sorted((r["obj"], r["page_no"], bytes(r["content"])) for r in workloads.lineitem_pages(spark, SMALL, cfg).collect())
    before, first = spark.conf.get("spark.sql.files.maxPartitionBytes"), place()
    try:
        spark.conf.set("spark.sql.files.maxPartitionBytes", "16k")
        assert place() == first and len({x[:2] for x in first}) == len(first)
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", before)
    with pytest.raises(ValueError, match="key"):
        paging.page_rows(spark.createDataFrame([(1,)], "a int"), cfg, ["a"], "a")


@pytest.mark.parametrize("t", [0, 1, 7, 50, 10_000])
def test_top_entries(spark, t):
    """Like a ranking of all entries, without one."""
    rng = np.random.default_rng(t)
    rows = [(k % 2, int(k % 3), bytes(rng.integers(0, 3, 3).astype(np.uint8)) + k.to_bytes(4, "big"), int(rng.integers(1, 4))) for k in range(300)]
    df = spark.createDataFrame(rows, "ckpt_id int, node int, h binary, c long")
    got = collective.top_entries(df, t, ("ckpt_id", "node"), F.col("node") == 2).collect()
    expected = []
    for g in {(r[0], r[1]) for r in rows}:
        own = sorted((r for r in rows if (r[0], r[1]) == g), key=lambda r: (-r[3], r[2]))
        expected += own if g[1] == 2 else own[:t]
    assert sorted((r["ckpt_id"], r["node"], bytes(r["h"]), r["c"]) for r in got) == sorted(expected)


def test_one_process_alone_is_not_broadcast(spark):
    top = collective.publish(spark.range(5), DedupConfig(n_ranks=1))
    assert "broadcast" not in top._jdf.queryExecution().logical().toString().lower()


def test_first_copies_are_not_broadcast(spark):
    """Small files can hold many pages, so the estimate of their size must not decide."""
    plan = methods.QUERIES["workload_best_case_small_threshold"](spark, SMALL)._jdf.queryExecution().executedPlan().toString().splitlines()
    joins = [line for line in plan if "Join" in line and "page_no" in line]
    assert len(joins) == 2 and all("SortMergeJoin" in line for line in joins)


def test_best_case_joins_are_merged_and_nothing_is_cut(spark, duck, monkeypatch):
    """The popular set holds all pages here: no broadcast, also for one process, and no threshold below their number."""
    monkeypatch.setattr(methods, "C8", methods.C8.but(threshold=50))
    df = methods.QUERIES["workload_best_case"](spark, SMALL)
    joins = [line for line in df._jdf.queryExecution().executedPlan().toString().splitlines() if "Join" in line and ("page_no" in line or "[h#" in line)]
    assert len(joins) == 10 and all("SortMergeJoin" in line for line in joins)
    assert sorted(map(tuple, df.collect())) == sorted(duck.sql(methods.ORACLES["workload_best_case"]).fetchall())


def test_digests_against_libraries(spark):
    rows = [b"", b"a", "\u00e9\U0001f600".encode(), b"x" * 5000]
    df = spark.createDataFrame([(r,) for r in rows], "content binary")
    got = {fn: [bytes(r[0]) for r in df.select(digest(F.col("content"), fn)).collect()] for fn in ("sha512", "crc32", "xxhash64")}
    assert got["sha512"] == [hashlib.sha512(r).digest() for r in rows]
    assert [int.from_bytes(x, "big") for x in got["crc32"]] == [zlib.crc32(r) for r in rows]
    assert [int.from_bytes(x, "big") for x in got["xxhash64"]] == [xxhash.xxh64(r, seed=42).intdigest() for r in rows]


def test_sketches_keep_their_bounds(spark):
    """Distinct counts within 5 %, count-min never under the truth, popular items and percentiles of the whole."""
    from pagefold.plans import relational

    q = relational.QUERIES
    assert all(abs(r["about"] - r["exactly"]) <= 0.05 * r["exactly"] for r in q["agg_approx_distinct"](spark, SMALL).collect())
    pages = with_digest(workloads.document_pages(spark, SMALL, DedupConfig(page_size=256)))
    e = collective.leaf_entries(local.local_hashes(pages))
    truth = {bytes(r["h"]): r["c"] for r in e.groupBy("h").agg(F.sum("c").alias("c")).collect()}
    about = {bytes(r["h"]): r["about"] for r in collective.estimated_counts(e.select("h").distinct(), collective.count_min(e)).collect()}
    assert about.keys() == truth.keys() and all(about[h] >= truth[h] for h in truth) and sum(about[h] == truth[h] for h in truth) > 0.9 * len(truth)
    sizes = sorted(r["n_bytes"] for r in pages.collect())
    assert list(q["agg_approx_percentile"](spark, SMALL).first()["sizes"]) == [sizes[max(0, -(-len(sizes) * p // 10) - 1)] for p in (1, 5, 9)]


def test_normalise_page(spark):
    df = spark.createDataFrame([("e\u0301 \r\nb\t\rc  ",), (None,), ("",)], "text string")
    assert [r[0] for r in df.select(sqlfunctions.normalise_page("text")).collect()] == ["\u00e9\nb\nc", None, ""]


def test_fixture_numbers(spark):
    """Stored pages that were worked out beforehand with another model, on sf0.01."""
    base = SMALL.replace("sf0.001", "sf0.01")
    rows = lambda name: {r["setting"]: (r["total_pages"], r["max_pages"]) for r in methods.QUERIES[name](spark, base).collect()}
    assert rows("workload_threshold_sweep") == {"T=16": (2288, 286), "T=64": (1952, 244), "T=150": (1350, 169), "T=300": (300, 38)}
    assert rows("workload_best_case_small_threshold")["T=500"] == (12_500, 1563)
    assert rows("workload_threshold_sweep_documents") == {"T=16": (9925, 1425), "T=64": (9875, 1415), "T=256": (9831, 1409), "T=1024": (9734, 1377), "T=4096": (9448, 1276)}
    assert rows("workload_weak_scaling") == {"n=1": (20, 20), "n=2": (22, 11), "n=4": (24, 7), "n=8": (27, 4)}
