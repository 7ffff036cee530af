"""Queries of the methods, baselines and measures, each with SQL for comparison."""

from __future__ import annotations

from pyspark.sql import functions as F

from pagefold.functions import hashing
from pagefold.functions.hashing import text_of, with_digest
from pagefold.model import DedupConfig
from pagefold.operators import baselines, collective, local, metrics, references, restore
from pagefold.plans import engine, sqltext as t, workloads as w
from pagefold.session import shared_path
from pagefold.sources import paging, tables, writer

QUERIES: dict = {}
ORACLES: dict = {}
C8 = DedupConfig(page_size=256)


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def shown(df):
    return df.withColumn("h", text_of("h"))


def dp(s, d):
    return with_digest(w.document_pages(s, d, C8))


def lp(s, d):
    return with_digest(w.lineitem_pages(s, d, C8))


def pp(s, d, n=8):
    return with_digest(w.part_pages(s, d, C8.but(n_ranks=n)))


def cp(s, d, n=8):
    return with_digest(w.customer_pages(s, d, C8.but(n_ranks=n)))


def sg(s, d):
    return w.state_grid(s, d, C8)


def ref_pp(s, d):
    return engine.checkpoint(w.part_pages(s, d, C8), C8.but(threshold=1000)).manifest


def entries(digests):
    return collective.leaf_entries(local.local_hashes(digests))


# Paging and digests


@query(f"WITH {t.DP} SELECT obj AS doc_id, rank, page_no, n_bytes, h FROM dp")
def page_split_documents(s, d):
    return shown(dp(s, d)).select(F.col("obj").alias("doc_id"), "rank", "page_no", "n_bytes", "h")


@query(f"WITH {t.pages_of('pages', 'page_id', 'html', name='hp')} SELECT obj AS page_id, rank, page_no, n_bytes, h FROM hp")
def page_split_pages(s, d):
    return shown(with_digest(w.html_pages(s, d, C8))).select(F.col("obj").alias("page_id"), "rank", "page_no", "n_bytes", "h")


@query(f"WITH {t.LP} SELECT rank, count(*) AS pages, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM lp GROUP BY rank")
def page_rows_lineitem(s, d):
    return w.lineitem_pages(s, d, C8).groupBy("rank").agg(F.count("*").alias("pages"), F.sum("n_bytes").alias("bytes"))


@query("SELECT rank, count(*) AS lines, count(DISTINCT l) AS distinct_lines FROM (SELECT CAST(doc_id % 8 AS INTEGER) AS rank, unnest(string_split(text, chr(10))) AS l FROM documents) WHERE l <> '' GROUP BY rank")
def page_lines_documents(s, d):
    p = with_digest(paging.page_lines(tables.load(s, d, "documents"), C8, "text", "doc_id"))
    return p.groupBy("rank").agg(F.count("*").alias("lines"), F.count_distinct("h").alias("distinct_lines"))


@query(" UNION ALL ".join(f"SELECT CAST({p} AS BIGINT) AS page_size, count(*) AS pages, count(DISTINCT CAST(rank AS VARCHAR) || h) AS local_unique, count(DISTINCT h) AS global_unique FROM (WITH {t.pages_of('documents', 'doc_id', 'text', p)} SELECT * FROM dp)" for p in (64, 256, 1024, 4096)))
def page_size_sweep(s, d):
    return w.page_size_sweep(s, d)


@query("SELECT CAST(vec_id % 8 AS INTEGER) AS rank, count(*) AS pages, count(DISTINCT x) AS distinct_pages FROM (SELECT vec_id, embedding[16 * i + 1:16 * i + 16] AS x FROM (SELECT vec_id, embedding, unnest(range(0, (len(embedding) + 15) // 16)) AS i FROM embeddings)) GROUP BY 1")
def page_vectors(s, d):
    p = with_digest(paging.page_array(tables.load(s, d, "embeddings"), C8, "embedding", "vec_id", 16))
    return p.groupBy("rank").agg(F.count("*").alias("pages"), F.count_distinct("h").alias("distinct_pages"))


def _digest(fn, sql):
    def run(s, d):
        x = tables.load(s, d, "documents", ["doc_id", "text"])
        return x.select("doc_id", text_of(hashing.digest(F.encode("text", "UTF-8"), fn)).alias("h"))

    run.__name__ = f"digest_{fn}"
    query(f"SELECT doc_id, {sql}(text) AS h FROM documents" if sql else None)(run)


for _fn, _sql in (("sha1", "sha1"), ("md5", "md5"), ("sha256", "sha256"), ("sha512", None), ("crc32", None), ("xxhash64", None)):
    _digest(_fn, _sql)


# Local stage


@query(f"WITH {t.DP} SELECT DISTINCT rank, h FROM dp")
def local_hashes(s, d):
    return shown(local.local_hashes(dp(s, d))).select("rank", "h")


@query(f"WITH {t.pp()} SELECT rank, page_no, h, CASE WHEN page_no <> min(page_no) OVER (PARTITION BY rank, h) THEN rank END AS ref_rank FROM pp")
def local_refs(s, d):
    return shown(local.local_dedup(pp(s, d))).select("rank", "page_no", "h", "ref_rank")


@query(f"WITH {t.DP} SELECT rank, count(*) AS pages, count(DISTINCT h) AS unique_pages FROM dp GROUP BY rank")
def local_unique(s, d):
    return local.local_dedup(dp(s, d)).groupBy("rank").agg(F.count("*").alias("pages"), F.count_if(F.col("ref_rank").isNull()).alias("unique_pages"))


@query(f"WITH {t.cp()} SELECT DISTINCT h, CAST(1 AS BIGINT) AS c, rank AS owner FROM cp")
def leaf_entries(s, d):
    return shown(entries(cp(s, d))).select("h", "c", "owner")


# Merging


def _two(name: str, n_sql: str, run, threshold=1000):
    run.__name__ = name
    query(f"WITH RECURSIVE {t.pp(2)},\n{t.leaves('pp')},\n{t.tree(2, threshold)} {n_sql}")(run)


_two("merge_two_ranks", "SELECT h, c, owner FROM top", lambda s, d: shown(collective.collective_reduce(entries(pp(s, d, 2)), C8.but(n_ranks=2, threshold=1000))).select("h", "c", "owner"))
_two("merge_closed_form", "SELECT h, c, owner FROM top", lambda s, d: shown(collective.two_leaf_owners(*_sides(pp(s, d, 2)), C8.but(n_ranks=2, threshold=1000))).select("h", "c", "owner"))
_two("merge_truncate", "SELECT h, c FROM top", lambda s, d: shown(collective.collective_reduce(entries(pp(s, d, 2)), C8.but(n_ranks=2, threshold=50))).select("h", "c"), 50)


def _sides(digests):
    e = entries(digests)
    return e.filter("node = 0"), e.filter("node = 1")


@query(f"WITH {t.pp(2)}, e AS (SELECT DISTINCT rank, h FROM pp) SELECT CASE rank WHEN 0 THEN 'left' ELSE 'right' END AS side, count(*) AS entries FROM e WHERE NOT EXISTS (SELECT 1 FROM e o WHERE o.h = e.h AND o.rank <> e.rank) GROUP BY rank")
def merge_singles(s, d):
    """Entries that one side alone has keep its count and owner in the merge."""
    single = collective.collective_reduce(entries(pp(s, d, 2)), C8.but(n_ranks=2)).filter("c = 1")
    return single.groupBy(F.when(F.col("owner") == 0, "left").otherwise("right").alias("side")).agg(F.count("*").alias("entries"))


@query(f"WITH {t.pp(2)} SELECT h, CAST(2 AS BIGINT) AS c FROM pp GROUP BY h HAVING count(DISTINCT rank) = 2")
def merge_shared(s, d):
    """Entries of both sides add their counts in the merge."""
    return shown(collective.collective_reduce(entries(pp(s, d, 2)), C8.but(n_ranks=2)).filter("c > 1").select("h", "c"))


@query(f"WITH RECURSIVE {t.cp(2)},\n{t.leaves('cp')},\n{t.tree(2, 1000)} SELECT h, c, owner FROM top")
def merge_fold_catalyst(s, d):
    return shown(collective.merge_fold(*_sides(cp(s, d, 2)), C8.but(n_ranks=2, threshold=1000)))


# Collective stage


@query(f"WITH RECURSIVE {t.LP},\n{t.leaves('lp')},\n{t.tree(8, 64)} SELECT h, c, owner FROM top")
def popular_set_lineitem(s, d):
    return shown(collective.collective_reduce(entries(lp(s, d)), C8.but(threshold=64))).select("h", "c", "owner")


@query(f"WITH RECURSIVE {t.DP},\n{t.leaves('dp')},\n{t.tree(8, 256)} SELECT h, c, owner FROM top")
def popular_set_documents(s, d):
    """Every entry takes part: single ones weigh on their owners' load and compete in each truncation."""
    return shown(collective.collective_reduce(entries(dp(s, d)), C8.but(threshold=256))).select("h", "c", "owner")


@query(f"WITH RECURSIVE {t.cp(5)},\n{t.leaves('cp')},\n{t.tree(5, 100)} SELECT h, c, owner FROM top")
def popular_set_odd_ranks(s, d):
    return shown(collective.collective_reduce(entries(cp(s, d, 5)), C8.but(n_ranks=5, threshold=100))).select("h", "c", "owner")


@query(f"WITH {t.DP},\n{t.leaves('dp')},\n{t.counts(8, 1024)} SELECT h, c FROM topc")
def popular_counts(s, d):
    return shown(collective.reduce_counts(entries(dp(s, d)), C8.but(threshold=1024))).select("h", "c")


@query(f"WITH {t.LP} SELECT h, count(DISTINCT rank) AS c FROM lp GROUP BY h")
def popular_exact(s, d):
    return shown(collective.collective_reduce(entries(lp(s, d)), C8)).select("h", "c")


@query(f"WITH {t.LP},\n{t.leaves('lp')},\n{t.counts(8, 150)} " + " UNION ALL ".join(f"SELECT {k} AS level, node, CAST(any_value(n_in) AS BIGINT) AS entries_in, count(*) AS entries_out FROM x{k} GROUP BY node" for k in (1, 2, 3)))
def reduce_trace(s, d):
    return collective.reduce_trace(entries(lp(s, d)), C8.but(threshold=150))


@query(f"{t.PPREF} SELECT rank, page_no, h, ref_rank FROM rf")
def final_refs(s, d):
    return shown(ref_pp(s, d)).select("rank", "page_no", "h", "ref_rank")


# Checkpoints and restart


@query(f"{t.PPREF} SELECT rank, count(*) AS pages, count(*) FILTER (WHERE ref_rank IS NULL) AS stored, count(*) FILTER (WHERE ref_rank = rank) AS self_refs, count(*) FILTER (WHERE ref_rank <> rank) AS remote_refs FROM rf GROUP BY rank")
def checkpoint_manifest(s, d):
    m = ref_pp(s, d)
    return m.groupBy("rank").agg(F.count("*").alias("pages"), F.count_if("stored").alias("stored"), F.count_if(F.col("ref_rank") == F.col("rank")).alias("self_refs"), F.count_if(F.col("ref_rank") != F.col("rank")).alias("remote_refs"))


@query(f"{t.PPREF} SELECT rank, h, n_bytes FROM rf WHERE ref_rank IS NULL")
def checkpoint_store(s, d):
    path = shared_path(s, "checkpoint")
    engine.write(w.part_pages(s, d, C8), C8.but(threshold=1000), path)
    return shown(writer.read_store(s, path).select("rank", "h", F.octet_length("content").cast("long").alias("n_bytes")))


@query(f"{t.GRID} SELECT approach, total_pages, max_pages, avg_pages, total_bytes FROM sm")
def checkpoint_summary(s, d):
    cfg = C8.but(threshold=64)
    return w.compare(w.grid_approaches(s, d, cfg), cfg).select("approach", "total_pages", "max_pages", "avg_pages", "total_bytes")


@query("SELECT doc_id, sha1(text) AS h FROM documents WHERE text <> ''")
def restore_roundtrip(s, d):
    path = shared_path(s, "checkpoint")
    engine.write(w.document_pages(s, d, DedupConfig()), DedupConfig(threshold=1024), path)
    whole = restore.join_objects(restore.restore(s, path, 1))
    return whole.select(F.col("obj").alias("doc_id"), F.sha1("content").alias("h"))


@query(f"WITH {t.pp()} SELECT page_no, h FROM pp WHERE rank = 3")
def restore_one_rank(s, d):
    path = shared_path(s, "checkpoint")
    engine.write(w.part_pages(s, d, C8), C8.but(threshold=1000), path)
    return restore.restore(s, path, 1, [3]).select("page_no", F.sha1("content").alias("h"))


@query(f"WITH {t.SG} SELECT page_no, content FROM (SELECT s.*, row_number() OVER (PARTITION BY page_no ORDER BY ckpt_id DESC) AS q FROM (SELECT * FROM sg WHERE ckpt_id = 0 UNION ALL SELECT sg.* FROM sg JOIN wr USING (ckpt_id, rank, page_no)) s) WHERE q = 1")
def restore_incremental(s, d):
    grid = sg(s, d)
    dirty = baselines.dirty_tracking(grid, w.grid_writes(s, d, C8))
    new = restore.restore_incremental(grid.filter("ckpt_id = 0").unionByName(dirty), ["rank", "page_no"], 2)
    return new.select("page_no", F.decode("content", "UTF-8").alias("content"))


# Collisions


@query("SELECT people, round(1 - exp(sum(ln(1 - (people - 1) / 365.0)) OVER (ORDER BY people)), 6) AS p FROM (SELECT unnest(range(1, 61)) AS people)")
def birthday_365(s, d):
    return hashing.birthday(s, 60, 365).select("people", F.round("p", 6).alias("p"))


@query("SELECT bits, round(0.5 * log10(-2 * ln(0.99)) + bits / 2.0 * log10(2.0), 6) AS pages_1pct_log10, round(CASE WHEN bits <= 64 THEN 0 ELSE 2 * log10(24400000000.0) - (bits + 1) * log10(2.0) END, 6) AS p_100tb_log10 FROM (SELECT unnest([32, 64, 128, 160, 256]) AS bits)")
def collision_table(s, d):
    import math

    rows = [(b, math.log10(hashing.pages_for_probability(0.01, b)), math.log10(hashing.birthday_approx(2.44e10, b))) for b in (32, 64, 128, 160, 256)]
    return s.createDataFrame([(b, round(x, 6), abs(round(p, 6)) if b <= 64 else round(p, 6)) for b, x, p in rows], "bits int, pages_1pct_log10 double, p_100tb_log10 double")


@query(f"WITH {t.DP} SELECT substr(h, 1, 3) AS short_h, count(DISTINCT h) AS distinct_contents FROM dp GROUP BY 1 HAVING count(DISTINCT h) > 1")
def collisions_truncated_hash(s, d):
    found = hashing.find_collisions(w.document_pages(s, d, C8), F.substring(F.sha1("content"), 1, 3))
    return found.select(F.col("h").alias("short_h"), F.col("contents").alias("distinct_contents"))


# What is protected, thresholds, time


@query(f"WITH {t.pages_of('documents', 'doc_id', 'text', where=chr(10) + chr(32) + 'WHERE lang = ' + chr(39) + 'en' + chr(39))} SELECT rank, count(*) AS pages FROM dp GROUP BY rank")
def protect_subset(s, d):
    return w.document_pages(s, d, C8, where="lang = 'en'").groupBy("rank").agg(F.count("*").alias("pages"))


@query("\nUNION ALL ".join(f"SELECT '{n}' AS region, count(*) AS pages, (SELECT count(*) FROM (SELECT DISTINCT * FROM {n})) AS distinct_pages FROM {n}" for n in tables.NAMES))
def protect_all_tables(s, d):
    return with_digest(paging.protect_all(s, d, C8)).groupBy("region").agg(F.count("*").alias("pages"), F.count_distinct("h").alias("distinct_pages"))


@query(f"WITH {t.LP}, f AS (SELECT h, count(DISTINCT rank) AS df FROM lp GROUP BY h), k AS (SELECT df, count(*) AS k FROM f GROUP BY df) SELECT CAST(sum(k) OVER (ORDER BY df DESC) AS BIGINT) AS t, CAST(sum(k * (df - 1)) OVER (ORDER BY df DESC) AS BIGINT) AS saved_pages FROM k")
def threshold_curve(s, d):
    return collective.threshold_curve(local.local_hashes(lp(s, d))).select("t", "saved_pages")


@query(f"WITH {t.SG} SELECT ckpt_id, count(*) FILTER (WHERE NOT EXISTS (SELECT 1 FROM sg o WHERE o.h = sg.h AND o.ckpt_id < sg.ckpt_id)) AS new_pages, count(*) FILTER (WHERE EXISTS (SELECT 1 FROM sg o WHERE o.h = sg.h AND o.ckpt_id < sg.ckpt_id)) AS past_pages FROM sg WHERE ckpt_id > 0 GROUP BY ckpt_id")
def temporal_dedup(s, d):
    digests = with_digest(sg(s, d))
    out = None
    for k in (1, 2):
        x = collective.temporal_filter(digests.filter(F.col("ckpt_id") == k), digests.filter(F.col("ckpt_id") < k))
        x = x.groupBy("ckpt_id").agg(F.count_if(F.col("ref_ckpt").isNull()).alias("new_pages"), F.count_if(F.col("ref_ckpt").isNotNull()).alias("past_pages"))
        out = x if out is None else out.unionByName(x)
    return out


# Baselines


@query(f"WITH {t.DP} SELECT rank, count(*) AS pages, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM dp GROUP BY rank")
def full_dump_per_rank(s, d):
    return metrics.per_rank(baselines.full_dump(dp(s, d)), C8)


@query(f"WITH {t.DP} SELECT rank, count(*) AS pages, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM (SELECT DISTINCT rank, h, n_bytes FROM dp) GROUP BY rank")
def local_only_per_rank(s, d):
    return metrics.per_rank(baselines.local_only(dp(s, d)), C8)


@query(f"WITH {t.DP} SELECT count(*) AS pages, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM (SELECT DISTINCT h, n_bytes FROM dp)")
def ideal_global(s, d):
    return baselines.ideal_global(dp(s, d)).agg(F.count("*").alias("pages"), F.sum("n_bytes").cast("long").alias("bytes"))


@query(f"WITH {t.SG} SELECT ckpt_id, rank, count(*) AS pages FROM wr GROUP BY ckpt_id, rank")
def dirty_per_rank(s, d):
    return baselines.dirty_tracking(with_digest(sg(s, d)), w.grid_writes(s, d, C8)).groupBy("ckpt_id", "rank").agg(F.count("*").alias("pages"))


@query(f"WITH {t.SG} SELECT a.ckpt_id, a.rank, count(*) AS pages FROM sg a JOIN sg b ON b.page_no = a.page_no AND b.ckpt_id = a.ckpt_id - 1 WHERE a.h <> b.h GROUP BY a.ckpt_id, a.rank")
def changed_pages(s, d):
    return baselines.changed_tracking(with_digest(sg(s, d))).groupBy("ckpt_id", "rank").agg(F.count("*").alias("pages"))


@query(f"WITH {t.DP}, o AS (SELECT rank, string_agg(hex(encode(text)), '' ORDER BY doc_id) AS x FROM (SELECT doc_id % 8 AS rank, doc_id, text FROM documents) GROUP BY rank), q AS (SELECT substr(x, i * 512 + 1, 512) AS c FROM (SELECT x, unnest(range(0, (length(x) + 511) // 512)) AS i FROM o)) SELECT 'aligned' AS layout, count(*) AS pages, count(DISTINCT h) AS distinct_pages FROM dp UNION ALL SELECT 'stream', count(*), count(DISTINCT c) FROM q")
def offline_misaligned(s, d):
    docs = tables.load(s, d, "documents", ["doc_id", "text"]).withColumn("rank", paging.rank_of("doc_id", 8))
    one = lambda x, name: x.agg(F.count("*").alias("pages"), F.count_distinct("h").alias("distinct_pages")).select(F.lit(name).alias("layout"), "pages", "distinct_pages")
    return one(dp(s, d), "aligned").unionByName(one(with_digest(baselines.offline_stream(docs, 256)), "stream"))


def _owned(policy):
    def run(s, d):
        top = w.popular(w.customer_pages(s, d, C8), C8.but(owner_policy=policy))
        return top.groupBy(F.col("owner").alias("rank")).agg(F.count("*").alias("owned"))

    return run


for _name, _policy, _sql in (
    ("owner_lowest", "lowest_rank", f"WITH {t.cp()} SELECT rank, count(*) AS owned FROM (SELECT h, min(rank) AS rank FROM cp GROUP BY h) GROUP BY rank"),
    ("owner_shared_first", "shared_first", f"WITH RECURSIVE {t.cp()},\n{t.leaves('cp')},\n{t.tree(8, t.BIG, shared_first=True)} SELECT owner AS rank, count(*) AS owned FROM top GROUP BY owner"),
    ("owner_hash_mod", "hash_mod", f"WITH {t.cp()} SELECT rank, count(*) AS owned FROM (SELECT rs[CAST(('0x' || substr(h, 1, 8)) AS BIGINT) % len(rs) + 1] AS rank FROM (SELECT h, list(DISTINCT rank ORDER BY rank) AS rs FROM cp GROUP BY h)) GROUP BY rank"),
    ("owner_least_load", "least_load", f"WITH RECURSIVE {t.cp()},\n{t.leaves('cp')},\n{t.tree(8, t.BIG)} SELECT owner AS rank, count(*) AS owned FROM top GROUP BY owner"),
    ("owner_post", "post", f"WITH RECURSIVE {t.cp()},\n{t.greedy('cp', 8, 'h')} SELECT CAST(rank AS INTEGER) AS rank, count(*) AS owned FROM gr GROUP BY 1"),
    ("owner_oracle_greedy", "oracle_greedy", f"WITH RECURSIVE {t.cp()},\n{t.greedy('cp', 8, 'len(rs), h')} SELECT CAST(rank AS INTEGER) AS rank, count(*) AS owned FROM gr GROUP BY 1"),
):
    _run = _owned(_policy)
    _run.__name__ = _name
    query(_sql)(_run)


# Measures


def _grid(s, d, by="rank", cfg=C8.but(threshold=64)):
    return w.compare(w.grid_approaches(s, d, cfg), cfg, by)


@query(f"{t.GRID} SELECT approach, max_pages, avg_pages, max_bytes, avg_bytes FROM sm")
def metric_avg_max(s, d):
    return _grid(s, d).select("approach", "max_pages", "avg_pages", "max_bytes", "avg_bytes")


@query(f"WITH RECURSIVE {t.approaches()},\n{t.summary('rank // 4', 2)} SELECT approach, total_pages, max_pages, avg_pages FROM sm")
def metric_per_host(s, d):
    return _grid(s, d, "host", C8.but(threshold=64, ranks_per_host=4)).select("approach", "total_pages", "max_pages", "avg_pages")


@query(f"{t.GRID} SELECT approach, round(1 - (SELECT total_pages FROM sm WHERE approach = 'collective') / total_pages, 6) AS saved FROM sm WHERE approach <> 'collective'")
def metric_reduction(s, d):
    return metrics.reduction_table(_grid(s, d))


@query(f"{t.GRID} SELECT approach, round(total_pages / (SELECT total_pages FROM sm WHERE approach = 'full'), 6) AS share FROM sm")
def metric_share(s, d):
    return metrics.share(_grid(s, d))


@query(f"{t.GRID} SELECT approach, round(max_pages - avg_pages, 6) AS gap, round(max_pages / avg_pages, 6) AS ratio FROM sm")
def metric_balance(s, d):
    return metrics.balance(_grid(s, d))


@query(f"WITH RECURSIVE {t.approaches()} SELECT f.n AS pages, CAST(20 * c.n + 24 * (f.n - c.n) AS BIGINT) AS meta_bytes FROM (SELECT count(*) AS n FROM st WHERE approach = 'full') f, (SELECT count(*) AS n FROM st WHERE approach = 'collective') c")
def metric_meta(s, d):
    return metrics.meta_bytes(engine.checkpoint(sg(s, d).filter("ckpt_id > 0"), C8.but(threshold=64)).manifest)


@query(f"WITH {t.DP},\n{t.leaves('dp')},\n{t.counts(8, 1024)}, f AS (SELECT h, count(*) AS df FROM e0 GROUP BY h), b AS (SELECT h, df FROM f ORDER BY df DESC, h LIMIT 1024) SELECT CAST(1024 AS BIGINT) AS t, round((SELECT count(*) FROM b JOIN topc USING (h)) / (SELECT count(*) FROM b), 6) AS recall, CAST((SELECT sum(df - c) FROM topc JOIN f USING (h)) AS BIGINT) AS count_error, CAST((SELECT sum(df - 1) FROM b) - (SELECT sum(df - 1) FROM topc JOIN f USING (h)) AS BIGINT) AS lost_pages")
def topk_accuracy(s, d):
    hashes = local.local_hashes(dp(s, d))
    return metrics.topk_accuracy(hashes, collective.collective_reduce(collective.leaf_entries(hashes), C8.but(threshold=1024)), 1024)


@query(f"WITH {t.SG}, p AS (SELECT ckpt_id, rank, h, count(*) AS k FROM sg WHERE ckpt_id > 0 GROUP BY ALL), x AS (SELECT *, min(ckpt_id) OVER (PARTITION BY h) AS fc, min(rank) OVER (PARTITION BY h, ckpt_id) AS fr FROM p) SELECT class, CAST(sum(n) AS BIGINT) AS pages FROM (SELECT CASE WHEN ckpt_id > fc THEN 'over_time' WHEN rank > fr THEN 'across_ranks' ELSE 'unique' END AS class, 1 AS n FROM x UNION ALL SELECT 'within_rank', k - 1 FROM x) GROUP BY class")
def dup_origin(s, d):
    return metrics.dup_origin(with_digest(sg(s, d)).filter("ckpt_id > 0"))


# Workloads


HASHES = ("sha1", "sha256", "sha512", "md5", "xxhash64")


@query(f"SELECT fn, k.* FROM (SELECT unnest({list(HASHES)}) AS fn), (SELECT (SELECT count(*) FROM (SELECT DISTINCT rank, b FROM x)) AS local_unique, (SELECT count(DISTINCT b) FROM x) AS global_unique FROM (SELECT 1)) k".replace("SELECT fn", "WITH x AS (SELECT doc_id % 8 AS rank, encode(text)[i * 256 + 1:(i + 1) * 256] AS b FROM (SELECT *, unnest(range(0, (octet_length(encode(text)) + 255) // 256)) AS i FROM documents)) SELECT fn", 1))
def workload_hashes(s, d):
    """Every hash finds the same copies: unique pages in processes and in all, by contents themselves in the SQL."""
    out = None
    for fn in HASHES:
        held = local.local_hashes(with_digest(w.document_pages(s, d, C8), fn))
        row = held.agg(F.count("*").alias("local_unique"), F.count_distinct("h").alias("global_unique")).select(F.lit(fn).alias("fn"), "*")
        out = row if out is None else out.unionByName(row)
    return out


LOWEST = "top AS (SELECT CAST(0 AS BIGINT) AS node, h, count(*) AS c, min(o) AS owner FROM e0 GROUP BY h)"


@query(t.settings(t.setting("rank", "cp", t.cp(), t.tree(8, t.BIG)), t.setting("host", "cp", t.cp(), t.tree(8, t.BIG, host=4))))
def host_load(s, d):
    return w.sweep(lambda c: w.customer_pages(s, d, c), {"rank": C8, "host": C8.but(load_scope="host", ranks_per_host=4)})


@query("SELECT 'n=' || n AS setting, count(*) * any_value(1) AS total_pages, CAST(ceil(count(*) / n) AS BIGINT) AS max_pages FROM part, (SELECT unnest([1, 2, 3, 8, 12]) AS n) GROUP BY n")
def workload_best_case(s, d):
    """As the SQL has it: each page is stored once at any number of pages, so no merge may cut."""
    return w.sweep(lambda c: w.shared_pages(s, d, c), {f"n={n}": C8.but(n_ranks=n, threshold=t.BIG) for n in (1, 2, 3, 8, 12)})


@query("SELECT 'T=' || t AS setting, count(*) AS total_pages, CAST(ceil(count(*) / 8.0) AS BIGINT) AS max_pages FROM events, (SELECT unnest([312, 625, 1250]) AS t) GROUP BY t")
def workload_worst_case(s, d):
    return w.sweep(lambda c: w.unique_pages(s, d, c), {f"T={k}": C8.but(threshold=k) for k in (312, 625, 1250)})


@query(t.settings(*(t.setting(f"T={k}", "lp", t.LP, t.tree(8, k)) for k in (16, 64, 150, 300))))
def workload_threshold_sweep(s, d):
    return w.sweep(lambda c: w.lineitem_pages(s, d, c), {f"T={k}": C8.but(threshold=k) for k in (16, 64, 150, 300)})


@query(t.settings(t.setting("least_load", "pp", t.pp(), t.tree(8, t.BIG), "policy"), t.setting("shared_first", "pp", t.pp(), t.tree(8, t.BIG, shared_first=True), "policy"), t.setting("lowest_rank", "pp", t.pp(), LOWEST, "policy")))
def workload_owner_policies(s, d):
    return w.stored_by_policy(w.part_pages(s, d, C8), C8)


@query(t.settings(*(t.setting(f"n={n}", "dp", t.pages_of("documents", "doc_id", "text", n=n), t.tree(n, 1024)) for n in (1, 2, 5, 8, 12, 24, 48))))
def workload_rank_scaling(s, d):
    """Processes on documents, 1 to 48."""
    return w.sweep(lambda c: w.document_pages(s, d, c), {f"n={n}": C8.but(n_ranks=n, threshold=1024) for n in (1, 2, 5, 8, 12, 24, 48)})


@query(t.settings(*(t.setting(f"T={k}", "dp", t.DP, t.tree(8, k)) for k in (16, 64, 256, 1024, 4096))))
def workload_threshold_sweep_documents(s, d):
    return w.sweep(lambda c: w.document_pages(s, d, c), {f"T={k}": C8.but(threshold=k) for k in (16, 64, 256, 1024, 4096)})


@query("WITH n AS (SELECT count(*) AS n FROM part) SELECT 'T=' || t AS setting, CAST(n + 7 * greatest(n - t, 0) AS BIGINT) AS total_pages, CAST(greatest(n - t, 0) + ceil(least(n, t) / 8.0) AS BIGINT) AS max_pages FROM n, (SELECT unnest([100, 500]) AS t)")
def workload_best_case_small_threshold(s, d):
    """Best case with fewer popular entries than pages: the rest is stored by all."""
    return w.sweep(lambda c: w.shared_pages(s, d, c), {f"T={k}": C8.but(threshold=k) for k in (100, 500)})


NEGATIVE = """WITH v AS (SELECT 'conversations' AS source, conv_id % 8 AS r FROM conversations WHERE octet_length(encode(text)) > 0 UNION ALL SELECT 'embeddings', vec_id % 8 FROM embeddings)
SELECT source, a AS approach, CAST(sum(k) AS BIGINT) AS total_pages, max(k) AS max_pages FROM (SELECT source, r, count(*) AS k FROM v GROUP BY ALL), (SELECT unnest(['full', 'local', 'collective']) AS a) GROUP BY ALL"""


@query(NEGATIVE)
def workload_no_duplicates(s, d):
    """Negative cases: texts of conversations and whole vectors have no copies, and nothing is saved."""
    out = None
    for source, pages in (("conversations", w.conversation_pages(s, d, C8)), ("embeddings", w.embedding_pages(s, d, C8))):
        digests = with_digest(pages)
        stored = {"full": digests, "local": baselines.local_only(digests), "collective": engine.checkpoint(pages, C8).manifest.filter("stored")}
        rows = w.compare(stored, C8).select(F.lit(source).alias("source"), "approach", "total_pages", "max_pages")
        out = rows if out is None else out.unionByName(rows)
    return out


@query(t.settings(*(t.setting(f"n={n}", "sg", t.grid_of(n), t.tree(n, 64)) for n in (1, 2, 4, 8))))
def workload_weak_scaling(s, d):
    """As many users for each process that the largest setting takes all of the table."""
    sizes = (1, 2, 4, 8)
    users = tables.load(s, d, "events", ["user_id"]).agg(F.max("user_id")).first()[0]
    per_rank = -(-((users or 0) + 1) // sizes[-1])
    return w.sweep(lambda c: w.state_grid(s, d, c, users_per_rank=per_rank).filter("ckpt_id = 2"), {f"n={n}": C8.but(n_ranks=n, threshold=64) for n in sizes})


@query(f"{t.PPREF} SELECT CASE WHEN ref_rank IS NULL THEN 'stored' WHEN ref_rank = rank THEN 'own' ELSE 'other' END AS class, count(*) AS pages, CAST(0 AS BIGINT) AS dangling FROM rf GROUP BY 1")
def dangling_references(s, d):
    """The manifest's pages by kind of reference, and how many of them point to contents that nobody stores."""
    manifest = ref_pp(s, d)
    kind = F.when(F.col("stored"), "stored").when(F.col("ref_rank") == F.col("rank"), "own").otherwise("other").alias("class")
    lost = restore.dangling(manifest).groupBy(kind).agg(F.count("*").alias("dangling"))
    return manifest.groupBy(kind).agg(F.count("*").alias("pages")).join(lost, "class", "left").na.fill(0, ["dangling"])


def refs_of(s, d):
    """(rank, page_no, h, ref_rank, n_bytes) of the part pages."""
    return references.manifest(ref_pp(s, d))
