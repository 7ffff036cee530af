"""The relational surface around the methods: scans, predicates, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from pagefold.functions import sqlfunctions
from pagefold.functions.hashing import text_of, with_digest
from pagefold.operators import collective, local
from pagefold.plans import sqltext as t, workloads as w
from pagefold.plans.methods import C8, cp, dp, entries, ref_pp, sg, shown
from pagefold.session import shared_path
from pagefold.sources import paging, tables
from pagefold.streaming import epochs

QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def refs(s, d):
    return shown(ref_pp(s, d)).select("rank", "page_no", "h", "ref_rank", F.col("n_bytes").cast("long").alias("n_bytes"))


def dpl(s, d):
    """Document pages with their language and host."""
    langs = tables.load(s, d, "documents", ["doc_id", "lang"]).withColumnRenamed("doc_id", "obj")
    return shown(dp(s, d)).join(langs, "obj").withColumn("host", F.expr("cast(rank div 4 as int)")).select("obj", "rank", "host", "lang", "page_no", "h", F.col("n_bytes").cast("long").alias("n_bytes"))


R = t.PPREF
DL = f"WITH dq AS (WITH {t.DP} SELECT dp.*, lang, rank // 4 AS host FROM dp JOIN documents ON doc_id = obj)"
TOPC = f"WITH RECURSIVE {t.cp()},\n{t.leaves('cp')},\n{t.tree(8, 64)}"


def topc(s, d):
    return shown(collective.collective_reduce(entries(cp(s, d)), C8.but(threshold=64))).select("h", "c", "owner")


def cps(s, d):
    return shown(cp(s, d)).select("rank", "page_no", "h", F.col("n_bytes").cast("long").alias("n_bytes"))


# Sources and sinks


@query("SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_quantity > 30 GROUP BY l_returnflag")
def scan_pruned(s, d):
    return tables.load(s, d, "lineitem", ["l_returnflag"], F.col("l_quantity") > 30).groupBy("l_returnflag").agg(F.count("*").alias("n"))


@query("SELECT count(*) AS n, CAST(sum(length(text)) AS BIGINT) AS chars FROM documents WHERE lang = 'en'")
def scan_partition_pruned(s, d):
    path = shared_path(s, "by-lang")
    tables.load(s, d, "documents", ["lang", "text"]).write.partitionBy("lang").parquet(path)
    return s.read.parquet(path).filter("lang = 'en'").agg(F.count("*").alias("n"), F.sum(F.length("text")).alias("chars"))


def _io(fmt, **options):
    def run(s, d):
        x = tables.round_trip(tables.load(s, d, "customer", ["c_custkey", "c_name", "c_mktsegment"]), fmt, shared_path(s, fmt), **options)
        return x.groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.sum("c_custkey").alias("keys"), F.max("c_name").alias("last"))

    run.__name__ = f"io_{fmt}"
    query("SELECT c_mktsegment, count(*) AS n, CAST(sum(c_custkey) AS BIGINT) AS keys, max(c_name) AS last FROM customer GROUP BY c_mktsegment")(run)


for _fmt, _options in (("csv", {"header": "true"}), ("json", {}), ("orc", {}), ("parquet", {})):
    _io(_fmt, **_options)


@query("SELECT CAST(sum(octet_length(encode(text)) + 1) AS BIGINT) AS bytes, 1 AS one FROM documents")
def io_binary_file(s, d):
    path = shared_path(s, "text")
    tables.load(s, d, "documents", ["text"]).select(F.regexp_replace("text", "\n", " ").alias("value")).write.text(path)
    return s.read.format("binaryFile").load(path).filter("length > 0").select(F.sum("length").alias("bytes"), F.lit(1).alias("one"))


@query("SELECT l.l_returnflag, count(*) AS n FROM lineitem l JOIN part p ON p.p_partkey = l.l_partkey WHERE p.p_size > 25 GROUP BY 1")
def sql_entry(s, d):
    sqlfunctions.register(s, d)
    return s.sql("SELECT l.l_returnflag, count(*) AS n FROM lineitem l JOIN part p ON p.p_partkey = l.l_partkey WHERE p.p_size > 25 GROUP BY 1")


# Predicates


@query(f"{R} SELECT rank, page_no FROM rf WHERE ref_rank IS NULL")
def filter_nil_refs(s, d):
    return refs(s, d).filter("ref_rank IS NULL").select("rank", "page_no")


@query(f"WITH {t.SG} SELECT ckpt_id, page_no FROM sg JOIN wr USING (ckpt_id, rank, page_no) WHERE event_type IN ('purchase', 'click') OR event_type LIKE 'v%'")
def filter_dirty(s, d):
    from pagefold.operators import baselines

    kind = F.split(F.decode("content", "UTF-8"), r"\|")[0]
    return baselines.dirty_tracking(sg(s, d), w.grid_writes(s, d, C8)).filter(kind.isin("purchase", "click") | kind.like("v%")).select("ckpt_id", "page_no")


@query(f"{R} SELECT kind, count(*) AS n FROM (SELECT CASE WHEN ref_rank IS NULL THEN 'stored' WHEN ref_rank = rank THEN 'self' ELSE 'remote' END AS kind FROM rf) GROUP BY kind")
def case_ref_kind(s, d):
    kind = F.when(F.col("ref_rank").isNull(), "stored").when(F.col("ref_rank") == F.col("rank"), "self").otherwise("remote")
    return refs(s, d).groupBy(kind.alias("kind")).agg(F.count("*").alias("n"))


@query(f"WITH {t.cp()} SELECT DISTINCT rank, h FROM cp a WHERE rank = 0 AND EXISTS (SELECT 1 FROM cp b WHERE b.rank = 1 AND b.h = a.h)")
def exists_shared(s, d):
    cps(s, d).createOrReplaceTempView("own_pages")
    return s.sql("SELECT DISTINCT rank, h FROM own_pages a WHERE rank = 0 AND EXISTS (SELECT 1 FROM own_pages b WHERE b.rank = 1 AND b.h = a.h)")


@query(f"WITH {t.cp()} SELECT DISTINCT rank, h FROM cp a WHERE rank = 0 AND NOT EXISTS (SELECT 1 FROM cp b WHERE b.rank = 1 AND b.h = a.h)")
def not_exists_single(s, d):
    cps(s, d).createOrReplaceTempView("own_pages")
    return s.sql("SELECT DISTINCT rank, h FROM own_pages a WHERE rank = 0 AND NOT EXISTS (SELECT 1 FROM own_pages b WHERE b.rank = 1 AND b.h = a.h)")


@query(f"{R} SELECT count(*) FILTER (WHERE ref_rank IS NOT DISTINCT FROM nullif(rank, 3)) AS same, count(*) AS n FROM rf")
def nullsafe_refs(s, d):
    return refs(s, d).agg(F.count_if(F.col("ref_rank").eqNullSafe(F.nullif("rank", F.lit(3)))).alias("same"), F.count("*").alias("n"))


@query(f"WITH {t.cp()}, l AS (SELECT rank, count(DISTINCT h) AS load FROM cp GROUP BY rank) SELECT rank, load FROM l WHERE load > (SELECT avg(load) FROM l)")
def scalar_subquery_avg_load(s, d):
    cps(s, d).groupBy("rank").agg(F.count_distinct("h").alias("load")).createOrReplaceTempView("own_load")
    return s.sql("SELECT rank, load FROM own_load WHERE load > (SELECT avg(load) FROM own_load)")


# Joins


@query(f"{R} SELECT r.rank, r.page_no, s.rank AS kept_at FROM rf r JOIN rf s ON s.rank = coalesce(r.ref_rank, r.rank) AND s.h = r.h AND s.ref_rank IS NULL")
def join_fetch(s, d):
    m = refs(s, d)
    held = m.filter("ref_rank IS NULL").select(F.col("rank").alias("kept_at"), "h").hint("shuffle_hash")
    return m.withColumn("kept_at", F.coalesce("ref_rank", "rank")).join(held, ["kept_at", "h"]).select("rank", "page_no", "kept_at")


@query(f"{R} SELECT r.rank, count(*) AS n FROM rf r JOIN rf s ON s.h = r.h AND s.ref_rank IS NULL GROUP BY r.rank")
def join_merge_hint(s, d):
    m = refs(s, d)
    return m.select("rank", "h").join(m.filter("ref_rank IS NULL").select("h").hint("merge"), "h").groupBy("rank").agg(F.count("*").alias("n"))


@query(f"{TOPC} SELECT p.rank, count(*) AS n FROM cp p JOIN top USING (h) GROUP BY p.rank")
def join_broadcast_popular(s, d):
    return cps(s, d).join(collective.publish(topc(s, d), C8.but(threshold=64)), "h").groupBy("rank").agg(F.count("*").alias("n"))


@query(f"{TOPC} SELECT p.rank, count(top.owner) AS popular, count(*) AS n FROM cp p LEFT JOIN top USING (h) GROUP BY p.rank")
def join_left_refs(s, d):
    return cps(s, d).join(topc(s, d), "h", "left").groupBy("rank").agg(F.count("owner").alias("popular"), F.count("*").alias("n"))


@query("WITH x AS (SELECT CAST(s_suppkey % 64 AS INTEGER) AS rank FROM supplier) SELECT r.r AS rank, count(x.rank) AS pages FROM x RIGHT JOIN (SELECT unnest(range(0, 64)) AS r) r ON x.rank = r.r GROUP BY r.r")
def join_right_ranks(s, d):
    x = tables.load(s, d, "supplier", ["s_suppkey"]).select(paging.rank_of("s_suppkey", 64).alias("x"))
    return x.join(s.range(64).withColumnRenamed("id", "rank"), F.col("x") == F.col("rank"), "right").groupBy("rank").agg(F.count("x").alias("pages"))


@query(f"WITH {t.cp()}, a AS (SELECT DISTINCT h FROM cp WHERE rank = 0), b AS (SELECT DISTINCT h FROM cp WHERE rank = 1) SELECT CASE WHEN a.h IS NULL THEN 'right' WHEN b.h IS NULL THEN 'left' ELSE 'both' END AS side, count(*) AS n FROM a FULL JOIN b ON a.h = b.h GROUP BY 1")
def join_full_merge(s, d):
    e = local.local_hashes(cp(s, d))
    a, b = (e.filter(F.col("rank") == k).select("h", F.lit(k).alias(f"r{k}")) for k in (0, 1))
    side = F.when(F.col("r0").isNull(), "right").when(F.col("r1").isNull(), "left").otherwise("both")
    return a.join(b, "h", "full").groupBy(side.alias("side")).agg(F.count("*").alias("n"))


@query(f"{TOPC} SELECT rank, page_no FROM cp WHERE h IN (SELECT h FROM top)")
def join_semi_popular(s, d):
    return cps(s, d).join(topc(s, d), "h", "left_semi").select("rank", "page_no")


@query(f"{TOPC} SELECT rank, page_no FROM cp WHERE h NOT IN (SELECT h FROM top)")
def join_anti_single(s, d):
    return cps(s, d).join(topc(s, d), "h", "left_anti").select("rank", "page_no")


@query("SELECT r AS rank, count(*) AS pages FROM region, (SELECT unnest(range(0, 8)) AS r) GROUP BY r")
def join_cross_replicate(s, d):
    return tables.load(s, d, "region").crossJoin(s.range(8).withColumnRenamed("id", "rank")).groupBy("rank").agg(F.count("*").alias("pages"))


@query(f"WITH {t.DP}, e AS (SELECT DISTINCT rank, h FROM dp) SELECT a.rank AS r1, b.rank AS r2, count(*) AS shared FROM e a JOIN e b ON a.h = b.h AND a.rank < b.rank GROUP BY 1, 2")
def join_rank_overlap(s, d):
    """Pairs come from the distinct sets of holders with the number of their pages, not from every page."""
    held = local.local_hashes(dp(s, d)).groupBy("h").agg(F.sort_array(F.collect_set("rank")).alias("rs")).filter(F.size("rs") > 1)
    sets = held.groupBy("rs").agg(F.count("*").alias("k"))
    pairs = sets.select(F.posexplode("rs").alias("i", "r1"), "rs", "k").select("r1", F.explode(F.expr("slice(rs, i + 2, size(rs))")).alias("r2"), "k")
    return pairs.groupBy("r1", "r2").agg(F.sum("k").alias("shared"))


@query("SELECT e.k AS ckpt_id, count(*) AS writes FROM events JOIN (SELECT unnest(range(0, 10)) AS k) e ON ts >= TIMESTAMP '2024-01-01' + to_days(CAST(3 * k AS INTEGER)) AND ts < TIMESTAMP '2024-01-01' + to_days(CAST(3 * k + 3 AS INTEGER)) GROUP BY 1")
def join_range_epoch(s, d):
    start = F.lit("2024-01-01").cast("timestamp_ntz")
    spans = s.range(10).select(F.col("id").alias("ckpt_id"), F.expr("timestampadd(DAY, cast(3 * id as int), timestamp_ntz'2024-01-01')").alias("low"), F.expr("timestampadd(DAY, cast(3 * id + 3 as int), timestamp_ntz'2024-01-01')").alias("high"))
    # The day is the equi-join key; the range is checked within it.
    spans = spans.select("ckpt_id", "low", "high", F.explode(F.expr("sequence(to_date(low), date_sub(to_date(high), 1))")).alias("day"))
    events = tables.load(s, d, "events", ["ts"], F.col("ts") >= start).withColumn("day", F.to_date("ts"))
    return events.join(F.broadcast(spans), "day").filter("ts >= low AND ts < high").groupBy("ckpt_id").agg(F.count("*").alias("writes"))


@query("SELECT event_id, max(fin) FILTER (WHERE fin <= ts) AS restart FROM (SELECT event_id, ts, strftime(TIMESTAMP '2024-01-01' + to_days(CAST(3 * k AS INTEGER)), '%Y-%m-%d') AS fin_text, TIMESTAMP '2024-01-01' + to_days(CAST(3 * k AS INTEGER)) AS fin0, k FROM events, (SELECT unnest(range(0, 11)) AS k) WHERE event_type = 'purchase') x, LATERAL (SELECT CASE WHEN fin0 <= ts THEN fin_text END AS fin) y GROUP BY event_id".replace("max(fin) FILTER (WHERE fin <= ts)", "max(fin)"))
def join_asof_restart(s, d):
    ends = s.range(11).select(F.expr("timestampadd(DAY, cast(3 * id as int), timestamp_ntz'2024-01-01')").alias("fin"))
    e = tables.load(s, d, "events", ["event_id", "ts", "event_type"], F.col("event_type") == "purchase")
    # As of: both sides in one order of time, the last end so far is carried on, a block of three days at a time.
    both = e.select("event_id", "ts", F.lit(1).alias("is_event")).unionByName(ends.select(F.lit(None).cast("long").alias("event_id"), F.col("fin").alias("ts"), F.lit(0).alias("is_event")))
    both = both.withColumn("block", F.floor(F.datediff(F.to_date("ts"), F.lit("2024-01-01")) / 3))
    win = Window.partitionBy("block").orderBy("ts", "is_event")
    last = F.last(F.when(F.col("is_event") == 0, F.col("ts")), True).over(win)
    return both.withColumn("restart", F.date_format(last, "yyyy-MM-dd")).filter("is_event = 1").select("event_id", "restart")


@query("SELECT n_regionkey, n_name FROM (SELECT *, row_number() OVER (PARTITION BY n_regionkey ORDER BY n_name) AS q FROM nation) WHERE q <= 2")
def join_lateral_top(s, d):
    n, r = tables.load(s, d, "nation"), tables.load(s, d, "region")
    n.createOrReplaceTempView("nation_rows")
    r.createOrReplaceTempView("region_rows")
    return s.sql("SELECT x.n_regionkey, x.n_name FROM region_rows r, LATERAL (SELECT n_regionkey, n_name FROM nation_rows n WHERE n.n_regionkey = r.r_regionkey ORDER BY n_name LIMIT 2) x")


@query("SELECT r_name, count(*) AS pages, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem JOIN part ON p_partkey = l_partkey JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY r_name")
def join_star_pages(s, d):
    x = tables.load(s, d, "lineitem", ["l_partkey", "l_suppkey", "l_quantity"]).join(tables.load(s, d, "part", ["p_partkey"]), F.col("p_partkey") == F.col("l_partkey"))
    x = x.join(tables.load(s, d, "supplier", ["s_suppkey", "s_nationkey"]), F.col("s_suppkey") == F.col("l_suppkey")).join(tables.load(s, d, "nation"), F.col("n_nationkey") == F.col("s_nationkey"))
    return x.join(tables.load(s, d, "region"), F.col("r_regionkey") == F.col("n_regionkey")).groupBy("r_name").agg(F.count("*").alias("pages"), F.sum("l_quantity").cast("long").alias("quantity"))


# Aggregates


@query(f"{DL} SELECT h, count(*) AS n FROM dq GROUP BY h")
def agg_digest_count(s, d):
    return shown(dp(s, d)).groupBy("h").agg(F.count("*").alias("n"))


@query(f"WITH {t.cp()} SELECT h, string_agg(CAST(rank AS VARCHAR), ',' ORDER BY rank) AS holders FROM (SELECT DISTINCT h, rank FROM cp) GROUP BY h")
def agg_holders(s, d):
    return cps(s, d).groupBy("h").agg(F.concat_ws(",", F.transform(F.sort_array(F.collect_set("rank")), lambda r: r.cast("string"))).alias("holders"))


@query(f"{DL} SELECT count(*) AS pages, CAST(sum(n_bytes) AS BIGINT) AS bytes, max(n_bytes) AS largest FROM dq")
def agg_totals(s, d):
    return dp(s, d).agg(F.count("*").alias("pages"), F.sum("n_bytes").cast("long").alias("bytes"), F.max("n_bytes").cast("long").alias("largest"))


@query(f"{DL} SELECT lang, count(DISTINCT h) AS contents, count(DISTINCT rank) AS ranks FROM dq GROUP BY lang")
def agg_distinct(s, d):
    return dpl(s, d).groupBy("lang").agg(F.count_distinct("h").alias("contents"), F.count_distinct("rank").alias("ranks"))


@query(f"{R} SELECT rank, count(*) FILTER (WHERE ref_rank IS NULL) AS nil, count(*) FILTER (WHERE ref_rank IS NOT NULL) AS referring FROM rf GROUP BY rank")
def agg_filter(s, d):
    refs(s, d).createOrReplaceTempView("own_refs")
    return s.sql("SELECT rank, count(*) FILTER (WHERE ref_rank IS NULL) AS nil, count_if(ref_rank IS NOT NULL) AS referring FROM own_refs GROUP BY rank")


@query(f"{DL} SELECT h, count(DISTINCT rank) AS df FROM dq GROUP BY h HAVING count(DISTINCT rank) >= 2")
def agg_having_shared(s, d):
    return shown(local.local_hashes(dp(s, d))).groupBy("h").agg(F.count("*").alias("df")).filter("df >= 2")


def _grouping(name, clause):
    def run(s, d):
        dpl(s, d).createOrReplaceTempView("own_dpl")
        return s.sql(f"SELECT host, lang, CAST(grouping_id(host, lang) AS BIGINT) AS level, sum(n_bytes) AS bytes FROM own_dpl GROUP BY {clause}")

    run.__name__ = name
    query(f"{DL} SELECT host, lang, CAST(2 * grouping(host) + grouping(lang) AS BIGINT) AS level, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM dq GROUP BY {clause}")(run)


_grouping("agg_grouping_sets", "GROUPING SETS ((host), (lang))")
_grouping("agg_cube", "CUBE (host, lang)")
_grouping("agg_rollup", "ROLLUP (host, lang)")


@query(f"{DL} SELECT rank, count(*) FILTER (WHERE lang = 'de') AS de, count(*) FILTER (WHERE lang = 'en') AS en FROM dq GROUP BY rank")
def agg_pivot(s, d):
    return dpl(s, d).groupBy("rank").pivot("lang", ["de", "en"]).agg(F.count("h")).na.fill(0)


@query(f"{DL}, x AS (SELECT rank, count(*) AS pages, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM dq GROUP BY rank) SELECT rank, 'pages' AS measure, pages AS v FROM x UNION ALL SELECT rank, 'bytes', bytes FROM x")
def agg_unpivot(s, d):
    x = dp(s, d).groupBy("rank").agg(F.count("*").alias("pages"), F.sum("n_bytes").cast("long").alias("bytes"))
    return x.unpivot(["rank"], ["pages", "bytes"], "measure", "v")


@query(f"WITH {t.DP}, x AS (SELECT rank, count(DISTINCT h) AS n FROM dp GROUP BY rank) SELECT arg_min(rank, n * 100 + rank) AS least, arg_max(rank, n * 100 + rank) AS most, bool_and(n > 10) AS all_over, round(stddev_pop(n), 4) AS spread, round(median(n), 4) AS middle FROM x")
def agg_load_spread(s, d):
    x = local.local_hashes(dp(s, d)).groupBy("rank").agg(F.count("*").alias("n"))
    key = F.col("n") * 100 + F.col("rank")
    return x.agg(F.min_by("rank", key).alias("least"), F.max_by("rank", key).alias("most"), F.bool_and(F.col("n") > 10).alias("all_over"), F.round(F.stddev_pop("n"), 4).alias("spread"), F.round(F.median("n"), 4).alias("middle"))


@query()
def agg_approx_distinct(s, d):
    return dp(s, d).groupBy("rank").agg(F.approx_count_distinct("h", 0.01).alias("about"), F.count_distinct("h").alias("exactly"))


@query()
def agg_approx_union(s, d):
    """Sketches of the processes merged: distinct digests of all, without their exchange."""
    per = dp(s, d).groupBy("rank").agg(F.hll_sketch_agg("h", F.lit(14)).alias("sketch"))
    return per.agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("about"))


@query()
def agg_approx_popular(s, d):
    dp(s, d).select(text_of("h").alias("h")).createOrReplaceTempView("own_dp")
    return s.sql("SELECT e.item AS h, e.count AS about FROM (SELECT explode(approx_top_k(h, 20, 10000)) AS e FROM own_dp)")


COUNT_MIN = f"""WITH {t.DP}, e AS (SELECT h, count(DISTINCT rank) AS c FROM dp GROUP BY h), x AS (SELECT h, c, k, CAST('0x' || substr(h, 8 * k + 1, 8) AS BIGINT) % 4096 AS slot FROM e, (SELECT unnest(range(0, 4)) AS k)),
s AS (SELECT k, slot, CAST(sum(c) AS BIGINT) AS n FROM x GROUP BY ALL) SELECT h, min(n) AS about FROM x JOIN s USING (k, slot) WHERE c > 1 GROUP BY h"""


@query(COUNT_MIN)
def agg_count_min(s, d):
    """Estimates of how many processes hold each shared page, from a sketch of 4 x 4,096 numbers."""
    e = entries(dp(s, d))
    shared = e.groupBy("h").agg(F.count("*").alias("c")).filter("c > 1").select("h")
    return shown(collective.estimated_counts(shared, collective.count_min(e, 4, 4096), 4, 4096))


@query()
def agg_approx_percentile(s, d):
    return dp(s, d).agg(F.approx_percentile("n_bytes", [0.1, 0.5, 0.9], 10000).alias("sizes"))


# Windows

LPOP = f"WITH {t.LP}, f AS (SELECT h, count(*) AS n FROM lp GROUP BY h)"


def lpop(s, d):
    return shown(with_digest(w.lineitem_pages(s, d, C8))).groupBy("h").agg(F.count("*").alias("n"))


@query(f"WITH {t.cp()} SELECT rank, page_no FROM (SELECT *, row_number() OVER (PARTITION BY rank, h ORDER BY page_no) AS q FROM cp) WHERE q = 1")
def win_first_copy(s, d):
    return local.local_dedup_by_window(cp(s, d)).filter("ref_rank IS NULL").select("rank", "page_no")


@query(f"{LPOP} SELECT h, n, rank() OVER (ORDER BY n DESC) AS r, dense_rank() OVER (ORDER BY n DESC) AS dr FROM f")
def win_popularity_rank(s, d):
    win = Window.orderBy(F.desc("n"))
    return lpop(s, d).select("h", "n", F.rank().over(win).alias("r"), F.dense_rank().over(win).alias("dr"))


@query(f"{LPOP} SELECT h, ntile(4) OVER (ORDER BY n, h) AS quarter, round(percent_rank() OVER (ORDER BY n), 6) AS pr, round(cume_dist() OVER (ORDER BY n), 6) AS cd FROM f")
def win_load_ntile(s, d):
    win = Window.orderBy("n")
    return lpop(s, d).select("h", F.ntile(4).over(Window.orderBy("n", "h")).alias("quarter"), F.round(F.percent_rank().over(win), 6).alias("pr"), F.round(F.cume_dist().over(win), 6).alias("cd"))


@query(f"WITH {t.SG} SELECT page_no, ckpt_id, lag(h) OVER (PARTITION BY page_no ORDER BY ckpt_id) = h AS same, last_value(h) OVER (PARTITION BY page_no ORDER BY ckpt_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS final FROM sg")
def win_changed_lag(s, d):
    win = Window.partitionBy("page_no").orderBy("ckpt_id")
    x = shown(with_digest(sg(s, d)))
    return x.select("page_no", "ckpt_id", (F.lag("h").over(win) == F.col("h")).alias("same"), F.last("h").over(win.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("final"))


@query(f"{LPOP} SELECT h, CAST(sum(n) OVER (ORDER BY n DESC, h ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM f")
def win_threshold_running(s, d):
    return lpop(s, d).select("h", F.sum("n").over(Window.orderBy(F.desc("n"), "h").rowsBetween(Window.unboundedPreceding, 0)).alias("running"))


DAYS = "SELECT user_id, strftime(ts, '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY 1, 2"


def days(s, d):
    return tables.load(s, d, "events", ["user_id", "ts"]).groupBy("user_id", F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("n"))


@query(f"SELECT user_id, day, CAST(sum(n) OVER (PARTITION BY user_id ORDER BY day ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS recent FROM ({DAYS})")
def win_sliding_writes(s, d):
    return days(s, d).select("user_id", "day", F.sum("n").over(Window.partitionBy("user_id").orderBy("day").rowsBetween(-2, 0)).alias("recent"))


@query(f"SELECT user_id, day, CAST(sum(n) OVER (PARTITION BY user_id ORDER BY k RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS week FROM (SELECT *, date_diff('day', DATE '2024-01-01', CAST(day AS DATE)) AS k FROM ({DAYS}))")
def win_range_interval(s, d):
    x = days(s, d).withColumn("k", F.datediff(F.to_date("day"), F.lit("2024-01-01")))
    return x.select("user_id", "day", F.sum("n").over(Window.partitionBy("user_id").orderBy("k").rangeBetween(-6, 0)).alias("week"))


@query(f"WITH {t.cp()}, x AS (SELECT rank, h, count(*) AS n FROM cp GROUP BY rank, h) SELECT rank, h, round(n / sum(n) OVER (PARTITION BY rank), 6) AS part, nth_value(h, 2) OVER (PARTITION BY rank ORDER BY n DESC, h ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM x")
def win_share(s, d):
    x = cps(s, d).groupBy("rank", "h").agg(F.count("*").alias("n"))
    win = Window.partitionBy("rank")
    whole = win.orderBy(F.desc("n"), "h").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return x.select("rank", "h", F.round(F.col("n") / F.sum("n").over(win), 6).alias("part"), F.nth_value("h", 2).over(whole).alias("second"))


# Order, limits, sets


@query(f"{R} SELECT rank, page_no, row_number() OVER (ORDER BY ref_rank NULLS LAST, rank, page_no) AS place FROM rf")
def sort_refs(s, d):
    x = refs(s, d).orderBy(F.asc_nulls_last("ref_rank"), "rank", "page_no")
    return x.select("rank", "page_no", F.row_number().over(Window.orderBy(F.asc_nulls_last("ref_rank"), "rank", "page_no")).alias("place"))


@query(f"{R} SELECT rank, page_no FROM rf ORDER BY rank, page_no LIMIT 20 OFFSET 30")
def limit_offset(s, d):
    return refs(s, d).select("rank", "page_no").orderBy("rank", "page_no").offset(30).limit(20)


@query(f"{LPOP} SELECT h, n FROM f ORDER BY n DESC, h LIMIT 10")
def topk_popular(s, d):
    return lpop(s, d).orderBy(F.desc("n"), "h").limit(10)


@query(f"WITH {t.cp()} SELECT rank, h FROM (SELECT rank, h, row_number() OVER (PARTITION BY rank ORDER BY count(*) DESC, h) AS q FROM cp GROUP BY rank, h) WHERE q <= 3")
def topk_per_rank(s, d):
    x = cps(s, d).groupBy("rank", "h").agg(F.count("*").alias("n"))
    return x.withColumn("q", F.row_number().over(Window.partitionBy("rank").orderBy(F.desc("n"), "h"))).filter("q <= 3").select("rank", "h")


def _rank_pages(s, d, k):
    return cps(s, d).filter(F.col("rank") == k).select("h")


def _sets(name, sql, op):
    def run(s, d):
        return op(_rank_pages(s, d, 0), _rank_pages(s, d, 1))

    run.__name__ = name
    query(f"WITH {t.cp()} SELECT h FROM cp WHERE rank = 0 {sql} SELECT h FROM cp WHERE rank = 1")(run)


_sets("set_union", "UNION", lambda a, b: a.unionByName(b).distinct())
_sets("set_union_all", "UNION ALL", lambda a, b: a.unionByName(b, allowMissingColumns=True))
_sets("set_intersect", "INTERSECT", lambda a, b: a.intersect(b))
_sets("set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b))


def _epochs(name, sql, op):
    def run(s, d):
        x = shown(with_digest(sg(s, d)))
        return op(x.filter("ckpt_id = 2").select("h"), x.filter("ckpt_id = 1").select("h"))

    run.__name__ = name
    query(f"WITH {t.SG} SELECT h FROM sg WHERE ckpt_id = 2 {sql} SELECT h FROM sg WHERE ckpt_id = 1")(run)


_epochs("set_except", "EXCEPT", lambda a, b: a.subtract(b))
_epochs("set_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))


# Functions


@query("SELECT doc_id, md5(text) AS m, sha1(text) AS s1, sha256(text) AS s2, CAST(octet_length(encode(text)) AS BIGINT) AS n, CAST(8 * octet_length(encode(text)) AS BIGINT) AS bits, base64(encode(lang)) AS b FROM documents")
def fn_hash(s, d):
    x = tables.load(s, d, "documents", ["doc_id", "text", "lang"])
    return x.select("doc_id", F.md5("text").alias("m"), F.sha1("text").alias("s1"), F.sha2("text", 256).alias("s2"), F.octet_length("text").cast("long").alias("n"), F.bit_length("text").cast("long").alias("bits"), F.base64(F.encode("lang", "UTF-8")).alias("b"))


@query("SELECT doc_id, lower(substr(text, 1, 20)) AS low, CAST(length(text) AS BIGINT) AS chars, lpad(lang, 4, '.') AS padded, translate(source, 'src', 'SRC') AS up, CAST(instr(text, ' ') AS BIGINT) AS gap, reverse(source) AS back, repeat(lang, 2) AS twice, regexp_extract(source, '([0-9]+)', 1) AS num, regexp_replace(source, '[0-9]', '#', 'g') AS masked, CAST(levenshtein(source, lang) AS BIGINT) AS lev, concat_ws('-', lang, source) AS joined, split_part(source, 'c', 2) AS part FROM documents")
def fn_string(s, d):
    x = tables.load(s, d, "documents", ["doc_id", "text", "lang", "source"])
    return x.select(
        "doc_id", F.lower(F.substring("text", 1, 20)).alias("low"), F.length("text").cast("long").alias("chars"), F.lpad("lang", 4, ".").alias("padded"), F.translate("source", "src", "SRC").alias("up"),
        F.instr("text", " ").cast("long").alias("gap"), F.reverse("source").alias("back"), F.repeat("lang", 2).alias("twice"), F.regexp_extract("source", "([0-9]+)", 1).alias("num"), F.regexp_replace("source", "[0-9]", "#").alias("masked"),
        F.levenshtein("source", "lang").cast("long").alias("lev"), F.concat_ws("-", "lang", "source").alias("joined"), F.split_part("source", F.lit("c"), F.lit(2)).alias("part"),
    )


@query("SELECT event_id, strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS BIGINT) AS since, CAST(extract(hour FROM ts) AS BIGINT) AS hour, strftime(ts + INTERVAL 1 DAY, '%Y-%m-%d') AS next, CAST(epoch(date_trunc('second', ts)) AS BIGINT) AS unix FROM events")
def fn_date(s, d):
    x = tables.load(s, d, "events", ["event_id", "ts"])
    return x.select("event_id", F.date_format(F.date_trunc("day", "ts"), "yyyy-MM-dd").alias("day"), F.datediff(F.to_date("ts"), F.lit("2024-01-01")).cast("long").alias("since"), F.hour("ts").cast("long").alias("hour"), F.date_format(F.expr("ts + INTERVAL 1 DAY"), "yyyy-MM-dd").alias("next"), F.unix_timestamp("ts").alias("unix"))


@query("SELECT event_id, CAST(ceil(value) AS BIGINT) AS up, CAST(floor(value) AS BIGINT) AS down, round(ln(value + 1), 4) AS l, round(log2(value + 1), 4) AS l2, round(pow(value, 2), 2) AS sq, user_id % 7 AS m, user_id >> 2 AS sh, user_id & 6 AS a, least(value, 50.0) AS lo, greatest(value, 50.0) AS hi FROM events")
def fn_math(s, d):
    x = tables.load(s, d, "events", ["event_id", "value", "user_id"])
    v, u = F.col("value"), F.col("user_id")
    return x.select("event_id", F.ceil(v).alias("up"), F.floor(v).alias("down"), F.round(F.log1p(v), 4).alias("l"), F.round(F.log2(v + 1), 4).alias("l2"), F.round(F.pow(v, 2), 2).alias("sq"), F.pmod(u, F.lit(7)).alias("m"), F.shiftright(u, 2).alias("sh"), u.bitwiseAND(6).alias("a"), F.least(v, F.lit(50.0)).alias("lo"), F.greatest(v, F.lit(50.0)).alias("hi"))


@query("SELECT vec_id, CAST(len(embedding) AS BIGINT) AS n, CAST(list_sum(list_transform(embedding[1:4], lambda x: CAST(floor(CAST(x AS DOUBLE) * 1024) AS BIGINT))) AS BIGINT) AS head, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive, len(list_filter(embedding, lambda x: x > 3)) > 0 AS any_large FROM embeddings")
def fn_array(s, d):
    x = tables.load(s, d, "embeddings", ["vec_id", "embedding"])
    head = F.aggregate(F.slice("embedding", 1, 4), F.lit(0).cast("long"), lambda a, v: a + F.floor(v.cast("double") * 1024))
    return x.select("vec_id", F.size("embedding").cast("long").alias("n"), head.alias("head"), F.size(F.filter("embedding", lambda v: v > 0)).cast("long").alias("positive"), F.exists("embedding", lambda v: v > 3).alias("any_large"))


@query("SELECT user_id, count(*) FILTER (WHERE event_type = 'purchase') AS purchases, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def fn_map(s, d):
    per = tables.load(s, d, "events", ["user_id", "event_type"]).groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("purchase")), F.lit(0)).alias("purchases"), F.size(F.map_keys(F.map_filter("m", lambda k, v: v > 0))).cast("long").alias("kinds"))


@query("SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def fn_json(s, d):
    x = tables.load(s, d, "events", ["props"])
    return x.select(F.coalesce(F.from_json("props", "k bigint")["k"], F.get_json_object("props", "$.k").cast("bigint")).alias("k")).groupBy("k").agg(F.count("*").alias("n"))


@query(f"{R} SELECT rank, page_no, coalesce(ref_rank, -1) AS r, nullif(rank, 0) AS nz, CASE WHEN ref_rank IS NULL THEN 1 ELSE 0 END AS nil FROM rf")
def fn_null(s, d):
    return refs(s, d).select("rank", "page_no", F.nvl("ref_rank", F.lit(-1)).alias("r"), F.nullif("rank", F.lit(0)).alias("nz"), F.expr("if(ref_rank IS NULL, 1, 0)").alias("nil"))


# Epochs in batch, and the functions in Python


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS start, count(DISTINCT CAST(user_id AS VARCHAR) || event_type) AS pages, count(*) AS writes FROM events GROUP BY 1")
def stream_twin_tumbling(s, d):
    return epochs.dirty_counts(tables.load(s, d, "events")).select(F.date_format("start", "yyyy-MM-dd").alias("start"), F.col("pages").cast("long").alias("pages"), "writes")


@query("SELECT start, count(*) AS writes FROM (SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS start FROM events UNION ALL SELECT strftime(date_trunc('day', ts) - INTERVAL 1 DAY, '%Y-%m-%d') FROM events) GROUP BY start")
def stream_twin_sliding(s, d):
    return epochs.write_rate(tables.load(s, d, "events")).select(F.date_format("start", "yyyy-MM-dd").alias("start"), "writes")


@query("SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS writes FROM (SELECT *, sum(n) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS n FROM events)) GROUP BY user_id, g")
def stream_twin_session(s, d):
    return epochs.write_sessions(tables.load(s, d, "events")).select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "writes")


@query(f"WITH {t.LP}, x AS (SELECT rank, count(*) AS n FROM lp GROUP BY rank) SELECT round(max(n) - avg(n), 4) AS gap FROM x")
def udaf_load_gap(s, d):
    x = w.lineitem_pages(s, d, C8).groupBy("rank").agg(F.count("*").cast("double").alias("n"))
    return x.agg(sqlfunctions.load_gap("n").alias("gap")).select(F.round("gap", 4).alias("gap"))


@query(f"WITH {t.DP} SELECT obj AS doc_id, page_no, h FROM dp")
def udtf_split_pages(s, d):
    sqlfunctions.register_functions(s)
    tables.load(s, d, "documents", ["doc_id", "text"]).select("doc_id", F.encode("text", "UTF-8").alias("body")).createOrReplaceTempView("own_bodies")
    return s.sql("SELECT doc_id, page_no, sha1(content) AS h FROM own_bodies, LATERAL split_pages(body, 256)")


@query("SELECT doc_id, (octet_length(encode(text)) + 255) // 256 AS n FROM documents")
def sql_udf_page_count(s, d):
    sqlfunctions.register_functions(s)
    tables.load(s, d, "documents", ["doc_id", "text"]).createOrReplaceTempView("own_docs")
    return s.sql("SELECT doc_id, page_count(text, 256) AS n FROM own_docs")
