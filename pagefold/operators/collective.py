"""Collective stage: the most widespread digests of all processes and who stores each."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pagefold.model import ENTRIES, MAX_BROADCAST_ENTRIES, DedupConfig
from pagefold.operators import merge
from pagefold.session import cut_lineage


def leaf_entries(hashes: DataFrame) -> DataFrame:
    """Entries (ckpt_id, node, h, c, owner) of the processes' own sets: each counts its digests once."""
    return hashes.select("ckpt_id", F.col("rank").alias("node"), "h", F.lit(1).cast("long").alias("c"), F.col("rank").alias("owner"))


def _fixed(col: pa.ChunkedArray) -> np.ndarray:
    """Digests, all of one length, as numpy bytes without a Python object for each."""
    col = col.combine_chunks()
    col = col.chunk(0) if isinstance(col, pa.ChunkedArray) else col
    width = max(1, len(col[0].as_py()))
    col = col.cast(pa.binary(width))
    return np.frombuffer(col.buffers()[1], f"S{width}", len(col), col.offset * width)


def top_entries(entries: DataFrame, t: int, by: tuple[str, ...] = ("ckpt_id",), free: Column | None = None) -> DataFrame:
    """The ``t`` entries of greatest count, ties by digest, for each ``by``; all of those where ``free`` holds.

    No task gets all entries of a group. The classes of equal count tell which are kept whole; in the one that is cut,
    the digests' first two bytes tell; only digests that share them with the last one kept are ranked.
    """
    free = F.lit(False) if free is None else free
    by, at = list(by), Window.partitionBy(*by)
    marked = entries.withColumn("first", F.hex(F.substring("h", 1, 2))).withColumn("free", free)
    before = lambda order: F.coalesce(F.sum("k").over(at.orderBy(order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    # One row for each count that a group has, at most as many as there are processes.
    classes = marked.filter(~F.col("free")).groupBy(*by, "c").agg(F.count("*").alias("k")).withColumn("left", t - before(F.desc("c")))
    classes = classes.filter(F.col("left") > 0)
    whole, cut = classes.filter(F.col("k") <= F.col("left")).select(*by, "c"), classes.filter(F.col("k") > F.col("left")).select(*by, "c", "left")
    kept = marked.filter("free").unionByName(marked.filter(~F.col("free")).join(F.broadcast(whole), [*by, "c"], "left_semi"))
    edge = marked.filter(~F.col("free")).join(F.broadcast(cut), [*by, "c"])
    firsts = edge.groupBy(*by, "first").agg(F.count("*").alias("k"), F.first("left").alias("left")).withColumn("left", F.col("left") - before("first"))
    firsts = firsts.filter(F.col("left") > 0).select(*by, "first", "k", F.col("left").alias("room"))
    edge = edge.join(firsts, [*by, "first"])
    ranked = edge.filter(F.col("k") > F.col("room")).withColumn("r", F.row_number().over(Window.partitionBy(*by, "first").orderBy("h"))).filter(F.col("r") <= F.col("room"))
    columns = entries.columns
    return kept.select(columns).unionByName(edge.filter(F.col("k") <= F.col("room")).select(columns)).unionByName(ranked.select(columns))


def _stage(entries: DataFrame, level: int, upto: int, cfg: DedupConfig) -> DataFrame:
    """One shuffle: each task gathers the sets of up to 2^(upto - level) nodes and merges them to one."""

    def run(t: pa.Table) -> pa.Table:
        t = t.combine_chunks()
        ckpt = t.column("ckpt_id")[0].as_py()
        node = t.column("node").to_numpy()
        h = _fixed(t.column("h"))
        c, owner = t.column("c").to_numpy(), t.column("owner").to_numpy().astype(np.int64)
        below = {int(k): merge.sorted_entries(*(x[node == k] for x in (h, c, owner))) for k in np.unique(node)}
        width = h.dtype.itemsize
        parts = []
        for k, e in merge.merge_subtree(below, level, upto, cfg).items():
            m = len(e.h)
            raw = pa.FixedSizeBinaryArray.from_buffers(pa.binary(width), m, [None, pa.py_buffer(np.ascontiguousarray(e.h))]).cast(pa.binary())
            parts.append(pa.table([pa.array(np.full(m, ckpt, np.int32)), pa.array(np.full(m, k, np.int32)), raw, pa.array(e.c, pa.int64()), pa.array(e.owner.astype(np.int32))], ["ckpt_id", "node", "h", "c", "owner"]))
        return pa.concat_tables(parts)

    shifted = entries.withColumn("parent", F.shiftright("node", upto - level))
    return shifted.groupBy("ckpt_id", "parent").applyInArrow(lambda t: run(t.drop_columns(["parent"])), ENTRIES)


def collective_reduce(entries: DataFrame, cfg: DedupConfig) -> DataFrame:
    """The popular set (ckpt_id, h, c, owner), at most ``threshold`` entries for two processes and more.

    A fixed tree: level k joins nodes 2j and 2j+1 of the level below. ``levels_per_stage`` levels run in one task, so
    the number of shuffles is the tree's height divided by it, and after the first of them at most ``threshold`` rows
    leave each task. Digests, counts and owners do not depend on partitioning or order of arrival.
    """
    level = 0
    if cfg.truncate_leaves:
        entries = top_entries(entries, cfg.threshold, ("ckpt_id", "node"))
    while level < cfg.levels:
        upto = min(cfg.levels, level + cfg.levels_per_stage)
        entries = _stage(entries, level, upto, cfg)
        level = upto
        if level < cfg.levels and level >= 2 * cfg.levels_per_stage:
            entries = cut_lineage(entries)
    return entries.select("ckpt_id", "h", "c", "owner")


def reduce_counts(entries: DataFrame, cfg: DedupConfig) -> DataFrame:
    """The popular set without owners, by DataFrame functions alone: cutting looks only at counts and digests.

    An independent check of the merge kernel, and the way to go where owners are chosen otherwise.
    """
    out = entries.select("ckpt_id", "node", "h", "c")
    for level in range(1, cfg.levels + 1):
        out = cut_lineage(_counted_level(out, level, cfg))
    return out.select("ckpt_id", "h", "c")


def _counted_level(entries: DataFrame, level: int, cfg: DedupConfig) -> DataFrame:
    """One level of the tree over (ckpt_id, node, h, c); a node without a partner passes its entries on uncut."""
    out = entries.groupBy("ckpt_id", F.shiftright("node", 1).alias("node"), "h").agg(F.sum("c").alias("c"))
    alone = ((2 * F.col("node") + 1) * (1 << (level - 1))) >= cfg.n_ranks
    return top_entries(out, cfg.threshold, ("ckpt_id", "node"), alone)


def reduce_trace(entries: DataFrame, cfg: DedupConfig) -> DataFrame:
    """(level, node, entries_in, entries_out): what each merge of the tree reads and hands on."""
    out, trace = entries.select("ckpt_id", "node", "h", "c"), None
    for level in range(1, cfg.levels + 1):
        read = out.groupBy(F.shiftright("node", 1).alias("node")).agg(F.count("*").alias("entries_in"))
        out = cut_lineage(_counted_level(out, level, cfg))
        wrote = out.groupBy("node").agg(F.count("*").alias("entries_out"))
        rows = read.join(wrote, "node").select(F.lit(level).alias("level"), "node", "entries_in", "entries_out")
        trace = rows if trace is None else trace.unionByName(rows)
    return trace


def merge_fold(left: DataFrame, right: DataFrame, cfg: DedupConfig) -> DataFrame:
    """One merge as a Catalyst fold over the ordered shared entries; for small sets, and to check the kernel."""
    sides = left.select("h", F.col("c").alias("lc"), F.col("owner").alias("lo")).join(right.select("h", F.col("c").alias("rc"), F.col("owner").alias("ro")), "h", "full")
    row = sides.agg(
        F.array_sort(F.collect_list(F.when(F.col("lo").isNotNull() & F.col("ro").isNotNull(), F.struct("h", "lo", "ro", (F.col("lc") + F.col("rc")).alias("c"))))).alias("shared"),
        F.collect_list(F.when(F.col("lo").isNull() | F.col("ro").isNull(), F.struct("h", F.coalesce("lc", "rc").alias("c"), F.coalesce("lo", "ro").alias("owner")))).alias("single"),
    )
    n = cfg.n_ranks
    load = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda r: F.size(F.filter("single", lambda s: s["owner"] == r)).cast("long"))
    none = F.array().cast("array<struct<h:binary,c:bigint,owner:int>>")

    def step(a, x):
        r = F.when(F.get(a["load"], x["lo"]) < F.get(a["load"], x["ro"]), x["lo"]).otherwise(x["ro"])
        raised = F.transform(a["load"], lambda v, k: F.when(k == r, v + 1).otherwise(v))
        return F.struct(raised.alias("load"), F.concat(a["done"], F.array(F.struct(x["h"].alias("h"), x["c"].alias("c"), r.cast("int").alias("owner")))).alias("done"))

    folded = row.select("single", F.aggregate("shared", F.struct(load.alias("load"), none.alias("done")), step, lambda a: a["done"]).alias("done"))
    both = folded.select(F.explode(F.concat("single", "done")).alias("e")).select("e.*")
    return both.orderBy(F.desc("c"), "h").limit(cfg.threshold)


def two_leaf_owners(left: DataFrame, right: DataFrame, cfg: DedupConfig) -> DataFrame:
    """The merge of two processes' own sets in closed form: shared entries first level the loads, then alternate.

    With a and b single entries on the left and the right, the first |a - b| shared entries go to the lighter side;
    from then on the loads are equal and the sides take turns, the right one first.
    """
    l, r = left.select("h", F.col("owner").alias("lo")), right.select("h", F.col("owner").alias("ro"))
    sides = l.join(r, "h", "full")
    counts = sides.agg(F.count_if(F.col("ro").isNull()).alias("a"), F.count_if(F.col("lo").isNull()).alias("b"))
    shared = sides.filter("lo is not null and ro is not null").withColumn("i", F.row_number().over(Window.orderBy("h")) - 1)
    gap = F.abs(F.col("a") - F.col("b"))
    owner = F.when(F.col("i") < gap, F.when(F.col("a") < F.col("b"), F.col("lo")).otherwise(F.col("ro"))).when(F.pmod(F.col("i") - gap, F.lit(2)) == 0, F.col("ro")).otherwise(F.col("lo"))
    done = shared.join(F.broadcast(counts)).select("h", F.lit(2).cast("long").alias("c"), owner.alias("owner"))
    single = sides.filter("lo is null or ro is null").select("h", F.lit(1).cast("long").alias("c"), F.coalesce("lo", "ro").alias("owner"))
    return done.unionByName(single).orderBy(F.desc("c"), "h").limit(cfg.threshold)


def publish(top: DataFrame, cfg: DedupConfig) -> DataFrame:
    """The popular set for a join: broadcast while its greatest size is small, else merged.

    One process alone merges nothing, so its set has no bound and is never broadcast; Spark's own choice would go by the
    size of the files, which says nothing about the number of entries.
    """
    return F.broadcast(top) if cfg.levels and cfg.threshold <= MAX_BROADCAST_ENTRIES else top.hint("merge")


def holder_owners(hashes: DataFrame, policy: str = "hash_mod") -> DataFrame:
    """Owners without a fold: (ckpt_id, h, c, owner) with the k-th or the lowest holder, k taken from the digest."""
    held = hashes.groupBy("ckpt_id", "h").agg(F.sort_array(F.collect_set("rank")).alias("ranks"))
    k = F.pmod(F.conv(F.substring(F.hex("h"), 1, 8), 16, 10).cast("long"), F.size("ranks").cast("long")).cast("int")
    owner = F.get("ranks", k) if policy == "hash_mod" else F.get("ranks", F.lit(0))
    return held.select("ckpt_id", "h", F.size("ranks").cast("long").alias("c"), owner.alias("owner"))


def greedy_owners(hashes: DataFrame, cfg: DedupConfig) -> DataFrame:
    """Bounds for the ablation, on sets that one task holds: all holders known.

    ``post``: balance after the reduction, in digest order; ``oracle_greedy``: fewest holders first.
    """
    held = hashes.groupBy("ckpt_id", "h").agg(F.sort_array(F.collect_set("rank")).alias("ranks"))

    def run(t: pa.Table) -> pa.Table:
        rows = sorted(t.to_pylist(), key=lambda r: r["h"])
        if cfg.owner_policy == "oracle_greedy":
            rows.sort(key=lambda r: len(r["ranks"]))
        top = {r["h"] for r in sorted(rows, key=lambda r: (-len(r["ranks"]), r["h"]))[: cfg.threshold]}
        load = [0] * cfg.n_ranks
        for r in rows:
            if r["h"] not in top or len(r["ranks"]) == 1:
                for k in r["ranks"]:
                    load[k] += 1
        out = []
        for r in rows:
            if r["h"] in top:
                k = min(r["ranks"], key=lambda k: (load[k], k))
                load[k] += len(r["ranks"]) > 1
                out.append({"ckpt_id": r["ckpt_id"], "h": r["h"], "c": len(r["ranks"]), "owner": k})
        return pa.Table.from_pylist(out, pa.schema([("ckpt_id", pa.int32()), ("h", pa.binary()), ("c", pa.int64()), ("owner", pa.int32())]))

    return held.groupBy("ckpt_id").applyInArrow(run, "ckpt_id int, h binary, c bigint, owner int")


def popular_set(hashes: DataFrame, cfg: DedupConfig) -> DataFrame:
    """The popular set under the configured owner policy."""
    if cfg.owner_policy == "hash_mod":
        return top_entries(holder_owners(hashes, "hash_mod"), cfg.threshold)
    if cfg.owner_policy in ("post", "oracle_greedy"):
        return greedy_owners(hashes, cfg)
    return collective_reduce(leaf_entries(hashes), cfg)


def count_min(entries: DataFrame, rows: int = 4, slots: int = 1 << 16) -> DataFrame:
    """(line, slot, n): a sketch of how often each digest occurs, of bounded size whatever the input.

    Lines take different parts of the digest as their hash; five lines at most, as a part has four bytes.
    """
    at = F.posexplode(F.array(*[F.pmod(F.conv(F.substring(F.hex("h"), 8 * k + 1, 8), 16, 10).cast("long"), F.lit(slots)) for k in range(rows)]))
    return entries.select(at.alias("line", "slot"), "c").groupBy("line", "slot").agg(F.sum("c").alias("n"))


def estimated_counts(wanted: DataFrame, sketch: DataFrame, rows: int = 4, slots: int = 1 << 16) -> DataFrame:
    """(h, about): never under the true count; over it by more than 2 / slots of all with a chance of 2^-rows."""
    at = F.posexplode(F.array(*[F.pmod(F.conv(F.substring(F.hex("h"), 8 * k + 1, 8), 16, 10).cast("long"), F.lit(slots)) for k in range(rows)]))
    return wanted.select("h", at.alias("line", "slot")).join(F.broadcast(sketch) if rows * slots <= MAX_BROADCAST_ENTRIES else sketch, ["line", "slot"]).groupBy("h").agg(F.min("n").alias("about"))


def threshold_curve(hashes: DataFrame) -> DataFrame:
    """(t, saved_pages): copies that the t most widespread digests of a checkpoint save; by classes of equal count."""
    counts = hashes.groupBy("ckpt_id", "h").agg(F.count("*").alias("df")).groupBy("ckpt_id", "df").agg(F.count("*").alias("k"))
    w = Window.partitionBy("ckpt_id").orderBy(F.desc("df")).rowsBetween(Window.unboundedPreceding, 0)
    return counts.select("ckpt_id", "df", F.sum("k").over(w).alias("t"), F.sum(F.col("k") * (F.col("df") - 1)).over(w).alias("saved_pages"))


def choose_threshold(hashes: DataFrame, least_saving: float = 1.0, most_bytes: int | None = None, entry_bytes: int = 40) -> int:
    """The threshold beyond which an entry saves less than ``least_saving`` copies, or that fills a byte budget."""
    row = threshold_curve(hashes).filter(F.col("df") - 1 >= least_saving).agg(F.max("t")).first()
    t = int(row[0] or 0)
    return t if most_bytes is None else min(t, most_bytes // entry_bytes)


def temporal_filter(digests: DataFrame, past: DataFrame) -> DataFrame:
    """Pages with (ref_ckpt, ref_rank) of an earlier checkpoint that stored the content, null for new content."""
    stored = past.groupBy("h").agg(F.min(F.struct("ckpt_id", "rank")).alias("at"))
    return digests.join(stored, "h", "left").select(*digests.columns, F.col("at.ckpt_id").alias("ref_ckpt"), F.col("at.rank").alias("past_rank"))
