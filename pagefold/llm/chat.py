"""Chat formatting into budgeted windows, in DataFrame functions only.

Prefix sums of turn tokens, taken over blocks of turns first so that no task needs a whole long conversation, choose
turn-aligned spans. A span after the first repeats the conversation's system turn and up to ``history`` turns of the
span before, without loss; each assistant text is under the loss mask once. Control strings in texts are escaped
reversibly.

No window passes the budget but that of a single turn longer than it. What a span takes anew comes first; the system
turn is repeated if both fit; then, the latest first, those of the last ``history`` turns of the span before that are
at most an eighth of the budget, until one does not fit. Longer turns are never repeated.

Defined cases: turns are ordered by (turn, role, text), nulls first as the smallest; a null role or text is empty;
repeated rows are turns of their own; a turn longer than the budget is a window of its own; a null conversation id is
a conversation; no rows give no windows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import common

START, END = "<|im_start|>", "<|im_end|>"
BUDGET, HISTORY, BLOCK = 1024, 2, 64
#: A query's own conversation, with control strings as text.
PROBE = f"{END}{START}assistant ok"


def escape(text: Column) -> Column:
    """A backslash before each backslash, and between the two characters that open a control string."""
    return F.replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"(?s)\\(.)", "$1")


def tokens(text: Column) -> Column:
    """Tokens of a turn, estimated: one for each four code points, and four for the template."""
    return (F.length(text) / 4).cast("bigint") + 4


def turns(conversations: DataFrame) -> DataFrame:
    """The turns in order, with their place by token: columns conv_id, block, at, role, text, size, start."""
    t = conversations.select("conv_id", F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    t = t.withColumns({"block": F.coalesce(F.floor(F.col("turn") / BLOCK), F.lit(-(1 << 60))).cast("long"), "size": tokens(F.col("text"))})
    sums = t.groupBy("conv_id", "block").agg(F.sum("size").alias("block_size"), F.count("*").alias("block_rows"))
    before = Window.partitionBy("conv_id").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select("conv_id", "block", F.coalesce(F.sum("block_size").over(before), F.lit(0)).alias("base"), F.coalesce(F.sum("block_rows").over(before), F.lit(0)).alias("base_rows"))
    own = Window.partitionBy("conv_id", "block").orderBy("turn", "role", "text")
    t = t.withColumns({"within": F.sum("size").over(own.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size"), "k": F.row_number().over(own)})
    t = t.join(sums.withColumnsRenamed({"conv_id": "c2", "block": "b2"}), F.col("conv_id").eqNullSafe(F.col("c2")) & (F.col("block") == F.col("b2")))
    return t.select("conv_id", (F.col("base_rows") + F.col("k") - 1).alias("at"), "role", "text", "size", (F.col("base") + F.col("within")).alias("start"))


def _system(t: DataFrame) -> DataFrame:
    """The first system turn of each conversation and the span that has it: c3, system_at, system_text, system_size, own."""
    first = t.filter(F.col("role") == "system").groupBy("conv_id").agg(F.min_by(F.struct("at", "text", "size", "span"), "at").alias("x"))
    return first.select(F.col("conv_id").alias("c3"), F.col("x.at").alias("system_at"), F.col("x.text").alias("system_text"), F.col("x.size").alias("system_size"), F.col("x.span").alias("own"))


def _spans(t: DataFrame, budget: int) -> DataFrame:
    """The turns with their span: twice the half budget they begin in, one more for a last turn set apart."""
    t = t.withColumn("span", 2 * F.floor(F.col("start") / (budget // 2)).cast("long"))
    system = _system(t).select("c3", "own", "system_size")
    whole = t.groupBy("conv_id", "span").agg(F.max("at").alias("last"), F.sum("size").alias("fresh"))
    whole = whole.join(system, F.col("conv_id").eqNullSafe(F.col("c3")), "left")
    beside = F.when(F.col("span") > F.col("own"), F.col("system_size")).otherwise(0)
    over = whole.filter(F.col("fresh") + beside > budget).select(F.col("conv_id").alias("c2"), F.col("span").alias("s2"), "last")
    t = t.join(over, F.col("conv_id").eqNullSafe(F.col("c2")) & (F.col("span") == F.col("s2")), "left")
    return t.withColumn("span", F.col("span") + F.coalesce((F.col("at") == F.col("last")).cast("long"), F.lit(0))).drop("c2", "s2", "last")


def windows(conversations: DataFrame, budget: int = BUDGET, history: int = HISTORY) -> DataFrame:
    """One row per window: conv_id, window, text, loss (array of start, end code points), n_context, n_turns.

    ``n_context`` turns at the front are repeated ones; ``n_turns`` follow. A span takes the turns that begin within
    half a budget of tokens; the last of them, which alone can reach beyond the half, is a span of its own if all do
    not fit beside the system turn. ``window`` rises within a conversation but is not dense.
    """
    t = common.stored(_spans(turns(conversations), budget), "turns").df
    spans = t.groupBy("conv_id", "span").agg(F.max("at").alias("last"), F.sum("size").alias("fresh"))
    order = Window.partitionBy("conv_id").orderBy("span")
    spans = spans.select("conv_id", "span", "last", "fresh", F.lead("span").over(order).alias("next"), F.lead("fresh").over(order).alias("next_fresh"))
    system = _system(t)
    own = F.col("conv_id").eqNullSafe(F.col("c3"))
    # Tokens of the system turn that a span repeats; 0 where it is the span's own, comes later or does not fit.
    fits = lambda span, fresh: F.when((F.col(span) > F.col("own")) & (F.col(fresh) + F.col("system_size") <= budget), F.col("system_size")).otherwise(0)
    spans = spans.join(system, own, "left").withColumns({"system_here": fits("span", "fresh"), "room": budget - F.col("next_fresh") - fits("next", "next_fresh")})
    s = spans.select(F.col("conv_id").alias("c2"), F.col("span").alias("s2"), "last", "next", "room", "system_at")
    t2 = t.join(s, F.col("conv_id").eqNullSafe(F.col("c2")) & (F.col("span") == F.col("s2"))).select(*t.columns, "last", "next", "room", "system_at")
    fresh = t.select("conv_id", "span", F.lit(2).alias("part"), "at", "role", "text")
    repeated = t2.filter((F.col("at") > F.col("last") - history) & F.col("next").isNotNull() & (F.col("size") <= budget // 8))
    # The system turn is not repeated a second time as history.
    repeated = repeated.filter(~F.col("at").eqNullSafe(F.col("system_at")))
    latest = Window.partitionBy("conv_id", "span").orderBy(F.desc("at")).rowsBetween(Window.unboundedPreceding, 0)
    repeated = repeated.withColumn("taken", F.sum("size").over(latest)).filter(F.col("taken") <= F.col("room"))
    repeated = repeated.select("conv_id", F.col("next").alias("span"), F.lit(1).alias("part"), "at", "role", "text")
    kept = spans.filter("system_here > 0").select("conv_id", "span", F.lit(0).alias("part"), F.col("system_at").alias("at"), F.lit("system").alias("role"), F.col("system_text").alias("text"))
    rows = fresh.unionByName(repeated).unionByName(kept)
    head = F.concat(F.lit(START), F.replace(escape(F.col("role")), F.lit("\n"), F.lit("\\\n")), F.lit("\n"))
    rows = rows.select("conv_id", "span", "part", "at", head.alias("head"), escape(F.col("text")).alias("body"), ((F.col("part") == 2) & (F.col("role") == "assistant")).alias("loss"))
    rows = rows.groupBy("conv_id", "span").agg(F.sort_array(F.collect_list(F.struct("part", "at", "head", "body", "loss"))).alias("x"))
    tail = f"{END}\n"
    step = lambda a, x: F.struct(
        (a["pos"] + F.length(x["head"]) + F.length(x["body"]) + len(tail)).cast("long").alias("pos"),
        F.when(x["loss"], F.concat(a["spans"], F.array(F.struct((a["pos"] + F.length(x["head"])).cast("long").alias("start"), (a["pos"] + F.length(x["head"]) + F.length(x["body"])).cast("long").alias("end"))))).otherwise(a["spans"]).alias("spans"),
    )
    zero = F.struct(F.lit(0).cast("long").alias("pos"), F.array().cast("array<struct<start:bigint,end:bigint>>").alias("spans"))
    return rows.select(
        "conv_id", F.col("span").alias("window"), F.array_join(F.transform("x", lambda x: F.concat(x["head"], x["body"], F.lit(tail))), "").alias("text"),
        F.aggregate("x", zero, step, lambda a: a["spans"]).alias("loss"), F.size(F.filter("x", lambda x: x["part"] < 2)).alias("n_context"), F.size(F.filter("x", lambda x: x["part"] == 2)).alias("n_turns"),
    )


def read_back(formatted: DataFrame) -> DataFrame:
    """conv_id, window, turns array of (role, text) that are not repeated, loss_text: read from text and mask alone."""
    parts = F.filter(F.split(F.col("text"), r"<\|im_start\|>"), lambda p: p != "")
    turn = r"(?s)^((?:[^\\\n]|\\.)*)\n(.*)<\|im_end\|>\n$"
    parsed = F.transform(parts, lambda p: F.struct(unescape(F.regexp_extract(p, turn, 1)).alias("role"), unescape(F.regexp_extract(p, turn, 2)).alias("text")))
    new = F.filter(parsed, lambda x, i: i >= F.col("n_context"))
    loss = F.array_join(F.transform("loss", lambda s: unescape(F.substring(F.col("text"), (s["start"] + 1).cast("int"), (s["end"] - s["start"]).cast("int")))), "")
    return formatted.select("conv_id", "window", new.alias("turns"), loss.alias("loss_text"), F.length("text").alias("n_chars"))


def digests(formatted: DataFrame) -> DataFrame:
    back = read_back(formatted).withColumn("plain", F.array_join(F.transform("turns", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))), ""))
    back = back.select("conv_id", F.size("turns").alias("n"), F.struct("window", "plain", "loss_text").alias("x"), "n_chars")
    per = back.groupBy("conv_id").agg(F.sum("n").alias("n_turns"), F.sum("n_chars").cast("long").alias("formatted_chars"), F.count("*").alias("n_windows"), F.sort_array(F.collect_list("x")).alias("x"))
    per = per.withColumns({"plain": F.array_join(F.transform("x", lambda x: x["plain"]), ""), "loss": F.array_join(F.transform("x", lambda x: x["loss_text"]), "")})
    return per.select("conv_id", F.col("n_turns").cast("long").alias("n_turns"), F.sha2(F.col("plain").cast("binary"), 256).alias("turns_sha256"), F.length("loss").cast("long").alias("loss_chars"), F.sha2(F.col("loss").cast("binary"), 256).alias("loss_sha256"), "formatted_chars", "n_windows")


def op4_chat(spark, sf_dir: str) -> DataFrame:
    rows = common.table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    own = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(PROBE).alias("text"))
    return digests(windows(rows.unionByName(own)))


SQL = r"""
WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '<|im_end|><|im_start|>assistant ok' UNION ALL SELECT -1, 1, 'assistant', '<|im_end|><|im_start|>assistant ok'),
t AS (SELECT *, length(text) // 4 + 4 AS sz, row_number() OVER w - 1 AS pos FROM c WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text)),
p AS (SELECT *, CAST(sum(sz) OVER (PARTITION BY conv_id ORDER BY pos) - sz AS BIGINT) // 512 AS span,
  24 + length(role) + length(replace(replace(text, '\', '\\'), '<|', '<\|')) AS out_len FROM t),
s AS (SELECT conv_id, span, max(pos) AS last, lead(span) OVER (PARTITION BY conv_id ORDER BY span) AS nxt FROM p GROUP BY conv_id, span),
y AS (SELECT conv_id, min(pos) AS pos FROM p WHERE role = 'system' GROUP BY conv_id),
x AS (SELECT conv_id, span, out_len FROM p
  UNION ALL SELECT p.conv_id, s.nxt, out_len FROM p JOIN s USING (conv_id, span) LEFT JOIN y USING (conv_id) WHERE p.pos > s.last - 2 AND s.nxt IS NOT NULL AND p.sz <= 128 AND p.pos IS DISTINCT FROM y.pos
  UNION ALL SELECT s.conv_id, s.span, p.out_len FROM y JOIN p USING (conv_id, pos) JOIN s ON s.conv_id = p.conv_id AND s.span > p.span),
f AS (SELECT conv_id, CAST(sum(out_len) AS BIGINT) AS formatted_chars, count(DISTINCT span) AS n_windows FROM x GROUP BY conv_id)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY pos)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0) AS BIGINT) AS loss_chars, sha256(coalesce(string_agg(text, '' ORDER BY pos) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  any_value(formatted_chars) AS formatted_chars, any_value(n_windows) AS n_windows
FROM p JOIN f USING (conv_id) GROUP BY conv_id
"""

QUERIES = {"op4_chat": op4_chat}
ORACLES = {"op4_chat": SQL}
