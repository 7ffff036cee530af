"""Quality rules as a learned decision list, in DataFrame functions only.

Statistics of every whole text are array expressions inside the scan. The rules are learned by sequential covering
from labelled statistics: one aggregation counts good and bad rows per cell of binned statistics, then, on those
counts, each rule is grown (the threshold condition with the best information gain is added) on two thirds of the
cells' rows and pruned on the rest; rows it covers leave, and the next rule is grown. The list becomes one ordered
CASE expression.

Defined cases: a null or wordless text has no words and fails the base; without labels of both kinds the list is
empty and the base decides alone; repeated rows are judged one by one; other columns are ignored.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

#: Labelled rows the list is learned from, at most: those with the smallest crc32 of the id.
MAX_LABELLED = 20_000
MAX_RULES, MAX_CONDITIONS, BINS = 8, 3, 24
SYMBOLS = "#*$%&|<>"
RATIOS = ("mean_chars", "symbol_rate", "dup_line_rate", "repeat_rate", "bar_rate", "upper_rate")


def base_stats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, the base counts, and the ratios that the rules test, for each document row."""
    text = common.text_or_empty(docs[text_col])
    d = docs.select(F.monotonically_increasing_id().alias("row"), docs[id_col].alias("doc_id"), text.alias("t"))
    d = d.select("row", "doc_id", "t", F.filter(F.split("t", common.WORD_SPACE), lambda w: w != "").alias("w"), F.filter(F.split("t", "\n"), lambda s: s.rlike(r"[^\x20\x09-\x0D]")).alias("lines"))
    d = d.withColumn("wh", F.transform("w", lambda w: F.xxhash64(w)))
    five = F.transform(F.sequence(F.lit(0), F.size("wh") - 5), lambda i: F.xxhash64(*[F.get("wh", i + k) for k in range(5)]))
    d = d.withColumn("wins", F.when(F.size("wh") >= 5, five).otherwise(F.array().cast("array<bigint>")))
    d = d.withColumn("twice", F.size("wins") > F.size(F.array_distinct("wins")))
    d = d.withColumn("sorted", F.when(F.col("twice"), F.sort_array(F.transform("wins", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    same = F.transform("sorted", lambda x, k: F.when((F.get("sorted", k + 1)["h"] == x["h"]) | ((k > 0) & (F.get("sorted", k - 1)["h"] == x["h"])), x["i"]))
    d = d.withColumn("at", F.when(F.col("twice"), F.sort_array(F.filter(same, lambda i: i.isNotNull()))))
    # Covered words: each repeated window adds what it has beyond the one before it.
    covered = F.aggregate("at", F.struct(F.lit(-5).alias("last"), F.lit(0).alias("n")), lambda a, i: F.struct(i.alias("last"), (a["n"] + F.least(F.lit(5), i - a["last"])).alias("n")), lambda a: a["n"])
    bare = F.translate("t", "\t\n\x0b\x0c\r ", "")
    # A filter on the results would be pushed down into these arrays and build them anew for each element; the row
    # number inside keeps it above.
    n_words, n_chars = F.when(F.monotonically_increasing_id() >= 0, F.size("w").cast("long")), F.length(bare).cast("long")
    d = d.select(
        "doc_id", n_words.alias("n_words"), n_chars.alias("word_chars"), (F.length("t") - F.length(F.translate("t", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"), F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"),
        F.size("lines").alias("n_lines"), F.size(F.filter("w", lambda w: w == "|")).alias("n_bars"), (F.length("t") - F.length(F.translate("t", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", ""))).alias("n_upper"),
    )
    per = lambda a, b: F.col(a) / F.greatest(F.col(b), F.lit(1))
    return d.withColumns({
        "mean_chars": per("word_chars", "n_words"), "symbol_rate": per("n_symbols", "word_chars"), "dup_line_rate": per("n_dup_lines", "n_lines"),
        "repeat_rate": per("n_repeat_words", "n_words"), "bar_rate": per("n_bars", "n_words"), "upper_rate": per("n_upper", "word_chars"),
    })


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


@dataclass(frozen=True)
class Condition:
    stat: str
    above: bool
    threshold: float

    def column(self) -> Column:
        return F.col(self.stat) > self.threshold if self.above else F.col(self.stat) <= self.threshold


@dataclass(frozen=True)
class Rule:
    """Rows that meet all conditions are bad."""

    conditions: tuple[Condition, ...]

    def column(self) -> Column:
        out = self.conditions[0].column()
        for c in self.conditions[1:]:
            out = out & c.column()
        return out


Cell = tuple[tuple[int, ...], int, int, int]  # bins of the statistics, fold, good rows, bad rows


def labelled_cells(docs: DataFrame, labels: DataFrame, label_col: str = "quality", most: int = MAX_LABELLED) -> tuple[list[Cell], dict[str, list[float]]]:
    """Counts of good and bad rows by cell, and the bin edges of each statistic.

    At most ``most`` labelled rows, so what comes to the driver is bounded by that number.
    """
    chosen = labels.filter(F.col(label_col).isin(0, 1) & F.col("doc_id").isNotNull()).select("doc_id", F.col(label_col).alias("y"))
    chosen = common.stored(chosen.orderBy(F.crc32(F.col("doc_id").cast("string")), "doc_id").limit(most), "labelled").df
    texts = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    # Stored first: a filter above would be pushed down and repeat the array expressions.
    stats = common.stored(base_stats(texts.select("doc_id", "text")), "stats").df.filter(~base_failed()).select("doc_id", *RATIOS)
    stats = common.stored(stats.join(F.broadcast(chosen), "doc_id"), "labelled-stats").df
    marks = [k / BINS for k in range(1, BINS)]
    # Edges at quantiles of the values above zero, and zero itself: most texts have none of what a ratio counts.
    got = stats.agg(*[F.percentile_approx(F.when(F.col(c) > 0, F.col(c)), marks, 10_000).alias(c) for c in RATIOS]).first()
    edges = {c: sorted({0.0, *(got[c] or [])}) for c in RATIOS}

    def binned(c: str) -> Column:
        return sum(((F.col(c) > e).cast("int") for e in edges[c]), F.lit(0)).cast("int").alias(c)

    fold = F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(3)).cast("int").alias("fold")
    cells = stats.select(*[binned(c) for c in RATIOS], fold, "y").groupBy(*RATIOS, "fold").agg(F.count_if(F.col("y") == 1), F.count_if(F.col("y") == 0)).collect()
    return [(tuple(r[: len(RATIOS)]), r[len(RATIOS)], r[len(RATIOS) + 1], r[len(RATIOS) + 2]) for r in cells], edges


def _covers(bins: tuple[int, ...], conditions: list[tuple[int, bool, int]]) -> bool:
    """A condition (statistic, above, k) tests the k-th edge."""
    return all((bins[s] > k) == above for s, above, k in conditions)


def _counts(cells: list[Cell], conditions: list[tuple[int, bool, int]]) -> tuple[int, int]:
    hit = [c for c in cells if _covers(c[0], conditions)]
    return sum(c[2] for c in hit), sum(c[3] for c in hit)


def learn(cells: list[Cell], edges: dict[str, list[float]], max_rules: int = MAX_RULES, least_precision: float = 0.75) -> list[Rule]:
    """Sequential covering over the counts."""
    rules: list[Rule] = []
    n_bad = sum(c[3] for c in cells)
    while cells and len(rules) < max_rules:
        grow = sorted(c for c in cells if c[1] != 0)
        prune = [c for c in cells if c[1] == 0]
        found: list[tuple[int, bool, int]] = []
        while len(found) < MAX_CONDITIONS:
            good, bad = _counts(grow, found)
            if not bad or not good:
                break
            now, best, best_gain = math.log2(bad / (good + bad)), None, 1e-9
            inside = [c for c in grow if _covers(c[0], found)]
            for s, name in enumerate(RATIOS):
                for k in range(len(edges[name])):
                    above = (sum(c[2] for c in inside if c[0][s] > k), sum(c[3] for c in inside if c[0][s] > k))
                    for side, (g, b) in ((True, above), (False, (good - above[0], bad - above[1]))):
                        gain = b * (math.log2(b / (g + b)) - now) if b else 0.0
                        if gain > best_gain:
                            best, best_gain = (s, side, k), gain
            if best is None:
                break
            found.append(best)
        if not found:
            break

        def worth(conditions: list[tuple[int, bool, int]]) -> float:
            g, b = _counts(prune, conditions)
            return (b - g) / (b + g) if b + g else -1.0

        while len(found) > 1 and max((worth(found[:k] + found[k + 1 :]), -k) for k in range(len(found)))[0] >= worth(found):
            k = -max((worth(found[:k] + found[k + 1 :]), -k) for k in range(len(found)))[1]
            found = found[:k] + found[k + 1 :]
        good, bad = _counts(cells, found)
        if bad < max(3, n_bad // 200) or bad < least_precision * (good + bad):
            break
        rules.append(Rule(tuple(Condition(RATIOS[s], above, float(edges[RATIOS[s]][k])) for s, above, k in found)))
        cells = [c for c in cells if not _covers(c[0], found)]
    return rules


def verdict(rules: list[Rule]) -> Column:
    """Number of the first rule that a row meets, from 1; 0 if none: one ordered conditional expression."""
    out = None
    for k, rule in enumerate(rules, 1):
        out = F.when(rule.column(), k) if out is None else out.when(rule.column(), k)
    return F.lit(0) if out is None else out.otherwise(0)


def judge(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, n_words, base counts, base_failed, kept, and the rule that decided (0: none)."""
    rules = learn(*labelled_cells(docs, labels))
    out = base_stats(docs).withColumn("base_failed", base_failed()).withColumn("rule", verdict(rules))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & (F.col("rule") == 0)).alias("kept"), "rule")


def op6_quality(spark, sf_dir: str) -> DataFrame:
    return judge(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels"))


QUERIES = {"op6_quality": op6_quality}
ORACLES: dict[str, str] = {}
