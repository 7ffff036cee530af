"""Toxicity: gradient-boosted trees over dense features, with isotonic calibration.

From at most ``MAX_LABELLED`` labelled rows, a lexicon of words and word beginnings that toxic texts use far more often
is counted in Spark; every text then gets densities of lexicon words, their closeness to second-person words,
capitals, punctuation and obfuscation rates. Trees are fitted on these few numbers, and an isotonic fit on rows the
trees have not seen turns their sum into a probability.

Defined cases: null and empty texts get the features of no words and a score like any other; without labels of both
kinds every score is 0; repeated rows are scored one by one; other columns, ``lang`` and ``source`` among them, are
never inputs.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

#: Labelled rows to learn from, at most: those with the smallest crc32 of a salted id.
MAX_LABELLED = 20_000
MAX_LEXICON = 4_000
STEM = 5
#: Words of address, fixed values.
SECOND_PERSON = frozenset("you your yours yourself u ur du dich dir dein deine ihr euch sie tu te toi ton ta tes vous votre vos usted ustedes tú ti tus vosotros".split())
_WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
_OBFUSCATED = re.compile(r"(?<![^\s])(?=\S*[A-Za-z])(?=\S*[0-9@$!*])[A-Za-z0-9@$!*]{3,24}(?![^\s.,;:?])")
_LEET = str.maketrans("013457@$!", "oleastasi")
FEATURES = ("lex_per_100", "lex_count", "lex_distinct", "lex_top", "stem_per_100", "stem_distinct", "near_second", "second_per_100", "obfuscated", "masked_lex", "capitals", "exclamation", "punctuation", "words_log")


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def labelled(docs: DataFrame, labels: DataFrame, label_col: str = "toxic", most: int = MAX_LABELLED) -> common.Stored:
    """doc_id, y, part (0-4), text of the rows to learn from; held-out rows are never among them."""
    y = labels.filter(F.col(label_col).isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).select("doc_id", F.col(label_col).cast("int").alias("y")).distinct()
    order = F.crc32(F.concat(F.lit("t"), F.col("doc_id").cast("string")).cast("binary"))
    y = common.stored(y.orderBy(order, "doc_id", "y").limit(most).withColumn("part", F.pmod(order, F.lit(5)).cast("int")), "toxic-labels").df
    return common.stored(docs.select("doc_id", "text").join(F.broadcast(y), "doc_id").select("doc_id", "y", "part", "text"), "toxic-texts")


def _units(text: str) -> set[str]:
    words = set(_WORD.findall(text.lower()))
    return words | {f"{w[:STEM]}*" for w in words if len(w) > STEM}


def lexicon(rows: DataFrame) -> dict[str, float]:
    """Words, and beginnings of words marked by *, with the log of how much likelier a toxic text has them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[str, list[int]] = {}
        for batch in batches:
            for y, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                for w in _units(text or ""):
                    counts.setdefault(w, [0, 0])[y] += 1
        words = list(counts)
        yield pa.record_batch([pa.array(words, pa.string()), pa.array([counts[w][0] for w in words], pa.int64()), pa.array([counts[w][1] for w in words], pa.int64())], ["w", "n0", "n1"])

    own = rows.filter("part < 3")
    n = own.agg(F.count_if(F.col("y") == 0), F.count_if(F.col("y") == 1)).first()
    if not n[0] or not n[1]:
        return {}
    weight = F.log(((F.col("n1") + 0.5) / (n[1] + 1)) / ((F.col("n0") + 0.5) / (n[0] + 1)))
    counted = own.select("y", "text").mapInArrow(run, "w string, n0 long, n1 long").groupBy("w").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    got = counted.filter(F.col("n1") >= max(4, n[1] // 100)).withColumn("weight", weight).filter("weight > 2").orderBy(F.desc(F.col("weight") * F.sqrt("n1")), "w").limit(MAX_LEXICON)
    return {r["w"]: r["weight"] for r in got.collect()}


def features(text: str, lex: dict[str, float]) -> list[float]:
    words = _WORD.findall(text.lower())
    n = max(1, len(words))
    hits = [k for k, w in enumerate(words) if w in lex]
    stems = [w[:STEM] for w in words if len(w) > STEM and f"{w[:STEM]}*" in lex]
    second = [k for k, w in enumerate(words) if w in SECOND_PERSON]
    near = 0
    if hits and second:
        at = np.searchsorted(second, hits)
        marks = np.array([-99, *second, 1 << 40])
        near = int((np.minimum(np.abs(marks[at] - hits), np.abs(marks[at + 1] - hits)) <= 5).sum())
    odd = [m[0] for m in _OBFUSCATED.finditer(text)]
    masked = sum(w.lower().translate(_LEET).strip("*") in lex for w in odd)
    letters = max(1, sum(map(len, words)))
    upper = len(text) - len(text.translate(_NO_UPPER))
    punctuation = len(text) - len(text.translate(_NO_PUNCTUATION))
    weights = [lex[words[k]] for k in hits]
    return [
        100 * len(hits) / n, float(len(hits)), float(len({words[k] for k in hits})), max(weights, default=0.0), 100 * len(stems) / n, float(len(set(stems))), float(near),
        100 * len(second) / n, 100 * len(odd) / n, float(masked), upper / letters, 100 * text.count("!") / n, punctuation / letters, float(np.log1p(len(words))),
    ]


_NO_UPPER = {c: None for c in range(65, 91)}
_NO_PUNCTUATION = {ord(c): None for c in "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"}


@dataclass(frozen=True)
class Tree:
    """A complete tree of fixed depth: node k has children 2k+1 and 2k+2; a row goes right above the threshold."""

    feature: np.ndarray
    threshold: np.ndarray
    value: np.ndarray

    def apply(self, x: np.ndarray) -> np.ndarray:
        at = np.zeros(len(x), np.int64)
        while at[0] < len(self.feature) if len(at) else False:
            at = 2 * at + 1 + (x[np.arange(len(x)), self.feature[at]] > self.threshold[at])
        return self.value[at - len(self.feature)]


@dataclass(frozen=True)
class Model:
    lexicon: dict[str, float]
    trees: tuple[Tree, ...]
    start: float
    knots_x: np.ndarray
    knots_y: np.ndarray

    def margin(self, x: np.ndarray) -> np.ndarray:
        return self.start + sum((t.apply(x) for t in self.trees), np.zeros(len(x)))

    def score(self, x: np.ndarray) -> np.ndarray:
        if not self.trees:
            return np.zeros(len(x))
        return np.interp(self.margin(x), self.knots_x, self.knots_y)


def fit_trees(x: np.ndarray, y: np.ndarray, rounds: int = 60, depth: int = 3, rate: float = 0.15, penalty: float = 1.0, bins: int = 48) -> tuple[float, tuple[Tree, ...]]:
    """Second-order boosting of the logistic loss on histograms of the features."""
    edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1])) for f in range(x.shape[1])]
    binned = np.stack([np.searchsorted(e, x[:, f], "left") for f, e in enumerate(edges)], 1)
    rate0 = min(max(y.mean(), 1e-3), 1 - 1e-3)
    start = float(np.log(rate0 / (1 - rate0)))
    margin, trees, inner = np.full(len(y), start), [], (1 << depth) - 1
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-margin))
        grad, hess = p - y, np.maximum(p * (1 - p), 1e-6)
        feature, threshold = np.zeros(inner, np.int64), np.full(inner, np.inf)
        at = np.zeros(len(y), np.int64)
        for node in range(inner):
            own = np.flatnonzero(at == node)
            if len(own):
                best = _split(binned[own], grad[own], hess[own], edges, penalty)
                if best:
                    feature[node], threshold[node] = best[0], edges[best[0]][best[1]]
                at[own] = 2 * node + 1 + (x[own, feature[node]] > threshold[node])
        leaf = at - inner
        g, h = np.bincount(leaf, grad, inner + 1), np.bincount(leaf, hess, inner + 1)
        trees.append(Tree(feature, threshold, -rate * g / (h + penalty)))
        margin += trees[-1].apply(x)
    return start, tuple(trees)


def _split(binned: np.ndarray, grad: np.ndarray, hess: np.ndarray, edges: list[np.ndarray], penalty: float) -> tuple[int, int] | None:
    best, most = None, 1e-6
    whole = grad.sum() ** 2 / (hess.sum() + penalty)
    for f, e in enumerate(edges):
        if len(e):
            g, h = (np.cumsum(np.bincount(binned[:, f], v, len(e) + 1)) for v in (grad, hess))
            left, right = h[:-1], h[-1] - h[:-1]
            gain = g[:-1] ** 2 / (left + penalty) + (g[-1] - g[:-1]) ** 2 / (right + penalty) - whole
            gain[(left < 1) | (right < 1)] = 0
            k = int(gain.argmax())
            if gain[k] > most:
                best, most = (f, k), gain[k]
    return best


def isotonic(margin: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots of the non-decreasing fit (pooling neighbours that violate the order), slightly drawn to the mean."""
    pools: list[list[float]] = []  # sum of y, rows, sum of margins
    for k in np.argsort(margin, kind="stable"):
        pools.append([float(y[k]), 1.0, float(margin[k])])
        while len(pools) > 1 and pools[-2][0] * pools[-1][1] >= pools[-1][0] * pools[-2][1]:
            last = pools.pop()
            pools[-1] = [a + b for a, b in zip(pools[-1], last)]
    mean = float(y.mean())
    return np.array([m / n for _, n, m in pools]), np.array([(s + mean) / (n + 1) for s, n, _ in pools])


def fit(docs: DataFrame, labels: DataFrame, label_col: str = "toxic", most: int = MAX_LABELLED) -> Model:
    """Learns from at most ``most`` labelled rows; what comes to the driver is one short row of numbers for each."""
    kept = labelled(docs, labels, label_col, most)
    lex = lexicon(kept.df)
    none = Model(lex, (), 0.0, np.zeros(1), np.zeros(1))
    if not lex:
        return none

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.slices(batches, "text"):
            x = [features(t or "", lex) for t in batch.column(2).to_pylist()]
            yield pa.record_batch([batch.column(0), batch.column(1), pa.array(x, pa.list_(pa.float64()))], ["y", "part", "x"])

    got = kept.df.select("y", "part", "text").mapInArrow(run, "y int, part int, x array<double>").collect()
    kept.drop()
    got.sort(key=lambda r: (r["part"], r["y"], r["x"]))
    x, y, part = np.array([r["x"] for r in got]), np.array([r["y"] for r in got], float), np.array([r["part"] for r in got])
    learn, check = part < 4, part == 4
    if not 0 < y[learn].mean() < 1:
        return none
    start, trees = fit_trees(x[learn], y[learn])
    model = Model(lex, trees, start, np.zeros(1), np.zeros(1))
    if check.sum() < 20 or not 0 < y[check].mean() < 1:
        check = learn
    return Model(lex, trees, start, *isotonic(model.margin(x[check]), y[check]))


def _scores(model: Model, texts: list[str | None]) -> np.ndarray:
    return model.score(np.array([features(t or "", model.lexicon) for t in texts]))


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score, predicted for each document row."""
    send = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.slices(batches, "text"):
            s = _scores(send.value, batch.column(1).to_pylist())
            out = [x is not None and zlib.crc32(str(x).encode()) % 5 == 0 for x in batch.column(0).to_pylist()]
            yield pa.record_batch([batch.column(0), pa.array(out), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def clean_rows(docs: DataFrame, model: Model) -> DataFrame:
    """The document rows that are not predicted toxic, with all their columns."""
    send = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.slices(batches, "text"):
            yield batch.filter(pa.array(_scores(send.value, batch.column(at).to_pylist()) < 0.5))

    return docs.mapInArrow(run, docs.schema)


def op7_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    return score(docs, fit(docs, common.table(spark, sf_dir, "labels")))


QUERIES = {"op7_toxicity": op7_toxicity}
ORACLES: dict[str, str] = {}
