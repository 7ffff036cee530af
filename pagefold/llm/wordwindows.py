"""Incremental substring deduplication with a log-structured index of word-window fingerprints.

Documents arrive in batches of rising ids. A batch's windows (``width`` consecutive words of one document) are hashed
in the scan, made distinct within each chunk, and dealt by hash range to the buckets of the index. There they are
merge-joined with the sorted, immutable runs of all earlier batches and with each other; a match of 64 bits is verified
on bits of a second hash, which is taken from the bytes anew with other numbers, so that words which collide in one do
not in the other. Windows not yet known become a new sorted run; runs of about one size are compacted. Words under a
known window are removed. The index lives in its folder: another session opens it by its path and goes on.

What is shuffled are packed blocks of sorted hashes, about ten bytes a window; a window that fills a third of the
documents takes one entry in each chunk.

Defined cases: null and empty texts have no words; a document of fewer than ``width`` words has no window and keeps
all; each row is a document of its own, and rows that share an id, or have none, are ordered by a digest of their texts;
a null id is the smallest; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common, packing

WIDTH = 13
NULL_ID = -(1 << 62)
#: Windows of a chunk that are made distinct together before they are dealt out.
CHUNK = 1 << 19
RUN, HIT = 0, 1


def window_hashes(batch: pa.RecordBatch, width: int, doc_at: int, text_at: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, check, doc, word position) of every window of the batch's rows."""
    data, offsets = common.bytes_of(batch, batch.schema.names[text_at])
    data, starts, ends, first = common.words_of(data, offsets)
    docs = np.asarray(batch.column(doc_at).to_numpy(zero_copy_only=False), np.int64)
    if len(starts) < width:
        return np.zeros(0, np.uint64), np.zeros(0, np.uint16), np.zeros(0, np.int64), np.zeros(0, np.int64)
    check = common.rolling(common.slice_hashes(common.prefix_sums(data, common.OTHER_TABLE), starts, ends), width, 0xAEF17502108EF2D9)
    h = common.rolling(common.slice_hashes(common.prefix_sums(data), starts, ends), width)
    row = np.repeat(np.arange(len(docs)), np.diff(first))
    inside = row[: len(h)] == row[width - 1 :]
    at = np.flatnonzero(inside)
    row = row[at]
    return h[at], (check[at] >> np.uint64(48)).astype(np.uint16), docs[row], at - first[row]


def _shift(n_buckets: int) -> np.uint64:
    return np.uint64(64 - (n_buckets - 1).bit_length())


def _requests(h: np.ndarray, check: np.ndarray, doc: np.ndarray, pos: np.ndarray, n_buckets: int, groups: int) -> Iterator[tuple[int, int, bytes]]:
    """(bucket, kind, block): first occurrences by hash range (kind RUN); others are hits already (kind HIT)."""
    order = np.lexsort((pos, doc, check, h))
    h, check, doc, pos = h[order], check[order], doc[order], pos[order]
    same = np.zeros(len(h), bool)
    same[1:] = (h[1:] == h[:-1]) & (check[1:] == check[:-1])
    lead = np.flatnonzero(~same)[np.cumsum(~same) - 1]
    hit = doc > doc[lead]
    sent = doc[hit], pos[hit]
    # Occurrences in the smallest document itself are asked about: they share its fate.
    h, check, doc, pos = h[~hit], check[~hit], doc[~hit], pos[~hit]
    for bucket, a, b in packing.split((h >> _shift(n_buckets)).astype(np.int64)):
        yield bucket, RUN, _block(h[a:b], check[a:b], doc[a:b], pos[a:b])
    for g, block in hit_blocks(*sent, groups):
        yield g % n_buckets, HIT, g.to_bytes(4, "little") + block


def _block(h: np.ndarray, check: np.ndarray, doc: np.ndarray, pos: np.ndarray) -> bytes:
    head = packing.pack(packing.deltas(h), check)
    return len(head).to_bytes(4, "little") + head + packing.pack_places(doc, pos)


def _unblock(data: bytes) -> list[np.ndarray]:
    n = int.from_bytes(data[:4], "little")
    d, check = packing.unpack(data[4 : 4 + n])
    return [packing.sums(d), check, *packing.unpack_places(data[4 + n :])]


def hit_blocks(doc: np.ndarray, pos: np.ndarray, groups: int) -> Iterator[tuple[int, bytes]]:
    """Hits dealt by group of documents."""
    if len(doc):
        g = packing.group_of(doc, groups)
        order = np.lexsort((pos, doc, g))
        doc, pos = doc[order], pos[order]
        for key, a, b in packing.split(g[order]):
            yield key, packing.pack_places(doc[a:b], pos[a:b])


def _scan(docs: DataFrame, width: int, n_buckets: int, groups: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []

        def flush() -> Iterator[pa.RecordBatch]:
            rows = list(_requests(*map(np.concatenate, zip(*held)), n_buckets, groups)) if held else []
            held.clear()
            for k in range(0, len(rows), 256):
                part = rows[k : k + 256]
                yield pa.record_batch([pa.array([r[0] for r in part], pa.int32()), pa.array([r[1] for r in part], pa.int32()), pa.array([r[2] for r in part], pa.binary())], ["bucket", "kind", "block"])

        for batch in common.slices(batches, "text"):
            held.append(window_hashes(batch, width, 0, 1))
            if sum(len(x[0]) for x in held) >= CHUNK:
                yield from flush()
        yield from flush()

    return docs.mapInArrow(run, "bucket int, kind int, block binary")


def _known(h: np.ndarray, check: np.ndarray, runs: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """Which (hash, check) are in a sorted run; equal hashes with other checks are stepped over."""
    out = np.zeros(len(h), bool)
    for rh, rc in runs:
        if not len(rh):
            continue
        at = np.searchsorted(rh, h)
        while True:
            inside = at < len(rh)
            i = np.minimum(at, len(rh) - 1)
            equal = inside & (rh[i] == h)
            out |= equal & (rc[i] == check)
            go = equal & ~out
            if not go.any():
                break
            at = at + go
            at[~go] = len(rh)
    return out


def _merge(groups: int):
    def merge(new: pa.Table, old: pa.Table) -> pa.Table:
        bucket = (new if new.num_rows else old).column("bucket")[0].as_py()
        kinds, blocks = new.column("kind").to_pylist(), new.column("block").to_pylist()
        rows: list[tuple[int, int, bytes]] = [(HIT, int.from_bytes(b[:4], "little"), b[4:]) for k, b in zip(kinds, blocks) if k == HIT]
        parts = [_unblock(b) for k, b in zip(kinds, blocks) if k == RUN]
        if parts:
            h, check, doc, pos = (np.concatenate(x) for x in zip(*parts))
            order = np.lexsort((doc, check, h))
            h, check, doc, pos = h[order], check[order], doc[order], pos[order]
            lead = np.ones(len(h), bool)
            lead[1:] = (h[1:] != h[:-1]) | (check[1:] != check[:-1])
            first = np.flatnonzero(lead)
            old_ones = _known(h[first], check[first], [read_run(b) for b in old.column("block").to_pylist()])
            of = np.cumsum(lead) - 1
            hit = old_ones[of] | (doc > doc[first][of])
            rows += [(HIT, g, b) for g, b in hit_blocks(doc[hit], pos[hit], groups)]
            fresh = first[~old_ones]
            rows.append((RUN, bucket, write_run(h[fresh], check[fresh])))
        return pa.table([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.binary())], ["kind", "key", "block"])

    return merge


def write_run(h: np.ndarray, check: np.ndarray) -> bytes:
    return packing.pack(packing.deltas(h), check)


def read_run(block: bytes) -> tuple[np.ndarray, np.ndarray]:
    d, check = packing.unpack(block)
    return packing.sums(d), check


class FingerprintIndex:
    """Sorted immutable runs in a shared folder. A run has one sorted block of (hash, check) per bucket.

    ``home`` has numbered states, each a small table that names the runs, the hits and the index's parameters. A state
    is written after the runs that it names and before what it replaces is deleted, so a lost driver leaves the last
    whole one, from which ``open`` goes on.
    """

    def __init__(self, spark: SparkSession, width: int = WIDTH, n_buckets: int | None = None, groups: int | None = None, fanout: int = 2, home: str | None = None) -> None:
        self.spark, self.width, self.fanout = spark, width, fanout
        own = common.buckets(spark.range(1), 1)
        self.n_buckets = 1 << ((n_buckets or own) - 1).bit_length()
        self.groups = groups or own
        self.runs: list[tuple[int, str]] = []  # (level, folder), oldest first
        self.hits: list[str] = []
        self.home = home or f"{common.shared_dir(spark)}/windows-{uuid.uuid4().hex}"
        self.state = 0

    @classmethod
    def open(cls, spark: SparkSession, home: str) -> FingerprintIndex:
        """The index of an earlier session, as its last whole state describes it."""
        p, fs = common.hadoop_path(spark, home)
        found = [f.getPath().getName() for f in fs.listStatus(p) if f.getPath().getName().startswith("state-")]
        whole = [int(n[6:]) for n in found if common.exists(spark, f"{home}/{n}/_SUCCESS")]
        if not whole:
            raise FileNotFoundError(f"no whole state of an index in {home}")
        rows = spark.read.parquet(f"{home}/state-{max(whole)}").orderBy("k").collect()
        names = ("width", "n_buckets", "groups", "fanout")
        out = cls(spark, home=home, **{r["path"]: r["level"] for r in rows if r["kind"] == "parameter" and r["path"] in names})
        out.runs = [(r["level"], f"{home}/{r['path']}") for r in rows if r["kind"] == "run"]
        out.hits = [f"{home}/{r['path']}" for r in rows if r["kind"] == "hits"]
        out.state = max(whole)
        return out

    def _save(self) -> None:
        self.state += 1
        rows = [("parameter", getattr(self, n), n) for n in ("width", "n_buckets", "groups", "fanout")]
        rows += [("run", level, p.removeprefix(f"{self.home}/")) for level, p in self.runs] + [("hits", 0, p.removeprefix(f"{self.home}/")) for p in self.hits]
        self.spark.createDataFrame([(k, *r) for k, r in enumerate(rows)], "k int, kind string, level int, path string").coalesce(1).write.parquet(f"{self.home}/state-{self.state}")
        if self.state > 2:
            common.delete(self.spark, f"{self.home}/state-{self.state - 2}")

    def _path(self) -> str:
        return f"{self.home}/{uuid.uuid4().hex}"

    def _read(self, paths: list[str]) -> DataFrame:
        if not paths:
            return self.spark.createDataFrame([], "bucket int, block binary")
        return self.spark.read.schema("key int, block binary").parquet(*paths).select(F.col("key").alias("bucket"), "block")

    def add(self, docs: DataFrame) -> None:
        """Takes in a batch (id, text) whose ids are not below those of earlier batches."""
        new = _scan(docs, self.width, self.n_buckets, self.groups)
        old = self._read([p for _, p in self.runs])
        out = new.groupBy("bucket").cogroup(old.groupBy("bucket")).applyInArrow(_merge(self.groups), "kind int, key int, block binary")
        path = self._path()
        with common.shuffles_freed(self.spark):
            out.write.partitionBy("kind").option("compression", "uncompressed").parquet(path)
        if common.exists(self.spark, f"{path}/kind={HIT}"):
            self.hits.append(f"{path}/kind={HIT}")
        if common.exists(self.spark, f"{path}/kind={RUN}"):
            self.runs.append((0, f"{path}/kind={RUN}"))
        self._save()
        self.compact()

    def compact(self) -> None:
        """Merges the newest runs while ``fanout`` of them are of one level."""
        while len(self.runs) >= self.fanout and len({k for k, _ in self.runs[-self.fanout :]}) == 1:
            level, some = self.runs[-1][0], [p for _, p in self.runs[-self.fanout :]]
            path = self._path()

            def merge(t: pa.Table) -> pa.Table:
                parts = [read_run(b) for b in t.column("block").to_pylist()]
                h, check = (np.concatenate(x) for x in zip(*parts))
                order = np.lexsort((check, h))
                return pa.table([t.column("bucket").slice(0, 1), pa.array([write_run(h[order], check[order])], pa.binary())], ["key", "block"])

            with common.shuffles_freed(self.spark):
                self._read(some).groupBy("bucket").applyInArrow(merge, "key int, block binary").write.option("compression", "uncompressed").parquet(path)
            self.runs[-self.fanout :] = [(level + 1, path)]
            self._save()
            for p in some:
                common.delete(self.spark, p)

    def found(self) -> DataFrame:
        """(key: group of documents, block: packed ids and positions of windows to remove)."""
        if not self.hits:
            return self.spark.createDataFrame([], "key int, block binary")
        return self.spark.read.schema("key int, block binary").parquet(*self.hits)

    def drop_runs(self) -> None:
        """For an index that takes in no more: its runs go, its hits stay."""
        for _, p in self.runs:
            common.delete(self.spark, p)
        self.runs = []
        self._save()


def covered(n: int, at: np.ndarray, width: int) -> np.ndarray:
    """Which of n places lie within ``width`` places from one in ``at``."""
    edge = np.zeros(n + width + 1, np.int64)
    np.add.at(edge, at, 1)
    np.subtract.at(edge, at + width, 1)
    return np.cumsum(edge)[:n] > 0


def _apply(width: int):
    def apply(blocks: list[bytes], texts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        doc, pos = (np.concatenate(x) for x in zip(*map(packing.unpack_places, blocks))) if blocks else (np.zeros(0, np.int64),) * 2
        order = np.argsort(doc, kind="stable")
        doc, pos = doc[order], pos[order]
        for part in common.slices(texts, "text"):
            column = {c: part.column(part.schema.get_field_index(c)) for c in ("doc_id", "key", "text")}
            keys = column["key"].to_numpy()
            begin, end = np.searchsorted(doc, keys, "left").tolist(), np.searchsorted(doc, keys, "right").tolist()
            total, removed, sha = [], [], []
            for text, a, b in zip(column["text"], begin, end):
                words = (text.as_py() or "").encode().split()
                gone = 0
                n = len(words)
                if a < b:
                    own = pos[a:b]
                    mask = covered(n, own[own + width <= n], width)
                    gone = int(mask.sum())
                    words = list(compress(words, (~mask).tolist()))
                total.append(n)
                removed.append(gone)
                sha.append(hashlib.sha256(b" ".join(words)).hexdigest())
            yield pa.record_batch([column["doc_id"], pa.array(total, pa.int64()), pa.array(removed, pa.int64()), pa.array(sha, pa.string())], ["doc_id", "n_words", "n_removed", "kept_sha256"])

    return apply


def deduplicate(docs: DataFrame, width: int = WIDTH, batches: int = 3) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 for each document row.

    The table goes through the index in ``batches`` parts of rising ids, as a stream of deliveries would.
    """
    spark = docs.sparkSession
    rows, own = common.row_keys(docs, NULL_ID)
    marks = rows.agg(F.percentile_approx("key", [k / batches for k in range(1, batches)], 10_000)).first()[0] if batches > 1 else None
    n = common.buckets(docs, 1)
    index = FingerprintIndex(spark, width, n, n)
    low = None
    for high in [*sorted(set(marks or [])), None]:
        index.add(rows.filter(common.key_between(own, low, high)).select("key", "text"))
        low = high
    index.drop_runs()
    texts = rows.withColumn("g", packing.group_column(F.col("key"), index.groups))
    found = index.found().select(F.col("key").alias("g"), "block")
    return packing.past_blocks(texts, found, _apply(width), "doc_id long, n_words long, n_removed long, kept_sha256 string")


def op3_word_windows(spark, sf_dir: str) -> DataFrame:
    return deduplicate(common.table(spark, sf_dir, "documents"))


SQL = r"""
WITH w AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
g AS (SELECT doc_id, i, md5(array_to_string(w[i:i + 12], ' ')) AS h FROM (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS i FROM w WHERE len(w) >= 13)),
m AS (SELECT h, min(doc_id) AS d FROM g GROUP BY h),
c AS (SELECT DISTINCT doc_id, unnest(range(i, i + 13)) AS p FROM g JOIN m USING (h) WHERE doc_id > d),
l AS (SELECT doc_id, list(p) AS ps FROM c GROUP BY doc_id),
k AS (SELECT doc_id, len(w) AS n, coalesce(len(ps), 0) AS r, CASE WHEN ps IS NULL THEN array_to_string(w, ' ') END AS whole FROM w LEFT JOIN l USING (doc_id)),
u AS (SELECT w.doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS p FROM w JOIN l USING (doc_id)),
s AS (SELECT u.doc_id, string_agg(word, ' ' ORDER BY u.p) AS t FROM u LEFT JOIN c ON c.doc_id = u.doc_id AND c.p = u.p WHERE c.p IS NULL GROUP BY u.doc_id)
SELECT k.doc_id, CAST(n AS BIGINT) AS n_words, CAST(r AS BIGINT) AS n_removed, sha256(coalesce(whole, t, '')) AS kept_sha256 FROM k LEFT JOIN s USING (doc_id)
"""

QUERIES = {"op3_word_windows": op3_word_windows}
ORACLES = {"op3_word_windows": SQL}
