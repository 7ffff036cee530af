"""MinHash near-duplicates with sequential Bayesian verification, exact at the end.

1. Scan: a document's set of word shingles, its digest, and a MinHash signature of 16-bit values.
2. Documents with the same set become one class (grouped by digest), represented by the smallest id.
3. Signatures of representatives are cut into bands. In each bucket of a band the members are compared with one hub,
   the smallest, so a bucket of any size gives as many pairs as it has members.
4. A pair's signatures are compared a batch at a time; it is dropped as soon as the posterior probability of reaching
   the similarity falls under the chosen miss probability. Of the hubs that survive, each document is verified with
   the likeliest one on the full sets; these links form trees, whose roots label the members.
5. Buckets whose members still have several labels are searched whole, without listing a pair: members outside the
   largest label meet all members in square blocks of bounded size, where pairs of unlike labels go through the same
   signature batches, only in the first band that they share. Members with a survivor meet once more with their full
   sets, in smaller blocks, and what is verified joins two labels.

Defined cases: null, empty and wordless texts have no shingles and link with nothing; fewer words than a shingle make
one shingle; repeated rows of an id count once, with one result row each; rows that share an id and differ in text are
judged each by its own text, and texts with the same smallest id count as one document; a null id is left without
links and kept; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

SHINGLE = 5
#: Similarity as a fraction of whole numbers.
NUMER, DENOM = 75, 100
BANDS, ROWS, BATCH = 32, 4, 32
#: Chance of losing a pair of exactly the threshold similarity in the Bayesian step.
MISS = 1e-7
#: Members on a side of a block: by signatures, and with full sets.
WIDE, FULL = 1024, 512
def shingle_sets(batch: pa.RecordBatch, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(sorted distinct 64-bit shingle hashes of all rows, offsets of the rows)."""
    data, offsets = common.bytes_of(batch, "text")
    data, starts, ends, first = common.words_of(data, offsets, fold=True)
    n_rows = len(first) - 1
    if not len(starts):
        return np.zeros(0, np.uint64), np.zeros(n_rows + 1, np.int64)
    h = common.slice_hashes(common.prefix_sums(data), starts, ends)
    count = np.diff(first)
    row = np.repeat(np.arange(n_rows), count)
    whole = common.rolling(h, k)
    at = np.flatnonzero(row[: len(whole)] == row[k - 1 :]) if len(whole) else np.zeros(0, np.int64)
    hashes, owner = [whole[at]], [row[at]]
    # Short texts: the sequence itself, with its length, as the only shingle.
    for size in range(1, k):
        own = np.flatnonzero(count == size)
        if len(own):
            hashes.append(common.rolling(h, size)[first[own]] ^ np.uint64(size * 0x9E3779B97F4A7C15 & (1 << 64) - 1))
            owner.append(own)
    hashes, owner = np.concatenate(hashes), np.concatenate(owner)
    order = np.lexsort((hashes, owner))
    hashes, owner = hashes[order], owner[order]
    new = np.ones(len(hashes), bool)
    new[1:] = (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])
    hashes, owner = hashes[new], owner[new]
    return hashes, np.searchsorted(owner, np.arange(n_rows + 1))


_SEEDS = np.random.Generator(np.random.PCG64(5)).integers(0, 1 << 64, (2, BANDS * ROWS), dtype=np.uint64) | np.uint64(1)


def signatures(hashes: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """MinHash values (rows x permutations): 16 bits of each least hash. Rows without shingles get zeros."""
    out = np.zeros((len(offsets) - 1, BANDS * ROWS), np.uint16)
    full = np.flatnonzero(np.diff(offsets) > 0)
    if len(full):
        for j in range(BANDS * ROWS):
            v = (hashes ^ _SEEDS[1, j]) * _SEEDS[0, j]
            v ^= v >> np.uint64(29)
            v *= _SEEDS[1, j]
            # The least value has few free bits in front, so all of it is mixed before it is cut.
            out[full, j] = (common.mix(np.minimum.reduceat(v, offsets[full])) >> np.uint64(48)).astype(np.uint16)
    return out


def _digest(hashes: np.ndarray) -> bytes:
    return hashlib.blake2b(hashes.tobytes(), digest_size=16).digest()


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, digest of the set, signature (little-endian 16-bit values) for each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.slices(batches, "text", common.BATCH_BYTES // 2):
            hashes, offsets = shingle_sets(batch)
            sig = signatures(hashes, offsets)
            cuts = offsets.tolist()
            digest = [_digest(hashes[a:b]) for a, b in zip(cuts, cuts[1:])]
            yield pa.record_batch([batch.column(0), pa.array(np.diff(offsets)), pa.array(digest, pa.binary()), pa.array([s.tobytes() for s in sig], pa.binary())], ["doc_id", "n_shingles", "digest", "sig"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_shingles long, digest binary, sig binary")


def _bands(reps: DataFrame) -> DataFrame:
    """(doc_id, band, bucket): one row per band of each signature."""
    width = 2 * ROWS
    return reps.select("doc_id", F.posexplode(F.transform(F.sequence(F.lit(0), F.lit(BANDS - 1)), lambda b: F.xxhash64(F.substring("sig", b * width + 1, width), b)))).toDF("doc_id", "band", "bucket")


def least_matches() -> list[int]:
    """For each number of compared values, the matches under which the posterior of reaching the similarity is too small.

    The prior of the similarity is uniform; the posterior after m matches of n is a Beta(m + 1, n - m + 1) tail,
    which a binomial sum gives.
    """
    t, out = NUMER / DENOM, []
    for n in range(BATCH, BANDS * ROWS + 1, BATCH):
        tail = lambda m, n=n: sum(math.comb(n + 1, j) * t**j * (1 - t) ** (n + 1 - j) for j in range(m + 1))
        out.append(next(m for m in range(n + 1) if tail(m) >= MISS))
    return out


def _survivors(x: np.ndarray, y: np.ndarray, alive: np.ndarray, least: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """(places still alive after all batches, their matches) of signatures y against x, one row or as many as y."""
    matches = np.zeros(len(alive), np.int64)
    for k, most in enumerate(least):
        cut = slice(k * BATCH, (k + 1) * BATCH)
        own = x[cut] if x.ndim == 1 else x[alive, cut]
        matches += (own == y[alive, cut]).sum(1)
        go = matches >= most
        alive, matches = alive[go], matches[go]
    return alive, matches


def _sigs(values: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(values), np.uint16).reshape(len(values), -1)


def bayes(pairs: DataFrame, reps: DataFrame) -> DataFrame:
    """(a, b, matches) of the pairs that no batch of the signatures rules out."""
    least = least_matches()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in (batch.slice(k, 4096) for k in range(0, batch.num_rows, 4096)):
                x, y = (_sigs(part.column(c).to_pylist()) for c in (2, 3))
                alive, matches = _survivors(x, y, np.arange(part.num_rows), least)
                kept = part.take(pa.array(alive))
                yield pa.record_batch([kept.column(0), kept.column(1), pa.array(matches)], ["a", "b", "matches"])

    sig = reps.select("doc_id", "sig")
    both = pairs.join(sig.toDF("b", "sb"), "b").join(sig.toDF("a", "sa"), "a").select("a", "b", "sa", "sb")
    return both.mapInArrow(run, "a long, b long, matches long")


def _sets(docs: DataFrame, reps: DataFrame, ids: DataFrame) -> DataFrame:
    """(doc_id, set) of the representatives in ``ids``: their sorted 64-bit shingle hashes."""
    need = reps.select("doc_id", "digest").join(ids, "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = None
        for batch in common.slices(batches, "text"):
            hashes, offsets = shingle_sets(batch)
            cuts = offsets.tolist()
            ids_, out = [], []
            for k, (doc_id, digest) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist())):
                own = hashes[cuts[k] : cuts[k + 1]]
                # Repeated rows of an id stand together; other texts of the id are other classes.
                if (doc_id, digest) != last and _digest(own) == digest:
                    last = (doc_id, digest)
                    ids_.append(doc_id)
                    out.append(own.tobytes())
            yield pa.record_batch([pa.array(ids_, pa.int64()), pa.array(out, pa.binary())], ["doc_id", "set"])

    texts = docs.select("doc_id", "text").filter(F.col("doc_id").isNotNull())
    return texts.join(need, "doc_id").select("doc_id", "digest", "text").mapInArrow(run, "doc_id long, set binary")


def _similar(both, x, y):
    return (both > 0) & (DENOM * both >= NUMER * (x + y - both))


def exact(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The (a, b) pairs whose full shingle sets reach the similarity."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = []
            last, x = None, np.zeros(0, np.uint64)
            for a, xs, ys in zip(batch.column(0).to_pylist(), batch.column(2), batch.column(3)):
                if a != last:
                    last, x = a, np.frombuffer(xs.as_buffer(), np.uint64)
                y = np.frombuffer(ys.as_buffer(), np.uint64)
                at = np.searchsorted(x, y)
                both = int((x[np.minimum(at, len(x) - 1)] == y).sum())
                good.append(bool(_similar(both, len(x), len(y))))
            kept = batch.filter(pa.array(good, pa.bool_()))
            yield pa.record_batch([kept.column(0), kept.column(1)], ["a", "b"])

    both = pairs.join(sets.toDF("b", "y"), "b").join(sets.toDF("a", "x"), "a").select("a", "b", "x", "y")
    return both.mapInArrow(compare, "a long, b long")


def roots(parents: common.Stored) -> common.Stored:
    """(doc_id, c): the root above each document of a forest of links (b, a), a < b, by pointer doubling."""
    now = common.stored(parents.df.select(F.col("b").alias("doc_id"), F.col("a").alias("c")), "roots")
    while True:
        up = now.df.select(F.col("doc_id").alias("c"), F.col("c").alias("up"))
        new = common.stored(now.df.join(up, "c", "left").select("doc_id", F.coalesce("up", "c").alias("c"), F.col("up").isNotNull().alias("moved")), "roots")
        now.drop()
        now = new
        if new.df.filter("moved").isEmpty():
            return new


def components(links: DataFrame) -> common.Stored:
    """(doc_id, component_id) of every document in a link: the smallest id that it reaches.

    Each round hangs every node under the smallest neighbour of its root's members and then shortens all paths
    (pointer jumping), so the rounds follow the logarithm of the longest chain; each is written to the shared folder.
    """
    both = common.stored(links.select("a", "b").union(links.select("b", "a")).distinct(), "graph")
    parent = common.stored(both.df.groupBy(F.col("a").alias("doc_id")).agg(F.least(F.col("doc_id"), F.min("b")).alias("component_id")), "parents")
    while True:
        p, old = parent.df.select("doc_id", "component_id"), parent
        # Hook: a component takes the smallest component seen across any of its links.
        seen = both.df.join(p.toDF("a", "ca"), "a").join(p.toDF("b", "cb"), "b")
        hooks = seen.groupBy(F.col("ca").alias("root")).agg(F.min("cb").alias("other")).filter("other < root")
        # Jump: the parent's parent, after the hooks.
        q = p.join(hooks.select(F.col("root").alias("component_id"), "other"), "component_id", "left").select("doc_id", F.coalesce("other", "component_id").alias("c"), (F.col("other").isNotNull()).alias("moved"))
        jump = p.select(F.col("doc_id").alias("c"), F.col("component_id").alias("up"))
        parent = common.stored(q.join(jump, "c", "left").select("doc_id", F.least(F.col("c"), F.coalesce("up", "c")).alias("component_id"), (F.col("moved") | (F.coalesce("up", "c") < F.col("c"))).alias("moved")), "parents")
        old.drop()
        if parent.df.filter("moved").isEmpty():
            both.drop()
            return parent


def _blocks(rows: DataFrame, most: int) -> DataFrame:
    """Each row once for every block that it belongs to: block = (bucket, i, j), ``left`` rows meet the others.

    Members outside the bucket's largest label (k of them) make the left sides, all members (n) the right ones, so a
    bucket has ceil(k / most) x ceil(n / most) blocks; a hash of the id decides, and every pair meets in one block.
    """
    parts = lambda n: F.ceil(F.col(n) / most).cast("int")
    place = lambda n: F.pmod(F.xxhash64("doc_id", n), parts(n)).cast("int")
    each = lambda n: F.explode(F.sequence(F.lit(0), parts(n) - 1))
    left = rows.filter("c <> main").withColumns({"left": F.lit(True), "i": place("k")}).withColumn("j", each("n"))
    right = rows.withColumns({"left": F.lit(False), "j": place("n")}).withColumn("i", each("k"))
    return left.unionByName(right).repartition("bucket", "i", "j").sortWithinPartitions("bucket", "i", "j", "left")


def _block_tables(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The rows of one block after another, from batches sorted by block."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = np.stack([batch.column(batch.schema.get_field_index(c)).to_numpy().astype(np.int64) for c in ("bucket", "i", "j")], 1)
        cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1).tolist(), len(keys)]
        for a, b in zip(cuts, cuts[1:]):
            key = tuple(keys[a])
            if held and key != last:
                yield pa.Table.from_batches(held)
                held = []
            last = key
            held.append(batch.slice(a, b - a))
    if held:
        yield pa.Table.from_batches(held)


def _met(t: pa.Table, least: list[int]) -> Iterator[tuple[int, np.ndarray]]:
    """(left row, right rows) that signatures leave alive: unlike labels, and no band shared before the block's own."""
    left = np.asarray(t.column("left").to_numpy(), bool)
    ids, label = t.column("doc_id").to_numpy(), t.column("c").to_numpy()
    band, main = t.column("band")[0].as_py(), t.column("main")[0].as_py()
    sig = _sigs(t.column("sig").to_pylist())
    right = np.flatnonzero(~left)
    sig_r, ids_r, label_r = sig[right], ids[right], label[right]
    for x in np.flatnonzero(left).tolist():
        # Two members outside the largest label would meet twice.
        alive = np.flatnonzero((label_r != label[x]) & ((label_r == main) | (ids_r > ids[x])))
        alive, _ = _survivors(sig[x], sig_r, alive, least)
        if len(alive):
            bands = (sig_r[alive] == sig[x]).reshape(len(alive), BANDS, ROWS).all(2)
            alive = alive[bands.argmax(1) == band]
            if len(alive):
                yield x, right[alive]


def _promising(rows: DataFrame) -> DataFrame:
    """The rows of members that have a survivor in their bucket."""
    least, names = least_matches(), ["bucket", "band", "doc_id", "c", "main", "n", "k", "sig"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _block_tables(batches):
            keep = np.zeros(t.num_rows, bool)
            for x, ys in _met(t, least):
                keep[x] = keep[ys] = True
            if keep.any():
                yield from t.filter(pa.array(keep)).select(names).combine_chunks().to_batches()

    found = _blocks(rows, WIDE).mapInArrow(run, "bucket long, band int, doc_id long, c long, main long, n long, k long, sig binary")
    return found.dropDuplicates(["bucket", "doc_id", "sig"])


def _joined(rows: DataFrame) -> DataFrame:
    """(a, b): labels that a verified pair joins, each once for a block."""
    least = least_matches()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _block_tables(batches):
            label, size = t.column("c").to_numpy(), None
            found: set[tuple[int, int]] = set()
            for x, ys in _met(t, least):
                if size is None:
                    raw = t.column("set").to_pylist()
                    size = np.array([len(s) // 8 for s in raw])
                    offsets = np.cumsum(size) - size
                    # Shingles of the block by number, so that a set is marked once and counted in all others.
                    number = np.unique(np.frombuffer(b"".join(raw), np.uint64), return_inverse=True)[1]
                    mark = np.zeros(int(number.max()) + 1, bool)
                own = number[offsets[x] : offsets[x] + size[x]]
                mark[own] = True
                for y in ys.tolist():
                    ends = (int(min(label[x], label[y])), int(max(label[x], label[y])))
                    if ends not in found and _similar(int(np.count_nonzero(mark[number[offsets[y] : offsets[y] + size[y]]])), size[x], size[y]):
                        found.add(ends)
                mark[own] = False
            if found:
                yield pa.record_batch([pa.array([f[k] for f in found], pa.int64()) for k in (0, 1)], ["a", "b"])

    return _blocks(rows, FULL).mapInArrow(run, "a long, b long").distinct()


def _label(df: DataFrame, labels: DataFrame) -> DataFrame:
    return df.join(labels.select("doc_id", "c"), "doc_id", "left").withColumn("c", F.coalesce("c", "doc_id"))


def _members(reps: DataFrame) -> common.Stored:
    """(bucket, band, doc_id, a): the members of every bucket that has two or more; a is the smallest."""
    bands = _bands(reps)
    hubs = common.stored(bands.groupBy("bucket").agg(F.min("doc_id").alias("a"), F.count("*").alias("m")).filter("m > 1").select("bucket", "a"), "hubs")
    members = common.stored(bands.join(hubs.df, "bucket").select("bucket", "band", "doc_id", "a"), "members")
    hubs.drop()
    return members


def _split_members(members: DataFrame, labels: DataFrame, reps: DataFrame) -> common.Stored:
    """The members of buckets with several labels: bucket, band, doc_id, c (label), main, n, k, sig.

    ``main`` is the bucket's largest label, n the members and k those outside it.
    """
    labelled = common.stored(_label(members.select("bucket", "band", "doc_id"), labels), "labelled")
    parts = labelled.df.groupBy("bucket", "c").agg(F.count("*").alias("m"))
    split = parts.groupBy("bucket").agg(F.count("*").alias("labels"), F.sum("m").alias("n"), F.max(F.struct("m", "c")).alias("top")).filter("labels > 1")
    split = common.stored(split.select("bucket", F.col("top.c").alias("main"), "n", (F.col("n") - F.col("top.m")).alias("k")), "split")
    rows = labelled.df.join(split.df, "bucket").join(reps.select("doc_id", "sig"), "doc_id")
    out = common.stored(rows.select("bucket", "band", "doc_id", "c", "main", "n", "k", "sig"), "across")
    labelled.drop()
    split.drop()
    return out


def labels(docs: DataFrame, reps: DataFrame) -> DataFrame:
    """(doc_id, c): the component of every representative that is linked, by its smallest id."""
    members = _members(reps)
    sets = common.stored(_sets(docs, reps, members.df.select("doc_id").distinct()), "sets")
    pairs = members.df.filter("doc_id > a").select("a", F.col("doc_id").alias("b")).distinct()
    best = bayes(pairs, reps).groupBy("b").agg(F.max(F.struct("matches", (-F.col("a")).alias("minus_a"))).alias("x"))
    best = common.stored(best.select((-F.col("x.minus_a")).alias("a"), "b"), "best")
    tree = common.stored(exact(best.df, sets.df).distinct(), "tree")
    first = roots(tree)
    across = _split_members(members.df, first.df, reps)
    promising = common.stored(_promising(across.df), "promising")
    joined = common.stored(_joined(promising.df.join(sets.df, "doc_id")), "joined")
    if joined.df.isEmpty():
        out = first.df.select("doc_id", "c")
        ends = []
    else:
        second = components(joined.df)
        up = second.df.select(F.col("doc_id").alias("c"), F.col("component_id").alias("up"))
        every = first.df.select("doc_id", "c").unionByName(second.df.select("doc_id", F.col("doc_id").alias("c")))
        out = common.stored(every.join(up, "c", "left").groupBy("doc_id").agg(F.min(F.coalesce("up", "c")).alias("c")), "labels").df
        ends = [first, second]
    for s in (members, sets, best, tree, across, promising, joined, *ends):
        s.drop()
    return out


def deduplicate(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for each document row."""
    rows = common.stored(scan(docs), "signatures").df
    full = rows.filter("n_shingles > 0 and doc_id is not null")
    reps = common.stored(full.groupBy("digest").agg(F.min(F.struct("doc_id", "sig")).alias("x")).select("x.doc_id", "x.sig", "digest"), "classes")
    found = labels(docs, reps.df)
    classes = common.stored(_label(reps.df.select("digest", "doc_id"), found).select("digest", F.col("c").alias("component_id")), "components").df
    reps.drop()
    out = rows.select("doc_id", "n_shingles", F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("digest")).alias("digest")).join(classes, "digest", "left")
    out = out.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))
    return out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def op1_near_duplicates(spark, sf_dir: str) -> DataFrame:
    return deduplicate(common.table(spark, sf_dir, "documents"))


SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
g AS (SELECT DISTINCT doc_id, md5(array_to_string(w[i:i + 4], ' ')) AS h FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM g a JOIN g b ON a.h = b.h AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * k >= 75 * (x.n + y.n - k)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT doc_id AS d, doc_id AS c FROM w UNION SELECT e.b, r.c FROM r JOIN e ON e.a = r.d)
SELECT w.doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, c AS component_id, w.doc_id = c AS kept
FROM w LEFT JOIN n USING (doc_id) JOIN (SELECT d, min(c) AS c FROM r GROUP BY d) q ON q.d = w.doc_id
"""

QUERIES = {"op1_near_duplicates": op1_near_duplicates}
ORACLES = {"op1_near_duplicates": SQL}
