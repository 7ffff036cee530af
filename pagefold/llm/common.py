"""Helpers that several operators share: table access, Arrow batches, shared-folder storage."""

from __future__ import annotations

import contextlib
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Text bytes that Python handles at once; a longer text makes a batch of its own.
BATCH_BYTES = 1 << 20
#: Word separators of the documents' word contracts: space, tab, line feed, VT, FF, CR.
SPACE_BYTES = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
WORD_SPACE = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """Folder that all executors reach: ``spark.checkpoint.dir``. Unset, a local master gets a temporary one (tests)."""
    context = spark.sparkContext._jsc.sc()
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if context.getCheckpointDir().isDefined():
            return context.getCheckpointDir().get()
        if not context.isLocal():
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        import tempfile

        named = "file://" + tempfile.mkdtemp(prefix="pagefold-")
    if not context.getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(named)
    return named if spark.conf.get("spark.checkpoint.dir", None) else context.getCheckpointDir().get()


_CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextlib.contextmanager
def shuffles_freed(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of the jobs inside go as soon as each job ends, instead of with the driver's garbage."""
    before = spark.conf.get(_CLEAN, "false")
    spark.conf.set(_CLEAN, "true")
    try:
        yield
    finally:
        spark.conf.set(_CLEAN, before)


class Stored:
    """A DataFrame written to the shared folder and read again, so that no lineage or executor holds it."""

    def __init__(self, df: DataFrame, label: str) -> None:
        self.spark = df.sparkSession
        self.path = f"{shared_dir(self.spark)}/{label}-{uuid.uuid4().hex}"
        with shuffles_freed(self.spark):
            df.write.option("compression", "zstd").parquet(self.path)
        self.df = self.spark.read.schema(df.schema).parquet(self.path)

    def drop(self) -> None:
        delete(self.spark, self.path)


def hadoop_path(spark: SparkSession, path: str):
    """(path, its file system), through Spark's own readers of stores."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p, p.getFileSystem(spark._jsc.hadoopConfiguration())


def exists(spark: SparkSession, path: str) -> bool:
    p, fs = hadoop_path(spark, path)
    return fs.exists(p)


def delete(spark: SparkSession, path: str) -> None:
    p, fs = hadoop_path(spark, path)
    fs.delete(p, True)


def stored(df: DataFrame, label: str) -> Stored:
    return Stored(df, label)


def row_keys(docs: DataFrame, null_id: int) -> tuple[DataFrame, bool]:
    """(doc_id, key, text): each row's own key, in the order of the ids; the id itself (True) where no two rows share one.

    Rows that share an id, and those without one, come in the order of a digest of their texts.
    """
    own = F.col("doc_id").cast("long")
    rows = docs.select("doc_id", F.coalesce(own, F.lit(null_id)).alias("key"), "text")
    if rows.groupBy("key").count().filter("count > 1").isEmpty():
        return rows, True
    # The tie spreads equal rows over partitions.
    rows = docs.select("doc_id", "text", F.sha2(text_or_empty("text").cast("binary"), 256).alias("digest"), F.monotonically_increasing_id().alias("tie"))
    rows = rows.orderBy(own.asc_nulls_first(), "digest", "tie")
    return stored(rows.select("doc_id", F.monotonically_increasing_id().alias("key"), "text"), "rows").df, False


def key_between(own: bool, low: int | None, high: int | None) -> Column:
    """low < key <= high (None: no bound) for the rows of ``row_keys``, on a column that a scan can filter by."""
    c = F.col("doc_id" if own else "key")
    if high is None:
        return c > low if low is not None else F.lit(True)
    return (c > low) & (c <= high) if low is not None else c.isNull() | (c <= high)


#: Text that a bucket or group of documents should have at most, and how much larger texts are than their files.
GROUP_BYTES, EXPANSION = 64 << 20, 3


def input_bytes(df: DataFrame) -> int:
    """Bytes of the files that a table comes from, by the plan's statistics; 0 where they are not known."""
    known = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    return known if known < 1 << 59 else 0


def buckets(df: DataFrame, factor: int = 8) -> int:
    """Hash buckets for packed shuffles, by the input's size: ``spark.sql.shuffle.partitions`` and bytes, the larger."""
    by_size = -(-EXPANSION * input_bytes(df) // GROUP_BYTES)
    return max(64, factor * int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), factor * by_size)


def text_or_empty(col: str | Column) -> Column:
    return F.coalesce(F.col(col) if isinstance(col, str) else col, F.lit(""))


def slices(batches: Iterator[pa.RecordBatch], text: str, limit: int = BATCH_BYTES) -> Iterator[pa.RecordBatch]:
    """The batches, cut so that no part holds much more than ``limit`` bytes of the column ``text``."""
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        col = batch.column(batch.schema.get_field_index(text))
        sizes = np.zeros(n, np.int64)
        lengths = pc.binary_length(col).fill_null(0)
        sizes[:] = lengths.to_numpy(zero_copy_only=False)
        ends = np.cumsum(sizes)
        start, base = 0, 0
        while start < n:
            end = max(start + 1, int(np.searchsorted(ends, base + limit, "right")))
            yield batch.slice(start, end - start)
            base, start = int(ends[end - 1]), end


def bytes_of(batch: pa.RecordBatch, text: str) -> tuple[np.ndarray, np.ndarray]:
    """(all bytes, offsets of the rows) of a string column; null counts as empty."""
    col = batch.column(batch.schema.get_field_index(text))
    col = col.cast(pa.large_binary()) if not pa.types.is_large_binary(col.type) else col
    col = col.fill_null(b"")
    offsets = np.frombuffer(col.buffers()[1], np.int64)[col.offset : col.offset + len(col) + 1]
    data = np.frombuffer(col.buffers()[2], np.uint8) if col.buffers()[2] is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


_SPACE = np.zeros(256, bool)
_SPACE[list(SPACE_BYTES)] = True
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32


def words_of(data: np.ndarray, offsets: np.ndarray, fold: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, word starts, word ends, index of the first word of each row and of the end), words in the order of the text.

    Words are runs without the separators of ``SPACE_BYTES`` and never cross a row. ``fold``: lower-case A-Z.
    """
    if fold:
        data = _FOLD[data]
    n = len(data)
    inside = np.zeros(n + 2, np.int8)
    inside[1 : n + 1] = ~_SPACE[data]
    edge = np.diff(inside)
    starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    # A row may begin inside a run of the joined bytes: cut there.
    cuts = np.unique(offsets[1:-1])
    cuts = cuts[(cuts > 0) & (cuts < n)]
    cuts = cuts[(inside[cuts] == 1) & (inside[cuts + 1] == 1)]
    if len(cuts):
        starts, ends = np.sort(np.concatenate([starts, cuts])), np.sort(np.concatenate([ends, cuts]))
    return data, starts, ends, np.searchsorted(starts, offsets)


_MASK = (1 << 64) - 1


def _random_table(seed: int) -> np.ndarray:
    return np.random.Generator(np.random.PCG64(seed)).integers(0, 1 << 64, 256, dtype=np.uint64)


_TABLE = _random_table(20240131)
#: For a second hash of the same bytes that shares no number with the first.
OTHER_TABLE = _random_table(987654321)
#: An odd multiplier and its inverse modulo 2^64.
_MULT = 0x9E3779B97F4A7C15
_INV = pow(_MULT, -1, 1 << 64)
_POW: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base^0 .. base^(n-1) modulo 2^64."""
    got = _POW.get(base)
    if got is None or len(got) < n:
        got = np.ones(max(n, 1 << 16), np.uint64)
        got[1:] = np.uint64(base)
        got = np.cumprod(got, dtype=np.uint64)
        _POW[base] = got
    return got[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64 bits that spreads every input bit."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    return x


def prefix_sums(data: np.ndarray, table: np.ndarray = _TABLE) -> np.ndarray:
    """Prefix sums of table[byte] * MULT^i modulo 2^64, for hashes of any slice."""
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(table[data] * powers(_MULT, len(data)), dtype=np.uint64, out=out[1:])
    return out


def slice_hashes(sums: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each slice, from its bytes and length alone."""
    h = (sums[ends] - sums[starts]) * powers(_INV, len(sums))[starts]
    return mix(h + (ends - starts).astype(np.uint64) * np.uint64(0xA24BAED4963EE407))


def rolling(values: np.ndarray, width: int, mult: int = 0xD1342543DE82EF95) -> np.ndarray:
    """Hash of ``width`` consecutive values at each start."""
    n = len(values) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h = np.zeros(n, np.uint64)
    for k in range(width):
        h *= np.uint64(mult)
        h += values[k : k + n]
    return mix(h)
