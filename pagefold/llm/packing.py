"""Packed columns for shuffles: numpy columns as byte planes under zstd, in one binary value per block."""

from __future__ import annotations

import struct
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def pack(*columns: np.ndarray) -> bytes:
    """All columns have the same length. Byte planes keep the high bytes, which are alike, together."""
    n = len(columns[0])
    parts = [struct.pack("<IB", n, len(columns))]
    for c in columns:
        c = np.ascontiguousarray(c)
        parts.append(c.dtype.str[1:].encode().ljust(4))
        parts.append(c.view(np.uint8).reshape(n, c.itemsize).T.tobytes() if n else b"")
    return zstandard.ZstdCompressor(level=1).compress(b"".join(parts))


def unpack(data: bytes) -> list[np.ndarray]:
    raw = zstandard.ZstdDecompressor().decompress(data)
    n, k = struct.unpack_from("<IB", raw)
    at, out = 5, []
    for _ in range(k):
        kind = np.dtype(f"<{raw[at : at + 4].decode().strip()}")
        at += 4
        planes = np.frombuffer(raw, np.uint8, n * kind.itemsize, at).reshape(kind.itemsize, n)
        out.append(np.ascontiguousarray(planes.T).view(kind).reshape(n))
        at += n * kind.itemsize
    return out


def narrow(x: np.ndarray) -> np.ndarray:
    """The smallest unsigned type for values that are not negative."""
    top = int(x.max()) if len(x) else 0
    return x.astype(np.uint8 if top < 1 << 8 else np.uint16 if top < 1 << 16 else np.uint32 if top < 1 << 32 else np.uint64)


def deltas(sorted_values: np.ndarray) -> np.ndarray:
    return np.diff(sorted_values, prepend=np.zeros(1, sorted_values.dtype))


def sums(values: np.ndarray) -> np.ndarray:
    return np.cumsum(values, dtype=values.dtype)


def pack_places(doc: np.ndarray, *rest: np.ndarray) -> bytes:
    """Columns beside document ids: the ids go as distances from the least."""
    least = int(doc.min()) if len(doc) else 0
    return struct.pack("<q", least) + pack(narrow((doc - least).astype(np.uint64)), *map(narrow, rest))


def unpack_places(data: bytes) -> list[np.ndarray]:
    least = struct.unpack_from("<q", data)[0]
    doc, *rest = unpack(data[8:])
    return [(doc.astype(np.uint64).astype(np.int64) + least), *(r.astype(np.int64) for r in rest)]


def unpack_places_narrow(data: bytes) -> list[np.ndarray]:
    """As ``unpack_places``, the columns beside the ids in the small types that they were packed in."""
    least = struct.unpack_from("<q", data)[0]
    doc, *rest = unpack(data[8:])
    return [(doc.astype(np.uint64).astype(np.int64) + least), *rest]


def group_of(doc: np.ndarray, groups: int) -> np.ndarray:
    """Group of a document id; Spark's side is ``group_column``."""
    return ((((doc ^ (doc >> 17)) & ((1 << 31) - 1)) * 2654435761) >> 7) % groups


def group_column(doc, groups: int):
    d = doc.cast("long")
    mixed = F.shiftright(d.bitwiseXOR(F.shiftright(d, 17)).bitwiseAND(F.lit((1 << 31) - 1)) * F.lit(2654435761), 7)
    return F.pmod(mixed, F.lit(groups)).cast("int")


def split(keys: np.ndarray) -> list[tuple[int, int, int]]:
    """(key, begin, end) of the runs of equal sorted keys."""
    if not len(keys):
        return []
    cut = np.flatnonzero(np.diff(keys)) + 1
    begin, end = [0, *cut.tolist()], [*cut.tolist(), len(keys)]
    return list(zip(keys[begin].tolist(), begin, end))


def past_blocks(texts: DataFrame, blocks: DataFrame, fn: Callable[[list[bytes], Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """``fn`` for each group ``g``: the group's packed blocks, then its texts as a stream of batches.

    texts: g and columns of its own, one of them ``text``. blocks: g, block. Only a group's blocks are in memory.
    """
    own = [c for c in texts.columns if c != "g"]
    rows = texts.select("g", F.lit(None).cast("binary").alias("block"), *own)
    rows = rows.unionByName(blocks.select("g", "block", *(F.lit(None).cast(texts.schema[c].dataType).alias(c) for c in own)))
    # A group's blocks come first.
    rows = rows.withColumn("is_text", F.col("block").isNull()).repartition("g").sortWithinPartitions("g", "is_text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = _by_key(batches)
        part = next(parts, None)
        while part is not None:
            g, held = part[0], []
            while part is not None and part[0] == g and part[1].column(1).null_count == 0:
                held += part[1].column(1).to_pylist()
                part = next(parts, None)

            def own_texts() -> Iterator[pa.RecordBatch]:
                nonlocal part
                while part is not None and part[0] == g:
                    yield part[1]
                    part = next(parts, None)

            rest = own_texts()
            yield from fn(held, rest)
            for _ in rest:  # what fn had no need of
                pass

    return rows.mapInArrow(run, schema)


def _by_key(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.RecordBatch]]:
    """(g, rows of it): all blocks or all texts; from batches sorted by group."""
    for batch in batches:
        if batch.num_rows:
            g, is_text = batch.column(0).to_numpy(), batch.column(1).is_null().to_numpy(zero_copy_only=False)
            cut = np.flatnonzero((g[1:] != g[:-1]) | (is_text[1:] != is_text[:-1])) + 1
            for a, b in zip([0, *cut.tolist()], [*cut.tolist(), len(g)]):
                yield int(g[a]), batch.slice(a, b - a)
