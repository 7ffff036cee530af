"""Exact substring deduplication of bytes by a distributed, sampled suffix ordering.

A byte goes if it lies in a ``WIDTH``-byte string that also starts earlier (smaller document id, or the same document
and an earlier start). Each such string selects one anchor, the least hash among its ``GRAM``-byte grams, by its own
content alone, so equal strings have equal anchors at equal offsets; an anchor stands for the run of string starts that
selects it. Four steps:

1. Scan: anchors (about one in 35 bytes) go to buckets by gram hash, made distinct within a chunk; only grams that
   occur twice or more stay, as candidate places.
2. The candidates meet their texts again, by group of documents. A candidate's slice (all bytes of all its strings) goes
   to the bucket of its core, the bytes that all its strings share. The core of a whole run is its gram. The runs of
   common grams are cut into shorter ones, whose cores are longer (up to 96 of a string's 100 bytes), so a common gram is
   dealt by the bytes around it. Equal slices of a chunk are found by ordering them, and go once.
3. A bucket's slices are put in order by deep-shallow sorting: runs of equal slices are whole repeats of the first.
   Cores with several slices have the strings inside them sorted the same way, and runs of equal strings found.
4. Removed ranges return to their group of documents and are cut out.

Whether strings are equal is decided by ordering their bytes alone; hashes choose anchors and deal slices out. Texts
stream past the places of their group. Which grams are common is a broadcast list of at most ``MOST_COMMON``, so a gram
that is not on it occurs less often than one in ``MOST_COMMON`` anchors.

Defined cases: null and empty texts have no bytes; texts under ``WIDTH`` bytes keep all; each row is a document
of its own, and rows that share an id, or have none, are ordered by a digest of their texts; a null id is the smallest;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, deepshallow, packing

WIDTH, GRAM = 100, 32
SPAN = WIDTH - GRAM + 1  # grams in a string
#: From how many occurrences of a gram its runs are cut to how many starts.
COMMON = ((1 << 11, 23), (1 << 14, 5))
MOST_COMMON = 1_000_000
NULL_ID = -(1 << 62)
CHUNK = 1 << 18
#: Text bytes whose prefix sums and gram hashes, about a hundred bytes for each, are in memory at once.
TEXT_BYTES = 1 << 19
#: Bytes of slices that are made distinct together.
SLICE_BYTES = 1 << 23
#: Rows that are ordered at once.
AT_ONCE = 1 << 15
ASK, FORWARD, SLICES, REMOVED, CANDIDATE, COMMON_GRAM = range(6)
_POS_BITS = 26


def anchors(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(gram hash, row, place in the row, low, high): strings that start low..high bytes before the place select it.

    What is least among many is near zero, so the hash is mixed once more: its first bits deal grams out evenly.
    """
    n = len(data)
    none = (np.zeros(0, np.uint64), *(np.zeros(0, np.int64) for _ in range(4)))
    if n < WIDTH:
        return none
    sums = common.prefix_sums(data)
    at = np.arange(n - GRAM + 1)
    h = common.slice_hashes(sums, at, at + GRAM)
    least = (h & ~np.uint64((1 << _POS_BITS) - 1)) | at.astype(np.uint64)  # ties: the leftmost
    size = 1
    while 2 * size <= SPAN:
        least = np.minimum(least[:-size], least[size:])
        size *= 2
    rest = SPAN - size
    if rest:
        least = np.minimum(least[: len(least) - rest], least[rest:])
    chosen = (least & np.uint64((1 << _POS_BITS) - 1)).astype(np.int64)
    row = np.searchsorted(offsets, np.arange(len(chosen)), "right") - 1
    ok = np.arange(len(chosen)) + WIDTH <= offsets[row + 1]
    starts = np.flatnonzero(ok)
    if not len(starts):
        return none
    chosen, row = chosen[starts], row[starts]
    new = np.ones(len(starts), bool)
    new[1:] = (chosen[1:] != chosen[:-1]) | (row[1:] != row[:-1])
    begin = np.flatnonzero(new)
    end = np.append(begin[1:], len(starts)) - 1
    place, row = chosen[begin], row[begin]
    return common.mix(h[place]), row, place - offsets[row], place - starts[end], place - starts[begin]


def _blocks(kind: int, keys: np.ndarray, *columns: np.ndarray) -> Iterator[tuple[int, int, bytes]]:
    """(key, kind, packed ids and columns), from rows sorted by key."""
    for key, a, b in packing.split(keys):
        yield key, kind, packing.pack_places(columns[0][a:b], *(c[a:b] for c in columns[1:]))


def _emit(rows: list[tuple[int, int, bytes]]) -> Iterator[pa.RecordBatch]:
    for k in range(0, len(rows), 256):
        part = rows[k : k + 256]
        yield pa.record_batch([pa.array([r[0] for r in part], pa.int32()), pa.array([r[1] for r in part], pa.int32()), pa.array([r[2] for r in part], pa.binary())], ["bucket", "kind", "block"])


SCHEMA = "bucket int, kind int, block binary"


def _table(rows: list[tuple[int, int, bytes]]) -> pa.Table:
    return pa.table([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.binary())], ["bucket", "kind", "block"])


def _by_group(kind: int, groups: int, n_buckets: int | None, doc: np.ndarray, *rest: np.ndarray) -> list[tuple[int, int, bytes]]:
    """Rows for groups of documents; with ``n_buckets`` they travel through a bucket and carry the group in front."""
    g = packing.group_of(doc, groups)
    order = np.lexsort((rest[0], doc, g))
    out = list(_blocks(kind, g[order], doc[order], *(r[order] for r in rest)))
    return out if n_buckets is None else [(g % n_buckets, k, g.to_bytes(4, "little") + b) for g, k, b in out]


def _first_places(h: np.ndarray, doc: np.ndarray, pos: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(order by hash, document and place; whether a row leads its hash; rows of its hash)."""
    order = np.lexsort((pos, doc, h))
    lead = np.ones(len(h), bool)
    lead[1:] = h[order][1:] != h[order][:-1]
    run = np.cumsum(lead) - 1
    return order, lead, np.bincount(run, minlength=1)[run] if len(h) else run


def _scan(docs: DataFrame, n_buckets: int, groups: int) -> DataFrame:
    shift = np.uint64(64 - (n_buckets - 1).bit_length())

    def requests(h, doc, pos, low, high) -> list[tuple[int, int, bytes]]:
        order, lead, count = _first_places(h, doc, pos)
        h, doc, pos, low, high = (x[order] for x in (h, doc, pos, low, high))
        out = []
        for bucket, a, b in packing.split((h[lead] >> shift).astype(np.int64)):
            own = np.flatnonzero(lead)[a:b]
            head = packing.pack(packing.deltas(h[own]), packing.narrow(count[own].astype(np.uint64)))
            out.append((bucket, ASK, len(head).to_bytes(4, "little") + head + packing.pack_places(doc[own], pos[own], low[own], high[own])))
        again = ~lead
        return out + (_by_group(FORWARD, groups, n_buckets, doc[again], pos[again], low[again], high[again]) if again.any() else [])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        for batch in common.slices(batches, "text", TEXT_BYTES):
            data, offsets = common.bytes_of(batch, "text")
            ids = np.asarray(batch.column(0).to_numpy(zero_copy_only=False), np.int64)
            for h, row, *rest in _parts(data, offsets):
                held.append((h, ids[row], *rest))
            if sum(len(x[0]) for x in held) >= CHUNK:
                yield from _emit(requests(*map(np.concatenate, zip(*held))))
                held.clear()
        if held:
            yield from _emit(requests(*map(np.concatenate, zip(*held))))

    return docs.mapInArrow(run, SCHEMA)


def _parts(data: np.ndarray, offsets: np.ndarray, limit: int = 1 << (_POS_BITS - 1)) -> Iterator[tuple[np.ndarray, ...]]:
    """Anchors of all rows; a very long row is cut into overlapping parts that give the same anchors."""
    if len(data) <= limit:
        yield anchors(data, offsets)
        return
    for r in range(len(offsets) - 1):
        a, b = int(offsets[r]), int(offsets[r + 1])
        step = limit - WIDTH
        for k in range(0, max(1, b - a - WIDTH + 1), step):
            piece = data[a + k : min(b, a + k + step + WIDTH - 1)]
            h, row, pos, low, high = anchors(piece, np.array([0, len(piece)]))
            yield h, row + r, pos + k, low, high


def _repeated(groups: int, least: int):
    """A bucket's requests: the places of grams that occur twice or more, and the common grams."""

    def merge(t: pa.Table) -> pa.Table:
        kinds, blocks = t.column("kind").to_pylist(), t.column("block").to_pylist()
        rows = [(int.from_bytes(b[:4], "little"), CANDIDATE, b[4:]) for k, b in zip(kinds, blocks) if k == FORWARD]
        parts = []
        for k, b in zip(kinds, blocks):
            if k == ASK:
                n = int.from_bytes(b[:4], "little")
                d, count = packing.unpack(b[4 : 4 + n])
                parts.append((packing.sums(d), count, *packing.unpack_places_narrow(b[4 + n :])))
        if parts:
            h, count, doc, pos, low, high = (np.concatenate(x) for x in zip(*parts))
            parts.clear()
            order = np.argsort(h, kind="stable")
            lead = np.ones(len(h), bool)
            lead[1:] = h[order][1:] != h[order][:-1]
            run = np.cumsum(lead) - 1
            total = np.bincount(run, count[order]).astype(np.int64)
            own = order[total[run] > 1]
            if len(own):
                rows += _by_group(CANDIDATE, groups, None, doc[own], pos[own], low[own], high[own])
            often = total >= least
            if often.any():
                rows += [(0, COMMON_GRAM, packing.pack(h[order][lead][often], total[often]))]
        return _table(rows)

    return merge


def _common_grams(found: DataFrame, classes: tuple[tuple[int, int], ...], most: int) -> tuple[np.ndarray, np.ndarray]:
    """(sorted hashes of the commonest grams, starts in each of their runs): at most ``most`` at any size of input."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for b in batch.column(0).to_pylist():
                h, n = packing.unpack(b)
                yield pa.record_batch([pa.array(h.view(np.int64)), pa.array(n.astype(np.int64))], ["h", "n"])

    top = found.filter(F.col("kind") == COMMON_GRAM).select("block").mapInArrow(rows, "h long, n long").orderBy(F.desc("n"), "h").limit(most).toArrow()
    h, n = top.column("h").to_numpy().view(np.uint64), top.column("n").to_numpy()
    width = np.full(len(h), SPAN, np.int64)
    for least, starts in classes:
        width[n >= least] = starts
    order = np.argsort(h)
    return h[order], width[order]


def _ragged(data: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The slices, joined."""
    view = memoryview(np.ascontiguousarray(data))
    return np.frombuffer(b"".join([view[a:b] for a, b in zip(starts.tolist(), (starts + sizes).tolist())]), np.uint8)


def _repeat(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(index of each count's items, their number within the count)."""
    owner = np.repeat(np.arange(len(counts)), counts)
    return owner, np.arange(len(owner)) - np.repeat(np.cumsum(counts) - counts, counts)


def _runs(gram: np.ndarray, low: np.ndarray, high: np.ndarray, often: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, ...]:
    """(candidate, low, high, offset of the core, its size) of the runs that candidates are cut into.

    Classes of starts are fixed for a gram, and the core follows from the class, so equal strings have equal cores.
    """
    grams, widths = often
    width = np.full(len(gram), SPAN, np.int64)
    if len(grams):
        at = np.minimum(np.searchsorted(grams, gram), len(grams) - 1)
        width = np.where(grams[at] == gram, widths[at], width)
    owner, step = _repeat(high // width - low // width + 1)
    width = width[owner]
    begin = (low[owner] // width + step) * width
    end = np.minimum(begin + width, SPAN) - 1
    return owner, np.maximum(low[owner], begin), np.minimum(high[owner], end), begin, WIDTH - (end - begin)


def _cut(n_buckets: int, groups: int, often):
    """For a group's candidates, then its texts: distinct slices for the buckets; repeats within a chunk are removed."""
    shift = np.uint64(64 - (n_buckets - 1).bit_length())

    def cut(blocks: list[bytes], texts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not blocks:
            return
        doc, pos, low, high = (np.concatenate(x) for x in zip(*map(packing.unpack_places, blocks)))
        order = np.lexsort((pos, doc))
        doc, pos, low, high = doc[order], pos[order], low[order], high[order]
        gathered: list[tuple[np.ndarray, ...]] = []
        for part in common.slices(texts, "text", TEXT_BYTES):
            data, offsets = common.bytes_of(part, "text")
            keys = part.column(part.schema.get_field_index("key")).to_numpy()
            begin, end = np.searchsorted(doc, keys, "left"), np.searchsorted(doc, keys, "right")
            row, step = _repeat(end - begin)
            if not len(row):
                continue
            own = begin[row] + step
            place = offsets[row] + pos[own]
            sums = common.prefix_sums(data)
            gram = common.mix(common.slice_hashes(sums, place, place + GRAM))
            k, lo, hi, back, size = _runs(gram, low[own], high[own], often.value)
            core = place[k] - back
            key = common.mix(common.slice_hashes(sums, core, core + size))
            first, size = place[k] - hi, hi - lo + WIDTH
            gathered.append((key, doc[own][k], pos[own][k], lo, hi, size, _ragged(data, first, size)))
            if sum(len(g[-1]) for g in gathered) >= SLICE_BYTES:
                yield from _emit(_slices(gathered, shift, groups, n_buckets))
                gathered = []
        if gathered:
            yield from _emit(_slices(gathered, shift, groups, n_buckets))

    return cut


def _padded(data: np.ndarray, starts: np.ndarray, sizes: np.ndarray, width: int) -> np.ndarray:
    rows = np.zeros((len(starts), width), np.uint8)
    rows[np.arange(width) < sizes[:, None]] = _ragged(data, starts, sizes)
    return rows


def _later(run: np.ndarray, at: np.ndarray, doc: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of the rows in ``at`` (runs of equal strings): the earliest of each run, and those at another place than it."""
    order = np.lexsort((place[at], doc[at], run))
    own, run = at[order], run[order]
    lead = np.ones(len(own), bool)
    lead[1:] = run[1:] != run[:-1]
    first = own[np.flatnonzero(lead)[np.cumsum(lead) - 1]]
    return own[lead], own[(doc[own] != doc[first]) | (place[own] != place[first])]


def _equal_slices(key, low, high, doc, pos, begin, data) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(the first of equal slices in rising order of keys, later ones), piece by piece, by ordering their bytes."""
    size = high - low + WIDTH
    order = np.argsort(key, kind="stable")
    cuts = [0, *_even_cuts(key[order], AT_ONCE // 4), len(order)]
    for a, b in zip(cuts, cuts[1:]):
        k = order[a:b]
        # The offsets go in front of the bytes, so that only slices for the same strings can be equal.
        front = ((key[k] & ~np.uint64(0xFFFF)) | (low[k] << 8 | high[k]).astype(np.uint64))[:, None]
        rows = deepshallow.as_words(_padded(data, begin[k], size[k], -(-(2 * WIDTH) // 8) * 8))
        at, run = deepshallow.order(np.hstack([front, rows]))
        lead, gone = _later(run, at, doc[k], pos[k])
        yield k[lead][np.argsort(key[k[lead]], kind="stable")], k[gone]


def _slices(gathered: list[tuple[np.ndarray, ...]], shift, groups, n_buckets) -> list[tuple[int, int, bytes]]:
    key, doc, pos, low, high, size = (np.concatenate([g[k] for g in gathered]) for k in range(6))
    data = np.concatenate([g[6] for g in gathered])
    gathered.clear()
    begin = np.cumsum(size) - size
    kept, gone = (np.concatenate(x) for x in zip(*_equal_slices(key, low, high, doc, pos, begin, data)))
    out = _by_group(REMOVED, groups, n_buckets, doc[gone], pos[gone] - high[gone], size[gone]) if len(gone) else []
    for bucket, a, b in packing.split((key[kept] >> shift).astype(np.int64)):
        k = kept[a:b]
        head = packing.pack(packing.deltas(key[k]), low[k].astype(np.uint8), high[k].astype(np.uint8))
        body = packing.zstandard.ZstdCompressor(level=1).compress(_ragged(data, begin[k], size[k]).tobytes())
        place = packing.pack_places(doc[k], pos[k])
        out.append((bucket, SLICES, len(head).to_bytes(4, "little") + len(place).to_bytes(4, "little") + head + place + body))
    return out


def _ordered(groups: int):
    """A bucket's slices: removed ranges for the groups of documents."""

    def merge(t: pa.Table) -> pa.Table:
        kinds, blocks = t.column("kind").to_pylist(), t.column("block").to_pylist()
        rows = [(int.from_bytes(b[:4], "little"), REMOVED, b[4:]) for k, b in zip(kinds, blocks) if k == REMOVED]
        slices = [b for k, b in zip(kinds, blocks) if k == SLICES]
        del blocks
        return _table(rows + (_order_slices(slices, groups) if slices else []))

    return merge


def _order_slices(blocks: list[bytes], groups: int) -> list[tuple[int, int, bytes]]:
    columns, bodies = [], []
    for b in blocks:
        n, m = int.from_bytes(b[:4], "little"), int.from_bytes(b[4:8], "little")
        d, low, high = packing.unpack(b[8 : 8 + n])
        columns.append((packing.sums(d), low.astype(np.int64), high.astype(np.int64), *packing.unpack_places(b[8 + n : 8 + n + m])))
        bodies.append(memoryview(b)[8 + n + m :])
    key, low, high, doc, pos = (np.concatenate(x) for x in zip(*columns))
    size = high - low + WIDTH
    begin = np.cumsum(size) - size
    data, at = np.empty(int(size.sum()), np.uint8), 0
    for own, body in zip(columns, bodies):
        n = int((own[2] - own[1] + WIDTH).sum())
        data[at : at + n] = np.frombuffer(packing.zstandard.ZstdDecompressor().decompress(body), np.uint8)
        at += n
    columns.clear()
    gone_rows: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for k, gone in _equal_slices(key, low, high, doc, pos, begin, data):
        gone_rows.append((doc[gone], pos[gone] - high[gone], size[gone]))
        # Cores with several slices: the strings inside them.
        lead = np.ones(len(k), bool)
        lead[1:] = key[k][1:] != key[k][:-1]
        run = np.cumsum(lead) - 1
        k = k[np.bincount(run)[run] > 1] if len(k) else k
        for own in _pieces(key, low, high, k):
            gone_rows.append(_order_strings(low, high, doc, pos, begin, data, *own))
    doc, start, size = (np.concatenate(x) for x in zip(*gone_rows))
    return _by_group(REMOVED, groups, None, doc, start, size) if len(doc) else []


def _even_cuts(keys: np.ndarray, most: int) -> Iterator[int]:
    """Places that cut sorted keys into parts of about ``most`` rows, never between equal keys."""
    at = most
    while at < len(keys):
        at = int(np.searchsorted(keys, keys[at], "right"))
        if at < len(keys):
            yield at
        at += most


def _pieces(key: np.ndarray, low: np.ndarray, high: np.ndarray, k: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(slice, offset) of strings to order together: whole keys, and the offsets of large ones one by one.

    Equal strings have the same key and offset.
    """
    weight = high[k] - low[k] + 1
    total, at = np.cumsum(weight), 0
    while at < len(k):
        before = int(total[at - 1]) if at else 0
        end = int(np.searchsorted(total, before + AT_ONCE, "right"))
        end = len(k) if end >= len(k) else int(np.searchsorted(key[k], key[k][max(end, at)], "right"))
        own = k[at:end]
        if total[end - 1] - before <= 4 * AT_ONCE:
            owner, step = _repeat(weight[at:end])
            yield own[owner], high[own][owner] - step
        else:
            for offset in range(int(low[own].min()), int(high[own].max()) + 1):
                some = own[(low[own] <= offset) & (offset <= high[own])]
                yield some, np.full(len(some), offset)
        at = end


def _order_strings(low, high, doc, pos, begin, data, owner: np.ndarray, offset: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc, start, size) of the strings at these offsets before the slices' anchors that an earlier place has too."""
    first = begin[owner] + high[owner] - offset
    rows = np.zeros((len(owner), -(-WIDTH // 8) * 8), np.uint8)
    for c in range(WIDTH):
        rows[:, c] = data[first + c]
    at, run = deepshallow.order(deepshallow.as_words(rows))
    start = pos[owner] - offset
    gone = _later(run, at, doc[owner], start)[1]
    return doc[owner][gone], start[gone], np.full(len(gone), WIDTH)


NAMES = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]


def _apply(blocks: list[bytes], texts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    doc, start, size = (np.concatenate(x) for x in zip(*map(packing.unpack_places, blocks))) if blocks else (np.zeros(0, np.int64),) * 3
    order = np.lexsort((start, doc))
    doc, start, size = doc[order], start[order], size[order]
    for part in common.slices(texts, "text"):
        keys = part.column(part.schema.get_field_index("key")).to_numpy()
        begin, end = np.searchsorted(doc, keys, "left").tolist(), np.searchsorted(doc, keys, "right").tolist()
        out = []
        for text, a, b in zip(part.column(part.schema.get_field_index("text")), begin, end):
            raw = (text.as_py() or "").encode()
            n, gone, spans = len(raw), 0, 0
            if a < b:
                edge = np.zeros(n + 1, np.int32)
                s, e = np.minimum(start[a:b], n), np.minimum(start[a:b] + size[a:b], n)
                np.add.at(edge, s, 1)
                np.subtract.at(edge, e, 1)
                mask = np.cumsum(edge, dtype=np.int32)[:n] > 0
                gone = int(mask.sum())
                spans = int((np.diff(mask.astype(np.int8), prepend=0) == 1).sum())
                raw = np.frombuffer(raw, np.uint8)[~mask].tobytes()
            out.append((n, gone, spans, hashlib.sha256(raw).hexdigest()))
        cols = list(zip(*out))
        yield pa.record_batch([part.column(part.schema.get_field_index("doc_id")), *(pa.array(c, pa.int64()) for c in cols[:3]), pa.array(cols[3], pa.string())], NAMES)


def deduplicate(docs: DataFrame, classes: tuple[tuple[int, int], ...] = COMMON, most: int = MOST_COMMON) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for each document row."""
    spark = docs.sparkSession
    n_buckets = 1 << (common.buckets(docs, 1) - 1).bit_length()
    groups = common.buckets(docs, 1)
    rows, _ = common.row_keys(docs, NULL_ID)
    asked = 1 << (common.buckets(docs, 2) - 1).bit_length()
    found = common.stored(_scan(rows.select("key", "text"), asked, groups).groupBy("bucket").applyInArrow(_repeated(groups, classes[0][0]), SCHEMA), "grams")
    often = spark.sparkContext.broadcast(_common_grams(found.df, classes, most))
    texts = rows.withColumn("g", packing.group_column(F.col("key"), groups))
    places = found.df.filter(F.col("kind") == CANDIDATE).select(F.col("bucket").alias("g"), "block")
    cut = packing.past_blocks(texts.select("g", "key", "text"), places, _cut(n_buckets, groups, often), SCHEMA)
    removed = common.stored(cut.groupBy("bucket").applyInArrow(_ordered(groups), SCHEMA), "removed")
    found.drop()
    ranges = removed.df.select(F.col("bucket").alias("g"), "block")
    return packing.past_blocks(texts, ranges, _apply, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def op2_substrings(spark, sf_dir: str) -> DataFrame:
    return deduplicate(common.table(spark, sf_dir, "documents"))


SQL = r"""
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS x FROM documents),
g AS (SELECT doc_id, i, md5(substr(x, 2 * i + 1, 200)) AS h FROM (SELECT doc_id, x, unnest(range(0, length(x) // 2 - 99)) AS i FROM d WHERE length(x) >= 200)),
r AS (SELECT doc_id, i, row_number() OVER (PARTITION BY h ORDER BY doc_id, i) AS k FROM g),
s AS (SELECT doc_id, i, lag(i) OVER (PARTITION BY doc_id ORDER BY i) AS p, lead(i) OVER (PARTITION BY doc_id ORDER BY i) AS n FROM r WHERE k > 1),
b AS (SELECT doc_id, i AS a, row_number() OVER (PARTITION BY doc_id ORDER BY i) AS k FROM s WHERE p IS NULL OR i - p > 100),
e AS (SELECT doc_id, i + 100 AS z, row_number() OVER (PARTITION BY doc_id ORDER BY i) AS k FROM s WHERE n IS NULL OR n - i > 100),
u AS (SELECT doc_id, k, a, z, coalesce(lag(z) OVER (PARTITION BY doc_id ORDER BY k), 0) AS q, lead(a) OVER (PARTITION BY doc_id ORDER BY k) AS nx FROM b JOIN e USING (doc_id, k)),
t AS (SELECT doc_id, CAST(sum(z - a) AS BIGINT) AS n_removed, count(*) AS n_spans, string_agg(substr(x, 2 * q + 1, 2 * (a - q)) || CASE WHEN nx IS NULL THEN substr(x, 2 * z + 1) ELSE '' END, '' ORDER BY k) AS y FROM u JOIN d USING (doc_id) GROUP BY doc_id)
SELECT d.doc_id, CAST(length(x) // 2 AS BIGINT) AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(coalesce(y, x))) AS kept_sha256 FROM d LEFT JOIN t USING (doc_id)
"""

QUERIES = {"op2_substrings": op2_substrings}
ORACLES = {"op2_substrings": SQL}
