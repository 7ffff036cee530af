"""Byte-level BPE: pre-tokenising with code-point classes and a transition-function scan, cached merging, decoding.

A text's code points become symbols of a small alphabet (letter, number, other, contraction start, joining space and so
on, each from the point and its next two). A finite automaton over these symbols says where a piece begins. Its
transition functions compose associatively, so a batch is cut into equal blocks: all blocks run in parallel from every
state, a scan composes the block functions, and a last parallel run marks the boundaries. No regular expression runs.
Pieces are merged by rank once and cached; a document's offsets give each piece's place for decoding.

Defined cases: null and empty texts have no tokens and decode to nothing; repeated rows are encoded one by one; other
columns are ignored.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import common

LETTER, NUMBER, OTHER, SPACE = 0, 1, 2, 3
#: White_Space of the Unicode standard, fixed values.
WHITE = (*range(0x09, 0x0E), 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)
#: Contraction endings after an apostrophe, fixed values.
ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")
CACHE = 1 << 19
NO_RANK = np.iinfo(np.int32).max

# Symbols: 0 letter, 1 number, 2 other, 3 apostrophe of a contraction with one letter, 4 with two,
# 5 space before a non-space, 6 other white space before a non-space, 7 white space before white space or the end, 8 end of text.
# States: 0 a piece has just ended, 1 in letters, 2 in numbers, 3 in others, 4 after a joining space, 5 in white space,
# 6 one letter of a contraction is left, 7 two are left.
_N_STATES, _N_SYMBOLS = 8, 9


def _automaton() -> tuple[np.ndarray, np.ndarray]:
    """(next state, whether a piece begins) by state and symbol."""
    to, new = np.zeros((_N_STATES, _N_SYMBOLS), np.uint8), np.ones((_N_STATES, _N_SYMBOLS), bool)
    for state in range(_N_STATES):
        for symbol, run in ((0, 1), (1, 2), (2, 3)):
            to[state, symbol], new[state, symbol] = run, state not in (run, 4)
        if state in (6, 7):
            to[state, 0], new[state, 0] = (0, 6)[state - 6], False
        for symbol, left in ((3, 6), (4, 7)):
            joined = state in (3, 4)
            to[state, symbol], new[state, symbol] = (3 if joined else left), not joined
        to[state, 5], to[state, 6] = 4, 0
        to[state, 7], new[state, 7] = 5, state != 5
        to[state, 8], new[state, 8] = 0, True
    return to, new


@functools.cache
def _classes() -> np.ndarray:
    """Class of every code point."""
    out = np.full(0x110000, OTHER, np.uint8)
    for c in range(0x110000):
        kind = unicodedata.category(chr(c))[0]
        if kind == "L":
            out[c] = LETTER
        elif kind == "N":
            out[c] = NUMBER
    out[list(WHITE)] = SPACE
    return out


def symbols(points: np.ndarray) -> np.ndarray:
    """Symbols of joined texts, each ended by the point 0x110000."""
    last = points >= 0x110000
    kind = np.take(_classes(), np.where(last, 0, points))
    kind[last] = 4
    out = kind.copy()
    n = len(points)
    nxt = np.full(n, 4, np.uint8)
    nxt[:-1] = kind[1:]
    white = kind == SPACE
    ahead = nxt < SPACE
    out[white] = 7
    out[white & ahead] = 6
    out[white & ahead & (points == 0x20)] = 5
    out[last] = 8
    marks = np.flatnonzero(points == 0x27)
    if len(marks):
        a = points[np.minimum(marks + 1, n - 1)]
        b = points[np.minimum(marks + 2, n - 1)]
        one, two = np.zeros(len(marks), bool), np.zeros(len(marks), bool)
        for e in ENDINGS:
            if len(e) == 1:
                one |= a == ord(e)
            else:
                two |= (a == ord(e[0])) & (b == ord(e[1]))
        out[marks[one]], out[marks[two]] = 3, 4
    return out


def boundaries(points: np.ndarray, width: int = 128) -> np.ndarray:
    """Whether a piece begins at each code point (and at each end mark)."""
    to, new = _automaton()
    sym = symbols(points)
    n = len(sym)
    lanes = max(1, -(-n // width))
    grid = np.full(lanes * width, 8, np.uint8)
    grid[:n] = sym
    grid = np.ascontiguousarray(grid.reshape(lanes, width).T)
    flat = to.T.reshape(-1)  # index: symbol * states + state
    shifted = grid.astype(np.uint8) * _N_STATES
    run = np.repeat(np.arange(_N_STATES, dtype=np.uint8)[:, None], lanes, 1)
    for row in shifted:
        run = np.take(flat, row + run)
    # Compose the block functions: after round k, each holds the composition of the 2^k blocks up to it.
    step = 1
    while step < lanes:
        later = run[:, step:]
        run = np.concatenate([run[:, :step], np.take_along_axis(later, run[:, :-step].astype(np.intp), 0)], 1)
        step *= 2
    state = np.zeros(lanes, np.uint8)
    state[1:] = run[0, :-1]
    begins, start = new.T.reshape(-1), np.empty((width, lanes), bool)
    for k, row in enumerate(shifted):
        at = row + state
        start[k] = np.take(begins, at)
        state = np.take(flat, at)
    return start.T.reshape(-1)[:n]


def pieces(texts: list[str]) -> list[np.ndarray]:
    """For each text the code-point offsets at which its pieces begin, and its length."""
    points = np.frombuffer("\0".join(texts).encode("utf-32-le", "surrogatepass") + b"\0\0\0\0", np.uint32).copy()
    ends = np.cumsum([len(t) + 1 for t in texts]) - 1
    points[ends] = 0x110000
    at = np.flatnonzero(boundaries(points))
    cut = np.searchsorted(at, ends)
    out, begin, base = [], 0, 0
    for end, stop in zip(cut.tolist(), ends.tolist()):
        out.append(at[begin : end + 1] - base)
        begin, base = end + 1, stop + 1
    return out


class Codec:
    """Encoder and decoder of one rank file. A cached piece is its ids in decimal, joined by a space."""

    def __init__(self, lines: list[bytes], cache: int = CACHE) -> None:
        self.ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in lines if x.strip())}
        self.cache: dict[str, str] = {}
        self.text = {b: str(b) for b in self.ranks.values()}
        self.most = cache
        self._index_names()
        self.first = np.array([self.ranks[bytes([b])] for b in range(256)], np.int64)
        self.span = np.int64(max(self.ranks.values()) + 1)
        self._index_pairs()

    def _index_pairs(self) -> None:
        """Open-addressed table from a pair of ids to the rank of their concatenation."""
        keys, ranks = [], []
        for token, rank in self.ranks.items():
            for i in range(1, len(token)):
                if (x := self.ranks.get(token[:i])) is not None and (y := self.ranks.get(token[i:])) is not None:
                    keys.append(x * int(self.span) + y)
                    ranks.append(rank)
        self.bits = max(10, (8 * len(keys)).bit_length())
        self.keys = np.full(1 << self.bits, -1, np.int64)
        self.values = np.full(1 << self.bits, NO_RANK, np.int32)
        left, rank_of = np.array(keys, np.int64), np.array(ranks, np.int32)
        at = self._slot(left)
        self.probes = 0
        while len(left):
            self.probes += 1
            free = self.keys[at] == -1
            self.keys[at[free]], self.values[at[free]] = left[free], rank_of[free]  # the last of equal slots stays
            missed = self.keys[at] != left
            left, rank_of, at = left[missed], rank_of[missed], (at[missed] + 1) & ((1 << self.bits) - 1)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def _pair_ranks(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Rank of each pair's concatenation, NO_RANK if it has none; a negative id has none."""
        keys = x * self.span + y  # 64 bits: span is
        keys[(x < 0) | (y < 0)] = -2
        at = self._slot(keys)
        out = np.full(keys.shape, NO_RANK, np.int32)
        for _ in range(self.probes):
            got = self.keys[at]
            np.copyto(out, self.values[at], where=got == keys)
            if not ((got != keys) & (got != -1)).any():
                break
            at = (at + 1) & ((1 << self.bits) - 1)
        return out

    @staticmethod
    @functools.cache
    def read(path: str) -> Codec:
        with open(path, "rb") as f:
            return Codec(f.read().splitlines())

    def merge(self, piece: bytes) -> str:
        return self.merge_many([piece])[0]

    def merge_many(self, todo: list[bytes]) -> list[str]:
        """Ids of each piece: the pair of lowest rank, the first of equals, is merged until none is left.

        All pieces of about one length are merged together, a step at a time.
        """
        out: list[str] = [""] * len(todo)
        groups: dict[int, list[int]] = {}
        for k, piece in enumerate(todo):
            if (whole := self.ranks.get(piece)) is not None:
                out[k] = str(whole)
            else:
                groups.setdefault(-(-len(piece) // 3) * 3, []).append(k)
        for size, members in groups.items():
            if size > 63:
                for k in members:
                    out[k] = self._merge_long(todo[k])
            else:
                for k, ids in zip(members, self._merge_group([todo[k] for k in members], size)):
                    out[k] = ids
        return out

    def _merge_group(self, todo: list[bytes], width: int) -> list[str]:
        lengths = np.fromiter(map(len, todo), np.int64, len(todo))
        grid = np.full((len(todo), width + 1), -1, np.int32)
        grid[np.arange(width + 1) < lengths[:, None]] = self.first[np.frombuffer(b"".join(todo), np.uint8)]
        ranks = np.full((len(todo), width + 1), NO_RANK, np.int32)
        ranks[:, :-1] = self._pair_ranks(grid[:, :-1], grid[:, 1:])
        done, live = np.full_like(grid, -1), np.arange(len(todo))
        while True:
            i = ranks.argmin(1)
            row = np.arange(len(i))
            low = ranks[row, i]
            on = low < NO_RANK
            if not on.all():
                done[live[~on], : grid.shape[1]] = grid[~on]
                if not on.any():
                    break
                grid, ranks, live, i, low, row = grid[on], ranks[on], live[on], i[on], low[on], np.arange(int(on.sum()))
            # Each row on has one id less from here on, so the last column goes.
            later = np.arange(grid.shape[1] - 1) > i[:, None]
            grid = np.where(later, grid[:, 1:], grid[:, :-1])
            ranks = np.where(later, ranks[:, 1:], ranks[:, :-1])
            grid[row, i] = low
            after = np.where(i + 1 < grid.shape[1], grid[row, np.minimum(i + 1, grid.shape[1] - 1)], -1)
            ranks[row, i] = self._pair_ranks(low, after)
            mid = np.flatnonzero(i > 0)
            ranks[mid, i[mid] - 1] = self._pair_ranks(grid[mid, i[mid] - 1], low[mid])
        kept = done >= 0
        flat, ends = list(map(self.text.__getitem__, done[kept].tolist())), np.cumsum(kept.sum(1)).tolist()
        return [" ".join(flat[a:b]) for a, b in zip([0, *ends], ends)]

    def _merge_long(self, piece: bytes) -> str:
        """The same with a heap and a linked list, for long pieces."""
        import heapq

        parts: list[bytes | None] = [piece[i : i + 1] for i in range(len(piece))]
        get, n = self.ranks.get, len(parts)
        after, before = [*range(1, n), -1], [-1, *range(n - 1)]
        heap = [(r, i, parts[i], parts[i + 1]) for i in range(n - 1) if (r := get(parts[i] + parts[i + 1])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = after[i]
            if parts[i] != a or j < 0 or parts[j] != b:
                continue
            parts[i], parts[j], after[i] = a + b, None, after[j]
            if after[j] >= 0:
                before[after[j]] = i
            for x, y in ((before[i], i), (i, after[i])):
                if x >= 0 and y >= 0 and (r := get(parts[x] + parts[y])) is not None:
                    heapq.heappush(heap, (r, x, parts[x], parts[y]))
        return " ".join(str(self.ranks[p]) for p in parts if p is not None)

    def encode(self, texts: list[str]) -> list[tuple[str, np.ndarray]]:
        """(ids in decimal joined by a space, code-point offsets of the pieces) of each text."""
        offsets = pieces(texts)
        cut = [list(map(text.__getitem__, map(slice, at[:-1].tolist(), at[1:].tolist()))) for text, at in zip(texts, offsets)]
        every = set().union(*cut)
        if len(self.cache) + len(every) > self.most:
            self.cache.clear()
        new = list(every.difference(self.cache))
        self.cache.update(zip(new, self.merge_many([x.encode("utf-8", "surrogatepass") for x in new])))
        get = self.cache.__getitem__
        return [(" ".join(map(get, found)), at) for found, at in zip(cut, offsets)]

    def _index_names(self) -> None:
        """All tokens' bytes joined in the order of their ids, and where each begins."""
        top = max(self.ranks.values()) + 1
        names = [b""] * top
        for name, rank in self.ranks.items():
            names[rank] = name
        self.sizes = np.fromiter(map(len, names), np.int64, top)
        self.places = np.cumsum(self.sizes) - self.sizes
        self.data = np.frombuffer(b"".join(names), np.uint8)

    def decode(self, ids: np.ndarray) -> bytes:
        """The bytes of the ids; an id outside the vocabulary is an IndexError."""
        sizes = self.sizes[ids]
        ends = np.cumsum(sizes)
        if not len(ids):
            return b""
        return self.data[np.repeat(self.places[ids] - (ends - sizes), sizes) + np.arange(ends[-1])].tobytes()


def id_array(ids: str) -> np.ndarray:
    return np.fromstring(ids, np.int32, sep=" ") if ids else np.zeros(0, np.int32)


def rank_path(name: str = "byte_bpe_50k.tiktoken") -> str:
    from pagefold import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _batches(codec: Codec, batches: Iterator[pa.RecordBatch], limit: int = 1 << 20) -> Iterator[tuple[pa.RecordBatch, list[tuple[str, np.ndarray]]]]:
    for batch in common.slices(batches, "text", limit):
        yield batch, codec.encode([t or "" for t in batch.column(batch.schema.get_field_index("text")).to_pylist()])


def encode(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids array<int>, offsets array<int> (code points at which the pieces begin, and the length)."""
    path = path or rank_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, done in _batches(Codec.read(path), batches):
            yield pa.record_batch([batch.column(0), pa.array([id_array(ids) for ids, _ in done], pa.list_(pa.int32())), pa.array([at.astype(np.int32) for _, at in done], pa.list_(pa.int32()))], ["doc_id", "ids", "offsets"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, ids array<int>, offsets array<int>")


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, data binary: the bytes that the ids stand for; ids outside the vocabulary give null."""
    path = path or rank_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec.read(path)

        def one(ids: list[int] | None) -> bytes | None:
            try:
                return codec.decode(np.array(ids or [], np.int64)) if min(ids or [0]) >= 0 else None
            except IndexError:
                return None

        for batch in batches:
            yield pa.record_batch([batch.column(0), pa.array([one(x.as_py()) for x in batch.column(1)], pa.binary())], ["doc_id", "data"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, data binary")


def digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256, n_pieces: encoded, then decoded from the ids, in one pass."""
    path = path or rank_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec.read(path)
        sha = lambda x: hashlib.sha256(x).hexdigest()
        for batch, done in _batches(codec, batches):
            yield pa.record_batch(
                [
                    batch.column(0), pa.array([ids.count(" ") + 1 if ids else 0 for ids, _ in done], pa.int64()), pa.array([sha(ids.encode()) for ids, _ in done]),
                    pa.array([sha(codec.decode(id_array(ids))) for ids, _ in done]), pa.array([len(at) - 1 for _, at in done], pa.int64()),
                ],
                ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "n_pieces"],
            )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, n_pieces long")


def op5_bpe(spark, sf_dir: str) -> DataFrame:
    return digests(common.table(spark, sf_dir, "documents"))


QUERIES = {"op5_bpe": op5_bpe}
ORACLES: dict[str, str] = {}
