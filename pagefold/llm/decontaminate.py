"""Benchmark decontamination with DataFrame functions only.

The test windows (``n`` consecutive words of an item; a shorter item is one window) become a hash set of bounded size
that every task carries; each document's word windows are looked up in it inside the scan. What passes is verified on
the words themselves by a join with the test windows, and documents or word spans with hits are removed. No document
is exploded: only windows that pass are. A test set beyond the table's size lets more windows pass, and changes no row.

Defined cases: null or wordless texts have no words, no window and no hit; items without words have no window; equal
items each count; items with a null id count as one item, which adds nothing to the digest of the ids; repeated document
rows are judged one by one; an empty table on either side gives no hits; a window that many items share is one row with
their ids; columns other than the id and the text are ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: ASCII without digits and letters.
NOT_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Slots of the hash set, one byte each: at least and at most. 64 slots a window let one in ten thousand others pass.
LEAST_SLOTS, MOST_SLOTS = 1 << 16, 1 << 22
_SHIFTS = (0, 20, 40)


def words(text: str | Column) -> Column:
    """Words after lower-casing A-Z; an empty array for null."""
    return F.filter(F.split(F.translate(common.text_or_empty(text), UPPER, LOWER), NOT_WORD), lambda w: w != "")


def test_windows(items: DataFrame, n: int = 10, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """(size, gram, h, items): one row per distinct window, with the structs of the ids of its items."""
    w = items.select(F.col(id_col).alias("item_id"), words(text_col).alias("w")).filter(F.size("w") > 0)
    w = w.withColumn("size", F.least(F.lit(n), F.size("w")))
    w = w.select("item_id", "size", "w", F.explode(F.expr("sequence(1, size(w) - size + 1)")).alias("at"))
    w = w.groupBy(F.expr("slice(w, at, size)").alias("gram")).agg(F.collect_set(F.struct("item_id")).alias("items"))
    return w.select(F.size("gram").alias("size"), "gram", F.xxhash64(F.transform("gram", lambda x: F.xxhash64(x))).alias("h"), "items")


def _slots(windows: DataFrame, most: int) -> tuple[bytearray, list[int]]:
    """(hash set as a table of slots, sizes of the windows): a hash is in the set if its three slots are 1.

    Slots come to the driver as bitmaps, at most ``most`` bits in all.
    """
    sizes = windows.groupBy("size").count().orderBy("size").collect()
    total = sum(r[1] for r in sizes)
    n = max(LEAST_SLOTS, min(most, 1 << max(0, 64 * total - 1).bit_length()))
    # Bitmaps number positive values from 1.
    slot = F.explode(F.array(*[F.pmod(F.shiftright("h", k), F.lit(n).cast("long")) + 1 for k in _SHIFTS]))
    maps = windows.select(slot.alias("slot")).groupBy(F.bitmap_bucket_number("slot").alias("part")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("slot")).alias("bits"))
    out = bytearray(n)
    for part, bits in maps.collect():
        first = (part - 1) * 8 * len(bits)
        for k, byte in enumerate(bits):
            for j in range(8):
                if byte >> j & 1:
                    out[first + 8 * k + j] = 1
    return out, [r[0] for r in sizes]


def _starts(size: int) -> Column:
    none = F.array().cast("array<int>")
    return F.when(F.size("w") >= size, F.sequence(F.lit(0), F.size("w") - F.lit(size))).otherwise(none)


def _passing(slots: bytearray, sizes: list[int]) -> Column:
    """Array of (at, size, gram) of the windows of ``w`` whose hash passes the table; ``at`` counts from 0."""
    one = F.lit(bytearray(b"\x01"))

    def known(table: Column, h: Column) -> Column:
        hits = [F.substring(table, (F.pmod(F.shiftright(h, k), F.lit(len(slots)).cast("long")) + 1).cast("int"), F.lit(1)) == one for k in _SHIFTS]
        return hits[0] & hits[1] & hits[2]

    def of(table: Column, size: int) -> Column:
        hashed = F.transform(_starts(size), lambda i: F.xxhash64(F.slice(F.col("wh"), i + 1, size)))
        marked = F.transform(hashed, lambda h, i: F.when(known(table, h), i))
        return F.transform(F.filter(marked, lambda i: i.isNotNull()), lambda i: F.struct(i.alias("at"), F.lit(size).alias("size"), F.slice(F.col("w"), i + 1, size).alias("gram")))

    if not sizes:
        return F.array().cast("array<struct<at:int,size:int,gram:array<string>>>")
    # The table is bound to a name, so that a plan, and its text on the driver, has it once.
    return F.get(F.transform(F.array(F.lit(slots)), lambda table: F.concat(*[of(table, size) for size in sizes])), F.lit(0))


def _numbered_windows(items: DataFrame, n: int) -> DataFrame:
    """The test windows with a number each, written once so that the numbers stay."""
    return common.stored(test_windows(items, n).withColumn("window", F.monotonically_increasing_id()), "windows").df


def scan(docs: DataFrame, windows: DataFrame, id_col: str = "doc_id", text_col: str = "text", most_slots: int = MOST_SLOTS) -> DataFrame:
    """One row per document row: row, doc_id, n_words, hits = array of (at, size), windows = their distinct numbers.

    Each hit is verified on its words; ``hits`` is empty for a clean document. One pass over the texts; what is shuffled
    is a few numbers a document, and the windows that pass where the test windows are too many to go to all tasks.
    """
    slots, sizes = _slots(windows, most_slots)
    base = docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).alias("doc_id"), words(text_col).alias("w"))
    base = base.withColumn("wh", F.transform("w", lambda w: F.xxhash64(w)))
    found = base.select("row", "doc_id", F.size("w").alias("n_words"), F.explode_outer(_passing(slots, sizes)).alias("hit"))
    # Documents without a hit get keys of their own, which no window has, so that none is hot.
    gram = F.coalesce("hit.gram", F.array(F.concat(F.lit(" "), F.col("row").cast("string"))))
    found = found.select("row", "doc_id", "n_words", "hit.at", "hit.size", gram.alias("gram"))
    verified = found.join(windows.select("gram", "window"), "gram", "left")
    hit = F.when(F.col("window").isNotNull(), F.struct("at", "size"))
    return verified.groupBy("row", "doc_id", "n_words").agg(F.collect_list(hit).alias("hits"), F.collect_set("window").alias("windows"))


def _covered(hits: str = "hits") -> Column:
    """The places inside a hit, each once, in order."""
    return F.array_sort(F.array_distinct(F.flatten(F.transform(hits, lambda h: F.sequence(h["at"], h["at"] + h["size"] - 1)))))


def contamination(docs: DataFrame, items: DataFrame, n: int = 10, most_slots: int = MOST_SLOTS) -> DataFrame:
    """doc_id, n_words, n_hit (words inside a window occurrence), n_items, items_sha256, contaminated."""
    windows = _numbered_windows(items, n)
    found = common.stored(scan(docs, windows, most_slots=most_slots).select("row", "doc_id", "n_words", F.size(_covered()).alias("n_hit"), "windows"), "scanned").df
    # A window's items are looked up once for each document that has it, however often it does.
    held = found.filter("n_hit > 0").select("row", F.explode("windows").alias("window")).join(windows.select("window", "items"), "window")
    held = held.select("row", F.explode("items").alias("item")).groupBy("row").agg(F.collect_set("item").alias("items"))
    ids = F.array_sort(F.transform("items", lambda x: x["item_id"].cast("string")))
    held = held.select("row", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join(ids, ",").cast("binary"), 256).alias("items_sha256"))
    return found.join(held, "row", "left").select(
        "doc_id", F.col("n_words").cast("long").alias("n_words"), F.col("n_hit").cast("long").alias("n_hit"), F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"),
        F.coalesce("items_sha256", F.sha2(F.lit("").cast("binary"), 256)).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


def _by_text(docs: DataFrame, items: DataFrame, n: int, most_slots: int) -> DataFrame:
    """(key, covered) of the texts with a hit, each once: what a text contains depends on nothing else."""
    keyed = docs.select(F.sha2(docs["text"].cast("binary"), 256).alias("key"), docs["text"].alias("text"))
    hits = scan(keyed, _numbered_windows(items, n), "key", most_slots=most_slots).filter(F.size("hits") > 0)
    return common.stored(hits.groupBy(F.col("doc_id").alias("key")).agg(F.first(_covered()).alias("covered")), "hits").df


def _with_key(docs: DataFrame) -> DataFrame:
    return docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("doc"), F.sha2(docs["text"].cast("binary"), 256).alias("key"))


def clean_rows(docs: DataFrame, items: DataFrame, n: int = 10, most_slots: int = MOST_SLOTS) -> DataFrame:
    """The document rows without any test window, with all their columns. Rows go by their text; ids play no part.

    The digests of the texts that go are written first, so that rows meet them without a shuffle where they are few.
    """
    dirty = _by_text(docs, items, n, most_slots).select("key")
    return _with_key(docs).join(dirty, "key", "left_anti").select("doc.*")


def remove_spans(docs: DataFrame, items: DataFrame, n: int = 10, most_slots: int = MOST_SLOTS) -> DataFrame:
    """doc_id and ``kept_words``: the words outside every verified hit, in order, for each document row."""
    w = _with_key(docs).select("key", F.col("doc.doc_id").alias("doc_id"), words(F.col("doc.text")).alias("w"))
    w = w.join(_by_text(docs, items, n, most_slots), "key", "left")
    # A mark for each word up to the last hit, beside the words, so that the marks are built once.
    gap = lambda p, k: p - F.coalesce(F.get("covered", k - 1), F.lit(-1)) - 1
    marks = F.flatten(F.transform("covered", lambda p, k: F.concat(F.array_repeat(F.lit(False), gap(p, k)), F.array(F.lit(True)))))
    kept = F.filter(F.arrays_zip(F.col("w").alias("word"), marks.alias("mark")), lambda x: ~F.coalesce(x["mark"], F.lit(False)))
    return w.select("doc_id", F.when(F.col("covered").isNull(), F.col("w")).otherwise(F.transform(kept, lambda x: x["word"])).alias("kept_words"))


def op10_decontaminate(spark, sf_dir: str) -> DataFrame:
    return contamination(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))


SQL = r"""
WITH dw AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM documents),
iw AS (SELECT item_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM benchmark),
ig AS (SELECT DISTINCT item_id, k, array_to_string(w[i:i + k - 1], ' ') AS g FROM (SELECT item_id, w, least(10, len(w)) AS k, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS i FROM iw WHERE len(w) > 0)),
ks AS (SELECT DISTINCT k FROM ig),
dg AS (SELECT doc_id, k, i, array_to_string(w[i:i + k - 1], ' ') AS g FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM dw, ks WHERE len(w) >= k)),
hit AS (SELECT doc_id, dg.k, i, item_id FROM dg JOIN ig ON dg.g = ig.g AND dg.k = ig.k),
cov AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM hit) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS s FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS s FROM hit) GROUP BY doc_id)
SELECT dw.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(s, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN cov USING (doc_id) LEFT JOIN its USING (doc_id)
"""

QUERIES = {"op10_decontaminate": op10_decontaminate}
ORACLES = {"op10_decontaminate": SQL}
