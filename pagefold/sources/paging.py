"""Tables as pages: bytes in fixed sizes, rows, lines, vector slices; and what of a table is protected."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pagefold.functions.encoding import row_bytes
from pagefold.model import DedupConfig
from pagefold.sources import tables


def rank_of(key: str | Column, n: int) -> Column:
    """Logical process of a key; arithmetic, so that any engine gives the same."""
    return F.pmod(F.col(key) if isinstance(key, str) else key, F.lit(n)).cast("int")


def _table(df: DataFrame, region: str, rank: Column, obj: Column, page_no: Column, content: Column, ckpt: Column | int = 1) -> DataFrame:
    ckpt = F.lit(ckpt) if isinstance(ckpt, int) else ckpt
    out = df.select(ckpt.cast("int").alias("ckpt_id"), rank.cast("int").alias("rank"), F.lit(region).alias("region"), obj.cast("long").alias("obj"), page_no.cast("long").alias("page_no"), content.alias("content"))
    return out.withColumn("n_bytes", F.octet_length("content"))


def page_bytes(df: DataFrame, cfg: DedupConfig, content_col: str, key_col: str, rank: Column | None = None, region: str = "bytes") -> DataFrame:
    """Each value cut into pages of ``cfg.page_size`` bytes; the last may be shorter; empty and null values have none."""
    raw = F.col(content_col) if dict(df.dtypes)[content_col] == "binary" else F.encode(F.col(content_col), "UTF-8")
    rank = rank_of(key_col, cfg.n_ranks) if rank is None else rank
    size = cfg.page_size
    cut = df.select(F.col(key_col).alias("obj"), rank.alias("rank"), raw.alias("raw")).filter(F.octet_length("raw") > 0)
    cut = cut.select("obj", "rank", "raw", F.explode(F.sequence(F.lit(0), F.floor((F.octet_length("raw") - 1) / size).cast("int"))).alias("page_no"))
    return _table(cut, region, F.col("rank"), F.col("obj"), F.col("page_no"), F.expr(f"substring(raw, page_no * {size} + 1, {size})"))


def page_rows(df: DataFrame, cfg: DedupConfig, columns: list[str], rank_key: str, key_col: str | None = None, separator: str = "|", region: str = "rows", content: Column | None = None) -> DataFrame:
    """A page for each row. Without a unique key a row is numbered by its file and its place in it."""
    obj, page_no = (F.lit(0), F.col(key_col)) if key_col else _place(df)
    body = row_bytes(df, columns, separator) if content is None else F.encode(content, "UTF-8")
    return _table(df, region, rank_of(rank_key, cfg.n_ranks), obj, page_no, body)


def _place(df: DataFrame) -> tuple[Column, Column]:
    """(file, row in the file): the same at every reading, however the scan is split or repeated."""
    try:
        df.select("_metadata.file_path", "_metadata.row_index")
    except AnalysisException:
        raise ValueError("rows that have no place in a Parquet file need a unique key column") from None
    return F.xxhash64("_metadata.file_path"), F.col("_metadata.row_index")


def page_lines(df: DataFrame, cfg: DedupConfig, text_col: str, key_col: str, region: str = "lines") -> DataFrame:
    """A page for each line that is not empty."""
    lines = df.select(F.col(key_col).alias("obj"), rank_of(key_col, cfg.n_ranks).alias("rank"), F.posexplode(F.split(F.col(text_col), "\n")).alias("page_no", "line"))
    return _table(lines.filter("line <> ''"), region, F.col("rank"), F.col("obj"), F.col("page_no"), F.encode("line", "UTF-8"))


def page_array(df: DataFrame, cfg: DedupConfig, array_col: str, key_col: str, k: int, region: str = "vectors") -> DataFrame:
    """A page for each ``k`` elements of an array."""
    cut = df.filter(F.size(array_col) > 0).select(F.col(key_col).alias("obj"), rank_of(key_col, cfg.n_ranks).alias("rank"), F.col(array_col).alias("a"), F.explode(F.expr(f"sequence(0, (size({array_col}) - 1) div {k})")).alias("page_no"))
    return _table(cut, region, F.col("rank"), F.col("obj"), F.col("page_no"), F.encode(F.to_json(F.expr(f"slice(a, cast(page_no * {k} + 1 as int), {k})")), "UTF-8"))


def protect(df: DataFrame, regions: list[str] | None = None, where: Column | str | None = None) -> DataFrame:
    """The part of a page table that the user asks to keep."""
    df = df if regions is None else df.filter(F.col("region").isin(regions))
    return df if where is None else df.filter(where)


def protect_all(spark: SparkSession, directory: str, cfg: DedupConfig, names: tuple[str, ...] = tables.NAMES) -> DataFrame:
    """Row pages of every table of a folder, without the application's doing."""
    out = None
    for name in names:
        df = tables.load(spark, directory, name)
        first = df.columns[0]
        pages = _table(df, name, rank_of(F.xxhash64(F.col(first)), cfg.n_ranks), *_place(df), row_bytes(df, df.columns))
        out = pages if out is None else out.unionByName(pages)
    return out


def replicate(pages: DataFrame, n: int) -> DataFrame:
    """The same pages in each of ``n`` processes."""
    return pages.drop("rank").withColumn("rank", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).select(pages.columns)
