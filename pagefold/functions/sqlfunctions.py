"""SQL surface: views of the tables, a SQL function, a table function and an aggregate in Python."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pagefold.sources import tables


@F.udtf(returnType=T.StructType([T.StructField("page_no", T.LongType()), T.StructField("content", T.BinaryType())]))
class SplitPages:
    """Pages of a binary value: ``SELECT * FROM t, LATERAL split_pages(content, size)``."""

    def eval(self, content: bytes, size: int):
        for k in range(0, len(content or b""), size):
            yield k // size, content[k : k + size]


@F.pandas_udf(T.DoubleType())
def load_gap(stored: pd.Series) -> float:
    """Largest load less the mean load."""
    return float(stored.max() - stored.mean()) if len(stored) else 0.0


@F.pandas_udf(T.StringType())
def normalise_page(text: pd.Series) -> pd.Series:
    """A page's canonical text, so that copies which differ in form alone are one: composed characters, one kind of line end, no blanks before it."""
    return text.str.normalize("NFC").str.replace("\r\n?", "\n", regex=True).str.replace(r"[ \t]+(?=\n|$)", "", regex=True)


def register(spark: SparkSession, directory: str) -> None:
    """Views of all tables, and the functions page_count, split_pages, load_gap and normalise_page."""
    for name in tables.NAMES:
        tables.load(spark, directory, name).createOrReplaceTempView(name)
    register_functions(spark)


def register_functions(spark: SparkSession) -> None:
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION page_count(body STRING, size INT) RETURNS BIGINT RETURN CAST(ceil(octet_length(coalesce(body, '')) / size) AS BIGINT)")
    spark.udtf.register("split_pages", SplitPages)
    spark.udf.register("load_gap", load_gap)
    spark.udf.register("normalise_page", normalise_page)
