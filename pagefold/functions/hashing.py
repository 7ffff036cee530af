"""Page digests, collision probabilities, and a search for collisions."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Digests by name, as binary. The short ones are for tests of collisions only.
DIGESTS = {
    "sha1": lambda c: F.unhex(F.sha1(c)),
    "sha256": lambda c: F.unhex(F.sha2(c, 256)),
    "sha512": lambda c: F.unhex(F.sha2(c, 512)),
    "md5": lambda c: F.unhex(F.md5(c)),
    "crc32": lambda c: F.unhex(F.lpad(F.hex(F.crc32(c)), 8, "0")),
    "xxhash64": lambda c: F.unhex(F.lpad(F.hex(F.xxhash64(c)), 16, "0")),
}


def digest(content: Column, fn: str = "sha1") -> Column:
    return DIGESTS[fn](content)


def text_of(h: str | Column = "h") -> Column:
    """Lower-case hexadecimal, as results show digests."""
    return F.lower(F.hex(h))


def with_digest(pages: DataFrame, fn: str = "sha1") -> DataFrame:
    """The pages with ``h`` in place of their content: from here on only digests travel."""
    return pages.withColumn("h", digest(F.col("content"), fn)).drop("content")


def birthday(spark: SparkSession, upto: int, space: int) -> DataFrame:
    """(people, p): the chance that two of so many share one of ``space`` values, by the exact product."""
    from pyspark.sql import Window

    steps = spark.range(1, upto + 1).select(F.col("id").alias("people"), F.log1p(-(F.col("id") - 1) / F.lit(float(space))).alias("step"))
    return steps.select("people", (-F.expm1(F.sum("step").over(Window.orderBy("people")))).alias("p"))


def birthday_approx(n: float, bits: int) -> float:
    """The same for so many values that only the approximation can be computed."""
    return -math.expm1(-(n**2) / 2 / 2.0**bits)


def pages_for_probability(p: float, bits: int) -> float:
    """How many pages reach the probability."""
    return math.sqrt(-2 * math.log1p(-p) * 2.0**bits)


def find_collisions(pages: DataFrame, h: Column, second: str = "sha256") -> DataFrame:
    """(h, contents): digests under which more than one content lies, told apart by an independent digest and the length."""
    other = pages.select(h.alias("h"), F.concat(digest(F.col("content"), second), F.encode(F.octet_length("content").cast("string"), "UTF-8")).alias("other"))
    return other.groupBy("h").agg(F.count_distinct("other").alias("contents")).filter("contents > 1")
