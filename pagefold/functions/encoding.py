"""Canonical bytes of table rows, the same in every engine."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

SEPARATOR, NULL = "\u0001", "\u0000"


def field_text(df: DataFrame, name: str) -> Column:
    kind = df.schema[name].dataType
    c = F.col(name)
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        text = F.format_string("%.6f", c.cast("double"))
    elif isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        text = F.date_format(c, "yyyy-MM-dd'T'HH:mm:ss.SSSSSS")
    elif isinstance(kind, T.BinaryType):
        text = F.hex(c)
    elif isinstance(kind, (T.ArrayType, T.MapType, T.StructType)):
        text = F.to_json(c)
    else:
        text = c.cast("string")
    return F.coalesce(text, F.lit(NULL))


def row_bytes(df: DataFrame, columns: list[str], separator: str = SEPARATOR) -> Column:
    return F.encode(F.concat_ws(separator, *[field_text(df, c) for c in columns]), "UTF-8")
