"""The given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession

NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, directory: str, name: str, columns: list[str] | None = None, where: Column | str | None = None) -> DataFrame:
    """A table; columns and filters reach the scan."""
    df = spark.read.parquet(f"{directory}/{name}.parquet")
    df = df if where is None else df.filter(where)
    return df.select(*columns) if columns else df


def round_trip(df: DataFrame, fmt: str, path: str, **options: str) -> DataFrame:
    """Written in a format and read back with the same schema."""
    df.write.format(fmt).options(**options).mode("overwrite").save(path)
    return df.sparkSession.read.format(fmt).options(**options).schema(df.schema).load(path)
