"""What the engine reads from a session: nothing fixed at its start is ever changed."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder that the cluster names. Unset, a local master gets a temporary one (tests)."""
    jsc = spark.sparkContext._jsc.sc()
    if not jsc.getCheckpointDir().isDefined():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named:
            if not jsc.isLocal():
                raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
            import tempfile

            named = "file://" + tempfile.mkdtemp(prefix="pagefold-")
        spark.sparkContext.setCheckpointDir(named)
    return jsc.getCheckpointDir().get()


def shared_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


def cut_lineage(df: DataFrame) -> DataFrame:
    """The rows, written to the shared folder: later stages survive lost executors and carry no long plan."""
    shared_dir(df.sparkSession)
    return df.checkpoint()
