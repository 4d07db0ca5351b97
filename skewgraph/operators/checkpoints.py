"""Cuts of lineage through the folder that driver and executors share."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def ready(spark: SparkSession) -> None:
    """Sets a checkpoint folder only where the session has none."""
    sc = spark.sparkContext
    if not spark.conf.get("spark.checkpoint.dir", None) and not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(f"file:///tmp/checkpoints/skewgraph-{sc.applicationId}")


def cut(df: DataFrame) -> DataFrame:
    ready(df.sparkSession)
    return df.checkpoint(eager=True)
