"""Locality layout of the vertices on a shard: zones, groups by the master's shard, order by
id, and groups that start one shard further on each shard."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def locality_layout(replicas: DataFrame, classes: DataFrame, p: int, zones: bool = True, groups: bool = True, sort: bool = True, rolling: bool = True) -> DataFrame:
    """shard, zone, grp_rank, v, local_id.  Zones: 0 high masters, 1 low masters, 2 high
    mirrors, 3 low mirrors.  One pass over each shard's own rows."""
    home = replicas.where("is_master").select("v", F.col("shard").alias("home"))
    rows = replicas.join(home, "v").join(classes.select(F.col("id").alias("v"), "high"), "v")
    zone = F.when(F.col("is_master"), F.when(F.col("high"), 0).otherwise(1)).otherwise(F.when(F.col("high"), 2).otherwise(3))
    turn = F.pmod(F.col("home") - (F.col("shard") + 1), F.lit(p)) if rolling else F.col("home")
    rows = rows.select("shard", (zone if zones else F.lit(0)).alias("zone"), (F.when(F.col("is_master"), 0).otherwise(turn) if groups else F.lit(0)).cast("int").alias("grp_rank"), "v", "home", "is_master")
    order = [F.col("zone"), F.col("grp_rank"), *([F.col("v")] if sort else [F.xxhash64("v", "shard")])]
    return rows.withColumn("local_id", F.row_number().over(Window.partitionBy("shard").orderBy(*order)) - 1)


def order_match(layout: DataFrame) -> DataFrame:
    """pairs, ascending: neighbours in the master's order that are also in ascending order at
    the mirror's shard."""
    m = layout.where("is_master").select("v", F.col("shard").alias("at"), F.col("local_id").alias("sent"))
    rows = layout.where("not is_master").select("v", "shard", "local_id").join(m, "v")
    w = Window.partitionBy("at", "shard").orderBy("sent")
    rows = rows.withColumn("up", F.col("local_id") > F.lag("local_id").over(w)).where("up is not null")
    return rows.agg(F.count("*").alias("pairs"), F.sum(F.col("up").cast("long")).alias("ascending"))
