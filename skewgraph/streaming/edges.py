"""Edge streams: windowed degrees, joins, and ingest that re-places vertices turning high."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..operators.checkpoints import ready

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def stream(spark: SparkSession, sf_dir: str, name: str = "events") -> DataFrame:
    """The events table as a file stream of src (user), dst (item), ts, event_id."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").format("parquet").load(_folder(sf_dir, name))
    return raw.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("long").alias("dst"), "event_type")


def in_batches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All events in four micro-batches: the two halves of the time, then one event in seven
    of the first half and of the second, which are late.  (A batch drops what was late for the
    watermark that the batch before it closed windows by.)"""
    ready(spark)
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext._jsc.sc().getCheckpointDir().get()
    path = f"{root}/arrivals-{uuid.uuid4().hex}"
    raw = spark.read.parquet(f"{sf_dir}/events.parquet")
    rows = raw.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("long").alias("dst"), "event_type")
    first, last = rows.agg(F.min(F.unix_micros("ts")), F.max(F.unix_micros("ts"))).first()
    if first is None:
        first = last = 0
    half = F.unix_micros("ts") >= first + (last - first) // 2
    rows = rows.withColumn("batch", half.cast("int") + 2 * (F.col("event_id") % 7 == 0).cast("int"))
    for batch in range(4):  # one file a batch, in order of time
        rows.where(F.col("batch") == batch).drop("batch").coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(rows.drop("batch").schema).option("maxFilesPerTrigger", 1).parquet(path)


def _folder(sf_dir: str, name: str) -> str:
    # a file or a folder of that name: a glob is read the same way
    return f"{sf_dir}/{name}[.]parquet"


def drain(df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there and returns its output table."""
    spark = df.sparkSession
    ready(spark)
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext._jsc.sc().getCheckpointDir().get()
    root = f"{root}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        q = df.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/state").trigger(availableNow=True).outputMode("append").start()
        q.awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{root}/out")
    name = f"stream_{uuid.uuid4().hex}"
    q = df.writeStream.format("memory").queryName(name).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).outputMode(mode).start()
    q.awaitTermination()
    return spark.table(name)


def closed(events: DataFrame) -> DataFrame:
    """``events`` and, in the same batch, one row later than any: the watermark it leaves
    closes all windows but its own, so that append mode writes each of them once.  For streams
    that are drained in a single batch."""
    spark = events.sparkSession
    ready(spark)
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext._jsc.sc().getCheckpointDir().get()
    path = f"{root}/closing-{uuid.uuid4().hex}"
    last = [F.lit("9999-12-31 00:00:00").cast("timestamp") if f.name == "ts" else F.lit(None).cast(f.dataType) for f in events.schema.fields]
    spark.range(1).select(*[c.alias(n) for c, n in zip(last, events.columns, strict=True)]).write.parquet(path)
    return events.union(spark.readStream.schema(events.schema).parquet(path))


def tumbling(events: DataFrame, size: str = "1 hour") -> DataFrame:
    w = F.window("ts", size)
    return events.withWatermark("ts", "10 minutes").groupBy(w, "dst").agg(F.count("*").alias("deg")).select(F.col("window.start").alias("start"), "dst", "deg")


def sliding(events: DataFrame, size: str = "2 hours", slide: str = "1 hour") -> DataFrame:
    w = F.window("ts", size, slide)
    return events.withWatermark("ts", "10 minutes").groupBy(w, "dst").agg(F.count("*").alias("deg")).select(F.col("window.start").alias("start"), "dst", "deg")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    w = F.session_window("ts", gap)
    return events.withWatermark("ts", "10 minutes").groupBy(w, "src").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), "src", "n")


class HybridIngest(StatefulProcessor):
    """Running in-degree of each target; a row for each edge's shard, and one ``replace`` row
    when the target's degree passes the threshold."""

    def __init__(self, p: int, theta: int):
        self.p, self.theta = p, theta

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.degree = handle.getValueState("degree", "n long")

    @staticmethod
    def place(v: int, p: int) -> int:
        return ((v % 2147483647) * 1103515245 + 12345) % 2147483648 // 65536 % p

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        (dst,) = key
        n = self.degree.get()[0] if self.degree.exists() else 0
        out = []
        for batch in rows:
            for src in batch["src"].tolist():
                n += 1
                if n == self.theta + 1:
                    out.append((src, dst, n, -1, "replace"))
                out.append((src, dst, n, self.place(int(src if n > self.theta else dst), self.p), "edge"))
        self.degree.update((n,))
        yield pd.DataFrame(out, columns=["src", "dst", "deg", "shard", "what"])

    def close(self) -> None:
        pass


INGESTED = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("deg", T.LongType()), T.StructField("shard", T.IntegerType()), T.StructField("what", T.StringType())])


def hybrid_ingest(events: DataFrame, p: int, theta: int) -> DataFrame:
    """Needs a state store that keeps columns (RocksDB provider) in the session."""
    return events.select("src", "dst").groupBy("dst").transformWithStateInPandas(HybridIngest(p, theta), INGESTED, "append", "None")
