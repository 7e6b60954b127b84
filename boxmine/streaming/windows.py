"""Streams of events: windows, sessions, repeats, per-user state, and boxes mined from every closed window.

Each runs over what is there (available-now) into files of the shared folder and hands the table back; on a live source only the
trigger differs. A window is out once the watermark passes its end, so the last ones stay in the state.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxmine.context import BoxContext, ContextSpec
from boxmine.operators.splitting import split_boxes
from boxmine.storage import shared_dir

DELAY = "1 day"
TYPES = ["click", "error", "purchase", "signup", "view"]


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files. Times come without a zone and are taken in the session's."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    rows = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, name: str, schema: str, mode: str = "append") -> DataFrame:
    spark, path = stream.sparkSession, f"{shared_dir(stream.sparkSession)}/{name}-{uuid.uuid4().hex}"
    q = stream.writeStream.outputMode(mode).format("parquet").option("path", f"{path}/data").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(schema).parquet(f"{path}/data")


def each_batch(stream: DataFrame, name: str, schema: str, work: Callable[[DataFrame], DataFrame | None], mode: str = "append") -> DataFrame:
    """What `work` makes of every batch; a batch that runs again overwrites its own files."""
    spark, path = stream.sparkSession, f"{shared_dir(stream.sparkSession)}/{name}-{uuid.uuid4().hex}"

    def run(df: DataFrame, batch: int) -> None:
        out = work(df)
        if out is not None:
            out.write.mode("overwrite").parquet(f"{path}/data/batch={batch}")

    spark.createDataFrame([], schema).write.parquet(f"{path}/data/batch=-1")
    q = stream.writeStream.outputMode(mode).foreachBatch(run).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(schema).parquet(f"{path}/data")


def stamp(c: str):
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


def counted(stream: DataFrame, window, delay: str = DELAY) -> DataFrame:
    return stream.withWatermark("ts", delay).groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n")).select(stamp("w.start").alias("start"), stamp("w.end").alias("end"), "event_type", "n")


_COUNTED = "start string, end string, event_type string, n bigint"


def tumbling(spark, d):
    return drain(counted(events(spark, d), F.window("ts", "2 days")), "tumbling", _COUNTED)


def sliding(spark, d):
    return drain(counted(events(spark, d), F.window("ts", "4 days", "2 days")), "sliding", _COUNTED)


def sessions(spark, d):
    """Sessions of a user with gaps under six hours."""
    w = events(spark, d).withWatermark("ts", DELAY).groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return drain(w.select("user_id", stamp("w.start").alias("start"), stamp("w.end").alias("end"), "n"), "sessions", "user_id bigint, start string, end string, n bigint")


def deduplicated(spark, d):
    """The first of each user, type and hour within the watermark."""
    rows = events(spark, d).withColumn("ts", F.date_trunc("hour", "ts")).withWatermark("ts", DELAY).dropDuplicates(["user_id", "event_type", "ts"])
    return drain(rows.select("user_id", "event_type", stamp("ts").alias("hour")), "deduplicated", "user_id bigint, event_type string, hour string")


def type_counts(spark, d):
    """Running counts of each type, kept whole in a memory table: a handful of rows."""
    name = f"boxmine_{uuid.uuid4().hex}"
    q = events(spark, d).groupBy("event_type").agg(F.count("*").alias("n")).writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def late(spark, d, since: str = "2024-01-16", last: str = "2024-01-30"):
    """Tumbling counts where the oldest events come last: what comes behind the watermark is dropped. A batch is held against the watermark that the batch before it
    started with, so a batch of the newest events lies between."""
    path = f"{shared_dir(spark)}/late-{uuid.uuid4().hex}"
    rows = spark.read.parquet(f"{d}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    for i, part in enumerate((f"ts >= '{since}' and ts < '{last}'", f"ts >= '{last}'", f"ts < '{since}'")):
        if i:
            time.sleep(1.1)  # files are taken in the order of their times, which may be whole seconds
        rows.where(part).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(path)
    return drain(counted(stream, F.window("ts", "2 days")), "late-counts", _COUNTED)


def user_signatures(spark, d):
    """Which types of events each user has had, as bits, kept as state from batch to batch."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        mask = state.get[0] if state.exists else 0
        for pdf in frames:
            for t in pdf["event_type"].unique():
                mask |= 1 << TYPES.index(t) if t in TYPES else 0
        state.update((mask,))
        yield pd.DataFrame({"user_id": [key[0]], "mask": [mask]})

    rows = events(spark, d).groupBy("user_id").applyInPandasWithState(step, "user_id bigint, mask bigint", "mask bigint", "update", "NoTimeout")
    out = each_batch(rows, "signatures", "user_id bigint, mask bigint", lambda df: df, "update")
    return out.groupBy("user_id").agg(F.bit_or("mask").alias("mask"))


def mined_windows(spark, d, t: tuple[int, int, int] = (2, 2, 2)):
    """Boxes of event type x quarter of the day x user in every closed window of ten days."""
    w = events(spark, d).withWatermark("ts", DELAY).groupBy(F.window("ts", "10 days").alias("w"), "event_type", F.floor(F.hour("ts") / 6).alias("quarter"), "user_id").agg(F.count("*").alias("n"))
    rows = w.select(stamp("w.start").alias("start"), "event_type", "quarter", "user_id", "n")

    def mine(df: DataFrame) -> DataFrame | None:
        out = None
        for r in df.select("start").distinct().collect():  # windows that closed in this batch
            ctx = BoxContext.from_facts(df.where(F.col("start") == r["start"]), ContextSpec("event_type", "quarter", "user_id", "n", "threshold", least=1))
            part = split_boxes(ctx, t).withColumn("start", F.lit(r["start"]))
            out = part if out is None else out.unionByName(part)
        return out

    return each_batch(rows, "mined", "start string, h_set string, r_set string, c_set string, n_h bigint, n_r bigint, n_c bigint", mine)
