"""Temporal counts over a stream: intervals are given out once no row can change them any more.

What "no row" means is declared: a retroactive bound (each row arrives within it of becoming true), kept as a watermark, or
k-ordered input, kept as a count of rows.  No input is sorted, and no more is held than the bound lets stay open.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tempagg.functions.model import micro_instant
from tempagg.plans.prefix import cut_points, shard_of
from tempagg.runtime import _keep_track, shared_dir
from tempagg.streaming.processor import InstantAggregator

OUT = "key string, kind string, iv_start long, iv_end long, c long, sm long"
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
HOUR = 3_600_000_000
UNITS = {"microsecond": 1, "millisecond": 1000, "second": 1_000_000, "minute": 60_000_000, "hour": HOUR, "day": 24 * HOUR}


def micros(text: str) -> int:
    """A length such as "2 days" in microseconds."""
    n, unit = text.split()
    return int(n) * UNITS[unit.rstrip("s")]


def stream_temporal_aggregate(stream: DataFrame, bound: str | None = None, k: int | None = None, recorded: bool = False, late: str = "report") -> DataFrame:
    """key, kind, iv_start, iv_end, c, sm of a stream with columns key, ts, s, e, v (instants in microseconds) and seq for ``k``.

    ``bound``: no row arrives later than this after its start.  ``ts`` is the start as a timestamp, and the engine drops rows below
    the watermark and counts them; or, with ``recorded``, ``ts`` is when the row was recorded, the bound is kept by the processor, and rows
    that break it are ``late``: "report" gives them out with kind ``late``, "drop" leaves them out, "fail" stops the stream.
    ``k``: instead, the rows of a key are k-ordered by ``seq``.  A row without ``s`` closes its key.  Nulls in ``v`` count as 0.
    """
    if (bound is None) == (k is None):
        raise ValueError("either bound or k says when an interval is final")
    slack = micros(bound) if bound and recorded else 0
    if k is None:
        stream = stream.withWatermark("ts", "0 seconds" if recorded else bound)
    seq = [F.col("seq")] if k is not None else []
    rows = stream.select("key", "ts", "s", F.col("e").alias("e"), F.coalesce("v", F.lit(0)).alias("v"), *seq)
    tool = InstantAggregator(k, slack, max(1_000_000, (micros(bound) if bound else 64 * HOUR) // 64), late)
    return rows.groupBy("key").transformWithStateInPandas(tool, OUT, "Append", "None" if k is not None else "EventTime")


def event_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def hour_rows(events: DataFrame) -> DataFrame:
    """Events as one-hour intervals keyed by their type; ``ts`` is cast to a timestamp, which a watermark needs."""
    s = micro_instant(F.col("ts"))
    return events.select(F.col("event_type").alias("key"), F.col("ts").cast("timestamp").alias("ts"), s.alias("s"), (s + HOUR - 1).alias("e"), F.round(F.col("value") * 100).cast("long").alias("v"), F.col("event_id").alias("seq"))


def staged(rows: DataFrame, order: str, files: int = 8) -> DataFrame:
    """Rows as a stream: written to the shared folder as so many files in the given order, then a file of closing rows.

    For replays of tables: one file is one batch, so rows arrive in ``order`` but for their order within a file.
    """
    spark = rows.sparkSession
    base = _keep_track(spark, f"{shared_dir(spark).rstrip('/')}/arrivals-{uuid.uuid4().hex}")
    cuts = cut_points(rows, order, files)
    part = rows.withColumn("_part", shard_of(F.col(order), cuts))
    for i in range(len(cuts) + 1):  # a handful of files, one after the other, so that their times tell their order
        part.where(F.col("_part") == i).drop("_part").coalesce(1).write.mode("append").parquet(f"{base}/in")
    last = rows.select(F.col("key")).distinct().crossJoin(rows.agg(F.max("ts").alias("ts")))  # keys times one row
    blank = [F.col(f.name) if f.name in ("key", "ts") else F.lit(None).cast(f.dataType).alias(f.name) for f in rows.schema]
    last.select(*blank).coalesce(1).write.mode("append").parquet(f"{base}/in")
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in")


def replay(spark: SparkSession, stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there (availableNow) into files of the shared folder; the last batch's in complete mode."""
    base = _keep_track(spark, f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}")
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key, None)
    spark.conf.set(key, ROCKS)

    def put(batch: DataFrame, number: int) -> None:
        if mode == "complete":
            batch.write.mode("overwrite").parquet(f"{base}/out")
        else:  # a batch that runs again after a failure replaces what it wrote
            batch.write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    try:
        q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(put).start()
        q.awaitTermination()
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)
    return spark.read.schema(stream.schema).parquet(f"{base}/out").select(*stream.columns)
