"""Streaming forms on the events table, run to completion on what is there and read back as a table."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kmergraph.sources.derived import EVENT_LETTERS
from kmergraph.storage import new_path

WATERMARK = "10 minutes"


def stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    events = spark.readStream.schema(schema).parquet(f"{sf_dir}/events.parque[t]")
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def _micros(col: str):
    """Microseconds of a wall-clock time, whatever the session's zone."""
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01', CAST({col} AS TIMESTAMP_NTZ))").alias("start_us")


def _complete(df: DataFrame, mode: str = "complete") -> DataFrame:
    """Run what is available; the last state of every key, through a batch sink in the shared folder."""
    spark = df.sparkSession
    out, check = new_path(spark), new_path(spark)

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    query = df.writeStream.outputMode(mode).option("checkpointLocation", check).trigger(availableNow=True).foreachBatch(keep).start()
    query.awaitTermination()
    whole = spark.read.schema(df.schema.add("batch", "long")).parquet(out)
    if mode == "complete":
        last = whole.agg(F.max("batch")).first()[0]
        whole = whole.filter(F.col("batch") == last)
    return whole.drop("batch")


def tumbling(spark, d):
    """Events by hour and type."""
    e = stream(spark, d).withWatermark("ts", WATERMARK)
    n = e.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return _complete(n.select(_micros("w.start"), "event_type", "n"))


def sliding(spark, d):
    """Events by hour windows that slide by half an hour."""
    e = stream(spark, d).withWatermark("ts", WATERMARK)
    n = e.groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return _complete(n.select(_micros("w.start"), "n"))


def session(spark, d):
    """Sessions of a user: gaps under half an hour."""
    e = stream(spark, d).withWatermark("ts", WATERMARK)
    n = e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return _complete(n.select("user_id", _micros("w.start"), "n"))


def dedup(spark, d):
    """Events counted once per user, type and time."""
    e = stream(spark, d).withWatermark("ts", "365 days").dropDuplicatesWithinWatermark(["user_id", "event_type", "ts"])
    return _complete(e.select("user_id", "event_type", "ts"), "append").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))


def stateful_kmers(spark, d, width: int = 6):
    """Windows of each user's letters; the last letters of a user are state, so windows span micro-batches."""
    letters = stream(spark, d).select("user_id", "ts", "event_id", F.expr(EVENT_LETTERS).alias("x"))

    def windows(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        text = (state.get[0] if state.exists else "") + "".join(rows["x"])
        state.update((text[-(width - 1) :],))
        yield pd.DataFrame({"kmer": [text[i : i + width] for i in range(len(text) - width + 1)]}, dtype=str)

    found = letters.groupBy("user_id").applyInPandasWithState(windows, "kmer string", "tail string", "append", "NoTimeout")
    return _complete(found, "append").groupBy("kmer").agg(F.count(F.lit(1)).alias("cov"))


def kmer_count(spark, d, width: int = 6):
    """Counts of k-mers without error events, from the stateful windows."""
    kmers = stateful_kmers(spark, d, width).filter(~F.col("kmer").contains("N"))
    return kmers.select("kmer", "cov")
