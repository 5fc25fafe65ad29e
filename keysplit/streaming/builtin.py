"""Continuous queries on Spark's own state: watermarks, tumbling, sliding and session windows, stream joins.

Stateful operators want their exact grouping keys spread, so a split by other keys cannot be used here; the
epoch path can. Results go to a table as epochs close, and each call runs what is there and stops.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keysplit.sources.scratch import delete, scratch_path
from keysplit.sources.views import packets

EVENTS = "event_id bigint, user_id bigint, ts timestamp_ntz, event_type string, value double, props string"


def stream(spark: SparkSession, path: str, delay: str, files: int = 1000) -> DataFrame:
    """Packets from event files as they come, with a watermark."""
    raw = spark.readStream.schema(spark.read.parquet(path).schema).option("maxFilesPerTrigger", files).parquet(path)
    return packets(raw).withWatermark("ts", delay)


def drained(df: DataFrame, tag: str) -> DataFrame:
    """Runs a stream over what is there, in append mode, and reads its sink back."""
    spark, out, state = df.sparkSession, scratch_path(df.sparkSession, tag), scratch_path(df.sparkSession, f"{tag}-state")
    spark.createDataFrame([], df.schema).write.parquet(out)  # a stream that gives nothing has a sink, too
    q = df.writeStream.format("parquet").outputMode("append").option("checkpointLocation", state).trigger(availableNow=True).start(out)
    q.awaitTermination()
    delete(spark, state)
    return spark.read.schema(df.schema).parquet(out)


def unrepeated(packets: DataFrame, columns: list[str]) -> DataFrame:
    """Without rows that repeat ``columns`` within the watermark."""
    return packets.dropDuplicatesWithinWatermark(columns)


def tumbling(packets: DataFrame, length: str) -> DataFrame:
    return packets.groupBy(F.window("ts", length).alias("w"), "dst").agg(F.count("*").alias("n"), F.sum("len").alias("n_bytes")).select(F.unix_seconds("w.start").alias("start"), "dst", "n", "n_bytes")


def sliding(packets: DataFrame, length: str, step: str) -> DataFrame:
    return packets.groupBy(F.window("ts", length, step).alias("w"), "dst").agg(F.count("*").alias("n")).select(F.unix_seconds("w.start").alias("start"), "dst", "n")


def sessions(packets: DataFrame, gap: str) -> DataFrame:
    return packets.groupBy(F.session_window("ts", gap).alias("w"), "src").agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("start_us"), "src", "n")


def paired(left: DataFrame, right: DataFrame, epoch: int) -> DataFrame:
    """Packets of two streams by the same source in the same epoch."""
    a = left.select(F.call_function("div", F.col("t"), F.lit(epoch)).alias("tb"), F.col("ts").alias("a_ts"), "src", F.col("seq").alias("a_seq"), F.col("len").alias("a_len"))
    b = right.select(F.call_function("div", F.col("t"), F.lit(epoch)).alias("b_tb"), F.col("ts").alias("b_ts"), F.col("src").alias("b_src"), F.col("seq").alias("b_seq"), F.col("len").alias("b_len"))
    near = (F.col("b_ts") >= F.col("a_ts") - F.expr(f"INTERVAL {epoch} SECONDS")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"INTERVAL {epoch} SECONDS"))
    return a.join(b, (F.col("tb") == F.col("b_tb")) & (F.col("src") == F.col("b_src")) & near).select("tb", "src", "a_seq", "b_seq", (F.col("a_len") + F.col("b_len")).alias("both_len"))
