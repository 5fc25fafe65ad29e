"""Packet views over the given tables, and physical layouts of a split stream."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keysplit.functions.splitter import PID, moved


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pkt_l(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Packets from line items; time in days, not in arrival order."""
    return table(spark, sf_dir, "lineitem").select(
        F.expr("l_orderkey * 7 + l_linenumber * 3 + l_partkey").cast("long").alias("seq"),
        F.datediff(F.to_date("l_shipdate"), F.lit("1995-01-01").cast("date")).cast("long").alias("t"),
        F.col("l_suppkey").cast("long").alias("src"),
        F.col("l_linenumber").cast("long").alias("dst"),
        F.when(F.col("l_returnflag") == "A", 0).when(F.col("l_returnflag") == "N", 1).otherwise(2).cast("long").alias("sport"),
        F.when(F.col("l_linestatus") == "O", 0).otherwise(1).cast("long").alias("dport"),
        F.expr("shiftleft(1L, cast(l_quantity as int) % 6)").cast("long").alias("flags"),
        F.col("l_quantity").cast("long").alias("len"),
    )


def pkt_e(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Packets from events, in order; time in seconds."""
    return packets(table(spark, sf_dir, "events"))


def packets(events: DataFrame) -> DataFrame:
    """The packet form of a batch or stream of events."""
    at = F.col("ts").cast("timestamp")
    k = F.get_json_object("props", "$.k").cast("long")
    return events.select(
        F.col("event_id").cast("long").alias("seq"),
        at.alias("ts"),
        F.unix_seconds(at).alias("t"),
        F.col("user_id").cast("long").alias("src"),
        F.col("event_type").alias("dst"),
        k.alias("k"),
        F.pmod(k, F.lit(2)).alias("sport"),
        F.pmod(F.call_function("div", k, F.lit(2)), F.lit(2)).alias("dport"),
        F.expr("shiftleft(1L, cast(cast(get_json_object(props, '$.k') as bigint) % 6 as int))").alias("flags"),
        F.round(F.col("value") * 100).cast("long").alias("len"),
    )


def materialise(df: DataFrame, m: int, how: str, target: str) -> DataFrame:
    """A split stream (with ``_pid``) laid out once for all queries.

    ``dirs`` writes one folder a partition, ``bucketed`` a table bucketed and sorted by ``_pid`` (later
    operators that carry ``_pid`` need no exchange; for joins set spark.sql.requireAllClusterKeysForCoPartition to
    false, else Spark wants both sides dealt by all of the join's keys), ``memory`` keeps the moved rows in
    executors' storage.
    """
    spark = df.sparkSession
    if how == "dirs":
        moved(df, m).write.mode("overwrite").partitionBy(PID).parquet(target)
        return spark.read.parquet(target)
    if how == "bucketed":
        moved(df, m).write.mode("overwrite").bucketBy(m, PID).sortBy(PID).saveAsTable(target)
        return spark.table(target)
    if how == "memory":
        return moved(df, m).persist()
    raise ValueError(f"no such layout: {how}")


def read(spark: SparkSession, kind: str, path: str, schema: str | None = None, stream: bool = False, **options: str) -> DataFrame:
    """Any of Spark's file formats, ``rate`` or ``kafka`` (where its connector is), as a batch or stream."""
    reader = (spark.readStream if stream else spark.read).format(kind).options(**options)
    reader = reader.schema(schema) if schema else reader
    return reader.load(path) if path else reader.load()
