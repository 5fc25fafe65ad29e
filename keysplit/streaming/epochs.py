"""The main streaming path: the stream is split once on entry and laid out by epoch and partition; closed epochs run as batches.

``ingest`` is a ``foreachBatch`` sink that splits each micro-batch and writes it to a table bucketed by partition
number, as a part of its own for its batch number, so that a repeated batch replaces itself. Epochs that the
watermark has passed are closed: each runs the whole localised chain on the split as it is stored, without
moving rows again. Rows that come for a closed epoch are kept apart as late.

Everything a store knows is in its folder: a new driver that opens the folder finds what was ingested and which
epochs are closed. A stream without rows has no epochs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from keysplit.functions import splitter
from keysplit.functions.splitter import PID
from keysplit.operators.engine import Config, Engine
from keysplit.plans.infer import Inference
from keysplit.plans.nodes import QuerySet
from keysplit.sources.scratch import delete, make, scratch_path

EPOCH, LATE, BATCH = "_epoch", "_late", "_batch"


class EpochStore:
    """``schema``: the packets' columns. ``length`` and ``delay`` in seconds; the delay is how late rows may be."""

    def __init__(self, spark: SparkSession, path: str, schema: StructType, keys: frozenset, m: int, length: int, delay: int):
        self.spark, self.path, self.keys, self.m, self.length, self.delay = spark, path, keys, m, length, delay
        self.table = "epochs_" + path.rstrip("/").rsplit("/", 1)[-1].replace("-", "_")
        split = self._split(spark.createDataFrame([], schema), None)
        columns = [f for f in split.schema if f.name not in (LATE, EPOCH)]
        text = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in columns) + f", {BATCH} bigint, {LATE} boolean, {EPOCH} bigint"
        make(spark, path)
        spark.sql(f"CREATE TABLE IF NOT EXISTS {self.table} ({text}) USING parquet PARTITIONED BY ({BATCH}, {LATE}, {EPOCH}) CLUSTERED BY ({PID}) INTO {m} BUCKETS LOCATION '{path}'")
        spark.sql(f"MSCK REPAIR TABLE {self.table}")
        #: newest event time by batch number
        self.newest: dict[int, int] = {r[BATCH]: r["t"] for r in spark.table(self.table).groupBy(BATCH).agg(F.max("t").alias("t")).collect()}

    def _split(self, packets: DataFrame, first_open: int | None) -> DataFrame:
        split = splitter.assign_pid(packets, self.keys, self.m).withColumn(EPOCH, F.call_function("div", F.col("t"), F.lit(self.length)).cast("long"))
        return split.withColumn(LATE, F.lit(False) if first_open is None else F.col(EPOCH) < first_open)

    def closed_before(self, batch: int | None = None) -> int | None:
        """The first epoch that is open after all batches, or before a batch."""
        seen = [t for b, t in self.newest.items() if batch is None or b < batch]
        return (max(seen) - self.delay) // self.length if seen else None

    def ingest(self, packets: DataFrame, number: int) -> None:
        split = self._split(packets, self.closed_before(number)).withColumn(BATCH, F.lit(number).cast("long"))
        columns = self.spark.table(self.table).columns
        # a batch that comes again replaces its part
        for r in self.spark.sql(f"SHOW PARTITIONS {self.table}").filter(F.col("partition").startswith(f"{BATCH}={number}/")).collect():
            self.spark.sql(f"ALTER TABLE {self.table} DROP PARTITION ({r['partition'].replace('/', ', ')})")
        delete(self.spark, f"{self.path}/{BATCH}={number}")
        splitter.moved(split, self.m).select(*columns).write.insertInto(self.table)
        newest = packets.agg(F.max("t")).first()[0]
        if newest is not None:
            self.newest[number] = newest

    def rows(self, late: bool = False) -> DataFrame:
        return self.spark.table(self.table).filter(F.col(LATE) == late).drop(BATCH, LATE)

    def run(self, qs: QuerySet, config: Config) -> DataFrame:
        """The query set's first root over all closed epochs, on the stored split; folders of open epochs are pruned."""
        first_open = self.closed_before()
        rows = self.rows().filter(F.col(EPOCH) < (first_open if first_open is not None else 0)).drop(EPOCH)
        return Engine(Inference(self.spark, qs), {"pkt": rows}, self.m // 2, in_force=self.keys).run(config).results[qs.roots[0].name]


def fed(packets: DataFrame, keys: frozenset, m: int, length: int, delay: int, path: str | None = None, state: str | None = None) -> EpochStore:
    """Drains a stream of packets into a store; with the same ``path`` and ``state`` a later call goes on where one ended."""
    spark = packets.sparkSession
    store = EpochStore(spark, path or scratch_path(spark, "epochs"), packets.schema, keys, m, length, delay)
    q = packets.writeStream.foreachBatch(store.ingest).option("checkpointLocation", state or scratch_path(spark, "epochs-state")).trigger(availableNow=True).start()
    q.awaitTermination()
    return store
