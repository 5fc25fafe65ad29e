"""Epoch stores and host state: restarts, repeated batches, late rows, empty streams."""

import pytest
from pyspark.sql import functions as F

from keysplit.operators.engine import CENTRAL_ONLY, Engine, split_by
from keysplit.plans.infer import Inference
from keysplit.sources import scratch, views
from keysplit.streaming import builtin, epochs, hosts
from keysplit.workloads.base import BY_SRC
from keysplit.workloads.streams import _chain_e

DAY = 86_400


@pytest.fixture(scope="module")
def packets(spark, data):
    return views.packets(views.table(spark, data, "events")).cache()


def store(spark, packets, path=None):
    return epochs.EpochStore(spark, path or scratch.scratch_path(spark, "test-epochs"), packets.schema, BY_SRC, 4, DAY, 3600)


def answer(spark, packets, before):
    closed = packets.filter(F.col("t") < before * DAY)
    return sorted(map(tuple, Engine(Inference(spark, _chain_e()), {"pkt": closed}).run(CENTRAL_ONLY).results["succession"].collect()))


def test_restart_and_repeated_batches(spark, packets):
    mid = packets.agg((F.min("t") + F.max("t")) / 2).first()[0]
    early, late = packets.filter(F.col("t") < mid), packets.filter(F.col("t") >= mid)
    one = store(spark, packets)
    one.ingest(early, 0)
    again = store(spark, packets, one.path)  # a new driver finds what was there
    assert again.newest == one.newest and again.closed_before() == one.closed_before()
    again.ingest(late, 1)
    n = again.rows().count()
    again.ingest(late, 1)  # a repeated batch replaces itself
    assert again.rows().count() == n == packets.count() and again.rows(late=True).count() == 0
    assert again.rows().columns == store(spark, packets, one.path).rows().columns
    got = again.run(_chain_e(), split_by("full", BY_SRC))
    assert sorted(map(tuple, got.collect())) == answer(spark, packets, again.closed_before())
    assert "Exchange hashpartitioning" not in got._jdf.queryExecution().executedPlan().toString()
    central = again.run(_chain_e(), CENTRAL_ONLY)
    assert sorted(map(tuple, central.collect())) == answer(spark, packets, again.closed_before())


def test_late_rows_are_kept_apart(spark, packets):
    s = store(spark, packets)
    newest = packets.agg(F.max("t")).first()[0]
    s.ingest(packets.filter(F.col("t") >= newest - DAY), 0)
    s.ingest(packets.filter(F.col("t") < newest - DAY), 1)
    first_open = s.closed_before(1)
    want = packets.filter(F.col("t") < newest - DAY).filter(F.col("t") < first_open * DAY).count()
    assert s.rows(late=True).count() == want > 0
    assert s.rows().count() == packets.count() - want


def test_empty_streams(spark, data, packets, tmp_path):
    s = store(spark, packets)
    assert s.closed_before() is None and s.rows().count() == 0
    assert s.run(_chain_e(), split_by("full", BY_SRC)).count() == 0
    s.ingest(packets.limit(0), 0)
    assert s.closed_before() is None and s.rows().count() == 0
    events = views.table(spark, data, "events")
    events.limit(0).write.parquet(str(tmp_path / "none"))
    none = views.packets(spark.readStream.schema(events.schema).parquet(str(tmp_path / "none"))).withWatermark("ts", "1 hour")
    assert builtin.drained(builtin.tumbling(none, "1 day"), "none").count() == 0


def test_hosts_drop_late_rows_and_close_by_time(spark, data, packets, tmp_path):
    """Batches out of order: rows of closed epochs count nowhere, and no epoch comes twice."""
    events = views.table(spark, data, "events")
    newest = packets.agg(F.max("t")).first()[0]
    recent = F.unix_seconds(F.col("ts").cast("timestamp")) >= newest - 5 * DAY
    for k, some in enumerate((recent & (F.col("event_id") % 2 == 0), recent & (F.col("event_id") % 2 == 1), ~recent)):
        events.filter(some).coalesce(1).write.parquet(str(tmp_path / f"part={k}"))
    files = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "part=*"))
    before = spark.conf.get(hosts.STORE)
    spark.conf.set(hosts.STORE, hosts.ROCKS)
    try:
        got = builtin.drained(hosts.chain(views.packets(files).withWatermark("ts", "1 hour"), BY_SRC, 4, DAY), "hosts").collect()
    finally:
        spark.conf.set(hosts.STORE, before)
    kept = packets.filter(F.col("t") >= newest - 5 * DAY)
    # the second batch finds the days that the first one's watermark closed; none of the third's days is open
    assert len({(r["tb"], r["src"]) for r in got}) == len(got) > 0
    pairs = {(r["tb"], r["src"]) for r in kept.selectExpr("t div 86400 AS tb", "src").distinct().collect()}
    assert all((r["tb"], r["src"]) in pairs and (r["tb"] - 1, r["src"]) in pairs for r in got)
    assert all((r["tb"] + 1) * DAY <= newest - 3600 for r in got)
