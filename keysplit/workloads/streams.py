"""Streaming queries: each drains the given events and must equal a batch query over closed windows."""

from __future__ import annotations

from pyspark.sql import functions as F

from keysplit.sources import views
from keysplit.sources.scratch import scratch_path
from keysplit.streaming import builtin, epochs, hosts

from . import sets, sql
from .base import BY_SRC, split_by
from .queries import query

_CLOSED = "(SELECT epoch(max(ts)) - 3600 FROM pkt)"
_DAY = 86_400


def _stream(spark, sf_dir, delay: str = "1 hour"):
    return builtin.stream(spark, f"{sf_dir}/events.parque[t]", delay)


@query("stream_tumbling", sql.on_e(f"SELECT t // 86400 * 86400 AS start, dst, count(*) AS n, CAST(sum(len) AS BIGINT) AS n_bytes FROM pkt WHERE (t // 86400 + 1) * 86400 <= {_CLOSED} GROUP BY ALL"))
def stream_tumbling(spark, sf_dir):
    return builtin.drained(builtin.tumbling(_stream(spark, sf_dir), "1 day"), "tumbling")


@query("stream_sliding", sql.on_e(f"SELECT (t // 86400 - w) * 86400 AS start, dst, count(*) AS n FROM pkt, range(2) r(w) WHERE (t // 86400 - w + 2) * 86400 <= {_CLOSED} GROUP BY ALL"))
def stream_sliding(spark, sf_dir):
    return builtin.drained(builtin.sliding(_stream(spark, sf_dir), "2 days", "1 day"), "sliding")


@query(
    "stream_session",
    sql.on_e(
        f"SELECT epoch_us(min(ts)) AS start_us, src, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY src ORDER BY ts) AS s FROM (SELECT ts, src, CASE WHEN ts - lag(ts) OVER (PARTITION BY src ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM pkt)) GROUP BY src, s HAVING epoch(max(ts)) + 6 * 3600 <= {_CLOSED}"
    ),
)
def stream_session(spark, sf_dir):
    return builtin.drained(builtin.sessions(_stream(spark, sf_dir), "6 hours"), "session")


@query("stream_join", sql.on_e("SELECT a.t // 86400 AS tb, a.src, a.seq AS a_seq, b.seq AS b_seq, a.len + b.len AS both_len FROM pkt a JOIN pkt b ON a.src = b.src AND a.t // 86400 = b.t // 86400 AND a.dst = 'click' AND b.dst = 'purchase'"))
def stream_join(spark, sf_dir):
    side = lambda kind: _stream(spark, sf_dir).filter(F.col("dst") == kind)
    return builtin.drained(builtin.paired(side("click"), side("purchase"), _DAY), "join")


_MID = "(SELECT (min(t) + max(t)) // 2 FROM pkt)"


@query("stream_late", sql.on_e(f"SELECT t // 86400 * 86400 AS start, dst, count(*) AS n, CAST(sum(len) AS BIGINT) AS n_bytes FROM pkt WHERE t >= {_MID} AND (t // 86400 + 1) * 86400 <= {_CLOSED} GROUP BY ALL"))
def stream_late(spark, sf_dir):
    """The newer half comes first; by then the older half is late and must be dropped."""
    events = views.table(spark, sf_dir, "events")
    bounds = views.packets(events).agg(F.min("t").alias("lo"), F.max("t").alias("hi")).first()
    newer = F.unix_seconds(F.col("ts").cast("timestamp")) >= (bounds["lo"] + bounds["hi"]) // 2
    path = scratch_path(spark, "late")
    # a batch drops what was late for the batch before the one before it, so two batches go first
    for k, some in enumerate((newer & (F.col("event_id") % 2 == 0), newer & (F.col("event_id") % 2 == 1), ~newer)):
        events.filter(some).coalesce(1).write.parquet(f"{path}/part={k}")
    files = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/part=*")
    return builtin.drained(builtin.tumbling(views.packets(files).withWatermark("ts", "1 hour"), "1 day"), "late")


_E_COUNTS = f"counts AS (SELECT t // 86400 AS tb, src, dst, count(*) AS cnt FROM pkt WHERE t // 86400 < CAST(floor({_CLOSED}) AS BIGINT) // 86400 GROUP BY ALL)"


def _chain_e():
    from keysplit.plans.nodes import Aggregate, Join, QuerySet

    counts = Aggregate("pair_counts", sets.stream(sets.PKT_E), {"tb": f"t div {_DAY}", "src": "src", "dst": "dst"}, {"cnt": ("count", "*")})
    peak = Aggregate("peak", counts, {"tb": "tb", "src": "src"}, {"max_cnt": ("max", "cnt")})
    return QuerySet(Join("succession", peak, peak, (("tb", "tb + 1"), ("src", "src")), columns={"tb": "l.tb", "src": "l.src", "max_now": "l.max_cnt", "max_before": "r.max_cnt"}))


@query("stream_epochs", sql.on_e(sql.SUCCESSION, _E_COUNTS, sql.PEAK))
def stream_epochs(spark, sf_dir):
    """The three-query chain over closed epochs of a split stream."""
    raw = spark.readStream.schema(views.table(spark, sf_dir, "events").schema).parquet(f"{sf_dir}/events.parque[t]")
    store = epochs.fed(views.packets(raw), BY_SRC, 8, _DAY, 3600)
    return store.run(_chain_e(), split_by("full", BY_SRC))


@query("stream_hosts", sql.on_e(sql.SUCCESSION, _E_COUNTS, sql.PEAK))
def stream_hosts(spark, sf_dir):
    """The three-query chain from keyed host state; timers close epochs as the watermark passes them."""
    before = spark.conf.get(hosts.STORE)
    spark.conf.set(hosts.STORE, hosts.ROCKS)
    try:
        return builtin.drained(hosts.chain(_stream(spark, sf_dir), BY_SRC, 8, _DAY), "hosts")
    finally:
        spark.conf.set(hosts.STORE, before)


@query("stream_unrepeated", sql.on_e("SELECT DISTINCT src, dst, t // 86400 AS tb FROM pkt"))
def stream_unrepeated(spark, sf_dir):
    """One packet of each pair and day: the watermark lets state go, as rows come in order."""
    day = F.call_function("div", F.col("t"), F.lit(_DAY)).alias("tb")
    first = builtin.unrepeated(_stream(spark, sf_dir, "30 days").select("ts", "src", "dst", day), ["src", "dst", "tb"])
    return builtin.drained(first.select("src", "dst", "tb"), "unrepeated")
