"""Load measures over what a run ships to the root, and shapes over host counts."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keysplit.functions.splitter import HID, PID
from keysplit.plans.cost import row_width

from .engine import Run


def network_load(run: Run, root_host: int = 0) -> DataFrame:
    """One row: rows that arrive at the root, and those of them from other hosts."""
    parts = [df.select(HID) for _, df in run.shipped]
    every = parts[0]
    for p in parts[1:]:
        every = every.union(p)
    return every.agg(F.count("*").alias("all_rows"), F.coalesce(F.sum((F.col(HID) != root_host).cast("long")), F.lit(0)).alias("remote_rows"))


def over_hosts(run: Run, m: int, hosts: tuple[int, ...], per_host: int = 2) -> DataFrame:
    """Arrivals at the root for several host counts from one run over ``m`` partitions, whole inside them: (hosts, all_rows, remote_rows).

    m is a multiple of every hosts x per_host. Equal slices of the hash's range nest, so that partition p of m is part
    of partition p div (m / n) of n; no rows are read again.
    """
    parts = [df.groupBy(PID).agg(F.count("*").alias("n")) for _, df in run.shipped]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    host = lambda h: F.call_function("div", F.col(PID), F.lit(m // h))
    each = F.explode(F.array(*[F.struct(F.lit(h).cast("long").alias("hosts"), host(h).alias("hid")) for h in hosts]))
    if any(m % (h * per_host) for h in hosts):
        raise ValueError(f"{m} partitions do not make whole partitions for {hosts} hosts of {per_host}")
    return out.select("n", each.alias("x")).groupBy("x.hosts").agg(F.sum("n").alias("all_rows"), F.coalesce(F.sum(F.when(F.col("x.hid") != 0, F.col("n"))), F.lit(0)).alias("remote_rows"))


def round_robin_partials(df: DataFrame, keys: dict[str, str], seq: str, hosts: tuple[int, ...], per_host: int = 2) -> DataFrame:
    """Partial groups that arrive at the root under round robin: (hosts, level, all_rows, remote_rows), from one grouping.

    level: partition or host, where the partials are made. A group keeps, as bits, which remainders of the arrival number
    its rows have; the partitions and hosts that hold it follow by folding the bits.
    """
    wide = math.lcm(*(h * per_host for h in hosts))
    if wide > 62:
        raise ValueError("the host counts have no common multiple of 62 partitions or fewer")
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(F.col(seq), F.lit(wide)).cast("int"))
    groups = df.groupBy(*[F.expr(e).alias(c) for c, e in keys.items()]).agg(F.bit_or(bit).alias("seen"))
    rows = []
    for h in hosts:
        m = h * per_host
        parts = F.lit(0).cast("long")
        for k in range(0, wide, m):
            parts = parts.bitwiseOR(F.shiftrightunsigned("seen", k))
        parts = parts.bitwiseAND(F.lit((1 << m) - 1).cast("long"))
        on_host = [parts.bitwiseAND(F.lit(((1 << per_host) - 1) << (k * per_host)).cast("long")) for k in range(h)]
        held = [(x != 0).cast("long") for x in on_host]
        rows.append(F.struct(F.lit(h).cast("long").alias("hosts"), F.lit("partition").alias("level"), F.bit_count(parts).cast("long").alias("all"), (F.bit_count(parts) - F.bit_count(on_host[0])).cast("long").alias("remote")))
        rows.append(F.struct(F.lit(h).cast("long").alias("hosts"), F.lit("host").alias("level"), sum(held[1:], held[0]).alias("all"), sum(held[1:], F.lit(0).cast("long")).alias("remote")))
    return groups.select(F.explode(F.array(*rows)).alias("x")).groupBy("x.hosts", "x.level").agg(F.sum("x.all").alias("all_rows"), F.sum("x.remote").alias("remote_rows"))


def by_query(run: Run) -> DataFrame:
    """Rows shipped for each query and host."""
    out = None
    for name, df in run.shipped:
        d = df.groupBy(HID).agg(F.count("*").alias("rows")).select(F.lit(name).alias("query"), HID, "rows")
        out = d if out is None else out.union(d)
    return out


def work(run: Run) -> DataFrame:
    """Rows worked, by place: ``_hid`` of a host, or null for the root.

    A host works the rows that its queries read. The root works every row that arrives and every row that its queries
    read, each side of a join for itself: a stand-in for CPU load that does not depend on the machine.
    """
    parts = [df.select(F.lit(None).cast("int").alias(HID)) if HID not in df.columns else df.select(HID) for _, df in run.worked]
    parts += [df.select(F.lit(None).cast("int").alias(HID)) for _, df in run.shipped]
    every = [p.groupBy(HID).agg(F.count("*").alias("n")) for p in parts]
    out = every[0]
    for p in every[1:]:
        out = out.union(p)
    return out.groupBy(HID).agg(F.sum("n").alias("rows"))


def cpu_load(run: Run) -> DataFrame:
    """One row: rows worked at the root and on all hosts."""
    n = work(run)
    total = lambda c: F.coalesce(F.sum(F.when(c, F.col("rows"))), F.lit(0))
    return n.agg(total(F.col(HID).isNull()).alias("root_rows"), total(F.col(HID).isNotNull()).alias("leaf_rows"))


def network_bytes(run: Run) -> DataFrame:
    """One row: bytes that arrive at the root, eight for a column of fixed size (see ``plans.cost.row_width``)."""
    parts = [df.agg((F.count("*") * row_width(df.drop(*[c for c in (HID, PID) if c in df.columns]))).alias("n")) for _, df in run.shipped]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out.agg(F.sum("n").alias("all_bytes"))


def shuffled(df: DataFrame) -> tuple[int, int]:
    """(bytes, rows) that the exchanges of a frame write when it is run, from Spark's own metrics."""
    plan = df._jdf.queryExecution().executedPlan()
    plan.execute().count()
    total = [0, 0]

    def walk(p: object) -> None:
        kind = p.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            return walk(p.executedPlan())
        if kind.endswith("QueryStageExec"):
            return walk(p.plan())
        if kind == "ShuffleExchangeExec":
            metrics = p.metrics()
            total[0] += metrics.apply("shuffleBytesWritten").value()
            total[1] += metrics.apply("shuffleRecordsWritten").value()
        kids = p.children()
        for k in range(kids.size()):
            walk(kids.apply(k))

    walk(plan)
    return total[0], total[1]


def leaf_load(df: DataFrame) -> DataFrame:
    """Stream rows each host takes in (a frame with ``_hid``)."""
    return df.groupBy(HID).agg(F.count("*").alias("rows"))


def drops(load: DataFrame, capacity: int) -> DataFrame:
    """What a root of bounded capacity loses, in rows and per mille."""
    lost = F.greatest(F.lit(0), F.col("all_rows") - capacity)
    return load.withColumn("dropped", lost).withColumn("dropped_permille", F.call_function("div", lost * 1000, F.greatest(F.col("all_rows"), F.lit(1))))


def slope(loads: DataFrame) -> DataFrame:
    """Over rows (config, hosts, all_rows): load at the most over the fewest hosts in per cent, and the fitted rows a host."""
    n, x, y = F.count("*"), F.col("hosts"), F.col("all_rows")
    fit = (n * F.sum(x * y) - F.sum(x) * F.sum(y)) / (n * F.sum(x * x) - F.sum(x) * F.sum(x))
    return loads.groupBy("config").agg(F.call_function("div", F.max_by("all_rows", "hosts") * 100, F.greatest(F.min_by("all_rows", "hosts"), F.lit(1))).alias("growth_pct"), F.round(fit, 3).alias("rows_per_host"))


def reduction(loads: DataFrame, baseline: str) -> DataFrame:
    """How much less than a baseline each configuration ships, in per mille, by host count."""
    base = loads.filter(F.col("config") == baseline).select("hosts", F.col("all_rows").alias("base_rows"))
    return loads.filter(F.col("config") != baseline).join(base, "hosts").select("config", "hosts", F.call_function("div", (F.col("base_rows") - F.col("all_rows")) * 1000, F.col("base_rows")).alias("less_permille"))


def exchanges(df: DataFrame) -> tuple[int, int]:
    """(exchanges that move data, exchanges reused) of a frame's physical plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    lines = text.splitlines()
    return sum("Exchange " in x and "ReusedExchange" not in x and "BroadcastExchange" not in x for x in lines), sum("ReusedExchange" in x for x in lines)
