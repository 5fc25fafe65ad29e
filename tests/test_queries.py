"""Every query with an oracle equals its SQL on the smallest tables (a sample here; the driver runs all)."""

import collections

import duckdb
import pytest

from keysplit.workloads import streams  # noqa: F401  registers its queries
from keysplit.workloads.queries import ORACLE, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = {"net_load_w2", "best_keyset"}


@pytest.fixture(scope="module")
def duck(data):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{data}/{t}.parquet'")
    return c


def norm(v):
    return round(v, 6) if isinstance(v, float) else v


@pytest.mark.parametrize("name", [n for n in sorted(ORACLE) if n not in SLOW])
def test_equals_sql(spark, data, duck, name):
    df = QUERIES[name](spark, data)
    cols = sorted(df.columns)
    got = collections.Counter(tuple(norm(r[c]) for c in cols) for r in df.collect())
    q = duck.sql(ORACLE[name])
    at = [q.columns.index(c) for c in cols]
    assert len(q.columns) == len(cols)
    assert got == collections.Counter(tuple(norm(r[i]) for i in at) for r in q.fetchall())


def test_rows_only(spark, data):
    est = {r["dst"]: r["n_seq"] for r in QUERIES["subsuper_approx_distinct"](spark, data).collect()}
    from keysplit.sources import views

    exact = {r["dst"]: r["n"] for r in views.pkt_l(spark, data).groupBy("dst").agg({"seq": "count"}).withColumnRenamed("count(seq)", "n").collect()}
    assert all(abs(est[d] - exact[d]) < 0.15 * exact[d] for d in exact)
    lengths = {}
    for r in views.pkt_l(spark, data).select("dst", "len").collect():
        lengths.setdefault(r["dst"], []).append(r["len"])
    for r in QUERIES["subsuper_approx_median"](spark, data).collect():  # its rank is near the middle
        below = sum(x < r["mid_len"] for x in lengths[r["dst"]]) / len(lengths[r["dst"]])
        upto = sum(x <= r["mid_len"] for x in lengths[r["dst"]]) / len(lengths[r["dst"]])
        assert below - 0.05 <= 0.5 <= upto + 0.05
    parts = [r["n"] for r in QUERIES["split_random"](spark, data).collect()]
    fair = sum(parts) / 8
    assert len(parts) == 8 and sum(parts) == views.pkt_l(spark, data).count() and all(abs(n - fair) < 5 * fair**0.5 for n in parts)
    approx, exact = ({r["query"]: r["rows_out"] for r in QUERIES[q](spark, data).collect()} for q in ("selectivity_approx", "node_selectivity"))
    assert all(abs(approx[q] - exact[q]) <= 0.1 * exact[q] for q in exact)


def test_layouts(spark, data, tmp_path):
    from keysplit.functions import splitter
    from keysplit.sources import views
    from keysplit.workloads.base import BY_SRC

    df = splitter.assign_pid(views.pkt_l(spark, data), BY_SRC, 4)
    got = views.materialise(df, 4, "dirs", str(tmp_path / "dirs"))
    assert got.count() == df.count()
    assert views.materialise(df, 4, "memory", "").count() == df.count()


def test_bucketed_layout_needs_no_exchange(spark, data):
    from pyspark.sql import functions as F

    from keysplit.functions import splitter
    from keysplit.operators import meters
    from keysplit.sources import views
    from keysplit.workloads.base import BY_SRC

    df = splitter.assign_pid(views.pkt_l(spark, data), BY_SRC, 4)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")
    try:
        table = views.materialise(df, 4, "bucketed", "pkt_by_src")
        per = table.groupBy("_pid", "src").agg(F.count("*").alias("n"))
        both = per.alias("a").join(per.alias("b"), ["_pid", "src"]).select("src", F.col("a.n").alias("n"))
        assert sorted(map(tuple, both.collect())) == sorted(map(tuple, views.pkt_l(spark, data).groupBy("src").count().collect()))
        assert meters.exchanges(per) == meters.exchanges(both) == (0, 0)
    finally:
        spark.conf.unset("spark.sql.requireAllClusterKeysForCoPartition")
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("DROP TABLE IF EXISTS pkt_by_src")
