"""The front for users, heavy keys, and user aggregates."""

from pyspark.sql import functions as F

from keysplit.api import Advisor
from keysplit.functions.splitter import Capability
from keysplit.operators import decompose, skew
from keysplit.operators.engine import CENTRAL_ONLY, NAIVE, Engine
from keysplit.plans.infer import Inference
from keysplit.plans.nodes import Aggregate, QuerySet
from keysplit.sources import views
from keysplit.workloads import sets
from keysplit.workloads.base import BY_DST, BY_SRC


def test_advisor(spark, data):
    a = Advisor(spark, sets.chain(), {"pkt": views.pkt_l(spark, data)})
    assert a.analyze()["pair_counts"] == "(dst, src)"
    assert a.recommend().keys == BY_SRC
    assert a.recommend(capability=Capability(attrs=frozenset({"dst"}))).keys == BY_DST
    assert [p for _, p, _ in a.explain()] == ["partition"] * 3
    assert a.run().results["succession"].count() == a.run(CENTRAL_ONLY).results["succession"].count() > 0
    r = a.audit("succession").first()
    assert r["missing"] == r["extra"] == 0 and r["whole_rows"] > 0


def test_heavy_keys_with_one_key_for_all(spark):
    df = spark.createDataFrame([(k, k, 7 if k % 10 else None if k % 20 else k, 1, 0, 0, 1, k) for k in range(500)], "seq long, t long, src long, dst long, sport long, dport long, flags long, len long")
    split = skew.split(df, BY_SRC, 8)
    per = {r["_pid"]: r["count"] for r in split.groupBy("_pid").count().collect()}
    assert max(per.values()) < 2 * 500 / 8
    got = skew.aggregate(split, {"src": "src"}, {"n": ("count", "*"), "s": ("sum", "len")}, 8)
    want = df.groupBy("src").agg(F.count("*").alias("n"), F.sum("len").alias("s"))
    assert sorted(map(str, got.collect())) == sorted(map(str, want.collect()))


def test_user_aggregate(spark, data):
    decompose.register("len_range", lambda e: {"lo": F.min(F.expr(e)), "hi": F.max(F.expr(e))}, {"lo": F.min, "hi": F.max}, lambda p: p["hi"] - p["lo"])
    qs = QuerySet(Aggregate("g", sets.stream(), {"dst": "dst"}, {"spread": ("len_range", "len"), "mid": ("median", "len")}))
    e = Engine(Inference(spark, qs), {"pkt": views.pkt_l(spark, data)})
    assert e.run(NAIVE).plan.place["g"] == "root"  # a median has no partial form
    one = QuerySet(Aggregate("g", sets.stream(), {"dst": "dst"}, {"spread": ("len_range", "len")}))
    run = Engine(Inference(spark, one), {"pkt": views.pkt_l(spark, data)}).run(NAIVE)
    assert run.plan.place["g"] == "partials"
    assert sorted(r["spread"] for r in run.results["g"].collect()) == sorted(r["s"] for r in views.pkt_l(spark, data).groupBy("dst").agg((F.max("len") - F.min("len")).alias("s")).collect())


def test_arrow_aggregate(spark, data):
    from keysplit.functions import splitter
    from keysplit.operators import arrow_agg

    rows = [(k, k % 3, None if k % 50 == 0 else k % 4, 1 if k % 2 else None, 0, 0, 1, None if k % 7 == 0 else k % 90 - 40) for k in range(5000)]
    df = spark.createDataFrame(rows, "seq long, t long, src long, dst long, sport long, dport long, flags long, len long").repartition(5)
    want = {}
    for r in rows:
        want.setdefault((r[2], r[3]), set()).add(r[7])
    want = {k: (sorted(x for x in v if x is not None) or [None])[-2:] for k, v in want.items()}
    want = {k: v[0] if len(v) == 2 else None for k, v in want.items()}
    got = arrow_agg.aggregate(df, {"src": "src", "dst": "dst"}, "second", sets.SECOND_LARGEST)
    assert {(r["src"], r["dst"]): r["second"] for r in got.collect()} == want and got.count() == len(want)
    placed = splitter.moved(splitter.assign_pid(df, BY_SRC, 4), 4)
    inside = arrow_agg.aggregate(placed, {"src": "src", "dst": "dst"}, "second", sets.SECOND_LARGEST, local=(splitter.PID,))
    assert {(r["src"], r["dst"]): r["second"] for r in inside.collect()} == want
    assert "Exchange hashpartitioning" not in inside._jdf.queryExecution().executedPlan().toString()
    assert arrow_agg.aggregate(df.limit(0), {"src": "src"}, "second", sets.SECOND_LARGEST).count() == 0
    assert arrow_agg.aggregate(df, {}, "second", sets.SECOND_LARGEST).collect()[0]["second"] == 48


def test_generators_and_limits(spark, data):
    from keysplit.functions.terms import parse
    from keysplit.plans.planner import optimise

    assert parse(spark, "explode(sequence(1, src))") is None and parse(spark, "uuid()") is None
    i = Inference(spark, sets.panes())
    assert optimise(i, BY_SRC).place == {"panes": "partition", "windows": "partition", "sliding": "partition"}
    a = Advisor(spark, sets.chain(), {"pkt": views.pkt_l(spark, data)}, capability=Capability(attrs=frozenset({"dst"}), max_parts=3))
    assert a.engine.m == 3 and a.recommend().keys == BY_DST
    assert a.run().results["succession"].count() == a.run(CENTRAL_ONLY).results["succession"].count()
