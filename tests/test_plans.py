"""Inference, search, planning and running, on the small tables."""

import random

import pytest
from pyspark.sql import functions as F

from keysplit.functions.splitter import keyset, shown
from keysplit.functions.terms import Div, parse, term
from keysplit.operators import audit, meters
from keysplit.operators.engine import CENTRAL_ONLY, NAIVE, OPTIMISED, SHIP_RAW, Engine, explicit, split_by
from keysplit.plans import search
from keysplit.plans.cost import CostModel, NodeStats, collect_stats
from keysplit.plans.infer import Inference
from keysplit.plans.ingest import from_sql
from keysplit.plans.nodes import Aggregate, Join, QuerySet, Select, Source
from keysplit.plans.planner import optimise
from keysplit.sources import views
from keysplit.workloads import sets
from keysplit.workloads.base import BY_DST, BY_SRC, FOUR, PAIR, SUBNET_DST, engine


def rows(df):
    return sorted(map(tuple, df.select(*sorted(df.columns)).collect()))


def test_parse(spark):
    assert parse(spark, "t div 60") == term("t", Div(60))
    assert parse(spark, "(t div 60) div 2") == term("t", Div(120))
    assert shown(frozenset({parse(spark, "src & 65520")})) == "(src & 65520)"
    assert parse(spark, "src + dst") is None and parse(spark, "rand()") is None
    assert parse(spark, "lower(url)").steps[0].kind == "opaque"


def test_sql_ingest(spark, data):
    df = views.pkt_l(spark, data)
    got = from_sql(
        spark,
        {
            "counts": "SELECT t div 365 AS tb, src, dst, count(*) AS cnt FROM pkt GROUP BY t div 365, src, dst",
            "peak": "SELECT tb, src, max(cnt) AS max_cnt FROM counts GROUP BY tb, src",
            "pairs": "SELECT a.tb, a.src, a.max_cnt AS x, b.max_cnt AS y FROM peak a JOIN peak b ON a.src = b.src AND a.tb = b.tb + 1",
            "by_count": "SELECT cnt, count(*) AS n FROM counts GROUP BY cnt",
        },
        {"pkt": (df, frozenset({"t"}))},
    )
    assert got["counts"].keys == PAIR and got["peak"].keys == BY_SRC and got["pairs"].keys == BY_SRC
    assert not got["by_count"].keys
    assert got["pairs"].suits(BY_SRC) and not got["pairs"].suits(PAIR)


@pytest.mark.parametrize("make,root", [(sets.chain, "succession"), (sets.suspicious, "suspicious"), (sets.fanout, "fanout"), (sets.subnet_jitter, "jitter"), (sets.unioned, "extremes")])
def test_every_configuration_gives_the_central_answer(spark, data, make, root):
    want = rows(engine(spark, data, make()).run(CENTRAL_ONLY).results[root])
    assert want
    for hosts in (1, 3):
        for config in (SHIP_RAW, NAIVE, OPTIMISED, split_by("four", FOUR, "partition"), split_by("pair", PAIR), split_by("src", BY_SRC), split_by("dst", BY_DST), split_by("net", SUBNET_DST, "host")):
            assert rows(engine(spark, data, make(), hosts).run(config).results[root]) == want, config.name


def test_exchanges(spark, data):
    """One split serves the whole localised chain; Spark's own plan moves the rows for each operator."""
    full = engine(spark, data, sets.chain()).run(split_by("full", BY_SRC)).results["succession"]
    full.collect()
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        own = meters.exchanges(engine(spark, data, sets.chain()).run(split_by("full", BY_SRC)).results["succession"])
        usual = meters.exchanges(engine(spark, data, sets.chain()).run(CENTRAL_ONLY).results["succession"])
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert own[0] == 1 and usual[0] >= 3


def test_audit_and_explicit(spark, data):
    df, qs = views.pkt_l(spark, data), sets.chain()
    for keys in (BY_SRC, PAIR, BY_DST, SUBNET_DST):
        r = audit.audit(qs, df, "pair_counts", keys, 8).first()
        assert r["missing"] == r["extra"] == 0
    r = audit.audit(qs, df, "pair_counts", FOUR, 8).first()
    assert r["missing"] > 0 and r["union_rows"] > r["whole_rows"]
    from keysplit.functions import splitter

    parts = explicit(QuerySet(qs["peak"]), "pkt", splitter.assign_pid(df, BY_SRC, 3), 3, "peak")
    assert rows(parts) == rows(engine(spark, data, QuerySet(qs["peak"])).run(CENTRAL_ONLY).results["peak"])


def test_planner_reasons(spark):
    i = Inference(spark, sets.chain())
    assert optimise(i, BY_DST).place == {"pair_counts": "partition", "peak": "root", "succession": "root"}
    assert "cuts through" in dict((n, w) for n, _, w in optimise(i, FOUR).reasons)["pair_counts"]
    two = Inference(spark, sets.subnet_jitter())
    assert optimise(two, SUBNET_DST, clone_shared_merge=False).place["subnet"] == "root"
    assert optimise(two, SUBNET_DST).place["subnet"] == "partition"


def test_lineage_rules(spark):
    s = sets.stream()
    a = Aggregate("a", s, {"src": "src", "dst": "dst"}, {"n": ("count", "*")})
    b = Aggregate("b", s, {"src": "src", "dst": "dst"}, {"m": ("count", "*")})
    outer = Join("o", a, b, (("src", "src"), ("dst", "dst")), "left", None, {"src": "l.src", "other": "r.dst", "dst": "coalesce(l.dst, r.dst)", "m": "r.m"})
    top = QuerySet(Aggregate("t", outer, {"other": "other"}, {"c": ("count", "*")}), Aggregate("u", outer, {"dst": "dst", "m": "m"}, {"c": ("count", "*")}))
    i = Inference(spark, top)
    assert not i.keys(top["t"]) and i.keys(top["u"]) == BY_DST
    crossed = QuerySet(Join("x", a, b, (("src", "dst"),), columns={"src": "l.src"}))
    assert not Inference(spark, crossed).keys(crossed["x"])
    assert Inference(spark, crossed, per_stream=True).keys(crossed["x"]) == BY_SRC
    timed = QuerySet(Aggregate("a", s, {"tb": "t div 60"}, {"n": ("count", "*")}))
    assert not Inference(spark, timed).keys(timed["a"])
    assert Inference(spark, timed, keep_temporal=True).keys(timed["a"]) == keyset(term("t", Div(60)))


def test_search_equals_exhaustive_on_random_sets(spark):
    rng = random.Random(5)
    for _ in range(6):
        s = Source("pkt", sets.PKT_L, frozenset({"t"}), 64)
        nodes, stats = [], {"pkt": NodeStats(10_000, 10_000, 64)}
        for k in range(5):
            below = rng.choice([s, *[n for n in nodes if isinstance(n, Aggregate)]])
            cols = [c for c in ("src", "dst", "sport") if isinstance(below, Source) or c in below.keys]
            keys = rng.sample(cols, rng.randint(1, len(cols)))
            n = Aggregate(f"q{k}", below, {c: c for c in keys}, {"n": ("count", "*")})
            nodes.append(n)
            base = stats[below.name].rows_out
            stats[n.name] = NodeStats(base, max(1, base // rng.randint(1, 20)), 8 * (len(keys) + 1))
        model = CostModel(Inference(spark, QuerySet(*nodes)), stats)
        assert search.levelwise(model, False, False).cost == search.exhaustive(model).cost
        assert search.levelwise(model).cost >= search.exhaustive(model).cost


def test_shapes(spark, data):
    """Round robin grows with hosts, a compatible split stays flat at its result's size."""
    loads = {}
    for hosts in (1, 4):
        e = engine(spark, data, sets.suspicious(), hosts, move=False)
        for c in (NAIVE, OPTIMISED, split_by("four", FOUR)):
            loads[c.name, hosts] = meters.network_load(e.run(c)).first()["all_rows"]
    assert loads["naive", 4] > 1.5 * loads["naive", 1] and loads["naive", 4] > loads["optimised", 4] > loads["four", 4]
    assert loads["four", 4] == loads["four", 1]


def test_edges(spark):
    """Empty input, null keys, duplicates, more partitions than keys, one host."""
    schema = "seq long, t long, src long, dst long, sport long, dport long, flags long, len long"
    some = [(k, k % 3, None if k % 4 == 0 else k % 3, 1, 0, 0, 1, 5) for k in range(40)] * 2
    for data in ([], some):
        df = spark.createDataFrame(data, schema)
        want = None
        for config in (CENTRAL_ONLY, NAIVE, OPTIMISED, split_by("src", BY_SRC), split_by("pair", PAIR, hash="portable")):
            e = Engine(Inference(spark, sets.chain()), {"pkt": df}, hosts=1 if config is NAIVE else 5)
            got = sorted(map(str, e.run(config).results["succession"].collect()))
            want = got if want is None else want
            assert got == want


def test_search_of_fifty_queries_ends(spark):
    import time

    qs = sets.large()
    stats = {n.name: NodeStats(1_000_000, 1_000_000 if n.name == "pkt" else 100_000 // (1 + k), 32) for k, n in enumerate(qs.nodes)}
    model = CostModel(Inference(spark, qs), stats)
    began = time.time()
    found = search.levelwise(model)
    assert len({k for _, _, k, _ in found.trace}) == len(found.trace) < 1000
    assert search.fold_all(model.inference) in {k for _, _, k, _ in found.trace}
    assert time.time() - began < 60
    small = CostModel(Inference(spark, sets.chain()), {n.name: NodeStats(1000, 1000 // (1 + k), 32) for k, n in enumerate(sets.chain().nodes)})
    for flags in ({}, {"seed_leaves": False, "grow_adjacent": False}):
        assert search.levelwise(small, **flags).keys == search.levelwise(small, every_group=True, **flags).keys


NEGATIVE = "seq long, t long, src long, dst long, sport long, dport long, flags long, len long"


def _numbers(spark):
    """Sources and destinations on both sides of zero, not declared unsigned."""
    rng = random.Random(5)
    rows = [(k, k % 7, rng.randint(-70, 70), rng.randint(-9, 9), rng.randint(-3, 3), k % 2, 1, k % 50) for k in range(900)]
    return spark.createDataFrame(rows, NEGATIVE).cache()


def test_inferred_splits_hold_on_negative_numbers(spark):
    """Every inferred key set, and every single term of it, gives the central answer on data."""
    df, rng = _numbers(spark), random.Random(9)
    steps = ["{} & -16", "{} & 12", "{} div 5", "shiftright({}, 3)", "{} % 6", "pmod({}, 6)", "{} + 7", "{} - 50", "({} + 3) div 4", "(shiftright({}, 1)) div 3", "({} % 12) div 2", "{}"]
    source = Source("pkt", sets.PKT_L, frozenset({"t"}), 64)
    for _ in range(12):
        a, b, c = (rng.choice(steps).format(x) for x in ("src", "dst", "src"))
        one = Aggregate("one", source, {"a": a, "b": b}, {"n": ("count", "*")})
        two = Aggregate("two", one, {"c": "a & -4", "b": "b"}, {"n": ("sum", "n")})
        other = Aggregate("other", source, {"a": c}, {"m": ("count", "*")})
        qs = QuerySet(two, Join("both", one, other, (("a", "a"),), columns={"a": "l.a", "b": "l.b", "n": "l.n", "m": "r.m"}))
        inference = Inference(spark, qs)
        for root in ("two", "both"):
            for keys in [inference.keys(qs[root]), *(frozenset({t}) for t in inference.keys(qs[root]))]:
                if keys:
                    got = Engine(inference, {"pkt": df}, 2, 4).run(split_by("x", keys)).results[root]
                    assert rows(got) == rows(Engine(inference, {"pkt": df}).run(CENTRAL_ONLY).results[root]), (a, b, c, shown(keys))
                    r = audit.audit(QuerySet(qs[root]), df, root, keys, 8).first()
                    if inference.localised(keys)[root]:
                        assert r["missing"] == r["extra"] == 0, (a, b, c, shown(keys))


def test_shifted_keys_suit_no_split(spark, data):
    i = Inference(spark, sets.shifted())
    assert not i.keys(i.qs["neighbours"]) and i.keys(i.qs["a"]) == BY_SRC
    assert not i.localised(BY_SRC)["neighbours"]
    renamed = Select("moved", sets.stream(), {"later": "src + 1", "src": "src"})
    a, b = Aggregate("a", renamed, {"later": "later"}, {"n": ("count", "*")}), Aggregate("b", renamed, {"src": "src"}, {"m": ("count", "*")})
    assert not Inference(spark, QuerySet(j := Join("j", a, b, (("later", "src"),), columns={"n": "l.n"}))).keys(j)


def test_aggregates_may_call_functions(spark):
    df = _numbers(spark)
    qs = QuerySet(Aggregate("g", Source("pkt", sets.PKT_L), {"dst": "dst"}, {"s": ("sum", "abs(src)"), "lo": ("min", "least(src, len)"), "same": ("max", "dst")}))
    want = rows(df.selectExpr("dst", "abs(src) AS x", "least(src, len) AS y").groupBy("dst").agg(F.max("dst").alias("same"), F.min("y").alias("lo"), F.sum("x").alias("s")))
    for config in (CENTRAL_ONLY, NAIVE, OPTIMISED, split_by("dst", BY_DST)):
        assert rows(Engine(Inference(spark, qs), {"pkt": df}).run(config).results["g"]) == want


def test_heavy_keys_inside_the_engine(spark, data):
    odd = views.pkt_l(spark, data).withColumn("src", F.when(F.col("src") % 3 > 0, 1).otherwise(F.col("src")))
    for make, root, keys in ((sets.chain, "succession", BY_SRC), (sets.subnet_jitter, "jitter", BY_SRC), (sets.fanout, "fanout", PAIR), (sets.flows, "flows", BY_SRC)):
        e = Engine(Inference(spark, make()), {"pkt": odd})
        want = rows(e.run(CENTRAL_ONLY).results[root])
        for partials in ("off", "host"):
            run = e.run(split_by("heavy", keys, partials, heavy=1.0))
            assert want and rows(run.results[root]) == want
        assert all("_hid" in df.columns for _, df in run.shipped)


def test_dimensions(spark, data):
    """Each partition has a dimension whole, so only joins that keep the stream's side run inside."""
    e = engine(spark, data, sets.nations())
    assert optimise(e.inference, BY_SRC, "partition").place == {"per_src": "partition", "named": "partition", "by_nation": "partials"}
    plan = e.run(split_by("src", BY_SRC, "partition")).results["by_nation"]._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" in plan
    dims = Source("suppliers", ("s_suppkey", "n_name"), static=True)
    for how, ok in (("left", True), ("semi", True), ("anti", True), ("right", False), ("full", False)):
        j = Join("j", sets.stream(), dims, (("src", "s_suppkey"),), how, columns={"src": "l.src"})
        assert (optimise(Inference(spark, QuerySet(j)), BY_SRC).place["j"] == "partition") is ok


def test_moments_of_large_numbers(spark):
    """A mean of a thousand million and a spread of one: sums of squares would lose it."""
    df = spark.createDataFrame([(k, 0, k % 5, k % 2, 0, 0, 1, 1_000_000_000 + k % 3) for k in range(600)], NEGATIVE)
    qs = QuerySet(Aggregate("g", Source("pkt", sets.PKT_L), {"dst": "dst"}, {"v": ("var_pop", "len"), "c": ("covar_pop", "len|src"), "none": ("var_pop", "case when len < 0 then len end")}))
    want = {r["dst"]: r for r in df.groupBy("dst").agg(F.var_pop("len").alias("v"), F.covar_pop("len", "src").alias("c")).collect()}
    for config in (CENTRAL_ONLY, NAIVE, OPTIMISED):
        for r in Engine(Inference(spark, qs), {"pkt": df}).run(config).results["g"].collect():
            assert abs(r["v"] - want[r["dst"]]["v"]) < 1e-6 and abs(r["c"] - want[r["dst"]]["c"]) < 1e-6 and r["none"] is None


def test_distinct_values_beside_other_aggregates(spark):
    df = _numbers(spark)
    qs = QuerySet(Aggregate("g", Source("pkt", sets.PKT_L), {"sport": "sport"}, {"d": ("count_distinct", "src"), "all": ("collect_set", "src"), "n": ("count", "*"), "m": ("avg", "len")}))
    got = {c.name: rows(Engine(Inference(spark, qs), {"pkt": df}).run(c).results["g"]) for c in (CENTRAL_ONLY, NAIVE, OPTIMISED)}
    assert got["naive"] == got["optimised"] == got["central"] and got["central"]
    two = QuerySet(Aggregate("g", Source("pkt", sets.PKT_L), {"sport": "sport"}, {"d": ("count_distinct", "src"), "e": ("count_distinct", "dst")}))
    assert optimise(Inference(spark, two), frozenset(), "partition").place["g"] == "root"


def test_sampled_and_sketched_statistics(spark, data):
    e = engine(spark, data, sets.chain())
    exact, sketched, sampled = collect_stats(e), collect_stats(e, approx=True), collect_stats(e, sample=0.5)
    for name in ("pair_counts", "peak"):
        assert abs(sketched[name].rows_out - exact[name].rows_out) <= 0.1 * exact[name].rows_out
    assert abs(sampled["pkt"].rows_out - exact["pkt"].rows_out) <= 0.1 * exact["pkt"].rows_out


def test_asof_edges(spark):
    from keysplit.operators import asof

    left = spark.createDataFrame([(1, 5, "a"), (1, 1, "b"), (None, 5, "c"), (2, 5, "d"), (1, None, "e")], "k int, at int, x string")
    right = spark.createDataFrame([(1, 2, "p"), (1, 5, "q"), (1, 9, "r"), (None, 1, "s"), (1, None, "u")], "k int, at int, y string")
    got = {r["x"]: r["y"] for r in asof.join(left, right, ("k",), "at", {"y": "y"}).collect()}
    assert got == {"a": "q", "b": None, "c": None, "d": None, "e": None}
    assert asof.join(left.limit(0), right, ("k",), "at", {"y": "y"}).count() == 0


def test_shuffled_bytes(spark, data):
    full = meters.shuffled(engine(spark, data, sets.chain()).run(split_by("full", BY_SRC)).results["succession"])
    assert full[0] > 0 and full[1] >= views.pkt_l(spark, data).count()


def test_streams_have_splits_of_their_own(spark):
    parts = search.streams(sets.mixed())
    assert {r for r in parts} == {("pkt",), ("pkt_e",), ("orders",), ("conversations",), ("documents",)}
    assert sum(len(p.queries) for p in parts.values()) == 50
    joined = QuerySet(Join("j", Aggregate("a", Source("x", ("k",)), {"k": "k"}, {"n": ("count", "*")}), Aggregate("b", Source("y", ("k",)), {"k": "k"}, {"n": ("count", "*")}), (("k", "k"),), columns={"k": "l.k"}))
    assert list(search.streams(joined)) == [("x", "y")]


def test_loads_of_all_host_counts_at_once(spark, data):
    """The short way equals a run for each host count."""
    from keysplit.workloads import queries

    for make, configs in ((sets.suspicious, queries._W1), (sets.chain, queries._W3)):
        slow = queries._loads(spark, data, make, configs, (1, 3))
        fast = queries._all_loads(spark, data, make, configs, (1, 3))
        assert rows(slow) == rows(fast) and slow.count() == 2 * len(configs)
    with pytest.raises(ValueError):
        meters.round_robin_partials(views.pkt_l(spark, data), {"src": "src"}, "seq", (5, 7, 9))
    e = engine(spark, data, sets.chain(), hosts=4, move=False)
    with pytest.raises(ValueError):
        meters.over_hosts(e.run(split_by("full", BY_SRC)), 8, (3,))
