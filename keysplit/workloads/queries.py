"""Queries by name, each with the SQL it must equal (or the literal rows an analysis must give)."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keysplit.functions import splitter
from keysplit.functions.splitter import Capability, restrict, shown
from keysplit.functions.terms import Div, Mask, Mod, Offset, Opaque, Prefix, Trunc, term
from keysplit.operators import arrow_agg, asof, audit, meters, skew
from keysplit.operators.engine import CENTRAL_ONLY, SHIP_RAW, Engine
from keysplit.plans import search
from keysplit.plans.cost import CostModel, collect_many, collect_stats, plan_partitioning
from keysplit.plans.infer import Inference
from keysplit.plans.nodes import Aggregate, Generate, Join, QuerySet, Select, SetOp, TopK, Union, Windowed
from keysplit.plans.planner import optimise
from keysplit.plans.reconcile import reconcile
from keysplit.sources import views

from . import sets, sql
from .base import BY_DST, BY_SRC, DPORT, DST, FOUR, NAIVE, NET, OPTIMISED, PAIR, SPORT, SRC, SUBNET_DST, Config, answer, engine, frame, split_by

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLE[name] = oracle
        return f

    return put


def workload(name: str, qs: Callable[[], QuerySet], config: Config, oracle: str, root: str | None = None, view: str = "l") -> None:
    """A workload's answer under one configuration."""
    query(name, oracle)(lambda spark, sf_dir: answer(spark, sf_dir, qs(), config, root, view))


FULL = split_by("full", BY_SRC)
BY_FOUR = split_by("four", FOUR)

# -- the experiments

workload("w0_pair_bytes", sets.pair_bytes, split_by("pair", PAIR), sql.on_e("SELECT t // 86400 AS tb, src, dst, CAST(sum(len) AS BIGINT) AS total_len FROM pkt GROUP BY ALL"), view="e")
_SIDE = "{0}s AS (SELECT t // 86400 AS tb, src, sum(len) AS n FROM pkt WHERE dst = '{0}' GROUP BY ALL)"
_BOTH = sql.on_e("SELECT a.tb, a.src, CAST(a.n + b.n AS BIGINT) AS both_len FROM clicks a JOIN purchases b ON a.tb = b.tb AND a.src = b.src", _SIDE.format("click"), _SIDE.format("purchase"))
workload("w0_stream_join", sets.stream_join, FULL, _BOTH, view="e")
workload("w1_join_naive", sets.stream_join, NAIVE, _BOTH, view="e")
workload("w1_join_partitioned", sets.stream_join, FULL, _BOTH, view="e")
workload("w0_flow_summary", sets.flows, BY_FOUR, sql.on_l(sql.FLOWS))
for _name, _config in (("central", CENTRAL_ONLY), ("ship_raw", SHIP_RAW), ("naive", NAIVE), ("optimised", OPTIMISED), ("partitioned", BY_FOUR)):
    workload(f"w1_suspicious_{_name}", sets.suspicious, _config, sql.on_l(sql.SUSPICIOUS))
for _name, _config in (("naive", NAIVE), ("subopt", split_by("subopt", FOUR, "partition")), ("opt", split_by("opt", SUBNET_DST)), ("opt_join_central", split_by("opt", SUBNET_DST, force_central=("jitter",)))):
    workload(f"w2_subnet_{_name}", sets.subnet_jitter, _config, sql.on_l(sql.SUBNET), "subnet")
    workload(f"w2_jitter_{_name}", sets.subnet_jitter, _config, sql.on_l(sql.JITTER, sql.RANKED), "jitter")
for _name, _config in (("naive", NAIVE), ("optimised", OPTIMISED), ("partial", split_by("partial", PAIR)), ("full", FULL)):
    workload(f"w3_pair_counts_{_name}", sets.chain, _config, sql.on_l("SELECT * FROM counts", sql.COUNTS), "pair_counts")
    workload(f"w3_peak_{_name}", sets.chain, _config, sql.on_l("SELECT * FROM peak", sql.COUNTS, sql.PEAK), "peak")
    workload(f"w3_succession_{_name}", sets.chain, _config, sql.on_l(sql.SUCCESSION, sql.COUNTS, sql.PEAK))
_THREE = frozenset({SRC, SPORT, DPORT})
for _name, _config in (("naive", NAIVE), ("dst", split_by("dst", BY_DST)), ("ports", split_by("ports", _THREE))):
    workload(f"w2d_by_dst_{_name}", sets.conflicting, _config, sql.on_l(sql.BY_DST), "by_dst")
    workload(f"w2d_jitter_{_name}", sets.conflicting, _config, sql.on_l(sql.JITTER_D, sql.RANKED_D), "jitter")
workload("w3_dst_only", sets.chain, split_by("dst", BY_DST), sql.on_l(sql.SUCCESSION, sql.COUNTS, sql.PEAK))
workload("w4_conn", sets.fanout, split_by("pair", PAIR), sql.on_l(sql.CONN), "conn")
workload("w4_fanout", sets.fanout, split_by("pair", PAIR), sql.on_l(sql.FANOUT))
workload("plan_agnostic", sets.chain, CENTRAL_ONLY, sql.on_l(sql.SUCCESSION, sql.COUNTS, sql.PEAK))
workload("agg_local", sets.flows, BY_FOUR, sql.on_l(sql.FLOWS))
workload("agg_sub_super", sets.flows, NAIVE, sql.on_l(sql.FLOWS))
workload("agg_host_combine", sets.flows, OPTIMISED, sql.on_l(sql.FLOWS))
workload("join_local", sets.chain, FULL, sql.on_l(sql.SUCCESSION, sql.COUNTS, sql.PEAK))


@query("w5_sub", sql.on_l("SELECT seq % 8 AS pid, t, src, dst, sport, count(*) AS cnt FROM pkt GROUP BY ALL"))
def w5_sub(spark, sf_dir):
    part = engine(spark, sf_dir, sets.port_counts()).run(NAIVE).shipped[0][1]
    return part.select(F.col("_pid").cast("long").alias("pid"), "t", "src", "dst", "sport", F.col("cnt__v").alias("cnt"))


workload("w5_super", sets.port_counts, NAIVE, sql.on_l("SELECT t, src, dst, sport, count(*) AS cnt FROM pkt GROUP BY ALL"))

# -- operators under a split


def _node(name: str, make: Callable[[object], object], config: Config, oracle: str) -> None:
    workload(name, lambda: QuerySet(make(sets.stream())), config, oracle)


_S = {"src": "src", "dst": "dst", "t": "t", "len": "len"}
_NARROW = "SELECT src, dst, t, len FROM pkt"


def _side(s, name: str, where: str, keys: tuple[str, ...] = ("src", "dst")):
    return Aggregate(name, s, {k: k for k in keys}, {f"{name}_n": ("count", "*")}, where=where)


def _pairs_sql(name: str, where: str, keys: str = "src, dst") -> str:
    return f"{name} AS (SELECT {keys}, count(*) AS {name}_n FROM pkt WHERE {where} GROUP BY ALL)"


_A, _B = "t < 1200 AND len > 25", "t >= 1200 AND len > 40"


def _join(how: str, columns: dict[str, str], residual: str | None = None):
    return lambda s: Join("j", _side(s, "a", _A), _side(s, "b", _B), (("src", "src"), ("dst", "dst")), how, residual, columns)


_KEYS = {"src": "coalesce(l.src, r.src)", "dst": "coalesce(l.dst, r.dst)", "a_n": "l.a_n", "b_n": "r.b_n"}
_AB = [_pairs_sql("a", _A), _pairs_sql("b", _B)]
for _how in ("left", "right", "full"):
    _node(f"join_{_how}_local", _join(_how, _KEYS), split_by("pair", PAIR), sql.on_l(f"SELECT coalesce(a.src, b.src) AS src, coalesce(a.dst, b.dst) AS dst, a_n, b_n FROM a {_how.upper()} JOIN b ON a.src = b.src AND a.dst = b.dst", *_AB))
for _how, _word in (("semi", "EXISTS"), ("anti", "NOT EXISTS")):
    _node(f"join_{_how}_local", _join(_how, {"src": "l.src", "dst": "l.dst", "a_n": "l.a_n"}), split_by("pair", PAIR), sql.on_l(f"SELECT src, dst, a_n FROM a WHERE {_word} (SELECT 1 FROM b WHERE a.src = b.src AND a.dst = b.dst)", *_AB))
_node("join_residual", _join("inner", {"src": "l.src", "dst": "l.dst", "a_n": "l.a_n", "b_n": "r.b_n"}, "l.a_n > r.b_n"), split_by("pair", PAIR), sql.on_l("SELECT a.src, a.dst, a_n, b_n FROM a JOIN b ON a.src = b.src AND a.dst = b.dst AND a_n > b_n", *_AB))
_node(
    "join_unmatched_parts",
    lambda s: Join("j", _side(s, "a", "src < 4", ("src",)), _side(s, "b", "src >= 3", ("src",)), (("src", "src"),), "full", None, {"src": "coalesce(l.src, r.src)", "a_n": "l.a_n", "b_n": "r.b_n"}),
    FULL,
    sql.on_l("SELECT coalesce(a.src, b.src) AS src, a_n, b_n FROM a FULL JOIN b ON a.src = b.src", _pairs_sql("a", "src < 4", "src"), _pairs_sql("b", "src >= 3", "src")),
)
_node(
    "join_reverse_pair",
    lambda s: Join("j", _side(s, "a", _A), _side(s, "b", _B), (("src", "dst"), ("dst", "src")), "inner", None, {"src": "l.src", "dst": "l.dst", "a_n": "l.a_n", "b_n": "r.b_n"}),
    FULL,
    sql.on_l("SELECT a.src, a.dst, a_n, b_n FROM a JOIN b ON a.src = b.dst AND a.dst = b.src", *_AB),
)
_node(
    "join_range_central",
    lambda s: Join("j", _side(s, "a", "t < 60", ("dst", "t")), _side(s, "b", "t < 60 AND len > 48", ("dst", "t")), (("dst", "dst"),), "inner", "r.t BETWEEN l.t + 1 AND l.t + 3", {"dst": "l.dst", "t": "l.t", "t_next": "r.t", "a_n": "l.a_n", "b_n": "r.b_n"}),
    FULL,
    sql.on_l("SELECT a.dst, a.t, b.t AS t_next, a_n, b_n FROM a JOIN b ON a.dst = b.dst AND b.t BETWEEN a.t + 1 AND a.t + 3", _pairs_sql("a", "t < 60", "dst, t"), _pairs_sql("b", "t < 60 AND len > 48", "dst, t")),
)


def _three(s):
    first = Join("ab", _side(s, "a", _A), _side(s, "b", _B), (("src", "src"), ("dst", "dst")), columns={"src": "l.src", "dst": "l.dst", "a_n": "l.a_n", "b_n": "r.b_n"})
    return Join("abc", first, _side(s, "c", "len > 10", ("src",)), (("src", "src"),), columns={"src": "l.src", "dst": "l.dst", "a_n": "l.a_n", "b_n": "l.b_n", "c_n": "r.c_n"})


_node("join_three_way", _three, FULL, sql.on_l("SELECT a.src, a.dst, a_n, b_n, c_n FROM a JOIN b ON a.src = b.src AND a.dst = b.dst JOIN c ON a.src = c.src", *_AB, _pairs_sql("c", "len > 10", "src")))
_node("select_project_local", lambda s: Select("p", s, {"src": "src", "net": f"src & {sets.SUBNET}", "twice": "len * 2"}, "len > 45 AND dport = 1"), FULL, sql.on_l("SELECT src, src & 65520 AS net, len * 2 AS twice FROM pkt WHERE len > 45 AND dport = 1"))
workload("union_local", sets.unioned, split_by("pair", PAIR), sql.on_l("SELECT src, dst, count(*) AS n, CAST(sum(len) AS BIGINT) AS n_bytes FROM pkt WHERE len < 10 OR len > 40 GROUP BY ALL"))
_node("distinct_local", lambda s: Aggregate("d", s, {"src": "src", "dst": "dst", "sport": "sport"}, {"n": ("count", "*")}), split_by("pair", PAIR), sql.on_l("SELECT src, dst, sport, count(*) AS n FROM pkt GROUP BY ALL"))
_node("global_agg_split", lambda s: Aggregate("g", s, {"tb": "t div 365"}, {"n": ("count", "*"), "n_bytes": ("sum", "len"), "top": ("max", "len")}), OPTIMISED, sql.on_l("SELECT t // 365 AS tb, count(*) AS n, CAST(sum(len) AS BIGINT) AS n_bytes, max(len) AS top FROM pkt GROUP BY ALL"))
_node("grouping_sets_split", lambda s: Aggregate("g", s, {"src": "src", "dst": "dst", "sport": "sport"}, {"n": ("count", "*")}, sets=(("src", "dst"), ("src", "sport"), ("src",))), FULL, sql.on_l("SELECT src, dst, sport, count(*) AS n FROM pkt GROUP BY GROUPING SETS ((src, dst), (src, sport), (src))"))
for _kind in ("intersect", "except"):
    _node(f"{_kind}_local", lambda s, k=_kind: SetOp("o", k, Select("x", s, {"src": "src", "dst": "dst"}, "len > 49 AND t < 900"), Select("y", s, {"src": "src", "dst": "dst"}, "len > 49 AND t >= 900")), FULL, sql.on_l(f"SELECT src, dst FROM pkt WHERE len > 49 AND t < 900 {_kind.upper()} SELECT src, dst FROM pkt WHERE len > 49 AND t >= 900"))
_node(
    "window_lag_local",
    lambda s: Select("w2", Windowed("w", Select("w0", s, {c: c for c in sets.PKT_L}), ("src", "dst"), ("t", "seq", "len", "sport", "dport", "flags"), {"before": "lag(t)", "place": "rank()"}), {"src": "src", "dst": "dst", "t": "t", "len": "len", "gap": "t - before", "place": "place"}),
    FULL,
    sql.on_l("SELECT src, dst, t, len, t - lag(t) OVER w AS gap, CAST(rank() OVER w AS INTEGER) AS place FROM pkt WINDOW w AS (PARTITION BY src, dst ORDER BY t, seq, len, sport, dport, flags)"),
)
_node("topk_two_phase", lambda s: TopK("k", Select("x", s, _S | {"seq": "seq", "sport": "sport", "dport": "dport"}), ("len desc", "t desc", "seq desc", "src", "dst", "sport", "dport"), 25), NAIVE, sql.on_l("SELECT src, dst, t, len, seq, sport, dport FROM pkt ORDER BY len DESC, t DESC, seq DESC, src, dst, sport, dport LIMIT 25"))


@query("sliding_by_panes", sql.on_l("SELECT p + off AS w, src, CAST(sum(n) AS BIGINT) AS n_bytes FROM (SELECT t // 90 AS p, src, sum(len) AS n FROM pkt GROUP BY ALL), range(4) r(off) GROUP BY ALL"))
def sliding_by_panes(spark, sf_dir):
    """Windows of four panes, one pane apart: each pane is summed once and counted to the windows it is in, all inside partitions."""
    return answer(spark, sf_dir, sets.panes(), FULL)


workload("enrich_dim", sets.nations, FULL, sql.on_l("SELECT n_name AS nation, CAST(count(*) AS BIGINT) AS n, CAST(sum(len) AS BIGINT) AS n_bytes FROM pkt JOIN supplier ON src = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY ALL"))
workload("generate_local", lambda: QuerySet(Aggregate("bits", Generate("each", sets.stream(), {"src": "src", "dst": "dst"}, "explode(sequence(0L, len % 3))", "k"), {"src": "src", "k": "k"}, {"n": ("count", "*")})), FULL, sql.on_l("SELECT src, k, count(*) AS n FROM (SELECT src, unnest(range(0, len % 3 + 1)) AS k FROM pkt) GROUP BY ALL"))
workload("join_shifted_central", sets.shifted, FULL, sql.on_l("SELECT a.src, b.dst, a_n, b_n FROM a JOIN b ON a.src = b.src + 1", _pairs_sql("a", "len > 25", "src"), _pairs_sql("b", "len > 40")))
workload("mask_negative_local", sets.masked, split_by("high", frozenset({term("src", Offset(-50), Mask(-16))})), sql.on_l("SELECT (src - 50) & -16 AS high, count(*) AS n, CAST(sum(len) AS BIGINT) AS n_bytes FROM pkt GROUP BY ALL"))


@query("join_asof", sql.on_l("SELECT l.src, l.t, l.seq, max(r.t) AS t_before FROM (SELECT * FROM pkt WHERE dst = 1) l LEFT JOIN (SELECT * FROM pkt WHERE dst = 2) r ON l.src = r.src AND r.t <= l.t GROUP BY l.src, l.t, l.seq, l.sport, l.dport, l.flags, l.len"))
def join_asof(spark, sf_dir):
    """Each packet to destination 1 with the newest one from the same source to destination 2 that was not later."""
    p = views.pkt_l(spark, sf_dir)
    right = p.filter("dst = 2").select("src", "t")
    left = p.filter("dst = 1").select("src", "t", "seq", "sport", "dport", "flags", "len").distinct()
    return asof.join(left, right, ("src",), "t", {"t_before": "t"}).select("src", "t", "seq", "t_before")


@query("agg_pivot", sql.on_l("SELECT src, count(*) FILTER (WHERE dst = 1) AS d1, count(*) FILTER (WHERE dst = 4) AS d4, count(*) FILTER (WHERE dst = 7) AS d7 FROM pkt GROUP BY src"))
def agg_pivot(spark, sf_dir):
    """Destinations as columns, inside partitions; their values are given, so that no scan looks for them."""
    df = splitter.moved(splitter.assign_pid(views.pkt_l(spark, sf_dir).select("src", "dst"), BY_SRC, 8), 8)
    wide = df.groupBy("_pid", "src").pivot("dst", [1, 4, 7]).agg(F.count(F.lit(1)))
    return wide.select("src", *[F.coalesce(F.col(str(d)), F.lit(0)).alias(f"d{d}") for d in (1, 4, 7)])


_ODD_SRC = "odd AS (SELECT t, CASE WHEN src % 3 = 0 THEN 3 ELSE src END AS src, dst FROM pkt)"


@query("skewed_chain", sql.on_l(sql.SUCCESSION, _ODD_SRC, sql.COUNTS.replace("FROM pkt", "FROM odd"), sql.PEAK))
def skewed_chain(spark, sf_dir):
    """The chain when one source sends a third of all packets: its rows are spread, all others stay in partitions."""
    qs = sets.chain()
    odd = views.pkt_l(spark, sf_dir).withColumn("src", F.when(F.col("src") % 3 == 0, 3).otherwise(F.col("src")).cast("long"))
    e = Engine(Inference(spark, qs), {"pkt": odd}, per_host=None)
    return e.run(split_by("full", BY_SRC, heavy=1.0)).results["succession"]


# -- partial aggregates


def _subsuper(name: str, aggs: dict[str, tuple[str, str]], oracle: str, config: Config = OPTIMISED) -> None:
    _node(name, lambda s: Aggregate("g", s, {"dst": "dst", "sport": "sport"}, aggs), config, sql.on_l(f"SELECT dst, sport, {oracle} FROM pkt GROUP BY ALL"))


_subsuper("subsuper_count", {"n": ("count", "*"), "n_long": ("count", "case when len > 25 then 1 end")}, "count(*) AS n, count(CASE WHEN len > 25 THEN 1 END) AS n_long")
_subsuper("subsuper_sum_min_max", {"s": ("sum", "len"), "lo": ("min", "t"), "hi": ("max", "t")}, "CAST(sum(len) AS BIGINT) AS s, min(t) AS lo, max(t) AS hi")
_subsuper("subsuper_avg", {"mean_len": ("avg", "len")}, "CAST(sum(len) AS DOUBLE) / count(len) AS mean_len")
_subsuper("subsuper_bits", {"o": ("bit_or", "flags"), "a": ("bit_and", "flags + 64"), "x": ("bit_xor", "len"), "every": ("bool_and", "len > 0"), "some": ("bool_or", "len > 49")}, "bit_or(flags) AS o, bit_and(flags + 64) AS a, bit_xor(len) AS x, bool_and(len > 0) AS every, bool_or(len > 49) AS some")
_subsuper("subsuper_distinct", {"n_src": ("count_distinct", "src")}, "count(DISTINCT src) AS n_src")
_subsuper("subsuper_first_last", {"first_seq": ("min_by", "seq|t * 1000000 + seq"), "last_seq": ("max_by", "seq|t * 1000000 + seq")}, "arg_min(seq, t * 1000000 + seq) AS first_seq, arg_max(seq, t * 1000000 + seq) AS last_seq")


@query("subsuper_lists", sql.on_l("SELECT dst, sport, array_to_string(list_sort(list(DISTINCT dport)), ',') AS ports FROM pkt GROUP BY ALL"))
def subsuper_lists(spark, sf_dir):
    qs = QuerySet(Aggregate("g", sets.stream(), {"dst": "dst", "sport": "sport"}, {"ports": ("collect_set", "dport")}))
    return answer(spark, sf_dir, qs, OPTIMISED).select("dst", "sport", F.array_join(F.col("ports").cast("array<string>"), ",").alias("ports"))


@query("subsuper_var", sql.on_l("SELECT dst, sport, CAST(round(var_pop(len) * 1000) AS BIGINT) AS var_milli, CAST(round(stddev_pop(len) * 1000) AS BIGINT) AS dev_milli, CAST(round(covar_pop(len, t) * 10) AS BIGINT) AS cov_deci FROM pkt GROUP BY ALL"))
def subsuper_var(spark, sf_dir):
    qs = QuerySet(Aggregate("g", sets.stream(), {"dst": "dst", "sport": "sport"}, {"v": ("var_pop", "len"), "d": ("stddev_pop", "len"), "c": ("covar_pop", "len|t")}))
    return answer(spark, sf_dir, qs, OPTIMISED).select("dst", "sport", F.round(F.col("v") * 1000).cast("long").alias("var_milli"), F.round(F.col("d") * 1000).cast("long").alias("dev_milli"), F.round(F.col("c") * 10).cast("long").alias("cov_deci"))


@query("subsuper_approx_distinct")
def subsuper_approx_distinct(spark, sf_dir):
    return answer(spark, sf_dir, QuerySet(Aggregate("g", sets.stream(), {"dst": "dst"}, {"n_seq": ("approx_distinct", "seq")})), OPTIMISED)


@query("subsuper_approx_median")
def subsuper_approx_median(spark, sf_dir):
    return answer(spark, sf_dir, QuerySet(Aggregate("g", sets.stream(), {"dst": "dst"}, {"mid_len": ("approx_median", "len")})), OPTIMISED)


@query("subsuper_user_arrow", sql.on_l("SELECT dst, sport, list_reverse_sort(list(DISTINCT len))[2] AS second_len FROM pkt GROUP BY ALL"))
def subsuper_user_arrow(spark, sf_dir):
    """A user's own aggregate over Arrow batches, from states of partitions: the second largest length."""
    return arrow_agg.aggregate(views.pkt_l(spark, sf_dir), {"dst": "dst", "sport": "sport"}, "second_len", sets.SECOND_LARGEST)


# -- splits

_SLICE = {"src": sql.slice_of(["src"], 8), "pair": sql.slice_of(["dst", "src"], 8), "four": sql.slice_of(["dport", "dst", "sport", "src"], 8), "dst": sql.slice_of(["dst"], 8), "net": sql.slice_of(["src & 65520"], 8), "subnet": sql.slice_of(["dst", "src & 65520"], 8), "epoch": sql.slice_of(["t // 365"], 8)}
_KEYSETS = {"src": BY_SRC, "pair": PAIR, "four": FOUR, "dst": BY_DST, "net": frozenset({NET}), "subnet": SUBNET_DST, "epoch": frozenset({term("t", Div(365))})}


def _split(spark, sf_dir, keys):
    return splitter.assign_pid(views.pkt_l(spark, sf_dir), keys, 8, "portable")


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


@query("split_counts", sql.on_l(f"SELECT {_SLICE['pair']} AS pid, count(*) AS n FROM pkt GROUP BY ALL"))
def split_counts(spark, sf_dir):
    return _split(spark, sf_dir, PAIR).groupBy(F.col("_pid").cast("long").alias("pid")).agg(F.count("*").alias("n"))


@query("split_subnet", sql.on_l(f"SELECT {_SLICE['subnet']} AS pid, count(*) AS n, count(DISTINCT src) AS n_src FROM pkt GROUP BY ALL"))
def split_subnet(spark, sf_dir):
    return _split(spark, sf_dir, SUBNET_DST).groupBy(F.col("_pid").cast("long").alias("pid")).agg(F.count("*").alias("n"), F.count_distinct("src").alias("n_src"))


@query("split_round_robin", sql.on_l("SELECT seq % 8 AS pid, count(*) AS n FROM pkt GROUP BY ALL"))
def split_round_robin(spark, sf_dir):
    return splitter.assign_round_robin(views.pkt_l(spark, sf_dir), "seq", 8).groupBy(F.col("_pid").cast("long").alias("pid")).agg(F.count("*").alias("n"))


@query("split_random")
def split_random(spark, sf_dir):
    return splitter.assign_random(views.pkt_l(spark, sf_dir), 8, 3).groupBy(F.col("_pid").cast("long").alias("pid")).agg(F.count("*").alias("n"))


def _balance_sql(names: tuple[str, ...]) -> str:
    one = "SELECT '{0}' AS split, CAST(sum(n) AS BIGINT) AS n_rows, count(*) AS used, 8 - count(*) AS empty, max(n) AS largest, CAST(max(n) * count(*) * 100 // sum(n) AS BIGINT) AS skew_pct FROM (SELECT {1} AS pid, count(*) AS n FROM pkt GROUP BY ALL)"
    return sql.on_l(" UNION ALL ".join(one.format(n, _SLICE[n]) for n in names))


def _balance(names: tuple[str, ...]) -> Query:
    return lambda spark, sf_dir: _union([splitter.balance(_split(spark, sf_dir, _KEYSETS[n]), 8).select(F.lit(n).alias("split"), "n_rows", "used", F.col("empty").cast("long").alias("empty"), "largest", "skew_pct") for n in names])


query("split_balance", _balance_sql(("src", "pair", "four", "subnet", "dst", "net")))(_balance(("src", "pair", "four", "subnet", "dst", "net")))
query("split_temporal_skew", _balance_sql(("src", "epoch")))(_balance(("src", "epoch")))

_CAPS = {"dst_only": Capability(attrs=frozenset({"dst"})), "two_terms": Capability(max_terms=2), "masks_only": Capability(kinds=frozenset({"mask"}), coarsen={"src": NET})}


@query("capability_restricted", sql.values(["hardware", "wanted", "able"], [("dst_only", shown(PAIR), shown(BY_DST)), ("two_terms", shown(FOUR), "(dport, dst)"), ("masks_only", shown(frozenset({term("src", Div(4))})), "()"), ("masks_only", shown(SUBNET_DST), shown(SUBNET_DST))]))
def capability_restricted(spark, sf_dir):
    wanted = (("dst_only", PAIR), ("two_terms", FOUR), ("masks_only", frozenset({term("src", Div(4))})), ("masks_only", SUBNET_DST))
    rows = []
    for name, keys in wanted:
        cap = Capability(kinds=frozenset({"mask"})) if name == "masks_only" and len(keys) == 1 else _CAPS[name]
        rows.append((name, shown(keys), shown(restrict(keys, cap))))
    return frame(spark, "hardware string, wanted string, able string", rows)


# -- analyses

_RECONCILED = [
    ({SRC, DST}, FOUR, {SRC, DST}),
    ({SRC}, {DST}, set()),
    (FOUR, {DST, DPORT}, {DST, DPORT}),
]
_EXPRS = [
    ({term("t", Div(60)), SRC, DST}, {term("t", Div(90)), NET}, {term("t", Div(180)), NET}),
    ({term("src", Mask(0xFF00))}, {term("src", Mask(0xFF0))}, {term("src", Mask(0xF00))}),
    ({term("src", Div(16), unsigned=True)}, {NET}, {NET}),
    ({term("src", Mod(12))}, {term("src", Mod(18))}, {term("src", Mod(6))}),
    ({term("url", Prefix(8))}, {term("url", Prefix(5))}, {term("url", Prefix(5))}),
    ({term("ts", Trunc("hour"))}, {term("ts", Trunc("month"))}, {term("ts", Trunc("month"))}),
    ({term("ts", Trunc("week"))}, {term("ts", Trunc("month"))}, set()),
    ({term("url", Opaque("lower"))}, {term("url", Opaque("lower"), Prefix(3))}, {term("url", Opaque("lower"), Prefix(3))}),
    ({term("src", Div(3), Div(4))}, {term("src", Div(8))}, {term("src", Div(24))}),
]


def _reconciled(name: str, cases: list) -> None:
    cols = ["n", "one", "other", "meeting"]
    rows = [(k, shown(frozenset(p)), shown(frozenset(q)), shown(frozenset(r))) for k, (p, q, r) in enumerate(cases)]
    query(name, sql.values(cols, rows))(lambda spark, sf_dir: frame(spark, "n long, one string, other string, meeting string", [(k, shown(frozenset(p)), shown(frozenset(q)), shown(reconcile(frozenset(p), frozenset(q)))) for k, (p, q, _) in enumerate(cases)]))


_reconciled("reconcile_attrs", _RECONCILED)
_reconciled("reconcile_exprs", _EXPRS)


@query("coarsening_holds", sql.on_l(" UNION ALL ".join(f"SELECT '{c}' AS coarse, '{f}' AS fine, count(*) AS fine_values, CAST(sum(b) AS BIGINT) AS broken_values FROM (SELECT CAST(count(DISTINCT {cs}) > 1 AS BIGINT) AS b FROM pkt GROUP BY {fs})" for c, cs, f, fs in (("t div 180", "t // 180", "t div 60", "t // 60"), ("t div 180", "t // 180", "t div 90", "t // 90"), ("src & 65520", "src & 65520", "src", "src"), ("src & 65520", "src & 65520", "src div 8", "src // 8"), ("t div 90", "t // 90", "t div 60", "t // 60")))))
def coarsening_holds(spark, sf_dir):
    df = views.pkt_l(spark, sf_dir)
    cases = ((term("t", Div(180)), term("t", Div(60))), (term("t", Div(180)), term("t", Div(90))), (NET, SRC), (NET, term("src", Div(8), unsigned=True)), (term("t", Div(90)), term("t", Div(60))))
    return _union([audit.is_function_of(df, c, f).select(F.lit(str(c)).alias("coarse"), F.lit(str(f)).alias("fine"), "fine_values", "broken_values") for c, f in cases])


_SETS = {"chain": sets.chain, "fanout": sets.fanout, "subnet_jitter": sets.subnet_jitter, "conflicting": sets.conflicting, "suspicious": sets.suspicious, "stream_join": sets.stream_join}
_INFERRED = {
    ("chain", "pair_counts"): "(dst, src)", ("chain", "peak"): "(src)", ("chain", "succession"): "(src)",
    ("fanout", "conn"): "(dport, dst, sport, src)", ("fanout", "fanout"): "(dst, src)",
    ("subnet_jitter", "subnet"): "(dst, src & 65520)", ("subnet_jitter", "jitter"): "(dport, dst, sport, src)",
    ("conflicting", "by_dst"): "(dst)", ("conflicting", "jitter"): "(dport, sport, src)",
    ("suspicious", "suspicious"): "(dport, dst, sport, src)", ("stream_join", "both"): "(src)",
}


@query("infer_keys", sql.values(["query_set", "query", "keys"], [(a, b, k) for (a, b), k in _INFERRED.items()]))
def infer_keys(spark, sf_dir):
    found = {s: Inference(spark, make()).all_keys() for s, make in _SETS.items()}
    return frame(spark, "query_set string, query string, keys string", [(s, q, shown(found[s][q])) for s, q in _INFERRED])


@query("fold_keyset", sql.values(["query_set", "keys"], [("chain", "(src)"), ("conflicting", "()"), ("fanout", "(dst, src)"), ("stream_join", "(src)"), ("subnet_jitter", "(dst, src & 65520)"), ("suspicious", "(dport, dst, sport, src)")]))
def fold_keyset(spark, sf_dir):
    return frame(spark, "query_set string, keys string", [(s, shown(search.fold_all(Inference(spark, make())))) for s, make in sorted(_SETS.items())])


def _model(spark, sf_dir, qs: QuerySet, **options) -> CostModel:
    e = engine(spark, sf_dir, qs)
    return CostModel(e.inference, collect_stats(e), **options)


_CHAIN_SIZES = "sizes AS (SELECT (SELECT count(*) FROM pkt) AS n0, (SELECT count(*) FROM counts) AS n1, (SELECT count(*) FROM peak) AS n2, (SELECT count(*) FROM (%s)) AS n3)" % sql.SUCCESSION
_CHAIN = (sql.COUNTS, sql.PEAK, _CHAIN_SIZES)


@query("node_selectivity", sql.on_l("SELECT * FROM (SELECT 'pair_counts' AS query, n0 AS rows_in, n1 AS rows_out FROM sizes UNION ALL SELECT 'peak', n1, n2 FROM sizes UNION ALL SELECT 'succession', n2, n3 FROM sizes)", *_CHAIN))
def node_selectivity(spark, sf_dir):
    e = engine(spark, sf_dir, sets.chain())
    stats = collect_stats(e)
    return frame(spark, "query string, rows_in long, rows_out long", [(n.name, stats[n.name].rows_in, stats[n.name].rows_out) for n in e.qs.queries])


@query("selectivity_approx")
def selectivity_approx(spark, sf_dir):
    e = engine(spark, sf_dir, sets.chain())
    stats = collect_stats(e, approx=True)
    return frame(spark, "query string, rows_in long, rows_out long", [(n.name, stats[n.name].rows_in, stats[n.name].rows_out) for n in e.qs.queries])


@query("node_rates", sql.on_l("SELECT 'pair_counts' AS query, n0 * 64 AS in_bytes, n1 * 32 AS out_bytes FROM sizes UNION ALL SELECT 'peak', n1 * 32, n2 * 24 FROM sizes UNION ALL SELECT 'succession', n2 * 24, n3 * 32 FROM sizes", *_CHAIN))
def node_rates(spark, sf_dir):
    model = _model(spark, sf_dir, sets.chain())
    return frame(spark, "query string, in_bytes long, out_bytes long", [(n.name, round(model.rates[n.name][0]), round(model.rates[n.name][1])) for n in model.qs.queries])


_W3_SPLITS = {"none": frozenset(), "pair": PAIR, "dst": BY_DST, "src": BY_SRC}


@query("node_costs", sql.on_l("SELECT 'none' AS split, 'pair_counts' AS query, n0 * 64 AS cost FROM sizes UNION ALL SELECT 'none', 'peak', 0 UNION ALL SELECT 'none', 'succession', 0 UNION ALL SELECT s, q, c FROM (SELECT unnest(['pair', 'dst']) AS s), (SELECT 'pair_counts' AS q, n1 * 32 AS c FROM sizes UNION ALL SELECT 'peak', n1 * 32 FROM sizes UNION ALL SELECT 'succession', 0) UNION ALL SELECT 'src', 'pair_counts', 0 UNION ALL SELECT 'src', 'peak', 0 UNION ALL SELECT 'src', 'succession', n3 * 32 FROM sizes", *_CHAIN))
def node_costs(spark, sf_dir):
    model = _model(spark, sf_dir, sets.chain())
    return frame(spark, "split string, query string, cost long", [(s, q, round(c)) for s, keys in _W3_SPLITS.items() for q, c in model.node_costs(keys).items()])


@query("plan_costs", sql.on_l("SELECT 'none' AS split, n0 * 64 AS cost FROM sizes UNION ALL SELECT unnest(['pair', 'dst']), n1 * 32 FROM sizes UNION ALL SELECT 'src', n3 * 32 FROM sizes", *_CHAIN))
def plan_costs(spark, sf_dir):
    model = _model(spark, sf_dir, sets.chain())
    return frame(spark, "split string, cost long", [(s, round(model.plan_cost(keys))) for s, keys in _W3_SPLITS.items()])


_BEST = [("chain", "(src)"), ("fanout", "(dst, src)"), ("subnet_jitter", "(dst, src & 65520)"), ("subnet_jitter, join kept at the root", "(dst, src & 65520)"), ("suspicious", "(dport, dst, sport, src)")]


@query("best_keyset", sql.values(["query_set", "keys"], _BEST))
def best_keyset(spark, sf_dir):
    engines = {base: engine(spark, sf_dir, _SETS[base]()) for base in {name.partition(",")[0] for name, _ in _BEST}}
    stats, rows = collect_many(engines), []
    for name, _ in _BEST:
        base, _, forced = name.partition(",")
        model = CostModel(engines[base].inference, stats[base], force_central=("ranked", "jitter") if forced else ())
        rows.append((name, shown(search.levelwise(model).keys)))
    return frame(spark, "query_set string, keys string", rows)


def _trace(spark, sf_dir, **flags) -> DataFrame:
    found = search.levelwise(_model(spark, sf_dir, sets.chain()), every_group=True, **flags)
    return frame(spark, "level long, members string, keys string, cost long", [(lv, " + ".join(m), shown(k), round(c)) for lv, m, k, c in found.trace])


@query("search_trace", sql.on_l("SELECT CAST(1 AS BIGINT) AS level, 'pair_counts' AS members, '(dst, src)' AS keys, n1 * 32 AS cost FROM sizes UNION ALL SELECT 1, m, '(src)', n3 * 32 FROM sizes, (SELECT unnest(['peak', 'succession']) AS m) UNION ALL SELECT 2, m, '(src)', n3 * 32 FROM sizes, (SELECT unnest(['pair_counts + peak', 'pair_counts + succession', 'peak + succession']) AS m) UNION ALL SELECT 3, 'pair_counts + peak + succession', '(src)', n3 * 32 FROM sizes", *_CHAIN))
def search_trace(spark, sf_dir):
    return _trace(spark, sf_dir, seed_leaves=False, grow_adjacent=False)


@query("search_pruned", sql.on_l("SELECT CAST(1 AS BIGINT) AS level, 'pair_counts' AS members, '(dst, src)' AS keys, n1 * 32 AS cost FROM sizes UNION ALL SELECT 2, 'pair_counts + peak', '(src)', n3 * 32 FROM sizes UNION ALL SELECT 3, 'pair_counts + peak + succession', '(src)', n3 * 32 FROM sizes", *_CHAIN))
def search_pruned(spark, sf_dir):
    return _trace(spark, sf_dir)


@query("objective_compare", sql.on_l("SELECT o AS objective, '(src)' AS keys, n3 * 32 AS cost FROM sizes, (SELECT unnest(['max_intake', 'sum_intake', 'partials_aware']) AS o)", *_CHAIN))
def objective_compare(spark, sf_dir):
    e = engine(spark, sf_dir, sets.chain())
    stats, rows = collect_stats(e), []
    for o in ("max_intake", "sum_intake", "partials_aware"):
        found = search.levelwise(CostModel(e.inference, stats, objective=o))
        rows.append((o, shown(found.keys), round(found.cost)))
    return frame(spark, "objective string, keys string, cost long", rows)


_CONFLICT = "sizes AS (SELECT (SELECT count(*) FROM pkt) AS n0, (SELECT count(*) FROM (%s)) AS n1, (SELECT count(*) FROM (%s)) AS n2)" % (sql.BY_DST, sql.JITTER_D)


@query("w2_conflict_costs", sql.on_l("SELECT 'dst' AS split, n0 * 64 AS cost, n0 * 64 + n1 * 32 AS total FROM sizes UNION ALL SELECT 'src, sport, dport', greatest(n0 * 64, n2 * 48), n0 * 64 + n2 * 48 FROM sizes UNION ALL SELECT 'none', n0 * 64, n0 * 128 FROM sizes", sql.RANKED_D, _CONFLICT))
def w2_conflict_costs(spark, sf_dir):
    """No split serves both queries: each leaves the other to take in the whole stream (cost), and the sums differ."""
    model = _model(spark, sf_dir, sets.conflicting())
    rows = []
    for name, keys in (("dst", BY_DST), ("src, sport, dport", _THREE), ("none", frozenset())):
        rows.append((name, round(model.plan_cost(keys)), round(sum(model.node_costs(keys).values()))))
    return frame(spark, "split string, cost long, total long", rows)


_MIXED = [("conversations", 2, "(conv_id)"), ("documents", 4, "(prefix(source, 3))"), ("orders", 3, "(customer)"), ("pkt", 26, "(src & 65520)"), ("pkt_e", 15, "(src)")]


@query("w6_best_keyset", sql.values(["stream", "queries", "keys"], _MIXED))
def w6_best_keyset(spark, sf_dir):
    """Fifty queries over five streams: the level-wise search, stream by stream, on counted statistics."""
    e = engine(spark, sf_dir, sets.mixed())
    n = {read: len(part.queries) for read, part in search.streams(e.qs).items()}
    return frame(spark, "stream string, queries long, keys string", [(", ".join(read), n[read], shown(found.keys)) for read, found in search.by_stream(e).items()])


@query("w6_one_stream", sql.values(["queries", "keys"], [(50, "(src & 65520)")]))
def w6_one_stream(spark, sf_dir):
    """The level-wise search over fifty queries of one stream, on counted statistics."""
    qs = sets.large()
    found = search.levelwise(_model(spark, sf_dir, qs))
    return frame(spark, "queries long, keys string", [(len(qs.queries), shown(found.keys))])


_TRACED = [("none", "pair_counts", "root"), ("none", "peak", "root"), ("none", "succession", "root"), ("pair", "pair_counts", "partition"), ("pair", "peak", "root"), ("pair", "succession", "root"), ("src", "pair_counts", "partition"), ("src", "peak", "partition"), ("src", "succession", "partition"), ("dst", "pair_counts", "partition"), ("dst", "peak", "root"), ("dst", "succession", "root")]


@query("plan_trace", sql.values(["split", "query", "place"], _TRACED))
def plan_trace(spark, sf_dir):
    inference = Inference(spark, sets.chain())
    return frame(spark, "split string, query string, place string", [(s, q, place) for s, keys in _W3_SPLITS.items() for q, place, _ in optimise(inference, keys).reasons])


# -- audits


def _audit_sql(keysets: tuple[str, ...], slices: dict[str, str]) -> str:
    one = "SELECT '{0}' AS split, (SELECT count(*) FROM w) AS whole_rows, (SELECT count(*) FROM p{1}) AS union_rows, (SELECT count(*) FROM (SELECT * FROM w EXCEPT ALL SELECT tb, src, dst, cnt FROM p{1})) AS missing, (SELECT count(*) FROM (SELECT tb, src, dst, cnt FROM p{1} EXCEPT ALL SELECT * FROM w)) AS extra"
    ctes = ["w AS (SELECT t // 365 AS tb, src, dst, count(*) AS cnt FROM pkt GROUP BY ALL)"] + [f"p{k} AS (SELECT {slices[n]} AS pid, t // 365 AS tb, src, dst, count(*) AS cnt FROM pkt GROUP BY ALL)" for k, n in enumerate(keysets)]
    return sql.on_l(" UNION ALL ".join(one.format(n, k) for k, n in enumerate(keysets)), *ctes)


_BAD = {"four": FOUR, "time": frozenset({term("t"), SRC, DST})}
_SLICES = _SLICE | {"time": sql.slice_of(["dst", "src", "t"], 8)}


def _audits(keysets: dict[str, frozenset]) -> Query:
    def run(spark, sf_dir):
        qs = sets.chain()
        return _union([audit.audit(qs, views.pkt_l(spark, sf_dir), "pair_counts", keys, 8).select(F.lit(n).alias("split"), "whole_rows", "union_rows", "missing", "extra") for n, keys in keysets.items()])

    return run


_GOOD = {n: _KEYSETS[n] for n in ("src", "pair", "dst", "subnet", "net")}
query("audit_compatible", _audit_sql(tuple(_GOOD), _SLICES))(_audits(_GOOD))
query("audit_incompatible", _audit_sql(tuple(_BAD), _SLICES))(_audits(_BAD))

# -- measures


def _loads(spark, sf_dir, make: Callable[[], QuerySet], configs: dict[str, Config], hosts: tuple[int, ...] = (1, 2, 3, 4)) -> DataFrame:
    parts = []
    for h in hosts:
        e = engine(spark, sf_dir, make(), hosts=h, move=False)
        for name, c in configs.items():
            parts.append(meters.network_load(e.run(c)).select(F.lit(name).alias("config"), F.lit(h).cast("long").alias("hosts"), "all_rows", "remote_rows"))
    return _union(parts)


def _all_loads(spark, sf_dir, make: Callable[[], QuerySet], configs: dict[str, Config], hosts: tuple[int, ...] = (1, 2, 3, 4)) -> DataFrame:
    """The same for all host counts at once, where the first query is all that ships partials, or nothing does."""
    qs, parts, wide = make(), [], math.lcm(*(2 * h for h in hosts))
    e = engine(spark, sf_dir, qs, hosts=wide // 2, move=False)
    first = qs.leaves()[0]
    source = e.sources["pkt"].filter(first.where) if first.where else e.sources["pkt"]
    level = {c.partials: n for n, c in configs.items() if not c.keys}
    name = F.create_map(*[F.lit(x) for k, n in level.items() for x in (k, n)])
    parts.append(meters.round_robin_partials(source, first.keys, "seq", hosts).select(name[F.col("level")].alias("config"), "hosts", "all_rows", "remote_rows"))
    for n, c in configs.items():
        if c.keys:
            parts.append(meters.over_hosts(e.run(c), wide, hosts).select(F.lit(n).alias("config"), "hosts", "all_rows", "remote_rows"))
    return _union(parts)


def _load_sql(rows: dict[str, str], hosts: tuple[int, ...] = (1, 2, 3, 4)) -> str:
    """rows: by configuration, SQL of the rows shipped, with their partition as ``pid``; {m} partitions."""
    out = []
    for h in hosts:
        for name, q in rows.items():
            out.append(f"SELECT '{name}' AS config, CAST({h} AS BIGINT) AS hosts, count(*) AS all_rows, count(*) FILTER (WHERE hid <> 0) AS remote_rows FROM ({q.replace('{m}', str(2 * h))})")
    return " UNION ALL ".join(out)


def _portable(c: Config) -> Config:
    return Config(c.name, c.keys, c.partials, c.force_central, "portable")


def _own(terms: list[str]) -> str:
    return sql.slice_of(terms, 8).replace("* 8 //", "* {m} //")


_FOURS = ["dport", "dst", "sport", "src"]
_W1_KEYS = "t // 1250 AS tb, src, dst, sport, dport"
_W1 = {"naive": NAIVE, "optimised": OPTIMISED, "partitioned": _portable(BY_FOUR)}
_W1_SQL = {
    "naive": f"SELECT DISTINCT seq % {{m}} AS pid, (seq % {{m}}) // 2 AS hid, {_W1_KEYS} FROM pkt",
    "optimised": f"SELECT DISTINCT (seq % {{m}}) // 2 AS hid, {_W1_KEYS} FROM pkt",
    "partitioned": f"SELECT {_own(_FOURS)} // 2 AS hid, {_W1_KEYS} FROM pkt GROUP BY ALL HAVING bit_or(flags) = 59",
}
_W3_KEYS = "t // 365 AS tb, src, dst"
_W3 = {"naive": NAIVE, "optimised": OPTIMISED, "partial": _portable(split_by("partial", PAIR)), "full": _portable(FULL)}
_W3_SQL = {
    "naive": f"SELECT DISTINCT seq % {{m}} AS pid, (seq % {{m}}) // 2 AS hid, {_W3_KEYS} FROM pkt",
    "optimised": f"SELECT DISTINCT (seq % {{m}}) // 2 AS hid, {_W3_KEYS} FROM pkt",
    "partial": f"SELECT DISTINCT {_own(['dst', 'src'])} // 2 AS hid, {_W3_KEYS} FROM pkt",
    "full": f"SELECT {_own(['src'])} // 2 AS hid, tb, src FROM ({sql.SUCCESSION})",
}
_W2_JOIN = f"SELECT {_own(_FOURS)} // 2 AS hid FROM ({sql.JITTER})"
_W2 = {"naive": NAIVE, "subopt": _portable(split_by("subopt", FOUR, "partition")), "opt": _portable(split_by("opt", SUBNET_DST)), "opt_join_central": _portable(split_by("opt", SUBNET_DST, force_central=("jitter", "ranked")))}
_W2_KEYS = "t // 365 AS tb, src & 65520 AS net, dst"
_W2_SQL = {
    "naive": f"SELECT hid FROM (SELECT DISTINCT seq % {{m}} AS pid, (seq % {{m}}) // 2 AS hid, {_W2_KEYS} FROM pkt) UNION ALL SELECT (seq % {{m}}) // 2 FROM pkt",
    "subopt": f"SELECT hid FROM (SELECT DISTINCT {_own(_FOURS)} AS pid, {_own(_FOURS)} // 2 AS hid, {_W2_KEYS} FROM pkt) UNION ALL {_W2_JOIN}",
    "opt": f"SELECT hid FROM (SELECT DISTINCT {_own(['dst', 'src & 65520'])} // 2 AS hid, {_W2_KEYS} FROM pkt) UNION ALL SELECT {_own(['dst', 'src & 65520'])} // 2 FROM ({sql.JITTER})",
    "opt_join_central": f"SELECT hid FROM (SELECT DISTINCT {_own(['dst', 'src & 65520'])} // 2 AS hid, {_W2_KEYS} FROM pkt) UNION ALL SELECT {_own(['dst', 'src & 65520'])} // 2 FROM pkt",
}

query("net_load_w1", sql.on_l(_load_sql(_W1_SQL)))(lambda spark, sf_dir: _all_loads(spark, sf_dir, sets.suspicious, _W1))
query("net_load_w2", sql.on_l(_load_sql(_W2_SQL), sql.RANKED))(lambda spark, sf_dir: _loads(spark, sf_dir, sets.subnet_jitter, _W2))
query("net_load_w3", sql.on_l(_load_sql(_W3_SQL), sql.COUNTS, sql.PEAK))(lambda spark, sf_dir: _all_loads(spark, sf_dir, sets.chain, _W3))
_W3_LOADS = f"loads AS ({_load_sql(_W3_SQL)})"


@query("overload_drops", sql.on_l("SELECT config, hosts, all_rows, greatest(0, all_rows - 20000) AS dropped, CAST(greatest(0, all_rows - 20000) * 1000 // all_rows AS BIGINT) AS dropped_permille FROM loads", sql.COUNTS, sql.PEAK, _W3_LOADS))
def overload_drops(spark, sf_dir):
    """A root that can take in 20,000 rows an interval."""
    d = meters.drops(_all_loads(spark, sf_dir, sets.chain, _W3), 20_000)
    return d.select("config", "hosts", "all_rows", F.col("dropped").cast("long").alias("dropped"), "dropped_permille")


@query("scaling_slope", sql.on_l("SELECT config, CAST(max_by(all_rows, hosts) * 100 // min_by(all_rows, hosts) AS BIGINT) AS growth_pct, round(regr_slope(all_rows, hosts), 3) AS rows_per_host FROM loads GROUP BY config", sql.COUNTS, sql.PEAK, _W3_LOADS))
def scaling_slope(spark, sf_dir):
    return meters.slope(_all_loads(spark, sf_dir, sets.chain, _W3))


@query("load_reduction", sql.on_l("SELECT a.config, a.hosts, CAST((b.all_rows - a.all_rows) * 1000 // b.all_rows AS BIGINT) AS less_permille FROM loads a JOIN loads b ON a.hosts = b.hosts AND b.config = 'naive' WHERE a.config <> 'naive'", sql.COUNTS, sql.PEAK, _W3_LOADS))
def load_reduction(spark, sf_dir):
    return meters.reduction(_all_loads(spark, sf_dir, sets.chain, _W3), "naive")


@query("cost_vs_measured", sql.on_l("SELECT 'pair' AS split, n1 * 32 AS model_bytes, n1 AS measured_rows FROM sizes UNION ALL SELECT 'dst', n1 * 32, n1 FROM sizes UNION ALL SELECT 'src', n3 * 32, n3 FROM sizes UNION ALL SELECT 'none', n0 * 64, n0 FROM sizes", *_CHAIN))
def cost_vs_measured(spark, sf_dir):
    """The model's cost of each split beside the rows that reach the root under it: they rank alike."""
    model = _model(spark, sf_dir, sets.chain())
    e = engine(spark, sf_dir, sets.chain(), move=False)
    parts = []
    for name, keys in _W3_SPLITS.items():
        load = meters.network_load(e.run(split_by(name, keys) if keys else SHIP_RAW))
        parts.append(load.select(F.lit(name).alias("split"), F.lit(round(model.plan_cost(keys))).cast("long").alias("model_bytes"), F.col("all_rows").alias("measured_rows")))
    return _union(parts)


@query("having_fraction", sql.on_l("SELECT count(*) FILTER (WHERE o = 59) AS passing, count(*) AS groups, CAST(count(*) FILTER (WHERE o = 59) * 1000 // count(*) AS BIGINT) AS passing_permille FROM (SELECT bit_or(flags) AS o FROM pkt GROUP BY t // 1250, src, dst, sport, dport)"))
def having_fraction(spark, sf_dir):
    groups = answer(spark, sf_dir, sets.flows(), BY_FOUR)
    n = groups.agg(F.sum((F.col("or_flags") == sets.PATTERN).cast("long")).alias("passing"), F.count("*").alias("groups"))
    return n.withColumn("passing_permille", F.call_function("div", F.col("passing") * 1000, F.col("groups")))


@query("expected_partials", sql.on_l("SELECT CAST(m AS BIGINT) AS partitions, CAST(round(sum(m * (1 - pow(1 - 1.0 / m, n)))) AS BIGINT) AS expected FROM (SELECT count(*) AS n FROM pkt GROUP BY t // 1250, src, dst, sport, dport), (SELECT unnest([2, 4, 6, 8]) AS m) GROUP BY m"))
def expected_partials(spark, sf_dir):
    """Partials that round robin is expected to ship: of a group of n rows, m(1 - (1 - 1/m)^n)."""
    groups = answer(spark, sf_dir, sets.flows(), BY_FOUR).select(F.col("n_packets").alias("n"), F.explode(F.array(*[F.lit(m) for m in (2, 4, 6, 8)])).alias("m"))
    return groups.groupBy(F.col("m").cast("long").alias("partitions")).agg(F.round(F.sum(F.col("m") * (1 - F.pow(1 - F.lit(1.0) / F.col("m"), F.col("n"))))).cast("long").alias("expected"))


def _works(spark, sf_dir, make: Callable[[], QuerySet], configs: dict[str, Config], hosts: tuple[int, ...] = (1, 2, 3, 4)) -> DataFrame:
    parts = []
    for h in hosts:
        e = engine(spark, sf_dir, make(), hosts=h, move=False)
        for name, c in configs.items():
            parts.append(meters.cpu_load(e.run(c)).select(F.lit(name).alias("config"), F.lit(h).cast("long").alias("hosts"), "root_rows", "leaf_rows"))
    return _union(parts)


def _work_sql(rows: dict[str, tuple[str, str]], hosts: tuple[int, ...] = (1, 2, 3, 4)) -> str:
    """rows: by configuration, SQL of the numbers of rows worked at the root and on hosts; {m} partitions."""
    return " UNION ALL ".join(f"SELECT '{name}' AS config, CAST({h} AS BIGINT) AS hosts, CAST({root} AS BIGINT) AS root_rows, CAST({leaf} AS BIGINT) AS leaf_rows".replace("{m}", str(2 * h)) for h in hosts for name, (root, leaf) in rows.items())


def _n(rows: str) -> str:
    return f"(SELECT count(*) FROM ({rows}))"


_N0, _N1, _N2, _N3 = _n("SELECT 1 FROM pkt"), _n("SELECT 1 FROM counts"), _n("SELECT 1 FROM peak"), _n(sql.SUCCESSION)
# partials arrive and are read by the root's half of the query; hosts read the stream
_CENTRAL = {"central": CENTRAL_ONLY}
_W1_WORK = {"central": (_N0, "0"), "naive": (f"2 * {_n(_W1_SQL['naive'])}", _N0), "optimised": (f"2 * {_n(_W1_SQL['optimised'])}", _N0), "partitioned": (_n(_W1_SQL["partitioned"]), _N0)}
_W3_WORK = {
    "central": (f"{_N0} + {_N1} + 2 * {_N2}", "0"),
    "naive": (f"2 * {_n(_W3_SQL['naive'])} + {_N1} + 2 * {_N2}", _N0),
    "optimised": (f"2 * {_n(_W3_SQL['optimised'])} + {_N1} + 2 * {_N2}", _N0),
    "partial": (f"2 * {_N1} + 2 * {_N2}", _N0),
    "full": (_N3, f"{_N0} + {_N1} + 2 * {_N2}"),
}
_NJ = _n(sql.JITTER)
# the raw stream arrives, is ranked, moved on by one and joined to itself; hosts add the epoch and group
_RAW_JOIN = f"5 * {_N0}"
_W2_PARTS = f"SELECT DISTINCT seq % {{m}} AS pid, {_W2_KEYS} FROM pkt"
_W2_FOURS = f"SELECT DISTINCT {_own(_FOURS)} AS pid, {_W2_KEYS} FROM pkt"
_W2_NET = _n(f"SELECT DISTINCT {_W2_KEYS} FROM pkt")
_W2_WORK = {
    "naive": (f"{_RAW_JOIN} + 2 * {_n(_W2_PARTS)}", f"2 * {_N0}"),
    "subopt": (f"{_NJ} + 2 * {_n(_W2_FOURS)}", f"6 * {_N0}"),
    "opt": (f"{_NJ} + {_W2_NET}", f"6 * {_N0}"),
    "opt_join_central": (f"{_RAW_JOIN} + {_W2_NET}", f"2 * {_N0}"),
}
query("cpu_load_w1", sql.on_l(_work_sql(_W1_WORK)))(lambda spark, sf_dir: _works(spark, sf_dir, sets.suspicious, _CENTRAL | _W1))
query("cpu_load_w2", sql.on_l(_work_sql(_W2_WORK), sql.RANKED))(lambda spark, sf_dir: _works(spark, sf_dir, sets.subnet_jitter, _W2))
query("cpu_load_w3", sql.on_l(_work_sql(_W3_WORK), sql.COUNTS, sql.PEAK))(lambda spark, sf_dir: _works(spark, sf_dir, sets.chain, _CENTRAL | _W3))


_W1_HOSTS = {"naive": "seq % {m}", "optimised": "seq % {m}", "partitioned": _own(_FOURS)}


@query("leaf_load_w1", sql.on_l(" UNION ALL ".join(f"SELECT '{c}' AS config, CAST({h} AS BIGINT) AS hosts, ({p}) // 2 AS hid, count(*) AS n FROM pkt GROUP BY ALL".replace("{m}", str(2 * h)) for h in (1, 2, 3, 4) for c, p in _W1_HOSTS.items())))
def leaf_load_w1(spark, sf_dir):
    """Rows that each of one to four hosts works, under every configuration."""
    parts = []
    for h in (1, 2, 3, 4):
        e = engine(spark, sf_dir, sets.suspicious(), hosts=h, move=False)
        for name, c in _W1.items():
            n = meters.work(e.run(c)).filter("_hid is not null")
            parts.append(n.select(F.lit(name).alias("config"), F.lit(h).cast("long").alias("hosts"), F.col("_hid").cast("long").alias("hid"), F.col("rows").alias("n")))
    return _union(parts)


# widths: a key or partial is eight bytes
@query("net_bytes_w3", sql.on_l(" UNION ALL ".join(f"SELECT '{c}' AS config, CAST({n} * {w} AS BIGINT) AS all_bytes".replace("{m}", "8") for c, n, w in (("naive", _n(_W3_SQL["naive"]), 32), ("optimised", _n(_W3_SQL["optimised"]), 32), ("partial", _N1, 32), ("full", _N3, 32))), sql.COUNTS, sql.PEAK))
def net_bytes_w3(spark, sf_dir):
    e = engine(spark, sf_dir, sets.chain(), move=False)
    return _union([meters.network_bytes(e.run(c)).select(F.lit(name).alias("config"), "all_bytes") for name, c in _W3.items()])


@query("leaf_load", sql.on_l(f"SELECT {_SLICE['four']} // 2 AS hid, count(*) AS n FROM pkt GROUP BY ALL"))
def leaf_load(spark, sf_dir):
    hosts = splitter.assign_hid(_split(spark, sf_dir, FOUR))
    return meters.leaf_load(hosts).select(F.col("_hid").cast("long").alias("hid"), F.col("rows").alias("n"))


# -- heavy keys, narrow keys, and the rival plan


@query("split_fanout", sql.on_l("SELECT 'src' AS split, count(DISTINCT src) AS key_values FROM pkt UNION ALL SELECT 'net', count(DISTINCT src & 65520) FROM pkt UNION ALL SELECT 'pair', count(*) FROM (SELECT DISTINCT src, dst FROM pkt)"))
def split_fanout(spark, sf_dir):
    df = views.pkt_l(spark, sf_dir)
    return _union([splitter.fanout(df, _KEYSETS[n], exact=True).select(F.lit(n).alias("split"), "key_values") for n in ("src", "net", "pair")])


#: a key set is wide enough for eight partitions with so many values for each
WIDE = 16


@query(
    "best_keyset_wide",
    sql.on_l(
        f"SELECT 'subnet_jitter' AS query_set, CASE WHEN (SELECT count(*) FROM (SELECT DISTINCT src & 65520, dst FROM pkt)) >= {8 * WIDE} THEN '(dst, src & 65520)' WHEN (SELECT count(*) FROM (SELECT DISTINCT src, dst, sport, dport FROM pkt)) >= {8 * WIDE} THEN '(dport, dst, sport, src)' ELSE '()' END AS keys"
    ),
)
def best_keyset_wide(spark, sf_dir):
    """Key sets of fewer than ``WIDE`` values a partition are left out, whatever they are: at small scales the subnet goes."""
    model, df = _model(spark, sf_dir, sets.subnet_jitter()), views.pkt_l(spark, sf_dir)
    wide = lambda keys: splitter.fanout(df, keys, exact=True).first()[0] >= 8 * WIDE
    return frame(spark, "query_set string, keys string", [("subnet_jitter", shown(search.levelwise(model, seed_leaves=False, accept=wide).keys))])


_HEAVY_SQL = "SELECT dst, n_rows FROM (SELECT dst, count(*) AS n_rows FROM pkt GROUP BY dst) WHERE n_rows > (SELECT count(*) FROM pkt) / 8.0"


@query("heavy_keys", sql.on_l(_HEAVY_SQL))
def heavy_keys(spark, sf_dir):
    return skew.heavy_keys(views.pkt_l(spark, sf_dir), BY_DST, 8).select(F.col("k0").alias("dst"), "n_rows")


@query("agg_skew_safe", sql.on_l("SELECT dst, sport, count(*) AS n, CAST(sum(len) AS BIGINT) AS n_bytes, max(t) AS last_t FROM pkt GROUP BY ALL"))
def agg_skew_safe(spark, sf_dir):
    """Seven destinations over eight partitions: those over a fair part are dealt round robin and finished from partials."""
    df = skew.split(views.pkt_l(spark, sf_dir), BY_DST, 8)
    return skew.aggregate(df, {"dst": "dst", "sport": "sport"}, {"n": ("count", "*"), "n_bytes": ("sum", "len"), "last_t": ("max", "t")}, 8)


_SPREAD = f"CASE WHEN dst IN (SELECT dst FROM heavy) THEN seq % 8 ELSE {_SLICE['dst']} END"


@query(
    "skew_safe_balance",
    sql.on_l(" UNION ALL ".join(f"SELECT '{n}' AS split, CAST(sum(n) AS BIGINT) AS n_rows, count(*) AS used, max(n) AS largest, CAST(max(n) * 8 * 100 // sum(n) AS BIGINT) AS of_fair_pct FROM (SELECT {e} AS pid, count(*) AS n FROM pkt GROUP BY ALL)" for n, e in (("hash", _SLICE["dst"]), ("spread", _SPREAD))), f"heavy AS ({_HEAVY_SQL})"),
)
def skew_safe_balance(spark, sf_dir):
    """Rows by partition under a split by seven destinations, and with the heavy ones spread: the largest in per cent of a fair part."""
    df = views.pkt_l(spark, sf_dir)
    frames = {"hash": splitter.assign_pid(df, BY_DST, 8, "portable"), "spread": skew.split(df, BY_DST, 8, hash="portable")}
    fair = F.call_function("div", F.col("largest") * 8 * 100, F.col("n_rows")).alias("of_fair_pct")
    return _union([splitter.balance(d, 8).select(F.lit(n).alias("split"), "n_rows", "used", "largest", fair) for n, d in frames.items()])


@query("plan_partitioning", sql.on_l("SELECT 'pair_counts' AS query, CAST(0 AS BIGINT) AS host, n0 * 64 AS intake, false AS feasible FROM sizes UNION ALL SELECT 'peak', 1, n1 * 32, true FROM sizes UNION ALL SELECT 'succession', 2, n2 * 24, true FROM sizes", *_CHAIN))
def plan_partitioning_query(spark, sf_dir):
    """Whole queries dealt to four hosts, each able to take in half the stream: the query that reads it fits nowhere."""
    model = _model(spark, sf_dir, sets.chain())
    full = model.rates["pkt"][0]
    return frame(spark, "query string, host long, intake long, feasible boolean", [(q, h, round(x), ok) for q, h, x, ok in plan_partitioning(model, 4, full / 2)])


# -- other tables, scalars


@query("w7_dialog_turns", "SELECT conv_id, count(*) AS n_turns, max(turn) AS last_turn, CAST(sum(length(text)) AS BIGINT) AS n_chars FROM conversations GROUP BY ALL")
def w7_dialog_turns(spark, sf_dir):
    df = splitter.moved(splitter.assign_pid(views.table(spark, sf_dir, "conversations").select("conv_id", "turn", "text"), frozenset({term("conv_id")}), 8), 8)
    return df.groupBy("_pid", "conv_id").agg(F.count("*").alias("n_turns"), F.max("turn").alias("last_turn"), F.sum(F.length("text")).alias("n_chars")).drop("_pid")


@query("w7_lang_source", "SELECT lang, left(source, 4) AS family, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS n_chars FROM documents GROUP BY ALL")
def w7_lang_source(spark, sf_dir):
    df = splitter.moved(splitter.assign_pid(views.table(spark, sf_dir, "documents").select("lang", "source", "n_chars"), frozenset({term("source", Prefix(4)), term("lang")}), 8), 8)
    return df.groupBy("_pid", "lang", F.substring("source", 1, 4).alias("family")).agg(F.count("*").alias("n"), F.sum("n_chars").alias("n_chars")).drop("_pid")


@query("w7_site_pages", "SELECT lower(split_part(split_part(url, '://', 2), '/', 1)) AS site, count(*) AS n FROM pages GROUP BY ALL")
def w7_site_pages(spark, sf_dir):
    site = F.lower(F.split_part(F.split_part(F.col("url"), F.lit("://"), F.lit(2)), F.lit("/"), F.lit(1)))
    df = splitter.assign_pid(views.table(spark, sf_dir, "pages").select(site.alias("site")), frozenset({term("site")}), 8)
    return splitter.moved(df, 8).groupBy("_pid", "site").agg(F.count("*").alias("n")).drop("_pid")


@query("w7_customer_orders", "SELECT o_custkey AS customer, year(o_orderdate) AS y, count(*) AS n, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM orders GROUP BY ALL")
def w7_customer_orders(spark, sf_dir):
    df = splitter.assign_pid(views.table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("customer"), "o_orderdate", "o_totalprice"), frozenset({term("customer")}), 8)
    return splitter.moved(df, 8).groupBy("_pid", "customer", F.year("o_orderdate").cast("long").alias("y")).agg(F.count("*").alias("n"), F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).alias("cents")).drop("_pid")


@query("scalar_bits", sql.on_l("SELECT src & 12 AS masked, src // 8 AS shifted, len % 7 AS rest, bit_count(flags) AS ones, count(*) AS n FROM pkt GROUP BY ALL"))
def scalar_bits(spark, sf_dir):
    p = views.pkt_l(spark, sf_dir)
    return p.groupBy(F.col("src").bitwiseAND(F.lit(12)).alias("masked"), F.call_function("div", F.col("src"), F.lit(8)).alias("shifted"), F.pmod("len", F.lit(7)).alias("rest"), F.bit_count("flags").cast("tinyint").alias("ones")).agg(F.count("*").alias("n"))


@query("scalar_dates", "SELECT CAST(date_trunc('month', l_shipdate) AS DATE) AS month, CAST(quarter(l_shipdate) AS INTEGER) AS q, CAST(max(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE))) AS INTEGER) AS days, count(*) AS n FROM lineitem GROUP BY ALL")
def scalar_dates(spark, sf_dir):
    d = F.to_date("l_shipdate")
    return views.table(spark, sf_dir, "lineitem").groupBy(F.trunc(d, "month").alias("month"), F.quarter(d).alias("q")).agg(F.max(F.datediff(d, F.lit("1995-01-01").cast("date"))).alias("days"), F.count("*").alias("n"))


@query("scalar_strings", "SELECT upper(left(source, 3)) AS head, CAST(length(source) AS INTEGER) AS n_source, regexp_extract(source, '[0-9]+') AS digits, count(*) AS n FROM documents GROUP BY ALL")
def scalar_strings(spark, sf_dir):
    s = F.col("source")
    return views.table(spark, sf_dir, "documents").groupBy(F.upper(F.substring(s, 1, 3)).alias("head"), F.length(s).alias("n_source"), F.regexp_extract(s, "[0-9]+", 0).alias("digits")).agg(F.count("*").alias("n"))


@query("scalar_json", sql.on_e("SELECT k, k % 2 AS sport, count(*) AS n, min(t) AS first_t FROM pkt GROUP BY ALL"))
def scalar_json(spark, sf_dir):
    return views.pkt_e(spark, sf_dir).groupBy("k", "sport").agg(F.count("*").alias("n"), F.min("t").alias("first_t"))


__all__ = ["DST", "ORACLE", "QUERIES", "Union"]
