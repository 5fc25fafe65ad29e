"""The query sets of the experiments, over the packet views."""

from __future__ import annotations

import struct

from keysplit.operators.arrow_agg import ArrowAggregate
from keysplit.plans.nodes import Aggregate, Generate, Join, QuerySet, Select, Source, Union, Windowed

PKT_L = ("seq", "t", "src", "dst", "sport", "dport", "flags", "len")
PKT_E = ("seq", "ts", "t", "src", "dst", "k", "sport", "dport", "flags", "len")
FLOW = {"src": "src", "dst": "dst", "sport": "sport", "dport": "dport"}
PATTERN = 59
SUBNET = 0xFFF0
DAY = 86_400


def stream(columns: tuple[str, ...] = PKT_L, name: str = "pkt") -> Source:
    return Source(name, columns, frozenset({"t", "ts", "seq"}), 8 * len(columns), frozenset(columns) - {"ts"})


def pair_bytes() -> QuerySet:
    return QuerySet(Aggregate("pair_bytes", stream(PKT_E), {"tb": f"t div {DAY}", "src": "src", "dst": "dst"}, {"total_len": ("sum", "len")}))


def stream_join() -> QuerySet:
    s = stream(PKT_E)
    side = [Aggregate(f"{e}s", s, {"tb": f"t div {DAY}", "src": "src"}, {"total_len": ("sum", "len")}, where=f"dst = '{e}'") for e in ("click", "purchase")]
    return QuerySet(Join("both", *side, (("tb", "tb"), ("src", "src")), columns={"tb": "l.tb", "src": "l.src", "both_len": "l.total_len + r.total_len"}))


def flows(epoch: int = 1250, having: str | None = None) -> QuerySet:
    aggs = {"n_packets": ("count", "*"), "n_bytes": ("sum", "len"), "first_t": ("min", "t"), "last_t": ("max", "t"), "or_flags": ("bit_or", "flags")}
    return QuerySet(Aggregate("flows", stream(), {"tb": f"t div {epoch}", **FLOW}, aggs, having=having))


def suspicious() -> QuerySet:
    aggs = {"or_flags": ("bit_or", "flags"), "n_packets": ("count", "*"), "n_bytes": ("sum", "len")}
    return QuerySet(Aggregate("suspicious", stream(), {"tb": "t div 1250", **FLOW}, aggs, having=f"or_flags = {PATTERN}"))


def _ranked(s: Source, keys: tuple[str, ...], order: tuple[str, ...]) -> Windowed:
    part = Select("in_epoch", s, {"tb": "t div 365", **{c: c for c in PKT_L}})
    return Windowed("ranked", part, ("tb", *keys), order, {"rn": "row_number()"})


def subnet_jitter() -> QuerySet:
    s = stream()
    subnet = Aggregate("subnet", s, {"tb": "t div 365", "net": f"src & {SUBNET}", "dst": "dst"}, {"n_packets": ("count", "*"), "n_bytes": ("sum", "len")})
    ranked = _ranked(s, tuple(FLOW), ("t", "seq", "len"))
    nxt = Select("next_rank", ranked, {"tb": "tb", **FLOW, "t": "t", "rn": "rn - 1"})
    on = (("tb", "tb"), *((c, c) for c in FLOW), ("rn", "rn"))
    jitter = Join("jitter", ranked, nxt, on, columns={"tb": "l.tb", **{c: f"l.{c}" for c in FLOW}, "rn": "l.rn", "delay": "r.t - l.t"})
    return QuerySet(subnet, jitter)


def conflicting() -> QuerySet:
    """An aggregation and a join whose keys have nothing in common."""
    s = stream()
    by_dst = Aggregate("by_dst", s, {"tb": "t div 365", "dst": "dst"}, {"n_packets": ("count", "*"), "n_bytes": ("sum", "len")})
    keys = ("src", "sport", "dport")
    ranked = _ranked(s, keys, ("t", "seq", "len", "dst", "flags"))
    nxt = Select("next_rank", ranked, {"tb": "tb", **{c: c for c in keys}, "t": "t", "rn": "rn - 1"})
    on = (("tb", "tb"), *((c, c) for c in keys), ("rn", "rn"))
    return QuerySet(by_dst, Join("jitter", ranked, nxt, on, columns={"tb": "l.tb", **{c: f"l.{c}" for c in keys}, "rn": "l.rn", "delay": "r.t - l.t"}))


def chain() -> QuerySet:
    counts = Aggregate("pair_counts", stream(), {"tb": "t div 365", "src": "src", "dst": "dst"}, {"cnt": ("count", "*")})
    peak = Aggregate("peak", counts, {"tb": "tb", "src": "src"}, {"max_cnt": ("max", "cnt")})
    return QuerySet(Join("succession", peak, peak, (("tb", "tb + 1"), ("src", "src")), columns={"tb": "l.tb", "src": "l.src", "max_now": "l.max_cnt", "max_before": "r.max_cnt"}))


def fanout() -> QuerySet:
    conn = Aggregate("conn", stream(), {"tb": "t div 1250", **FLOW}, {"n_packets": ("count", "*"), "n_bytes": ("sum", "len")})
    return QuerySet(Aggregate("fanout", conn, {"tb": "tb", "src": "src", "dst": "dst"}, {"n_conn": ("count", "*")}))


def port_counts() -> QuerySet:
    return QuerySet(Aggregate("port_counts", stream(), {"t": "t", "src": "src", "dst": "dst", "sport": "sport"}, {"cnt": ("count", "*")}))


def large(n: int = 50) -> QuerySet:
    """Many queries over one stream, some on others, as a site runs them."""
    s = stream()
    keys = (("src", "dst"), ("src",), ("src", "dst", "sport"), ("src", "dst", "sport", "dport"), ("dst", "src", "dport"))
    roots, k = [], 0
    while k < n:
        group = keys[k % len(keys)]
        a = Aggregate(f"q{k:02d}", s, {"tb": f"t div {60 + 5 * k}", **{c: c if k % 7 else (f"{c} & {SUBNET}" if c == "src" else c) for c in group}}, {"n": ("count", "*")}, where=f"len > {k}")
        k += 1
        if k < n and k % 3 == 0:
            a = Aggregate(f"q{k:02d}", a, {"tb": "tb", "src": "src"}, {"n": ("max", "n")})
            k += 1
        roots.append(a)
    return QuerySet(*roots)


def _second(batch) -> bytes:
    return _best_two(batch.column(0).drop_null().to_pylist())


def _best_two(values: list[int]) -> bytes:
    return struct.pack(f"<{min(2, len(set(values)))}q", *sorted(set(values))[-2:])


#: a user's own aggregate: the state is the two largest values
SECOND_LARGEST = ArrowAggregate(("len",), _second, lambda a, b: _best_two([*struct.unpack(f"<{len(a) // 8}q", a), *struct.unpack(f"<{len(b) // 8}q", b)]), lambda s: struct.unpack("<2q", s)[0] if len(s) == 16 else None, "bigint")


def panes() -> QuerySet:
    """Sliding windows of four panes: a pane is summed once and counted to each window that it is in."""
    pane = Aggregate("panes", stream(), {"p": "t div 90", "src": "src"}, {"n": ("sum", "len")})
    windows = Generate("windows", pane, {"src": "src", "n": "n"}, "explode(sequence(p, p + 3))", "w")
    return QuerySet(Aggregate("sliding", windows, {"w": "w", "src": "src"}, {"n_bytes": ("sum", "n")}))


def shifted() -> QuerySet:
    """Sources beside their neighbours' destinations: the join's sides differ by an offset, so no split by source suits it."""
    s = stream()
    a = Aggregate("a", s, {"src": "src"}, {"a_n": ("count", "*")}, where="len > 25")
    b = Aggregate("b", s, {"src": "src", "dst": "dst"}, {"b_n": ("count", "*")}, where="len > 40")
    return QuerySet(Join("neighbours", a, b, (("src", "src + 1"),), columns={"src": "l.src", "dst": "r.dst", "a_n": "l.a_n", "b_n": "r.b_n"}))


def masked() -> QuerySet:
    """Groups by the high bits of a number that may be negative."""
    s = Select("moved", stream(), {"part": "src * 1", "src": "src", "low": "src - 50", "len": "len"})
    return QuerySet(Aggregate("high", s, {"high": "low & -16"}, {"n": ("count", "*"), "n_bytes": ("sum", "len")}))


def nations() -> QuerySet:
    """The stream grouped by source, against static dimensions, grouped by nation."""
    per = Aggregate("per_src", stream(), {"src": "src"}, {"n": ("count", "*"), "n_bytes": ("sum", "len")})
    dims = Source("suppliers", ("s_suppkey", "n_name"), static=True)
    named = Join("named", per, dims, (("src", "s_suppkey"),), columns={"src": "l.src", "nation": "r.n_name", "n": "l.n", "n_bytes": "l.n_bytes"})
    return QuerySet(Aggregate("by_nation", named, {"nation": "nation"}, {"n": ("sum", "n"), "n_bytes": ("sum", "n_bytes")}))


def mixed() -> QuerySet:
    """Fifty queries over five streams, as a site runs them: most on packets, some on the results of others."""
    roots = list(large(26).roots)
    e = stream(PKT_E, "pkt_e")
    for k in range(12):
        keys = (("src", "dst"), ("src",), ("src", "k"))[k % 3]
        a = Aggregate(f"e{k:02d}", e, {"tb": f"t div {DAY * (1 + k)}", **{c: c for c in keys}}, {"n": ("count", "*"), "n_bytes": ("sum", "len")}, where=f"len > {100 * k}")
        roots.append(a if k % 4 else Aggregate(f"e{k:02d}_peak", a, {"tb": "tb", "src": "src"}, {"n": ("max", "n")}))
    orders = Source("orders", ("customer", "priority", "status", "day", "cents"), frozenset({"day"}), 40, frozenset({"customer", "cents"}))
    for k, keys in enumerate((("customer",), ("customer", "priority"), ("customer", "status"))):
        roots.append(Aggregate(f"o{k}", orders, {"decade": "day div 3650", **{c: c for c in keys}}, {"n": ("count", "*"), "cents": ("sum", "cents")}))
    turns = Source("conversations", ("conv_id", "turn", "role", "n_chars"), frozenset({"turn"}), 32)
    for k, keys in enumerate((("conv_id",), ("conv_id", "role"))):
        roots.append(Aggregate(f"c{k}", turns, {c: c for c in keys}, {"n": ("count", "*"), "n_chars": ("sum", "n_chars")}))
    docs = Source("documents", ("lang", "source", "n_chars"), frozenset(), 48)
    for k, keys in enumerate(({"source": "source", "lang": "lang"}, {"family": "left(source, 4)", "lang": "lang"}, {"family": "left(source, 4)"}, {"family": "left(source, 3)"})):
        roots.append(Aggregate(f"d{k}", docs, keys, {"n": ("count", "*"), "n_chars": ("sum", "n_chars")}))
    return QuerySet(*roots)


def unioned() -> QuerySet:
    s = stream()
    light = Select("light", s, {c: c for c in PKT_L}, where="len < 10")
    heavy = Select("heavy", s, {c: c for c in PKT_L}, where="len > 40")
    return QuerySet(Aggregate("extremes", Union("either", (light, heavy)), {"src": "src", "dst": "dst"}, {"n": ("count", "*"), "n_bytes": ("sum", "len")}))
