"""Runs a plan as DataFrames.

The split's number ``_pid`` is carried through every operator that runs inside partitions and put into its
grouping and join keys: it is a function of them there, so nothing changes but that Spark sees the data to
be in place already. One shuffle (the split itself) then serves the whole chain of localised operators.
``explicit`` builds one copy of each localised operator per partition instead, for audits.

A key that a large share of the stream has would make one partition's task as long as the rest together.
With ``Config.heavy`` such keys are found first (``skew``); their rows run the localised operators by Spark's
own plan, spread over all tasks by the finer keys and from partial aggregates, beside the light rows in
their partitions. No group or join pair has both kinds of rows, as the split's terms are functions of its keys.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keysplit.functions import splitter
from keysplit.functions.splitter import HID, PID
from keysplit.plans.infer import Inference
from keysplit.plans.nodes import Aggregate, Generate, Join, Node, QuerySet, Select, SetOp, Source, TopK, Union, Windowed
from keysplit.plans.planner import CENTRAL, LOCAL, SUBSUPER, TOP_TWO, Plan, agnostic, optimise

from . import decompose, skew


@dataclass(frozen=True)
class Config:
    """How the stream is split (``keys``, or round robin by arrival number) and what happens before the root.

    heavy: keys with more than this share of a partition's fair part of the rows are spread; None looks for none.
    """

    name: str
    keys: frozenset | None = None
    partials: str = "off"
    force_central: tuple[str, ...] = ()
    hash: str = "xx"
    heavy: float | None = None


CENTRAL_ONLY = Config("central")
SHIP_RAW = Config("ship_raw")
NAIVE = Config("naive", partials="partition")
OPTIMISED = Config("optimised", partials="host")


def split_by(name: str, keys: frozenset, partials: str = "off", force_central: tuple[str, ...] = (), hash: str = "xx", heavy: float | None = None) -> Config:
    return Config(name, keys, partials, force_central, hash, heavy)


@dataclass
class Run:
    """One evaluation: results by query, what was shipped to the root, and what each query read where.

    shipped: (query, frame with ``_hid``). worked: (query, frame with ``_hid``) of rows that queries read on hosts,
    or without it where they read them at the root.
    """

    results: dict[str, DataFrame] = field(default_factory=dict)
    shipped: list[tuple[str, DataFrame]] = field(default_factory=list)
    worked: list[tuple[str, DataFrame]] = field(default_factory=list)
    plan: Plan | None = None


class Engine:
    """``per_host``: partitions of a host; None for as many as the session's shuffles have in all.

    in_force: the key set by which the sources carry ``_pid`` already, as they are stored; a run with these keys
    takes them as they are.
    """

    def __init__(self, inference: Inference, sources: dict[str, DataFrame], hosts: int = 4, per_host: int | None = 2, seq: str = "seq", move: bool = True, in_force: frozenset | None = None):
        self.in_force = in_force
        self.inference, self.qs, self.sources = inference, inference.qs, sources
        if per_host is None:
            per_host = max(2, -(-int(inference.spark.conf.get("spark.sql.shuffle.partitions")) // hosts))
        self.m, self.per_host, self.seq, self.move = hosts * per_host, per_host, seq, move

    def run(self, config: Config) -> Run:
        plan = agnostic(self.qs) if config.name == "central" else optimise(self.inference, config.keys or frozenset(), config.partials, config.force_central)
        out = Run(plan=plan)
        frames: dict[str, DataFrame] = {}
        heavy: dict[str, DataFrame] = {}  # the same of heavy keys' rows, without ``_pid``
        merged: dict[str, DataFrame] = {}

        def spread(n: Node) -> DataFrame:
            """All of a local node's rows, with the partition that holds or would hold them."""
            df = frames[n.name]
            if n.name not in heavy:
                return df
            rest = heavy[n.name]
            return df.unionByName(rest.withColumn(PID, F.pmod(F.xxhash64(*rest.columns), F.lit(self.m)).cast("int")))

        def at_root(n: Node) -> DataFrame:
            """A node's rows at the root: shipped once, whoever reads them."""
            if plan.is_local(n) and not _static(n) and n.name not in merged:
                df = spread(n)
                if config.name != "central":
                    out.shipped.append((n.name, splitter.assign_hid(df, self.per_host)))
                merged[n.name] = df.drop(PID)
            return merged.get(n.name, frames[n.name])

        for n in self.qs.nodes:
            if _static(n):
                frames[n.name] = heavy[n.name] = self.sources[n.name]
                continue
            if isinstance(n, Source):
                frames[n.name] = self._split(self.sources[n.name], config)
                if config.heavy and config.keys:
                    marked = skew.split(self.sources[n.name], config.keys, self.m, self.seq, config.heavy, config.hash)
                    light = marked.filter(~F.col(skew.HEAVY)).drop(skew.HEAVY)
                    frames[n.name] = splitter.moved(light, self.m) if self.move else light
                    heavy[n.name] = marked.filter(F.col(skew.HEAVY)).drop(skew.HEAVY, PID)
                continue
            place, below = plan.place[n.name], [c for c in n.children if not _static(c)]
            if place in (LOCAL, SUBSUPER, TOP_TWO):
                out.worked += [(n.name, splitter.assign_hid(spread(c), self.per_host)) for c in below]
            if place == LOCAL:
                frames[n.name] = _apply(n, [frames[c.name] for c in n.children], (PID,))
                if any(c.name in heavy for c in below):
                    heavy[n.name] = _apply(n, [heavy[c.name] for c in n.children], ())
            elif place == SUBSUPER:
                frames[n.name] = self._two_steps(n, spread(n.children[0]), config, out)
            elif place == TOP_TWO:
                frames[n.name] = self._two_tops(n, spread(n.children[0]), out)
            else:
                fed = [at_root(c) for c in n.children]
                frames[n.name] = _apply(n, fed, ())
                out.worked += [(n.name, df) for df in fed]
        for r in self.qs.roots:
            out.results[r.name] = at_root(r)
        return out

    def _split(self, df: DataFrame, config: Config) -> DataFrame:
        if self.in_force and config.keys == self.in_force:
            return df
        if self.in_force:
            df = df.drop(PID)
        if config.name == "central":
            return df
        if config.keys:
            df = splitter.assign_pid(df, config.keys, self.m, config.hash)
            return splitter.moved(df, self.m) if self.move else df
        return splitter.assign_round_robin(df, self.seq, self.m)

    def _two_steps(self, n: Aggregate, df: DataFrame, config: Config, out: Run) -> DataFrame:
        keys = list(n.keys)
        df = splitter.assign_hid(_where(df, n.where), self.per_host)
        named = [F.expr(e).alias(c) for c, e in n.keys.items()]
        value = decompose.regrouped(n.aggs)
        if value:  # a value that is told apart is a key of the partials
            named.append(F.expr(value).alias(decompose.VALUE))
        held = [*keys, *[decompose.VALUE][: bool(value)]]
        part = df.groupBy(PID, HID, *named).agg(*(decompose.sub(n.aggs) or [F.lit(1).alias("_one")]))
        if config.partials == "host":
            part = part.groupBy(HID, *held).agg(*(decompose.combine(n.aggs) or [F.lit(1).alias("_one")]))
        out.shipped.append((n.name, part))
        out.worked.append((n.name, part.drop(PID, HID)))
        return _having(part.groupBy(*keys).agg(*decompose.final(n.aggs)), n.having)

    def _two_tops(self, n: TopK, df: DataFrame, out: Run) -> DataFrame:
        order = [F.expr(o[:-5]).desc() if o.endswith(" desc") else F.expr(o).asc() for o in n.order]
        best = df.withColumn("_rank", F.row_number().over(Window.partitionBy(PID).orderBy(*order))).filter(F.col("_rank") <= n.k).drop("_rank")
        out.shipped.append((n.name, splitter.assign_hid(best, self.per_host)))
        out.worked.append((n.name, best.drop(PID)))
        return best.drop(PID).orderBy(*order).limit(n.k)


def _where(df: DataFrame, where: str | None) -> DataFrame:
    return df.filter(where) if where else df


def _having(df: DataFrame, having: str | None) -> DataFrame:
    return df.filter(having) if having else df


def _static(n: Node) -> bool:
    return isinstance(n, Source) and n.static


#: a dimension is broadcast if its plan's size in bytes is known to be at most this
BROADCAST_BYTES = 64 << 20


def _sized(df: DataFrame) -> DataFrame:
    """Broadcast if small for certain; otherwise joined as Spark sees fit."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return F.broadcast(df) if size <= BROADCAST_BYTES else df


def _apply(n: Node, dfs: list[DataFrame], carried: tuple[str, ...]) -> DataFrame:
    """One operator over its inputs; ``carried`` columns go through it and into its keys."""
    df = dfs[0]
    if isinstance(n, Select):
        df = _where(df, n.where)
        return df.select(*carried, *[F.expr(e).alias(c) for c, e in n.columns.items()]) if n.columns else df
    if isinstance(n, Generate):
        return df.select(*carried, *[F.expr(e).alias(c) for c, e in n.columns.items()], F.expr(n.expr).alias(n.made))
    if isinstance(n, Aggregate):
        df = _where(df, n.where)
        if n.sets is not None:
            df = df.withColumns({c: F.expr(e) for c, e in n.keys.items()})
            grouped = df.groupingSets([[F.col(c) for c in (*carried, *s)] for s in n.sets], *carried, *n.keys)
            return _having(grouped.agg(*decompose.direct(n.aggs)), n.having)
        return _having(df.groupBy(*carried, *[F.expr(e).alias(c) for c, e in n.keys.items()]).agg(*decompose.direct(n.aggs)), n.having)
    if isinstance(n, Join):
        left, right = dfs[0].alias("l"), (_sized(dfs[1]) if _static(n.right) else dfs[1]).alias("r")
        on = F.lit(True)
        for c in carried if not _static(n.right) else ():
            on = on & (F.col(f"l.{c}") == F.col(f"r.{c}"))
        for a, b in n.on:
            on = on & (F.expr(_of(a, "l", dfs[0])) == F.expr(_of(b, "r", dfs[1])))
        if n.residual:
            on = on & F.expr(n.residual)
        how = {"semi": "left_semi", "anti": "left_anti"}.get(n.how, n.how)
        keep = [F.coalesce(F.col(f"l.{c}"), F.col(f"r.{c}")).alias(c) if how == "full" else F.col(f"{'r' if how == 'right' else 'l'}.{c}").alias(c) for c in carried]
        return left.join(right, on, how).select(*keep, *[F.expr(e).alias(c) for c, e in n.columns.items()])
    if isinstance(n, Union):
        out = df
        for d in dfs[1:]:
            out = out.unionByName(d)
        return out
    if isinstance(n, SetOp):
        # as a grouped semi or anti join: it keeps what partitioning there is
        right = dfs[1].select(*df.columns).distinct()
        on = [F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) for c in df.columns]
        cond = on[0]
        for c in on[1:]:
            cond = cond & c
        return df.distinct().alias("a").join(right.alias("b"), cond, "left_semi" if n.kind == "intersect" else "left_anti")
    if isinstance(n, Windowed):
        w = Window.partitionBy(*carried, *[F.expr(p) for p in n.partition]).orderBy(*[F.expr(o[:-5]).desc() if o.endswith(" desc") else F.expr(o) for o in n.order])
        return df.withColumns({c: F.expr(e).over(w) for c, e in n.columns.items()})
    if isinstance(n, TopK):
        return df.orderBy(*[F.expr(o[:-5]).desc() if o.endswith(" desc") else F.expr(o) for o in n.order]).limit(n.k)
    raise ValueError(f"cannot run {n.name}")


def _of(text: str, side: str, df: DataFrame) -> str:
    """An expression over one side's columns, qualified."""
    import re

    return re.sub(r"[A-Za-z_][A-Za-z_0-9]*", lambda m: f"{side}.{m[0]}" if m[0] in df.columns else m[0], text)


def explicit(qs: QuerySet, source: str, df: DataFrame, m: int, root: str) -> DataFrame:
    """A query run on each partition alone, copy by copy, and the union of the results."""
    out = None
    for pid in range(m):
        frames: dict[str, DataFrame] = {}
        for n in qs.nodes:
            frames[n.name] = df.filter(F.col(PID) == pid).drop(PID) if isinstance(n, Source) else _apply(n, [frames[c.name] for c in n.children], ())
        out = frames[root] if out is None else out.unionByName(frames[root])
    return out


Runner = Callable[[Config], Run]
__all__ = ["CENTRAL", "CENTRAL_ONLY", "Config", "Engine", "NAIVE", "OPTIMISED", "Run", "Runner", "SHIP_RAW", "explicit", "split_by"]
