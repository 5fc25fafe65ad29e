"""What the query modules share: engines over a workload, and small result frames."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keysplit.functions.terms import Mask, term
from keysplit.operators.engine import NAIVE, OPTIMISED, Config, Engine, split_by
from keysplit.plans.infer import Inference
from keysplit.plans.nodes import QuerySet, Source
from keysplit.sources import views

from . import sets

SRC, DST, SPORT, DPORT = (term(a) for a in ("src", "dst", "sport", "dport"))
NET = term("src", Mask(sets.SUBNET))
FOUR = frozenset({SRC, DST, SPORT, DPORT})
PAIR = frozenset({SRC, DST})
BY_SRC = frozenset({SRC})
BY_DST = frozenset({DST})
SUBNET_DST = frozenset({NET, DST})


def source(spark: SparkSession, sf_dir: str, name: str, view: str = "l") -> DataFrame:
    """A stream or dimension that the query sets name; only what is asked for is opened."""
    table = lambda n: views.table(spark, sf_dir, n)
    if name == "pkt":
        return views.pkt_l(spark, sf_dir) if view == "l" else views.pkt_e(spark, sf_dir)
    if name == "pkt_e":
        return views.pkt_e(spark, sf_dir)
    if name == "suppliers":
        return table("supplier").join(table("nation"), F.col("s_nationkey") == F.col("n_nationkey")).select(F.col("s_suppkey").cast("long").alias("s_suppkey"), "n_name")
    if name == "orders":
        day = F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).cast("long")
        return table("orders").select(F.col("o_custkey").alias("customer"), F.col("o_orderpriority").alias("priority"), F.col("o_orderstatus").alias("status"), day.alias("day"), F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))
    if name == "conversations":
        return table("conversations").select("conv_id", "turn", "role", F.length("text").cast("long").alias("n_chars"))
    return table(name).select("lang", "source", F.col("n_chars").cast("long").alias("n_chars"))


def engine(spark: SparkSession, sf_dir: str, qs: QuerySet, hosts: int = 4, view: str = "l", move: bool = True, per_host: int | None = 2) -> Engine:
    named = {n.name: source(spark, sf_dir, n.name, view) for n in qs.nodes if isinstance(n, Source)}
    return Engine(Inference(spark, qs), named, hosts, per_host, move=move)


def answer(spark: SparkSession, sf_dir: str, qs: QuerySet, config: Config, root: str | None = None, view: str = "l") -> DataFrame:
    """A query's result under a configuration; an inner query of the set becomes a root."""
    qs = QuerySet(qs[root]) if root else qs
    return engine(spark, sf_dir, qs, view=view, per_host=None).run(config).results[root or qs.roots[0].name]


def frame(spark: SparkSession, schema: str, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, schema)


__all__ = ["BY_DST", "BY_SRC", "Config", "DPORT", "DST", "FOUR", "NAIVE", "NET", "OPTIMISED", "PAIR", "SPORT", "SRC", "SUBNET_DST", "answer", "engine", "frame", "split_by"]
