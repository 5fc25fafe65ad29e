"""Heavy keys under a split: found by count, dealt round robin, and finished from partials.

A key with more than ``share`` of a partition's fair part of the rows is heavy. There are fewer than
m / share such keys, whatever the data, so their list may be broadcast. Rows of other keys stay where the
hash puts them and their groups are finished inside partitions; rows of heavy keys are spread by arrival number
and only their partials meet at the root.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keysplit.functions import splitter
from keysplit.functions.splitter import PID
from keysplit.functions.terms import KeyTerm, to_column

from . import decompose

HEAVY = "_heavy"


def heavy_keys(df: DataFrame, keys: frozenset[KeyTerm], m: int, share: float = 1.0) -> DataFrame:
    """The heavy values of a key set (columns k0, k1, ...) with their rows."""
    terms = [to_column(t).alias(f"k{i}") for i, t in enumerate(sorted(keys))]
    per = df.select(*terms).groupBy(*[f"k{i}" for i in range(len(terms))]).agg(F.count("*").alias("n_rows"))
    total = per.agg(F.sum("n_rows").alias("total"))
    limit = total.first()["total"] or 0  # one row
    return per.filter(F.col("n_rows") > F.lit(share * limit / m))


def split(df: DataFrame, keys: frozenset[KeyTerm], m: int, seq: str = "seq", share: float = 1.0, hash: str = "xx") -> DataFrame:
    """``df`` with ``_pid`` and ``_heavy``."""
    heavy = F.broadcast(heavy_keys(df, keys, m, share).drop("n_rows").withColumn(HEAVY, F.lit(True)))  # fewer than m / share rows
    on = None
    for i, t in enumerate(sorted(keys)):
        same = to_column(t).eqNullSafe(F.col(f"k{i}"))
        on = same if on is None else on & same
    marked = df.join(heavy, on, "left").drop(*[f"k{i}" for i in range(len(keys))])
    own = splitter.slice_of(keys, m, hash)
    return marked.withColumn(HEAVY, F.coalesce(HEAVY, F.lit(False))).withColumn(PID, F.when(F.col(HEAVY), F.pmod(F.col(seq), F.lit(m)).cast("int")).otherwise(own))


def aggregate(df: DataFrame, keys: dict[str, str], aggs: dict[str, tuple[str, str]], m: int) -> DataFrame:
    """A grouping that the split suits, over a split frame: light groups whole per partition, heavy ones from partials."""
    named = df.withColumns({c: F.expr(e) for c, e in keys.items()})
    placed = splitter.moved(named, m)
    light = placed.filter(~F.col(HEAVY)).groupBy(PID, *keys).agg(*decompose.direct(aggs)).drop(PID)
    part = named.filter(F.col(HEAVY)).groupBy(PID, *keys).agg(*decompose.sub(aggs))
    return light.unionByName(part.groupBy(*keys).agg(*decompose.final(aggs)))
