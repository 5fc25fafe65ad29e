"""Checks on data that a split suits a query: the query over the whole against the union over the parts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keysplit.functions import splitter
from keysplit.functions.terms import KeyTerm, to_column
from keysplit.plans.nodes import QuerySet, Source

from .engine import _apply


def _evaluated(qs: QuerySet, df: DataFrame, root: str, carried: tuple[str, ...]) -> DataFrame:
    frames: dict[str, DataFrame] = {}
    for n in qs.nodes:
        frames[n.name] = df if isinstance(n, Source) else _apply(n, [frames[c.name] for c in n.children], carried)
    return frames[root]


def union_of_parts(qs: QuerySet, df: DataFrame, root: str, keys: frozenset[KeyTerm], m: int, hash: str = "portable") -> DataFrame:
    """What the union of the query's results over the parts holds: grouping by part gives just that."""
    return _evaluated(qs, splitter.assign_pid(df, keys, m, hash), root, (splitter.PID,)).drop(splitter.PID)


def audit(qs: QuerySet, df: DataFrame, root: str, keys: frozenset[KeyTerm], m: int, hash: str = "portable") -> DataFrame:
    """One row: rows of the true answer, of the union, and rows that either has and the other has not."""
    whole = _evaluated(qs, df, root, ())
    parts = union_of_parts(qs, df, root, keys, m, hash).select(*whole.columns)
    named = {"whole_rows": whole, "union_rows": parts, "missing": whole.exceptAll(parts), "extra": parts.exceptAll(whole)}
    out = None
    for name, d in named.items():
        row = d.agg(F.count("*").alias("n")).select(F.lit(name).alias("what"), "n")
        out = row if out is None else out.union(row)
    return out.agg(*[F.sum(F.when(F.col("what") == name, F.col("n")).otherwise(0)).alias(name) for name in named])


def is_function_of(df: DataFrame, coarse: KeyTerm, fine: KeyTerm) -> DataFrame:
    """One row: values of the finer term, and those under which the coarser one is not unique."""
    per = df.select(to_column(fine).alias("f"), to_column(coarse).alias("g")).groupBy("f").agg((F.min("g") != F.max("g")).cast("long").alias("broken"))
    return per.agg(F.count("*").alias("fine_values"), F.sum("broken").alias("broken_values"))
