"""Splitting a stream into partitions: hash ranges over key terms, round robin, random, and their balance.

Partition i of m owns the i-th of m equal slices of the hash's range. ``portable`` is a small integer hash
that any SQL engine can repeat; ``xx`` is Spark's 64-bit hash. Splitting adds a column ``_pid`` and moves
nothing by itself; ``moved`` sends every row to the partition of its number.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .terms import KeyTerm, to_column

RANGE = 1 << 20
#: fixed values of the portable hash, shared with the SQL it is checked against
WEIGHT, MULTIPLIER = 31, 2_654_435_761
PID, HID = "_pid", "_hid"

KeySet = frozenset


def keyset(*terms: KeyTerm) -> frozenset[KeyTerm]:
    return frozenset(terms)


def shown(keys: frozenset[KeyTerm]) -> str:
    return "(" + ", ".join(str(t) for t in sorted(keys)) + ")"


def slice_of(keys: frozenset[KeyTerm], m: int, hash: str = "xx") -> Column:
    """The number of the slice that a row's key terms fall into."""
    terms = sorted(keys)
    if hash == "portable":
        total = F.lit(0).cast("long")
        for k, t in enumerate(terms):
            total = total + F.coalesce(to_column(t).cast("long"), F.lit(0)) * F.lit(WEIGHT**k)
        mixed = F.pmod(F.pmod(total, F.lit(RANGE)) * F.lit(MULTIPLIER), F.lit(RANGE))
    else:
        # as longs, so that ints and longs of one value go the same way
        cols = [to_column(t) for t in terms]
        mixed = F.shiftrightunsigned(F.xxhash64(*cols), 44)
    return F.call_function("div", mixed * F.lit(m), F.lit(RANGE)).cast("int")


def assign_pid(df: DataFrame, keys: frozenset[KeyTerm], m: int, hash: str = "xx") -> DataFrame:
    whole = {c for c, t in df.dtypes if t in {"tinyint", "smallint", "int"}} & {t.attr for t in keys}
    return df.withColumns({c: F.col(c).cast("long") for c in whole}).withColumn(PID, slice_of(keys, m, hash))


def assign_round_robin(df: DataFrame, seq: str, m: int) -> DataFrame:
    """By arrival number, so that a replay splits alike; no global sort."""
    return df.withColumn(PID, F.pmod(F.col(seq), F.lit(m)).cast("int"))


def assign_random(df: DataFrame, m: int, seed: int = 0) -> DataFrame:
    return df.withColumn(PID, F.floor(F.rand(seed) * m).cast("int"))


def assign_hid(df: DataFrame, per_host: int = 2) -> DataFrame:
    return df.withColumn(HID, F.call_function("div", F.col(PID), F.lit(per_host)).cast("int"))


def moved(df: DataFrame, m: int) -> DataFrame:
    """Every row in the physical partition of its number: the one shuffle that all localised operators share."""
    return df.repartitionById(m, PID)


def balance(df: DataFrame, m: int) -> DataFrame:
    """Rows, slices used, empty slices, largest slice, and largest over mean of the used ones in hundredths."""
    per = df.groupBy(PID).agg(F.count("*").alias("rows"))
    return per.agg(F.sum("rows").alias("n_rows"), F.count("*").alias("used"), (F.lit(m) - F.count("*")).alias("empty"), F.max("rows").alias("largest")).withColumn("skew_pct", F.call_function("div", F.col("largest") * F.col("used") * 100, F.col("n_rows")))


def fanout(df: DataFrame, keys: frozenset[KeyTerm], exact: bool = False) -> DataFrame:
    """One row: distinct values of a key set; below a few times m, a split leaves slices empty or uneven."""
    value = F.struct(*[to_column(t).alias(f"k{i}") for i, t in enumerate(sorted(keys))])
    return df.agg((F.count_distinct(value) if exact else F.approx_count_distinct(value)).alias("key_values"))


@dataclass(frozen=True)
class Capability:
    """What splitting hardware can do; ``None`` sets no limit."""

    attrs: frozenset[str] | None = None
    kinds: frozenset[str] | None = None
    max_terms: int | None = None
    max_parts: int | None = None
    coarsen: dict[str, KeyTerm] = field(default_factory=dict, hash=False)


def parts(m: int, cap: Capability | None) -> int:
    """How many partitions the hardware can make of a stream that ``m`` are wanted of."""
    return m if cap is None or cap.max_parts is None else min(m, cap.max_parts)


def restrict(keys: frozenset[KeyTerm], cap: Capability) -> frozenset[KeyTerm]:
    """The terms that the hardware can do: others are coarsened where it has a coarser one, or dropped."""
    from .terms import refines

    out = set()
    for t in sorted(keys):
        able = (cap.attrs is None or t.attr in cap.attrs) and (cap.kinds is None or all(s.kind in cap.kinds for s in t.steps))
        if able:
            out.add(t)
        elif (c := cap.coarsen.get(t.attr)) and refines(t, c):
            out.add(c)
    return frozenset(sorted(out)[: cap.max_terms]) if cap.max_terms is not None else frozenset(out)


__all__ = ["Capability", "HID", "KeySet", "PID", "assign_hid", "assign_pid", "assign_random", "assign_round_robin", "balance", "fanout", "keyset", "moved", "parts", "restrict", "shown", "slice_of"]
