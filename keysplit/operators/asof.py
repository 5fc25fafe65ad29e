"""Joins to the newest earlier row.

The two sides are put one after the other and sorted by key and time once; the newest row of the right side so far
is a running value. Nothing is compared pair by pair, and a key's rows pass through its task in order.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

_SIDE, _RIGHT, _LEFT, _AT = "_asof_side", "_asof_right", "_asof_left", "_asof_at"


def join(left: DataFrame, right: DataFrame, on: tuple[str, ...], time: str, take: dict[str, str], carried: tuple[str, ...] = ()) -> DataFrame:
    """All rows of ``left`` with columns ``take`` (new name to name) of the newest row of ``right`` that is not later.

    ``carried`` columns (a split's number) are functions of ``on`` and keep its partitioning. Rows of a null key or
    time have no earlier row; of right rows at one time any one counts.
    """
    keys = [*carried, *on]
    found = F.struct(*[F.col(c).alias(n) for n, c in take.items()])
    a = left.select(*keys, F.col(time).alias(_AT), F.struct("*").alias(_LEFT), F.lit(None).cast(right.select(found.alias("x")).schema["x"].dataType).alias(_RIGHT), F.lit(1).alias(_SIDE))
    b = right.filter(F.col(time).isNotNull()).dropna(subset=list(on)).select(*keys, F.col(time).alias(_AT), F.lit(None).cast(a.schema[_LEFT].dataType).alias(_LEFT), found.alias(_RIGHT), F.lit(0).alias(_SIDE))
    so_far = Window.partitionBy(*keys).orderBy(_AT, _SIDE).rowsBetween(Window.unboundedPreceding, 0)
    every = a.unionByName(b).withColumn(_RIGHT, F.last(_RIGHT, ignorenulls=True).over(so_far))
    return every.filter(F.col(_SIDE) == 1).select(f"{_LEFT}.*", *[F.col(f"{_RIGHT}.{n}").alias(n) for n in take])
