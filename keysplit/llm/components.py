"""Connected components of a link table by alternating star contractions, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """``links``: columns a, b (long). Gives node and root, the least node of its component, for every linked node.

    Each round hangs the larger neighbours of a node on its least neighbour, then the smaller ones; the
    links become stars when nothing moves any more. A round writes its links to the shared folder.
    """
    spark = links.sparkSession
    edges, path = common.settled_at(links.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "links")
    seen = None
    for _ in range(rounds):
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"), F.count("*").alias("n"))
        # the centre of a large star is a hot key
        large = common.joined(both.filter("v > u"), least.select("u", "m"), "u", least).select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
        small = common.joined(large, low.select("u", "m"), "u", low).filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low.select("u", F.col("m").alias("v")))
        new, new_path = common.settled_at(small.distinct(), "stars")
        common.delete(spark, path)
        edges, path = new, new_path
        state = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if state == seen:
            break
        seen = state
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).union(edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
