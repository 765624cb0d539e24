"""Connected components by alternating large-star and small-star steps (a published map-reduce method).

A large-star step links every larger neighbour of a node to the least node among
it and its neighbours, a small-star step does so for the smaller ones. Both are
a minimum for each node, combined before the shuffle, and a join with it; no
neighbour list is gathered. The number of links never grows, and rounds grow
with the logarithm of the largest component.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_table, materialise_small


def _large_star(links: DataFrame) -> DataFrame:
    both = links.union(links.select(F.col("v"), F.col("u")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("at"), F.least("u", "m").alias("m"))
    return both.where("v > u").join(least, F.col("u") == F.col("at")).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _small_star(links: DataFrame) -> DataFrame:
    least = links.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("at"), "m")
    pairs = links.join(least, F.col("u") == F.col("at"))
    return pairs.select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").union(least.select("at", "m")).distinct()


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component) of every node that has a link; the component is its least node.

    Links may repeat, run either way or join a node to itself; an empty table gives an empty result.
    """
    now = materialise_small(links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct(), "links")
    known = None
    while True:
        state = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
        if state == known:
            return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(now.select(F.col("v"), F.col("v")).distinct())
        known = state
        after = materialise_small(_small_star(_large_star(now)), "links")
        drop_table(now)
        now = after
