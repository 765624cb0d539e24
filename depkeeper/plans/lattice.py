"""The lattice of column sets and the covers as tables: masks are longs, one row a set or dependency."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def lattice_neighbours(spark: SparkSession, m: int, direction: str = "up") -> DataFrame:
    """(mask, level, neighbour): every set of m columns with its direct supersets ("up") or subsets ("down"); 2**m sets, for small m."""
    bit = F.explode(F.transform(F.sequence(F.lit(0), F.lit(m - 1)), lambda i: F.pow(F.lit(2), i).cast("long"))).alias("bit")
    sets = spark.range(1 << m).select(F.col("id").alias("mask"), F.bit_count("id").alias("level"), bit)
    has = F.col("mask").bitwiseAND(F.col("bit")) > 0
    return sets.where(~has if direction == "up" else has).select("mask", "level", F.col("mask").bitwiseXOR(F.col("bit")).alias("neighbour"))


def _parts(lhs: str):
    return F.when(F.col(lhs) == "", F.array().cast("array<string>")).otherwise(F.split(lhs, ","))


def contained(fds: DataFrame, non_fds: DataFrame, missing: int) -> DataFrame:
    """(lhs, rhs, n): for each dependency the number of non-dependencies of the same right side that hold all but ``missing`` columns of its left side.

    Covers are tables of at most some hundred thousand rows; they meet by right side.
    """
    other = non_fds.select(F.col("lhs").alias("_lhs"), F.col("rhs").alias("_rhs"))
    lacking = F.size(F.array_except(_parts("lhs"), _parts("_lhs")))
    hits = fds.join(other, (F.col("rhs") == F.col("_rhs")) & (lacking == missing), "left")
    return hits.groupBy("lhs", "rhs").agg(F.count("_rhs").alias("n"))


def inverted(cover: DataFrame, m: int, to_negative: bool = True) -> DataFrame:
    """(lhs, rhs) of the other cover from (lhs long, rhs int), masks of up to 62 columns: right sides are independent, so each is inverted in its own task.

    For covers that outgrow the driver. A right side that no given row has is inverted too: all other columns do not
    determine what nothing determines, and nothing is needed for what never fails.
    """
    import pandas as pd

    from ..covers import minimal_transversals

    if m > 62:
        raise ValueError("masks of one word only")

    def invert(rows: pd.DataFrame) -> pd.DataFrame:
        rhs = int(rows["rhs"].iloc[0])
        others = (1 << m) - 1 & ~(1 << rhs)
        edges = [int(x) if to_negative else others & ~int(x) for x in rows["lhs"][rows["given"]]]
        found = minimal_transversals(edges)
        return pd.DataFrame({"lhs": [others & ~x if to_negative else x for x in found], "rhs": rhs}, columns=["lhs", "rhs"])

    none = cover.sparkSession.range(m).select(F.lit(0).cast("long").alias("lhs"), F.col("id").cast("int").alias("rhs"), F.lit(False).alias("given"))
    given = cover.select(F.col("lhs").cast("long").alias("lhs"), F.col("rhs").cast("int").alias("rhs"), F.lit(True).alias("given"))
    return given.unionByName(none).groupBy("rhs").applyInPandas(invert, "lhs long, rhs int")
