"""Mixing sources to target weights by capped water-filling, in DataFrame functions only.

Targets: every source gets its weight's share of all words, but at most
``max_epochs`` times its own size; what is over is shared again by weight among
the others until none is above. With sources in the order of size / weight, the
level (words a unit of weight) that leaves the first k sources capped rises as
long as the next one has to be capped and falls afterwards, so the level is the
maximum over k, and no iteration is needed.

Sampling: all documents are taken whole as often as target / size says, and once
more in a seeded order until the rest is nearest to the target. Where that order
ends is found from sums over ranges of the order, then within one range, so no
source's documents meet in one task.

Defined results: a null text has no words; a null source is a source of its own,
last in order; sources without words get no target; rows that repeat id, source
and size get the same number of repeats; an empty table gives an empty result;
other columns are neither read nor changed.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import materialise_small, spare_names

#: Hex digits of the seeded hash that name a range of the sampling order: 3 make 4,096 ranges a source.
RANGE_DIGITS = 3


def word_count(text: Column) -> Column:
    """The number of runs of characters other than whitespace; null has none. Only byte searches, no regular expression on the words."""
    s = F.coalesce(text, F.lit(""))
    for c in "\t\n\x0b\x0c\r":
        s = F.replace(s, F.lit(c), F.lit(" "))
    s = F.trim(F.regexp_replace(s, " {2,}", " "))
    gaps = F.octet_length(s) - F.octet_length(F.replace(s, F.lit(" "), F.lit("")))
    return F.when(s == "", 0).otherwise(gaps + 1).cast("long")


def cycled_weights(sources: DataFrame, weights: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """Adds ``weight``: the given numbers in turn over the sources by code point, null last."""
    rank = F.row_number().over(W.orderBy(F.col("source").asc_nulls_last())) - 1
    return sources.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (rank % len(weights) + 1).cast("int")))


def water_fill(sources: DataFrame, max_epochs: int = 3) -> DataFrame:
    """(source, source_size, weight) -> these and ``target``. The sources are few: their order is one task's work."""
    order = W.orderBy(F.when(F.col("weight") > 0, F.col("cap") / F.col("weight")).asc_nulls_last(), F.col("source").asc_nulls_last())
    before, everything = order.rowsBetween(W.unboundedPreceding, -1), W.partitionBy()
    left = F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0))
    level = F.when(F.col("weight") > 0, (F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0))) / left)
    return (
        sources.withColumn("cap", F.col("source_size") * max_epochs)
        .withColumn("level", level)
        .withColumn("target", F.least(F.col("cap").cast("double"), F.max("level").over(everything) * F.col("weight")))
        .drop("cap", "level")
    )


def _order(seed: int, id_: Column) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(id_.cast("string"), F.lit("null"))))


def plan_repeats(sized: DataFrame, weights: DataFrame | None = None, max_epochs: int = 3, seed: int = 42) -> DataFrame:
    """(doc_id, source, size) -> one row per such key: n (rows that share it), source_size, target, repeats.

    weights: (source, weight), else 1, 2, 3 in turn.
    """
    units = materialise_small(sized.groupBy("doc_id", "source", "size").agg(F.count("*").alias("n")).withColumn("place", _order(seed, F.col("doc_id"))), "mix-units")
    units = units.withColumn("words", F.col("size") * F.col("n")).withColumn("part", F.substring("place", 1, RANGE_DIGITS))
    parts = materialise_small(units.groupBy("source", "part").agg(F.sum("words").alias("part_words")), "mix-parts")
    sources = parts.groupBy("source").agg(F.sum("part_words").alias("source_size"))
    if weights is None:
        sources = cycled_weights(sources)
    else:
        given = weights.select(F.col("source").alias("of"), "weight")
        sources = sources.join(F.broadcast(given), F.col("source").eqNullSafe(F.col("of")), "left").drop("of").fillna(0, ["weight"])
    targets = water_fill(sources, max_epochs)
    words = F.round("target").cast("long")
    targets = targets.withColumn("whole", F.when(F.col("source_size") > 0, F.floor(words / F.col("source_size"))).otherwise(0).cast("int"))
    targets = targets.withColumn("rest", words - F.col("whole") * F.col("source_size")).select(F.col("source").alias("of"), "source_size", "target", "whole", "rest")
    by_part = W.partitionBy("source").orderBy("part")
    # At most 16 ** RANGE_DIGITS rows a source; sources have a row each.
    plan = (
        parts.withColumn("end", F.sum("part_words").over(by_part))
        .join(targets, F.col("source").eqNullSafe(F.col("of")))
        .withColumn("start", F.col("end") - F.col("part_words"))
        .select(F.col("source").alias("of"), F.col("part").alias("in_part"), "source_size", "target", "whole", "rest", "start", "end")
    )
    joined = units.join(plan, F.col("source").eqNullSafe(F.col("of")) & (F.col("part") == F.col("in_part"))).drop("of", "in_part", "part")
    clear = joined.where("end <= rest or start >= rest").withColumn("extra", (F.col("end") <= F.col("rest")).cast("int"))
    inner = W.partitionBy("source").orderBy("place", "doc_id", "size").rowsBetween(W.unboundedPreceding, 0)
    split = joined.where("not (end <= rest or start >= rest)").withColumn("upto", F.col("start") + F.sum("words").over(inner))
    split = split.withColumn("extra", (2 * F.col("upto") - F.col("words") < 2 * F.col("rest")).cast("int")).drop("upto")
    return clear.unionByName(split).select("doc_id", "source", "size", "n", "source_size", "target", (F.col("whole") + F.when(F.col("size") > 0, F.col("extra")).otherwise(0)).alias("repeats"))


def _sized(docs: DataFrame, id_col: str, text_col: str, source_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"))


def mix_report(docs: DataFrame, weights: DataFrame | None = None, max_epochs: int = 3, seed: int = 42, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """One row per document: doc_id, size, source_size, target, taken."""
    plan = plan_repeats(_sized(docs, id_col, text_col, source_col), weights, max_epochs, seed)
    rows = plan.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("n").cast("int"))))
    return rows.select("doc_id", "source", "size", "source_size", "target", (F.col("repeats") * F.col("size")).alias("taken"))


def mix(docs: DataFrame, weights: DataFrame | None = None, max_epochs: int = 3, seed: int = 42, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The mixed corpus: every row as often as the plan says, with its columns as they were."""
    plan = plan_repeats(_sized(docs, id_col, text_col, source_col), weights, max_epochs, seed)
    size, own, of, words, times, copy = spare_names(docs, "mix_size", "mix_id", "mix_source", "mix_words", "mix_times", "mix_copy")
    plan = plan.where("repeats > 0").select(F.col("doc_id").alias(own), F.col("source").alias(of), F.col("size").alias(words), F.col("repeats").alias(times))
    marked = docs.withColumn(size, word_count(F.col(text_col)))
    same = F.col(id_col).cast("long").eqNullSafe(F.col(own)) & F.col(source_col).eqNullSafe(F.col(of)) & (F.col(size) == F.col(words))
    copies = marked.join(plan, same).withColumn(copy, F.explode(F.sequence(F.lit(1), F.col(times))))
    return copies.select(*docs.columns)
