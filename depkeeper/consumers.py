"""Uses of the maintained dependencies."""

from __future__ import annotations

from collections.abc import Iterable
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .covers import Fd, bits
from .relation import RelationSpec


def closure(mask: int, fds: Iterable[Fd]) -> int:
    """All columns that a set of columns determines."""
    fds = list(fds)
    while True:
        wider = mask
        for lhs, rhs in fds:
            if lhs & wider == lhs:
                wider |= 1 << rhs
        if wider == mask:
            return mask
        mask = wider


def candidate_keys(m: int, fds: Iterable[Fd]) -> list[int]:
    """The minimal sets that determine every column."""
    fds, everything = list(fds), (1 << m) - 1
    core = everything & ~sum({1 << rhs for _, rhs in fds})
    if closure(core, fds) == everything:
        return [core]
    keys: list[int] = []
    rest = list(bits(everything & ~core))
    for n in range(1, len(rest) + 1):
        for some in combinations(rest, n):
            x = core | sum(1 << i for i in some)
            if not any(k & x == k for k in keys) and closure(x, fds) == everything:
                keys.append(x)
    return keys


def groupby_reduced(spec: RelationSpec, columns: list[str], fds: Iterable[Fd]) -> list[str]:
    """Grouping columns without those that the others determine: the same groups, fewer keys to hash."""
    fds, kept = list(fds), spec.mask(*columns)
    for c in reversed(columns):
        less = kept & ~spec.mask(c)
        if closure(less, fds) >> spec.columns.index(c) & 1:
            kept = less
    return [c for c in columns if kept & spec.mask(c)]


def bcnf_hint(spec: RelationSpec, fds: Iterable[Fd]) -> list[tuple[list[str], list[str]]]:
    """(left side, columns it determines) of dependencies whose left side is no key: where a table could be split."""
    fds, everything, out = list(fds), (1 << spec.m) - 1, {}
    for lhs, rhs in fds:
        if lhs and closure(lhs, fds) != everything:
            out[lhs] = out.get(lhs, 0) | 1 << rhs
    return [(spec.names(a), spec.names(b)) for a, b in sorted(out.items())]


def fd_delta(before: DataFrame, after: DataFrame) -> DataFrame:
    """(lhs, rhs, arity, change) between two sets of dependencies."""
    return after.exceptAll(before).withColumn("change", F.lit("appeared")).unionByName(before.exceptAll(after).withColumn("change", F.lit("vanished")))


def fd_timeline(changes: DataFrame, last_batch: int) -> DataFrame:
    """(lhs, rhs, valid_from, valid_to, lifetime) from (batch_id, lhs, rhs, change): in which batches each dependency was minimal and valid."""
    w = W.partitionBy("lhs", "rhs").orderBy("batch_id")
    to = F.lead("batch_id").over(w)
    spans = changes.withColumn("valid_to", F.coalesce(to, F.lit(last_batch + 1))).where("change = 'appeared'")
    return spans.select("lhs", "rhs", F.col("batch_id").alias("valid_from"), "valid_to", (F.col("valid_to") - F.col("batch_id")).alias("lifetime"))


def fds_as_of(timeline: DataFrame, batch_id: int) -> DataFrame:
    return timeline.where((F.col("valid_from") <= batch_id) & (F.col("valid_to") > batch_id)).select("lhs", "rhs")


def fds_as_of_each(timeline: DataFrame, points: DataFrame) -> DataFrame:
    """(columns of points, lhs, rhs): what held at each point's ``batch_id``, by a join on ranges."""
    return points.join(timeline, F.col("batch_id").between(F.col("valid_from"), F.col("valid_to") - 1)).select(*points.columns, "lhs", "rhs")


def interesting(timeline: DataFrame, batches: int, min_share: float = 0.9, max_arity: int = 2) -> DataFrame:
    """Dependencies with few columns on the left that were valid in most batches."""
    life = timeline.groupBy("lhs", "rhs").agg(F.sum("lifetime").alias("lifetime"))
    arity = F.when(F.col("lhs") == "", 0).otherwise(F.size(F.split("lhs", ",")))
    return life.where((F.col("lifetime") >= min_share * batches) & (arity <= max_arity))


def grouped_by_reduced(df: DataFrame, spec: RelationSpec, columns: list[str], fds: Iterable[Fd], *aggs) -> DataFrame:
    """Aggregates by all the columns, but hashes only those that the others do not determine; the rest are taken along."""
    kept = groupby_reduced(spec, columns, fds)
    along = [F.first(c).alias(c) for c in columns if c not in kept]
    out = df.groupBy(*kept).agg(*along, *aggs)
    return out.select(*columns, *(c for c in out.columns if c not in columns))
