"""Cost measures over the log of a maintainer's batches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .maintain import Maintainer


def batch_log(spark: SparkSession, maintainer: Maintainer, config: str = "all") -> DataFrame:
    rows = [(config, maintainer.spec.name, b.batch_id, b.n_changes, b.ms, len(b.appeared), len(b.vanished), *(b.counters.get(k, 0) for k in ("validations", "skipped", "rows_examined", "pairs_compared", "flips", "spark_jobs", "bytes_written"))) for b in maintainer.log]
    return spark.createDataFrame(rows, "config string, relation string, batch_id long, n_changes long, ms double, appeared long, vanished long, validations long, skipped long, rows_examined long, pairs_compared long, flips long, spark_jobs long, bytes_written long")


def fd_changes(spark: SparkSession, maintainer: Maintainer, initial: bool = False) -> DataFrame:
    """(batch_id, lhs, rhs, change) as signalled; initial: with what held before the first batch, as batch 0."""
    names = maintainer.spec.names
    rows = [(b.batch_id, ",".join(names(lhs)), maintainer.spec.columns[rhs], what) for b in maintainer.log for what, fds in (("appeared", b.appeared), ("vanished", b.vanished)) for lhs, rhs in fds]
    if initial:
        rows += [(0, ",".join(names(lhs)), maintainer.spec.columns[rhs], "appeared") for lhs, rhs in maintainer.initial]
    return spark.createDataFrame(rows, "batch_id long, lhs string, rhs string, change string")


def summarise(log: DataFrame) -> DataFrame:
    """Runtime, throughput, mean and percentiles of batch times by relation and configuration."""
    return log.groupBy("relation", "config").agg(
        (F.sum("ms") / 1000).alias("runtime_s"), (1000 * F.sum("n_changes") / F.sum("ms")).alias("changes_per_s"), F.avg("ms").alias("avg_ms"),
        *(F.expr(f"percentile(ms, 0.{p})").alias(f"p{p}_ms") for p in (99, 95, 90)),
    )


def speedup(maintained: DataFrame, rerun: DataFrame, *by: str) -> DataFrame:
    """(by, speedup): how many times longer discovery from nothing takes, from (by, runtime_s) of both."""
    a, b = maintained.select(*by, F.col("runtime_s").alias("a")), rerun.select(*by, F.col("runtime_s").alias("b"))
    return a.join(b, list(by)).select(*by, (F.col("b") / F.col("a")).alias("speedup"))


def ablation_matrix(log: DataFrame, measure: str = "ms") -> DataFrame:
    """One row per configuration, one column per relation."""
    return log.groupBy("config").pivot("relation").agg(F.sum(measure))


def mean_by_batch_size(log: DataFrame) -> DataFrame:
    return log.groupBy("relation", F.col("n_changes").alias("batch_size")).agg(F.avg("ms").alias("avg_ms"))


def profile_history(ops: DataFrame) -> DataFrame:
    """(op, n, share) of a history's changes."""
    total = ops.groupBy().count().select(F.col("count").alias("all"))
    return ops.groupBy("op").agg(F.count("*").alias("n")).join(F.broadcast(total), F.lit(True)).select("op", "n", (F.col("n") / F.col("all")).alias("share"))  # total is one row


def state_size(spark: SparkSession, engine, covers) -> DataFrame:
    """(part, entries) of what a maintainer on Spark keeps: rows and dictionary in tables, covers on the driver."""
    values = engine.rows.agg(*(F.count_distinct(f"c{i}") for i in range(engine.spec.m))).first()
    rows = [("encoded rows", engine.n_rows), ("dictionary", sum(values)), ("minimal dependencies", len(covers.pos)), ("maximal non-dependencies", len(covers.neg))]
    return spark.createDataFrame(rows, "part string, entries long")


def state_bytes(engine) -> dict[str, int]:
    """Bytes on disk of each part of a Spark engine's state."""
    return {name: engine.folder.size(name) for name in ("runs", "log", "base")}


def level_shares(spark: SparkSession, maintainer: Maintainer) -> DataFrame:
    """(batch_id, phase, level, asked, changed, share): what share of each level failed (inserts) or became valid (deletes); over the ratios of ``Options`` the strategy is switched."""
    rows = [(b.batch_id, phase, size, asked, hit, hit / asked) for b in maintainer.log for phase, size, asked, hit in b.levels]
    return spark.createDataFrame(rows, "batch_id long, phase string, level int, asked long, changed long, share double")


def search_shares(spark: SparkSession, maintainer: Maintainer) -> DataFrame:
    """(batch_id, window, compared, useful, share): what share of the pairs of each round of the violation search broke a dependency."""
    rows = [(b.batch_id, w, compared, useful, useful / compared if compared else 0.0) for b in maintainer.log for w, compared, useful in b.rounds]
    return spark.createDataFrame(rows, "batch_id long, window int, compared long, useful long, share double")


def assert_exact(maintainer: Maintainer, rows: DataFrame | None = None) -> None:
    """Raises where the maintained covers are not those of the relation as it is: found again from nothing, and each the inverse of the other.

    rows: the relation's rows, if its engine's are not to be trusted.
    """
    from .covers import negative_from_positive, positive_from_negative
    from .engines import local_engine
    from .maintain import discover_levelwise

    spec, covers = maintainer.spec, maintainer.covers
    engine = maintainer.engine if rows is None else local_engine(spec, rows)
    want = set(discover_levelwise(spec, engine).pos)
    if want != set(covers.pos):
        raise AssertionError(f"missing {sorted(want - set(covers.pos))[:5]}, wrong {sorted(set(covers.pos) - want)[:5]}")
    if set(negative_from_positive(spec.m, covers.pos)) != set(covers.neg) or set(positive_from_negative(spec.m, covers.neg)) != want:
        raise AssertionError("the covers do not say the same")
