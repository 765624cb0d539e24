"""Maintenance of a stream of changes: one micro-batch is one batch.

Changes are netted by key and folded into the covers in ``foreachBatch``; a batch
id that was applied before is not applied again. A change whose time window is
over is not dropped: dependencies hold for the relation as it is now, so it joins
the next batch.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..maintain import BatchResult, Maintainer
from ..relation import shared_table
from ..sources.changes import collapse
from ..spark_engine import LOCAL_DELTA, SparkEngine


def apply_changes(maintainer: Maintainer, changes: DataFrame, batch_id: int, signal: Callable[[BatchResult], None] | None = None) -> BatchResult:
    """Applies one batch of (seq, op, key, before, after). Up to ``LOCAL_DELTA`` cells of net changes pass through the driver; a larger batch stays in tables."""
    if (before := maintainer.applied(batch_id)) is not None:
        return before
    spec, engine = maintainer.spec, maintainer.engine
    net = shared_table(collapse(changes), "batch")
    if isinstance(engine, SparkEngine) and net.count() * spec.m > LOCAL_DELTA:
        rows = net.where("after is not null").select("after.*", F.col("key").cast("string").alias("_key"))
        out = maintainer.apply_tables(rows, net.where("before is not null").select("key"), batch_id)
    else:
        found = net.collect()  # of a checked size, or for an engine whose relation has one
        in_place = all(r.before is not None and r.after is not None for r in found)
        touched = sum(1 << i for i, c in enumerate(spec.columns) if any(r.before[c] != r.after[c] for r in found)) if in_place else None
        ins = [r for r in found if r.after is not None]
        out = maintainer.apply_batch([tuple(r.after[c] for c in spec.columns) for r in ins], [r.key for r in found if r.before is not None], batch_id, [r.key for r in ins], touched)
    if signal:
        signal(out)
    return out


def run(changes: DataFrame, maintainer: Maintainer, checkpoint: str, signal: Callable[[BatchResult], None] | None = None, **trigger) -> StreamingQuery:
    """Starts maintenance of a streaming table of changes."""
    return (
        changes.writeStream.foreachBatch(lambda df, batch_id: apply_changes(maintainer, df, batch_id, signal) and None)
        .option("checkpointLocation", checkpoint)
        .trigger(**(trigger or {"availableNow": True}))
        .start()
    )


def change_rate(changes: DataFrame, duration: str, slide: str | None = None, delay: str = "10 minutes") -> DataFrame:
    """(start, end, op, n_changes) by window of event time, tumbling or sliding."""
    ts = F.col("ts").cast("timestamp")
    windowed = F.window("ts", duration, slide) if slide else F.window("ts", duration)
    counted = changes.withColumn("ts", ts).withWatermark("ts", delay).groupBy(windowed.alias("w"), "op").agg(F.count("*").alias("n_changes"))
    return counted.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "op", "n_changes")


def dedup_changes(changes: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Changes that a source delivers again are dropped by number, with state for as long as the delay."""
    return changes.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["seq"])


class GroupCounter:
    """Keeps, for a fixed list of dependencies, how many right-hand values each left-hand group has, so each change is rechecked in constant time."""

    output = "fd string, key string, n_values long"

    def __init__(self):
        from pyspark.sql.streaming.stateful_processor import StatefulProcessor

        class Processor(StatefulProcessor):
            def init(self, handle):
                self.values = handle.getMapState("values", "value string", "n long")

            def handleInputRows(self, key, rows, timers):
                import pandas as pd

                for part in rows:
                    for value, sign in zip(part["value"], part["sign"], strict=True):
                        had = self.values.getValue((value,))
                        n = (had[0] if had else 0) + int(sign)
                        if n:
                            self.values.updateValue((value,), (n,))
                        else:
                            self.values.removeKey((value,))
                yield pd.DataFrame({"fd": [key[0]], "key": [key[1]], "n_values": [sum(1 for _ in self.values.keys())]})

            def close(self):
                pass

        self.processor = Processor()

    def apply(self, cells: DataFrame) -> DataFrame:
        """cells: streaming (fd, key, value, sign): +1 for a row that comes, -1 for one that goes."""
        return cells.groupBy("fd", "key").transformWithStateInPandas(statefulProcessor=self.processor, outputStructType=self.output, outputMode="Update", timeMode="None")
