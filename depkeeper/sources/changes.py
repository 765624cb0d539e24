"""Change histories: reading them, generating them, and cutting them into batches."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..relation import RelationSpec, with_rids


def change_schema(row: T.StructType, key: T.DataType | None = None) -> T.StructType:
    """seq, op ("I", "D", "U"), key, before, after, ts."""
    return T.StructType(
        [T.StructField("seq", T.LongType()), T.StructField("op", T.StringType()), T.StructField("key", key or T.LongType()), T.StructField("before", row), T.StructField("after", row), T.StructField("ts", T.TimestampType())]
    )


def read_changes(spark: SparkSession, path: str, fmt: str, row: T.StructType, streaming: bool = False) -> DataFrame:
    """Changes from files of JSON or Parquet, at once or as they arrive."""
    reader = (spark.readStream if streaming else spark.read).schema(change_schema(row))
    return reader.format(fmt).load(path)


def snapshot_diff(old: DataFrame, new: DataFrame, key: str) -> DataFrame:
    """(key, op, before, after) between two versions of a table: one full outer join on the key."""
    rest = [c for c in old.columns if c != key]
    a = old.select(F.col(key).alias("ka"), F.struct(*old.columns).alias("before"))
    b = new.select(F.col(key).alias("kb"), F.struct(*old.columns).alias("after"))
    changed = ~F.col("before").eqNullSafe(F.col("after")) if rest else F.lit(False)
    op = F.when(F.col("before").isNull(), "I").when(F.col("after").isNull(), "D").otherwise("U")
    return a.join(b, F.col("ka") == F.col("kb"), "full_outer").where(changed).select(F.coalesce("ka", "kb").alias("key"), op.alias("op"), "before", "after")


def collapse(changes: DataFrame, *by: str) -> DataFrame:
    """The net effect for each key (and batch): (by, key, before, after) of first and last change; what comes and goes within vanishes."""
    first = F.min_by(F.struct("op", "before"), "seq").alias("first")
    last = F.max_by(F.struct("op", "after"), "seq").alias("last")
    net = changes.groupBy(*by, "key").agg(first, last)
    before = F.when(F.col("first.op") != "I", F.col("first.before"))
    after = F.when(F.col("last.op") != "D", F.col("last.after"))
    return net.select(*by, "key", before.alias("before"), after.alias("after")).where(~F.col("before").eqNullSafe(F.col("after")))


def split_updates(net: DataFrame) -> DataFrame:
    """(..., op, row): an update is a delete of what was and an insert of what is."""
    parts = F.array(F.struct(F.lit("D").alias("op"), F.col("before").alias("row")), F.struct(F.lit("I").alias("op"), F.col("after").alias("row")))
    keep = [c for c in net.columns if c not in ("before", "after")]
    return net.select(*keep, F.inline(parts)).where("row is not null")


def touched_columns(net: DataFrame, spec: RelationSpec) -> int | None:
    """The columns in which any change of (before, after) differs, as a mask; None where rows come or go."""
    differs = [F.max((~F.col(f"before.{c}").eqNullSafe(F.col(f"after.{c}"))).cast("int")).alias(c) for c in spec.columns]
    whole = F.max((F.col("before").isNull() | F.col("after").isNull()).cast("int")).alias("_whole")
    row = net.agg(whole, *differs).first()
    return None if row["_whole"] else sum(1 << i for i, c in enumerate(spec.columns) if row[c])


def batch_by_count(changes: DataFrame, size: int) -> DataFrame:
    """Adds batch_id by place in the history, from 0; seq numbers the changes without gaps from 0."""
    return changes.withColumn("batch_id", F.floor(F.col("seq") / size))


def batch_by_ratio(changes: DataFrame, n0: int, ratio: float) -> DataFrame:
    """Batches as large as this share of the initial rows."""
    return batch_by_count(changes, max(1, -int(-n0 * ratio // 1)))


def batch_by_window(changes: DataFrame, duration: str, ts: str = "ts") -> DataFrame:
    """Adds the tumbling window that a change falls into."""
    return changes.withColumn("batch", F.window(ts, duration))


def sessions_of_changes(changes: DataFrame, gap: str, *by: str, ts: str = "ts") -> DataFrame:
    """(by, start, end, changes) of the sessions that pauses of ``gap`` part."""
    return changes.groupBy(*by, F.session_window(ts, gap).alias("s")).agg(F.count("*").alias("n_changes")).select(*by, F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n_changes")


@dataclass(frozen=True)
class DonorHistory:
    """A history that needs no random numbers: rows in the order of their key; the first n0 are there at first.

    Change j has u = 389 j mod 1000. Under p_ins it inserts the next row not yet
    seen; under p_ins + p_del it deletes the oldest row of the lower half; else it
    updates row n0/2 + (7 j mod the upper half) in column j mod m with what row
    13 j + 1 mod n0 had there at first. Without a row left it does nothing.
    """

    spec: RelationSpec
    n0: int
    ops: int
    p_ins: int
    p_del: int

    def batches(self, rows: Sequence[tuple], size: int) -> Iterator[tuple[list[tuple], list[int], list[int]]]:
        """(rows to insert, their keys, keys to delete) of each batch's net effect; keys are row numbers. Of the rows only those that an update changed are kept beside ``rows``."""
        half, m = self.n0 // 2, self.spec.m
        changed: dict[int, tuple] = {}
        nxt, oldest = self.n0, 0
        for start in range(0, self.ops, size):
            was: dict[int, tuple | None] = {}
            for j in range(start, min(start + size, self.ops)):
                u = 389 * j % 1000
                if u < self.p_ins:
                    if nxt < len(rows):
                        was.setdefault(nxt, None)
                        nxt += 1
                elif u < self.p_ins + self.p_del:
                    if oldest < half:  # updates leave the lower half alone
                        was.setdefault(oldest, rows[oldest])
                        oldest += 1
                else:
                    k = half + 7 * j % (self.n0 - half)
                    row = changed[k] if k in changed else rows[k]
                    was.setdefault(k, row)
                    a = j % m
                    changed[k] = (*row[:a], rows[(13 * j + 1) % self.n0][a], *row[a + 1 :])
            now = {k: None if k < oldest else changed[k] if k in changed else rows[k] for k in was}
            touched = [k for k, row in was.items() if row != now[k]]
            ins = [k for k in touched if now[k] is not None]
            yield [now[k] for k in ins], ins, [k for k in touched if was[k] is not None]

    def ops_frame(self, spark: SparkSession, upto: int | None = None) -> DataFrame:
        """(j, op, k, attr, donor) of the first changes."""
        j, half = F.col("j"), self.n0 // 2
        u = j * 389 % 1000
        op = F.when(u < self.p_ins, "I").when(u < self.p_ins + self.p_del, "D").otherwise("U")
        return spark.range(self.ops if upto is None else upto).select(
            F.col("id").alias("j"), (F.lit(half) + F.col("id") * 7 % (self.n0 - half)).alias("k"), (F.col("id") % self.spec.m).cast("int").alias("attr"), ((F.col("id") * 13 + 1) % self.n0).alias("donor")
        ).withColumn("op", op)

    def state(self, numbered: DataFrame, upto: int | None = None) -> DataFrame:
        """(i, columns) after the first changes, in closed form: for each cell the donor of its last update. ``numbered`` has row numbers i."""
        spark, half = numbered.sparkSession, self.n0 // 2
        ops = self.ops_frame(spark, upto)
        n = ops.agg(F.count(F.when(F.col("op") == "I", 1)).alias("ins"), F.least(F.count(F.when(F.col("op") == "D", 1)), F.lit(half)).alias("del"))  # one row
        out = numbered.join(F.broadcast(n), F.lit(True)).where((F.col("i") >= F.col("del")) & (F.col("i") < self.n0 + F.col("ins"))).drop("ins", "del")
        last = ops.where("op = 'U'").groupBy("k", "attr").agg(F.max_by("donor", "j").alias("donor"))
        by_row = last.groupBy("k").agg(*(F.max(F.when(F.col("attr") == a, F.col("donor"))).alias(f"d{a}") for a in range(self.spec.m)))
        out = out.join(by_row, F.col("i") == F.col("k"), "left")
        for a, c in enumerate(self.spec.columns):
            given = numbered.select(F.col("i").alias(f"_i{a}"), F.col(c).alias(f"_v{a}"))
            out = out.join(given, F.col(f"d{a}") == F.col(f"_i{a}"), "left").withColumn(c, F.when(F.col(f"d{a}").isNull(), F.col(c)).otherwise(F.col(f"_v{a}")))
        return out.select("i", *self.spec.columns)


def numbered(df: DataFrame, spec: RelationSpec, order: list[str], most: int) -> DataFrame:
    """(i, columns): the first ``most`` rows in order, numbered from 0 by ranges."""
    rows = with_rids(df.select(*spec.columns, *(c for c in order if c not in spec.columns)), order).withColumnRenamed("rid", "i")
    return rows.where(F.col("i") < most).select("i", *spec.columns)
