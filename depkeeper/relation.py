"""Relations: their columns, values as codes, and clusters of equal values.

Only equality of values matters, so each column's values become numbers from a
dictionary. ``encode`` gives one long column of codes for each column, next to a
row id that grows and is never used again.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class RelationSpec:
    """name, columns in order (column i is bit i of a mask), key: what identifies a row in changes, null_mode: "equal" (nulls agree) or "distinct"."""

    name: str
    columns: tuple[str, ...]
    key: str | None = None
    null_mode: str = "equal"

    @property
    def m(self) -> int:
        return len(self.columns)

    def names(self, mask: int) -> list[str]:
        return [c for i, c in enumerate(self.columns) if mask >> i & 1]

    def mask(self, *names: str) -> int:
        return sum(1 << self.columns.index(n) for n in names)


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path in the folder that driver and executors share: ``spark.checkpoint.dir``, the session's checkpoint folder, or else the warehouse."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
        root = known.get() if known.isDefined() else spark.conf.get("spark.sql.warehouse.dir")
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def shared_table(df: DataFrame, name: str) -> DataFrame:
    """Writes a state table to the shared folder and reads it back: lineage ends there."""
    path = shared_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Longer values are compared by their SHA-256.
LONG_VALUE = 64


def _text(c: Column, kind: T.DataType) -> Column:
    """Equal strings exactly for equal values; null for null."""
    if isinstance(kind, T.MapType):
        text = F.to_json(F.array_sort(F.transform(F.map_entries(c), lambda e: F.array(_part(e["key"], kind.keyType), _part(e["value"], kind.valueType)))))
    elif isinstance(kind, T.ArrayType):
        text = F.to_json(F.transform(c, lambda x: _part(x, kind.elementType)))
    elif isinstance(kind, T.StructType):
        text = F.to_json(F.array(*(_part(c[f.name], f.dataType) for f in kind.fields)))
    elif isinstance(kind, (T.DoubleType, T.FloatType)):
        text = F.when(F.isnan(c), F.lit("NaN")).otherwise((c + F.lit(0.0)).cast("string"))
    elif isinstance(kind, T.TimestampType):
        text = F.unix_micros(c).cast("string")  # a wall clock's hour comes twice a year
    elif isinstance(kind, T.BinaryType):
        text = F.hex(c)
    else:
        text = c.cast("string")
    return F.when(c.isNotNull(), text)


def _part(c: Column, kind: T.DataType) -> Column:
    """A value inside another: null has a mark of its own."""
    return F.coalesce(F.concat(F.lit("="), _text(c, kind)), F.lit("~"))


def canonical(c: Column, kind: T.DataType) -> Column:
    """A value as a string that is equal exactly for equal values, of nested types element by element; null stays null."""
    text = _text(c, kind)
    return F.when(F.length(text) > LONG_VALUE, F.concat(F.lit("#"), F.sha2(text, 256))).otherwise(F.concat(F.lit("="), text))


def canonicalise(df: DataFrame, spec: RelationSpec, *keep: str) -> DataFrame:
    kinds = {f.name: f.dataType for f in df.schema.fields}
    return df.select(*keep, *(canonical(F.col(c), kinds[c]).alias(c) for c in spec.columns))


def long_values(df: DataFrame, spec: RelationSpec, rid: str = "rid") -> DataFrame:
    """(rid, attr, value): a row for each cell of canonical values."""
    cells = F.array(*(F.struct(F.lit(i).alias("attr"), F.col(c).alias("value")) for i, c in enumerate(spec.columns)))
    return canonicalise(df, spec, rid).select(rid, F.inline(cells))


def build_dictionary(df: DataFrame, spec: RelationSpec) -> DataFrame:
    """(attr, value, code, size): codes from 0 within each column, by value; size is the number of rows with it.

    Codes are dense within ranges of values: counts are combined before the
    shuffle, and each attribute's values are numbered from their hash parts'
    offsets, so no column's values meet in one task.
    """
    parts = max(256, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    part = F.pmod(F.xxhash64("attr", "value"), F.lit(parts))
    cells = canonicalise(df, spec).select(F.inline(F.array(*(F.struct(F.lit(i).alias("attr"), F.col(c).alias("value")) for i, c in enumerate(spec.columns)))))
    sizes = cells.groupBy("attr", "value").agg(F.count("*").alias("size")).withColumn("part", part)
    counts = sizes.groupBy("attr", "part").agg(F.count("*").alias("n"))
    offset = F.sum("n").over(W.partitionBy("attr").orderBy("part")) - F.col("n")
    starts = counts.select(F.col("attr").alias("of"), F.col("part").alias("at"), offset.alias("start"))
    place = F.row_number().over(W.partitionBy("attr", "part").orderBy("value")) - 1
    return sizes.withColumn("place", place).join(starts, (F.col("attr") == F.col("of")) & (F.col("part") == F.col("at"))).select("attr", "value", (F.col("start") + F.col("place")).alias("code"), "size")


def with_rids(df: DataFrame, order: list[str], first: int = 0) -> DataFrame:
    """Row ids from ``first`` on in the given order: ranges are sorted apart, and each starts after those before it."""
    sorted_ = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_part", F.spark_partition_id()).withColumn("_seq", F.monotonically_increasing_id())
    sorted_ = shared_table(sorted_, "rids")
    counts = sorted_.groupBy("_part").agg(F.count("*").alias("_n"), F.min("_seq").alias("_low"))
    starts = counts.select("_part", "_low", (F.sum("_n").over(W.orderBy("_part")) - F.col("_n") + first).alias("_start"))  # a row a partition
    return sorted_.join(F.broadcast(starts), "_part").withColumn("rid", F.col("_start") + F.col("_seq") - F.col("_low")).drop("_part", "_seq", "_low", "_n", "_start")


#: A column's dictionary of up to so many values is sent to all tasks; a larger one is joined by value.
BROADCAST_VALUES = 200_000


def encode(df: DataFrame, dictionary: DataFrame, spec: RelationSpec) -> DataFrame:
    """(rid, c0, c1, ...): codes for values; with null_mode "distinct" a null gets a negative code of its own row.

    Rows stay whole: each column meets its own dictionary. A column of few values
    moves no row; one of many is joined by value, where no value is frequent.
    """
    sizes = {r.attr: r.n for r in dictionary.groupBy("attr").agg(F.count("*").alias("n")).collect()}  # a row a column
    out = canonicalise(df, spec, "rid").select("rid", *(F.col(c).alias(f"_v{i}") for i, c in enumerate(spec.columns)))
    for i in range(spec.m):
        own = dictionary.where(F.col("attr") == i).select(F.col("value").alias("_known"), F.col("code").alias(f"c{i}"))
        if sizes.get(i, 0) <= BROADCAST_VALUES:
            own = F.broadcast(own)
        out = out.join(own, F.col(f"_v{i}").eqNullSafe(F.col("_known")), "left").drop("_known")
        if spec.null_mode == "distinct":
            out = out.withColumn(f"c{i}", F.when(F.col(f"_v{i}").isNull(), -1 - F.col("rid")).otherwise(F.col(f"c{i}")))
    return out.select("rid", *(f"c{i}" for i in range(spec.m)))


#: Codes by hash lie below; those that tell colliding values apart start here.
CODE_SPACE = 1 << 62


def hashed_codes(df: DataFrame, spec: RelationSpec, rid: Column, renamed: dict[tuple[int, int, int], int] | None = None, space: int = CODE_SPACE) -> list[tuple[Column, Column]]:
    """(code, check) of each column: two hashes of the canonical value, so rows are encoded where they are, without a dictionary.

    renamed: (column, code, check) -> another code, for a value whose code another
    value of its column had first. With null_mode "distinct" a null has a code of its row.
    """
    kinds = {f.name: f.dataType for f in df.schema.fields}
    out = []
    for i, c in enumerate(spec.columns):
        value = canonical(F.col(c), kinds[c])
        known = F.coalesce(value, F.lit("~"))
        code, check = F.xxhash64(known).bitwiseAND(F.lit(space - 1)), F.xxhash64(F.concat(F.lit("check"), known))
        others = {known: new for known, new in (renamed or {}).items() if known[0] == i}  # a few, if any
        if others:
            code = F.coalesce(*(F.when((code == was) & (check == other), F.lit(new)) for (_, was, other), new in others.items()), code)
        if spec.null_mode == "distinct":
            code = F.when(value.isNull(), -1 - rid).otherwise(code)
        out.append((code.cast("long"), check))
    return out


def decode(encoded: DataFrame, dictionary: DataFrame, spec: RelationSpec) -> DataFrame:
    """Codes back to canonical values, without their mark."""
    cells = encoded.select("rid", F.inline(F.array(*(F.struct(F.lit(i).alias("attr"), F.col(f"c{i}").alias("code")) for i in range(spec.m)))))
    back = cells.join(dictionary, ["attr", "code"])
    return back.groupBy("rid").agg(*(F.max(F.when(F.col("attr") == i, F.expr("substring(value, 2)"))).alias(c) for i, c in enumerate(spec.columns)))


def mark_unique(encoded: DataFrame, dictionary: DataFrame, spec: RelationSpec) -> DataFrame:
    """Codes of values that occur once shown as -1: such a row agrees with no other there."""
    cells = encoded.select("rid", F.inline(F.array(*(F.struct(F.lit(i).alias("attr"), F.col(f"c{i}").alias("code")) for i in range(spec.m)))))
    sized = cells.join(dictionary.select("attr", "code", "size"), ["attr", "code"])
    return sized.groupBy("rid").agg(*(F.max(F.when(F.col("attr") == i, F.when(F.col("size") == 1, -1).otherwise(F.col("code")))).alias(f"c{i}") for i in range(spec.m)))


def clusters(encoded: DataFrame, attr: int, stripped: bool = False) -> DataFrame:
    """(code, size, max_rid) of each cluster of a column; stripped leaves out clusters of one row."""
    out = encoded.groupBy(F.col(f"c{attr}").alias("code")).agg(F.count("*").alias("size"), F.max("rid").alias("max_rid"))
    return out.where("size > 1") if stripped else out


def cluster_rows(encoded: DataFrame, mask: int, m: int) -> DataFrame:
    """(cluster, rid): the rows of each cluster of a set of columns, named by its least row."""
    by = [f"c{i}" for i in range(m) if mask >> i & 1]
    heads = encoded.groupBy(*by).agg(F.min("rid").alias("cluster"))
    if not by:
        return encoded.crossJoin(F.broadcast(heads)).select("cluster", "rid")  # one row
    return encoded.join(heads, by).select("cluster", "rid")


def intersect_clusters(a: DataFrame, b: DataFrame) -> DataFrame:
    """The clusters that two sets of columns give together, from those each gives: rows in the same cluster of both."""
    both = a.select(F.col("cluster").alias("x"), "rid").join(b.select(F.col("cluster").alias("y"), "rid"), "rid")
    heads = both.groupBy("x", "y").agg(F.min("rid").alias("cluster"))
    return both.join(heads, ["x", "y"]).select("cluster", "rid")


def column_profile(df: DataFrame, spec: RelationSpec) -> DataFrame:
    """(attr, n, distinct_values, nulls, max_cluster) of each column; null is a value."""
    sizes = long_values(df.withColumn("rid", F.lit(0)), spec).groupBy("attr", "value").agg(F.count("*").alias("size"))
    name = F.element_at(F.array(*map(F.lit, spec.columns)), F.col("attr") + 1).alias("attr")
    return sizes.groupBy("attr").agg(
        F.sum("size").alias("n"), F.count("*").alias("distinct_values"), F.sum(F.when(F.col("value").isNull(), F.col("size")).otherwise(0)).alias("nulls"), F.max("size").alias("max_cluster")
    ).select(name, "n", "distinct_values", "nulls", "max_cluster")


def fds_frame(spark: SparkSession, spec: RelationSpec, fds) -> DataFrame:
    """(lhs, rhs, arity): left sides as names in column order, comma-joined for reading; where names may hold commas use ``fds_arrays``."""
    rows = [(",".join(spec.names(lhs)), spec.columns[rhs], lhs.bit_count()) for lhs, rhs in fds]
    return spark.createDataFrame(rows, "lhs string, rhs string, arity int")


def fds_arrays(spark: SparkSession, spec: RelationSpec, fds) -> DataFrame:
    """(lhs, rhs): left sides as arrays of names in column order."""
    return spark.createDataFrame([(spec.names(lhs), spec.columns[rhs]) for lhs, rhs in fds], "lhs array<string>, rhs string")


def load_relation(spark: SparkSession, path: str, spec: RelationSpec, where: str | None = None) -> DataFrame:
    """The relation's columns of a Parquet table; the condition reaches the scan."""
    df = spark.read.parquet(path)
    return (df.where(where) if where else df).select(*spec.columns)


def ordered_codes(df: DataFrame, column: str) -> DataFrame:
    """(value, code): dense codes in the order of the values, numbered by ranges, so no task sorts them all; null comes first."""
    values = with_rids(df.select(F.col(column).alias("value")).distinct(), ["value"])
    return values.select("value", F.col("rid").alias("code"))


def cluster_arrays(df: DataFrame, column: str, rid: str, length: int = 10_000) -> DataFrame:
    """(value, part, rids): a cluster's row ids in order, in arrays of ids from part * length on, so no array grows with the cluster."""
    part = F.floor(F.col(rid) / length)
    return df.groupBy(F.col(column).alias("value"), part.alias("part")).agg(F.array_sort(F.collect_list(rid)).alias("rids"))


def largest_clusters(df: DataFrame, spec: RelationSpec, k: int) -> DataFrame:
    """(attr, value, size) of the k largest clusters of any column: where skew is."""
    name = F.element_at(F.array(*map(F.lit, spec.columns)), F.col("attr") + 1).alias("attr")
    return long_values(df.withColumn("rid", F.lit(0)), spec).groupBy("attr", "value").agg(F.count("*").alias("size")).select(name, "value", "size").orderBy(F.desc("size"), "attr", "value").limit(k)
