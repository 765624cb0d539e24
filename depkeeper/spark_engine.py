"""A relation of any size in Spark tables, with costs that follow the batch.

State lies in one folder that driver and executors share:

* ``runs/<n>/rows``: encoded rows (rid, _key, c0, c1, ...) in folders by ``rid >> 33``;
* ``runs/<n>/clusters``: the inverted index (code, check, rid, size) of each column, and of the key, in folders
  by column and bucket of codes. A cluster of over ``HOT_CLUSTER`` rows is one line with its size;
* ``runs/<n>/dead``: ids of deleted rows of earlier runs;
* ``log/<n>.json``: what a batch added, removed and changed in the covers, written last;
* ``base/<n>.json``: runs, covers and pairs of proof as they were when the log was last folded in.

Values become codes by hashing, so rows are encoded where they are. The index
keeps a second hash of each value: where one code has two, the later value gets
another code, and from there on as well.

A batch of up to ``LOCAL_DELTA`` cells is encoded in one job, looked up in the
buckets of its own codes, and written as one entry of the log. Its rows, the rows
of the clusters that it touches, and a sample of the relation are in a numpy
engine of at most ``CACHE_CELLS`` cells. That engine finds violations, which are
proof wherever they are found. That there is none it decides only for keys of
which a touched cluster is there as a whole, or of which an earlier row is there:
before the batch all rows of a key had one value. Other keys, and dependencies
that may have become valid, are checked by Spark over the tables. When the log
holds ``LOG_ROWS`` rows they become a run; runs of like size are merged.

A larger batch comes as a DataFrame and is written as a run at once; its keys are
checked by Spark, touched clusters first.
"""

from __future__ import annotations

import json
import os
from contextlib import suppress
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.storagelevel import StorageLevel

from .covers import Fd, bits
from .engines import LocalEngine
from .operators import validate
from .relation import CODE_SPACE, RelationSpec, hashed_codes, shared_path

#: Cells that the driver's engine holds at most; a relation within needs no job of Spark to validate.
CACHE_CELLS = 1_000_000
#: Cells of a batch that goes through the driver.
LOCAL_DELTA = 200_000
#: Rows of the log from which on they are written as a run.
LOG_ROWS = 50_000
#: Rows of a cluster up to which the index lists them.
HOT_CLUSTER = 256
#: Cells of a run's index in a bucket, on average, and buckets of a column at most.
BUCKET_CELLS = 1 << 18
MAX_BUCKETS = 4096
#: Rows from touched clusters that a batch brings to the driver at most.
NEAR_ROWS = 50_000
#: Left sides whose keys one job looks for.
LOOKUPS_A_JOB = 16
#: Left sides with a column in common from which on rows that batches change are dealt by it, and rows of a value that may meet in one task for that.
DEALT_SIDES = 4
DEALT_ROWS = 1_000_000
#: Rows of a partition of dealt rows, on average.
PART_ROWS = 200_000
#: Runs from which on those of like size are merged.
RUNS = 8
#: Values whose code another value had; more call for more bits.
RENAMED = 10_000

PART = 33  #: rid >> PART is a row's folder


class _Folder:
    """Small files in any file system that Spark reads."""

    def __init__(self, spark: SparkSession, path: str):
        self.jvm, self.path = spark._jvm, path.rstrip("/")
        self.fs = self._p(self.path).getFileSystem(spark._jsc.hadoopConfiguration())
        self.here = self._p(self.path).toUri().getPath() if self.fs.getUri().getScheme() == "file" else None

    def _p(self, path: str):
        return self.jvm.org.apache.hadoop.fs.Path(path)

    def put(self, name: str, text: str) -> int:
        """Writes a file as a whole: under another name first. On a local file system without Hadoop, which starts processes for each file that it makes there."""
        if self.here:
            return self._put_here(f"{self.here}/{name}", text.encode())
        to = self._p(f"{self.path}/{name}")
        tmp = self._p(f"{self.path}/{name}.part")
        out = self.fs.create(tmp, True)
        data = text.encode()
        out.write(bytearray(data))
        out.close()
        self.fs.delete(to, False)
        self.fs.rename(tmp, to)
        return len(data)

    @staticmethod
    def _put_here(to: str, data: bytes) -> int:
        at, file = os.path.split(to)
        os.makedirs(at, exist_ok=True)
        with open(f"{to}.part", "wb") as out:
            out.write(data)
        with suppress(FileNotFoundError):
            os.remove(f"{at}/.{file}.crc")  # of a file that Hadoop wrote
        os.replace(f"{to}.part", to)
        return len(data)

    def get(self, name: str) -> str:
        stream = self.fs.open(self._p(f"{self.path}/{name}"))
        try:
            return self.jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()

    def names(self, sub: str) -> list[int]:
        """The numbers of the files ``<n>.json`` of a folder, in order."""
        at = self._p(f"{self.path}/{sub}")
        if not self.fs.exists(at):
            return []
        found = [s.getPath().getName() for s in self.fs.listStatus(at)]
        return sorted(int(x[:-5]) for x in found if x.endswith(".json"))

    def delete(self, name: str) -> None:
        self.fs.delete(self._p(f"{self.path}/{name}"), True)

    def exists(self, name: str) -> bool:
        return self.fs.exists(self._p(f"{self.path}/{name}"))

    def size(self, name: str) -> int:
        return self.fs.getContentSummary(self._p(f"{self.path}/{name}")).getLength() if self.exists(name) else 0


class _Ahead:
    """What the tables hold of rows to come: of each left side whether its key is in a row that stays; where not, all rows with the key are on the driver."""

    def __init__(self, wanted: np.ndarray, there: dict[int, np.ndarray], names: set[str]):
        self.at = {row: k for k, row in enumerate(map(tuple, wanted.tolist()))}
        self.there = {lhs: np.append(x, True) for lhs, x in there.items()}  # the last for rows that were not announced
        self.names = names
        self._within: dict[int, list[np.ndarray]] = {}

    def places(self, rows: list) -> np.ndarray:
        return np.array([self.at.get(tuple(r), -1) for r in rows], "i8")

    def open(self, places: np.ndarray, lhs: int) -> np.ndarray:
        """Which of the rows may have their key in a table's row that is not on the driver: none if that holds for some of its columns already."""
        if lhs not in self._within:
            self._within[lhs] = [x for known, x in self.there.items() if known & lhs == known]
        out = np.ones(len(places), bool)
        for x in self._within[lhs]:
            out &= x[places]
        return out


class SparkEngine:
    def __init__(
        self, spark: SparkSession, spec: RelationSpec, initial: DataFrame, key: str | None = None, path: str | None = None,
        cache_cells: int = CACHE_CELLS, bucket_cells: int = BUCKET_CELLS, log_rows: int = LOG_ROWS, hot: int = HOT_CLUSTER, code_space: int = CODE_SPACE, indexed: bool = True,
    ):
        """A new relation from ``initial``. key: the column that deletes name rows by, if not the spec's; it need not be one of the relation's. indexed: False for a relation that takes no batches."""
        self.indexed = indexed
        self._setup(spark, spec, initial.select(*spec.columns).schema, path or shared_path(spark, "relation"), key or spec.key, cache_cells, bucket_cells, log_rows, hot, code_space)
        keyed = initial.select(*spec.columns, (F.col(self.key).cast("string") if self.key else F.lit(None).cast("string")).alias("_key"))
        self._write_run(keyed)
        self._load()

    def _setup(self, spark, spec, schema, path, key, cache_cells, bucket_cells, log_rows, hot, code_space) -> None:
        self.spark, self.spec, self.schema, self.key, self.folder = spark, spec, schema, key, _Folder(spark, path)
        self.cache_cells, self.bucket_cells, self.log_rows, self.hot, self.code_space = cache_cells, bucket_cells, log_rows, hot, code_space
        self.counters = {"validations": 0, "rows_examined": 0, "pairs_compared": 0, "spark_jobs": 0, "bytes_written": 0}
        self.runs: list[dict] = []  # {"n": number, "rows": rows, "parts": folders, "buckets": of each column}
        self.renamed: dict[tuple[int, int, int], int] = {}
        self.hashed = False  # whether batches come as (code, check) of each cell, not as values
        self.n = 0  # the next row id
        self.seq = 0  # the last entry of the log
        self._next_run = 0
        self._log: dict[int, tuple] = {}  # rid -> (key, codes, checks) of rows in no run yet
        self._dead: set[int] = set()  # of rows in runs, since the log was folded in
        self._fresh: list[int] = []
        self._gone: list[int] = []
        self._frame: DataFrame | None = None
        self._dealt: tuple[DataFrame | None, dict[int, DataFrame]] = None, {}  # rows, and the same dealt by a column
        self._first_new: int | None = None
        self._places: np.ndarray | None = None  # where the batch's rows stand among those announced
        self._late: set[int] = set()  # driver's rows that are not of the batch though they came after it
        self._whole: dict[int, int] = {}  # new row -> columns whose cluster is on the driver as a whole
        self._ahead: _Ahead | None = None  # what is known of rows to come, while the driver keeps the rows that it names

    # Runs ------------------------------------------------------------------

    @property
    def _codes(self) -> list[str]:
        return [f"c{i}" for i in range(self.spec.m)]

    @property
    def _checks(self) -> list[str]:
        return [f"k{i}" for i in range(self.spec.m)]

    def _encoded(self, keyed: DataFrame, rid) -> DataFrame:
        """(rid, _key, c0, ..., k0, ...): codes and checks."""
        pairs = hashed_codes(keyed, self.spec, rid, self.renamed, self.code_space)
        return keyed.select(rid.alias("rid"), "_key", *(c.alias(f"c{i}") for i, (c, _) in enumerate(pairs)), *(k.alias(f"k{i}") for i, (_, k) in enumerate(pairs)))

    def _cells(self, encoded: DataFrame) -> DataFrame:
        """(attr, code, check, rid); the key is the column after the last."""
        cells = [F.struct(F.lit(i).alias("attr"), F.col(f"c{i}").alias("code"), F.col(f"k{i}").alias("check")) for i in range(self.spec.m)]
        if self.key:
            named = F.xxhash64("_key").bitwiseAND(F.lit(CODE_SPACE - 1))
            cells.append(F.when(F.col("_key").isNotNull(), F.struct(F.lit(self.spec.m).alias("attr"), named.alias("code"), F.xxhash64(F.concat(F.lit("check"), "_key")).alias("check"))))
        return encoded.select("rid", F.inline(F.filter(F.array(*cells), lambda x: x.isNotNull())))

    def _write_run(self, keyed: DataFrame, encoded: DataFrame | None = None) -> None:
        """Rows (columns of the relation, or already encoded, and _key) as a run of their own."""
        n = self._next_run
        self._next_run += 1
        at = f"{self.folder.path}/runs/{n}"
        numbered = None
        if encoded is None:
            first = max([-1, *(p for r in self.runs for p in r["parts"]), (self.n - 1) >> PART if self.n else -1]) + 1
            keyed.withColumn("rid", F.monotonically_increasing_id() + F.lit(first << PART)).write.parquet(f"{at}/numbered")  # ids are fixed before they are used
            numbered = self.spark.read.parquet(f"{at}/numbered")
        part = F.shiftright("rid", PART).alias("part")
        while True:
            rows = self._encoded(numbered, F.col("rid")) if numbered is not None else encoded
            rows.select("*", part).write.partitionBy("part").mode("overwrite").parquet(f"{at}/rows")
            stored = self._read(f"{at}/rows", rows.schema)
            cells = self._cells(stored)
            sizes = cells.groupBy("attr", "code").agg(F.count("*").alias("size"), F.min("check").alias("check"), F.max("check").alias("last"))
            clash = (F.col("check") != F.col("last")) & (F.col("attr") < self.spec.m) & (F.col("code") >= 0)
            counts = sizes.groupBy("attr").agg(
                F.count(F.when(F.col("size") > self.hot, 1)).alias("hot"), F.sum(F.when(F.col("size") <= self.hot, F.col("size")).otherwise(1)).alias("cells"), F.sum("size").alias("rows"), F.count(F.when(clash, 1)).alias("clashes"), F.max("size").alias("largest")
            )
            by_attr = {r.attr: r for r in counts.collect()}  # a row a column
            if numbered is None or not any(r.clashes for r in by_attr.values()):
                break
            self._rename(cells, sizes.where(clash).select("attr", "code", "check"))
        buckets = [min(MAX_BUCKETS, max(1, -(-int(by_attr[i].cells) // self.bucket_cells))) if i in by_attr else 1 for i in range(self.spec.m + 1)]
        bucket = lambda: F.element_at(F.array(*(F.pmod(F.col("code"), F.lit(b)) for b in buckets)), F.col("attr") + 1).cast("long").alias("bucket")
        cold = cells
        some_hot = [i for i, r in by_attr.items() if r.hot]
        listed = sizes.where(F.col("size") > self.hot).select("attr", "code", "check", F.lit(None).cast("long").alias("rid"), "size") if some_hot else None
        if some_hot:  # a column of hot clusters only lists no row at all
            only = [i for i in some_hot if by_attr[i].hot == by_attr[i].cells]
            mixed = [i for i in some_hot if i not in only]
            cold = cells.where(~F.col("attr").isin(only)) if only else cells
            if mixed:
                cold = cold.join(listed.where(F.col("attr").isin(mixed)).select("attr", "code"), ["attr", "code"], "left_anti")
        lines = cold.select("attr", "code", "check", "rid", F.lit(1).cast("long").alias("size"))
        lines = (lines.unionByName(listed) if some_hot else lines).select("attr", bucket(), "code", "check", "rid", "size")
        if self.indexed:
            lines.repartition("attr", "bucket").sortWithinPartitions("attr", "bucket", "code").write.partitionBy("attr", "bucket").parquet(f"{at}/clusters")
        parts = sorted(r.part for r in stored.select(part).distinct().collect())  # a row a folder
        rows = int(max([0, *(r.rows for r in by_attr.values())]))
        if rows:
            self.n = max(self.n, int(stored.agg(F.max("rid")).first()[0]) + 1)
        lines_of = [int(by_attr[i].cells) if i in by_attr else 0 for i in range(self.spec.m + 1)]
        self.runs.append({"n": n, "rows": rows, "parts": parts, "buckets": buckets, "cells": lines_of, "largest": [int(by_attr[i].largest) if i in by_attr else 0 for i in range(self.spec.m)]})
        self.folder.delete(f"runs/{n}/numbered")
        self.counters["bytes_written"] += self.folder.size(f"runs/{n}")
        self._frame = None

    def _rename(self, cells: DataFrame, clashes: DataFrame) -> None:
        """Gives values whose code another value of the column has codes of their own; the least keeps its code."""
        others = cells.join(clashes.withColumnRenamed("check", "first"), ["attr", "code"]).where(F.col("check") != F.col("first"))
        self._add_renamed((r.attr, r.code, r.check) for r in others.select("attr", "code", "check").distinct().limit(RENAMED + 1).collect())

    def _add_renamed(self, found) -> bool:
        new = sorted(set(found) - self.renamed.keys())
        if len(self.renamed) + len(new) > RENAMED:
            raise ValueError(f"over {RENAMED} values share a hash with another")
        for x in new:
            self.renamed[x] = CODE_SPACE + len(self.renamed)
        return bool(new)

    def _read(self, path: str, schema: T.StructType) -> DataFrame:
        return self.spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(path)

    _CLUSTERS = "attr int, bucket long, code long, check long, rid long, size long"

    @property
    def _row_schema(self) -> T.StructType:
        longs = [T.StructField(c, T.LongType()) for c in [*self._codes, *self._checks]]
        return T.StructType([T.StructField("rid", T.LongType()), T.StructField("_key", T.StringType()), *longs])

    def _rows_in(self, parts: set[int] | None = None) -> DataFrame | None:
        """Rows of the runs, dead ones too, from folders that may hold wanted ids."""
        paths = [f"{self.folder.path}/runs/{r['n']}/rows/part={p}" for r in self.runs for p in r["parts"] if parts is None or p in parts]
        return self.spark.read.schema(self._row_schema).parquet(*paths) if paths else None

    def _clusters_of(self, cells: dict[int, set[int]]) -> DataFrame | None:
        """Lines of the index in the buckets of these codes, by column."""
        if not self.indexed:
            raise ValueError("a relation without an index takes no batches")
        out = []
        for r in self.runs:
            wanted = {(i, c % r["buckets"][i]) for i, codes in cells.items() for c in codes}
            self.counters["rows_examined"] += sum(-(-r["cells"][i] // r["buckets"][i]) for i, _ in wanted)
            paths = [f"{self.folder.path}/runs/{r['n']}/clusters/attr={i}/bucket={b}" for i, b in wanted]
            paths = sorted(p for p in paths if self._there(p))
            if paths:
                out.append(self.spark.read.schema(self._CLUSTERS).option("basePath", f"{self.folder.path}/runs/{r['n']}/clusters").parquet(*paths))
        return reduce(DataFrame.unionByName, out) if out else None

    def _there(self, path: str) -> bool:
        return self.folder.fs.exists(self.folder._p(path))

    # The driver's engine -----------------------------------------------------

    def _load(self) -> None:
        """A sample of the rows, all of them where they fit, and the log's rows."""
        self.mem = LocalEngine(RelationSpec(self.spec.name, tuple(self._codes)))
        self._rid: list[int] = []
        self._at: dict[int, int] = {}
        self._key_rid: dict[str, int] = {}
        self._key_of: dict[int, str] = {}
        self._check_of: dict[tuple[int, int], int] = {}  # of the log's values, and of all while the relation is complete here
        total = sum(r["rows"] for r in self.runs)
        room = self.cache_cells // self.spec.m - len(self._log)
        self.complete = room > 0 and total <= room
        if total and room > 0:
            rows = self._stored()
            if not self.complete:
                rows = rows.where(F.pmod(F.xxhash64("rid"), F.lit(1 << 20)) < int((room // 2) / total * (1 << 20)) + 1).limit(room)
            found = rows.select("rid", "_key", *self._codes, *(self._checks if self.complete else ())).toArrow()
            self._remember(found)
            for i, k in enumerate(self._checks if self.complete else ()):
                self._check_of.update(zip(((i, c) for c in found[f"c{i}"].to_pylist()), found[k].to_pylist(), strict=True))
        for rid, (key, codes, checks) in self._log.items():
            self._hold([(rid, key, codes)])
            self._check_of.update(((i, c), k) for i, (c, k) in enumerate(zip(codes, checks, strict=True)))

    def _stored(self) -> DataFrame:
        """Living rows of the runs."""
        rows = self._rows_in()
        for r in self.runs:
            if r.get("dead"):
                dead = self._read(f"{self.folder.path}/runs/{r['n']}/dead", T.StructType([T.StructField("rid", T.LongType())]))
                rows = rows.join(F.broadcast(dead) if r["dead"] <= 1_000_000 else dead, "rid", "left_anti")
        if self._dead:
            rows = rows.join(F.broadcast(self.spark.createDataFrame([(x,) for x in self._dead], "rid long")), "rid", "left_anti")  # at most the log's deletes
        return rows

    def _hold(self, rows: list[tuple]) -> None:
        rows = [r for r in rows if r[0] not in self._at]
        first = self.mem.insert([r[2] for r in rows])
        for k, (rid, key, _) in enumerate(rows):
            self._at[rid] = first + k
            self._rid.append(rid)
            if key is not None:
                self._key_rid[key] = rid
                self._key_of[rid] = key

    def _remember(self, found) -> None:
        codes = [found[c].to_pylist() for c in self._codes]
        self._hold([(rid, key, row) for rid, key, *row in zip(found["rid"].to_pylist(), found["_key"].to_pylist(), *codes, strict=True) if rid not in self._dead])

    def _forget_some(self, times: int = 2) -> None:
        """Makes room: the log's rows stay, and the latest of the others."""
        if self.mem.n * self.spec.m <= times * max(self.cache_cells, 64 * self.spec.m):
            return
        self._ahead = None
        keep = [rid for rid in self._rid if self.mem.alive(self._at[rid]) and rid not in self._log]
        if not self.complete or (len(keep) + len(self._log)) * self.spec.m > self.cache_cells:
            self.complete = False
            keep = keep[max(0, len(keep) - self.cache_cells // (2 * self.spec.m)) :]
        names = [list(d) for d in self.mem._dict]
        codes = self.mem._codes[:, [self._at[r] for r in keep]].T.tolist()
        rows = [(rid, self._key_of.get(rid), [names[i][c] for i, c in enumerate(row)]) for rid, row in zip(keep, codes, strict=True)]
        counters, self.mem = self.mem.counters, LocalEngine(self.mem.spec)
        self.mem.counters = counters
        self._rid, self._at, self._key_rid, self._key_of = [], {}, {}, {}
        self._hold(rows + [(rid, key, codes) for rid, (key, codes, _) in self._log.items()])

    def _fetch(self, rids) -> None:
        """Rows by id from their folders."""
        missing = [r for r in rids if r not in self._at and r not in self._dead]
        gone = self._long_dead(missing)
        missing = [r for r in missing if r not in gone]
        if not missing:
            return
        rows = self._rows_in({r >> PART for r in missing})
        wanted = self.spark.createDataFrame([(r,) for r in missing], "rid long")
        self.counters["spark_jobs"] += 1
        self.counters["rows_examined"] += len(missing)
        before = len(self._rid)
        self._remember(rows.where(F.col("rid").between(min(missing), max(missing))).join(F.broadcast(wanted), "rid", "left_semi").select("rid", "_key", *self._codes).toArrow())
        self._late |= set(self._rid[before:])

    # What the maintainer asks for ---------------------------------------------

    @property
    def rows(self) -> DataFrame:
        """(rid, _key, c0, ...) of all living rows."""
        if self._frame is None:
            cols = ["rid", "_key", *self._codes]
            schema = "rid long, _key string, " + ", ".join(f"{c} long" for c in self._codes)
            added = self.spark.createDataFrame([(rid, key, *codes) for rid, (key, codes, _) in self._log.items()], schema)
            self._frame = self._stored().select(*cols).unionByName(added) if sum(r["rows"] for r in self.runs) else added
        return self._frame

    @property
    def n_rows(self) -> int:
        return self.rows.count()

    def alive(self, rid: int) -> bool:
        return rid in self._at and self.mem.alive(self._at[rid])

    def keys_of(self, rows) -> list | None:
        if not self.spec.key:
            return None
        at = self.spec.columns.index(self.spec.key)
        return [row[at] for row in rows]

    def locate(self, keys) -> dict:
        """key -> id of the living row that it names, from the driver's rows or the key's buckets of the index."""
        names = {k: str(k) for k in keys}
        out = {k: self._key_rid[s] for k, s in names.items() if s in self._key_rid}
        rest = {s: k for k, s in names.items() if k not in out and not (self._ahead and s in self._ahead.names)}
        if not rest or self.complete or not self.key:
            return out
        code = lambda s: xxhash.xxh64_intdigest(s, 42) & (CODE_SPACE - 1)
        check = lambda s: (xxhash.xxh64_intdigest("check" + s, 42) + (1 << 63)) % (1 << 64) - (1 << 63)
        lines = self._clusters_of({self.spec.m: {code(s) for s in rest}})
        if lines is None:
            return out
        wanted = self.spark.createDataFrame([(code(s), check(s), s) for s in rest], "code long, check long, name string")
        self.counters["spark_jobs"] += 1
        found = lines.join(F.broadcast(wanted), ["code", "check"]).where("rid is not null").select("name", "rid").collect()  # as many as the batch names
        gone = self._long_dead([r.rid for r in found])
        for r in found:
            if r.rid not in self._dead and r.rid not in gone:
                out[rest[r.name]] = r.rid
        return out

    def _long_dead(self, rids) -> set[int]:
        """Which of these rows were deleted before the log was last folded in."""
        dead = [self._read(f"{self.folder.path}/runs/{r['n']}/dead", T.StructType([T.StructField("rid", T.LongType())])) for r in self.runs if r.get("dead")]
        if not dead or not rids:
            return set()
        wanted = self.spark.createDataFrame([(r,) for r in rids], "rid long")
        self.counters["spark_jobs"] += 1
        return {r.rid for r in reduce(DataFrame.union, dead).join(F.broadcast(wanted), "rid", "left_semi").collect()}

    def drop(self, rids: list[int]) -> None:
        self.mem.drop([self._at[r] for r in rids if r in self._at])
        for r in rids:
            key = self._key_of.pop(r, None)
            if key is not None and self._key_rid.get(key) == r:  # a later insert under the same key names its own row
                del self._key_rid[key]
            if self._log.pop(r, None) is None:
                self._dead.add(r)
            self._gone.append(r)
        if rids:
            self._frame = None

    def delete(self, keys) -> list[int]:
        """Deletes the rows of these keys, all of which must be there; nothing changes else."""
        found = self.locate(keys)
        if missing := [k for k in keys if k not in found]:
            raise KeyError(f"no row has the key {missing[0]!r}")
        gone = [found[k] for k in keys]
        self.drop(gone)
        return gone

    def insert(self, rows, keys=None) -> int:
        """Appends rows (tuples; of (code, check) pairs if ``hashed``); returns the first new id."""
        first, rows = self.n, [tuple(r) for r in rows]
        if not rows:
            return first
        keys = self.keys_of(rows) if keys is None else keys
        names = [None if k is None else str(k) for k in keys or [None] * len(rows)]
        given = None if self.hashed else self.spark.createDataFrame([(*r, k, first + i) for i, (r, k) in enumerate(zip(rows, names, strict=True))], T.StructType([*self.schema.fields, T.StructField("_key", T.StringType()), T.StructField("rid", T.LongType())]))
        for _ in range(8):
            if self.hashed:
                got = [(first + k, name, self._coded(r), [check for _, check in r]) for k, (r, name) in enumerate(zip(rows, names, strict=True))]
            else:
                self.counters["spark_jobs"] += 1
                got = [(r[0], r[1], list(r[2 : 2 + self.spec.m]), list(r[2 + self.spec.m :])) for r in self._encoded(given, F.col("rid")).collect()]
            cells = {i: {r[2][i] for r in got} for i in range(self.spec.m)}
            places = None if self._ahead is None else self._ahead.places([r[2] for r in got])
            known = places is not None and (places >= 0).all()
            lines = [] if self.complete or known else self._touched_lines(cells)
            if not self._add_renamed(self._clashes(got, lines)):
                break
        self._forget_some()
        self._places = places if self._ahead else None
        if known and self._ahead is None:  # what was known is not on the driver any more
            lines = self._touched_lines(cells)
        self._near(got, lines, known and self._ahead is not None)
        self._first_new, self._fresh, self._late = self.mem.n, [r[0] for r in got], set()
        for rid, key, codes, checks in got:
            self._log[rid] = (key, codes, checks)
            self._check_of.update(((i, c), k) for i, (c, k) in enumerate(zip(codes, checks, strict=True)))
        self._hold([(rid, key, codes) for rid, key, codes, _ in got])
        self.n = first + len(rows)
        self._frame = None
        return first

    def _coded(self, hashed) -> list[int]:
        """The codes of a row that came as hashes."""
        return [self.renamed.get((i, *cell), cell[0]) for i, cell in enumerate(hashed)] if self.renamed else [code for code, _ in hashed]

    def _touched_lines(self, cells: dict[int, set[int]]) -> list:
        """(attr, code, n, lo, hi, rids) of the clusters that a batch touches, rids of small ones."""
        lines = self._clusters_of(cells)
        if lines is None:
            return []
        wanted = self.spark.createDataFrame([(i, c) for i, codes in cells.items() for c in codes], "attr int, code long")
        most = max(1, min(self.hot, NEAR_ROWS // max(1, sum(map(len, cells.values())))))
        self.counters["spark_jobs"] += 1
        met = lines.join(F.broadcast(wanted), ["attr", "code"]).groupBy("attr", "code")
        found = met.agg(F.sum("size").alias("n"), F.min("check").alias("lo"), F.max("check").alias("hi"), F.collect_list(F.when(F.col("size") == 1, F.col("rid"))).alias("rids"))  # a run lists up to self.hot rows of a cluster
        return found.select("attr", "code", "n", "lo", "hi", F.when(F.col("n") <= most, F.col("rids")).alias("rids")).collect()

    def _clashes(self, got: list[tuple], lines: list) -> set[tuple[int, int, int]]:
        known = {(x.attr, x.code): x.lo for x in lines}
        out = set()
        for _, _, codes, checks in got:
            for i, (c, k) in enumerate(zip(codes, checks, strict=True)):
                if 0 <= c and known.setdefault((i, c), self._check_of.get((i, c), k)) != k:
                    out.add((i, c, k))
        return out

    def _near(self, got: list[tuple], lines: list, known: bool = False) -> None:
        """Brings the rows of small touched clusters to the driver and notes which clusters are there as a whole; of announced rows both are known."""
        if known:
            self._whole = {}
            return
        small = {(x.attr, x.code): x.rids for x in lines if x.rids is not None}
        met = {(x.attr, x.code) for x in lines}
        self._fetch({r for rids in small.values() for r in rids})
        self._whole = {}
        for rid, _, codes, _ in got:
            whole = sum(1 << i for i, c in enumerate(codes) if (i, c) in small or (i, c) not in met)  # a cluster of the log's rows only is on the driver
            self._whole[rid] = whole

    def _pairs(self, found: dict) -> dict:
        return {fd: (self._rid[a], self._rid[b]) for fd, (a, b) in found.items()}

    def _locally(self, cands: dict[int, int], first: int | None, prune: str) -> dict[Fd, tuple[int, int]]:
        before = self.mem.counters["rows_examined"]
        out = self._pairs(self.mem.check(cands, first, prune))
        self.counters["rows_examined"] += self.mem.counters["rows_examined"] - before
        return out

    @staticmethod
    def _less(cands: dict[int, int], bad) -> dict[int, int]:
        rest = dict(cands)
        for lhs, rhs in bad:
            rest[lhs] &= ~(1 << rhs)
        return {lhs: rhs for lhs, rhs in rest.items() if rhs}

    def check(self, cands: dict[int, int], first_new: int | None = None, prune: str = "key") -> dict[Fd, tuple[int, int]]:
        """The candidates that fail, each with a violating pair of row ids. first_new: all held before the rows from there on came."""
        if prune not in ("key", "pivot", "none"):
            raise ValueError(f"no such pruning: {prune}")
        self.counters["validations"] += sum(x.bit_count() for x in cands.values())
        if first_new is not None and first_new >= self.n:
            return {}
        local = first_new is None or self._fresh[:1] == [first_new]
        if first_new is not None and (not local or prune == "none"):
            return self._on_tables(cands, first_new if prune != "none" else None, prune)
        bad = self._locally(cands, None if first_new is None else self._first_new, prune)
        rest = self._less(cands, bad)
        if self.complete or not rest:
            return bad
        if first_new is None:
            return bad | self._on_tables(rest, None, "none")
        if self._look_up(rest):
            bad |= self._locally(rest, self._first_new, prune)
        return bad

    def _on_tables(self, cands: dict[int, int], first_new: int | None, prune: str) -> dict[Fd, tuple[int, int]]:
        bad, total = {}, sum(r["rows"] for r in self.runs) + len(self._log)
        if first_new is None:
            for attr, part in self._by_pivot(cands).items():
                self.counters["spark_jobs"] += 1
                self.counters["rows_examined"] += total
                bad |= validate.check_dealt(self._dealt_by(attr, total), self.spec.m, part)
                cands = {lhs: rhs for lhs, rhs in cands.items() if lhs not in part}
        if cands:
            self.counters["spark_jobs"] += -(-len(cands) // validate.GROUPS_A_JOB)
            self.counters["rows_examined"] += total
            bad |= validate.check_level(self.rows, cands, first_new, prune)
        self._fetch({r for pair in bad.values() for r in pair})
        return bad

    def _by_pivot(self, cands: dict[int, int]) -> dict[int, dict[int, int]]:
        """Left sides by a column that they share, for which rows are dealt; of the others there are few, or they have large groups only, which aggregates combine."""
        most = [sum(r["largest"][i] if "largest" in r else r["rows"] for r in self.runs) + len(self._log) for i in range(self.spec.m)]
        here = self._dealt[1] if self._dealt[0] is self._frame else {}
        rest, out = dict(cands), {}
        while True:
            having = {i: [lhs for lhs in rest if lhs >> i & 1] for i in range(self.spec.m) if most[i] <= DEALT_ROWS}
            usable = {i: x for i, x in having.items() if x and (i in here or len(x) >= DEALT_SIDES or not self.indexed)}
            if not usable:
                return out
            best = max(usable, key=lambda i: (len(usable[i]), i in here, -most[i]))
            out[best] = {lhs: rest.pop(lhs) for lhs in usable[best]}

    def _dealt_by(self, attr: int, total: int) -> DataFrame:
        """Living rows dealt to partitions by a column's code; kept on the executors' disks until rows change."""
        rows = self.rows
        if self._dealt[0] is not rows:
            self._undeal()
            self._dealt = rows, {}
        if attr not in self._dealt[1]:
            parts = max(self.spark.sparkContext.defaultParallelism, -(-total // PART_ROWS))
            self._dealt[1][attr] = rows.select("rid", *self._codes).repartition(parts, f"c{attr}").persist(StorageLevel.DISK_ONLY)
        return self._dealt[1][attr]

    def _undeal(self) -> None:
        for df in self._dealt[1].values():
            df.unpersist()
        self._dealt = None, {}

    def _look_up(self, cands: dict[int, int]) -> bool:
        """Brings to the driver an earlier row of each key that the driver's rows say nothing about; whether there were any."""
        new = [self._at[r] for r in self._fresh]
        whole = [self._whole.get(r, 0) for r in self._fresh]
        late = np.array(sorted(self._at[r] for r in self._late), "i8")
        asked = []
        for lhs in cands:
            may = self._ahead.open(self._places, lhs) if self._ahead and self._places is not None else None
            open_ = [k for k, w in enumerate(whole) if not w & lhs and (may is None or may[k])]
            if not open_:
                continue
            old = self.mem.met_before(self._first_new, lhs, late)
            at = np.concatenate([old, np.array([new[k] for k in open_], "i8")])
            gid = self.mem._groups(at, lhs)
            seen = np.isin(gid[len(old) :], gid[: len(old)])
            if not seen.all():
                asked.append((lhs, {tuple(self._log[self._fresh[open_[k]]][1][i] for i in bits(lhs)) for k in np.flatnonzero(~seen)}))
        before = len(self._rid)
        for k in range(0, len(asked), LOOKUPS_A_JOB):
            self._representatives(asked[k : k + LOOKUPS_A_JOB])
        return len(self._rid) > before

    def expect(self, rows, keys, gone, lists) -> None:
        """Is told of many batches before they come (rows that they insert, their keys, keys that they delete): one pass over the tables finds for all of them what jobs would find for each.

        To the driver come all rows that a key names, and of each key that these rows
        have on one of the left sides, or in one column, a row that none of these batches
        deletes. Nothing depends on it but costs: what was not announced, or is not on
        the driver any more, is looked up as before.
        """
        self._ahead, rows = None, list(rows)
        if self.complete or not self.hashed or not self.indexed or not rows:
            return
        self._forget_some(1)
        self._check_of = {(i, c): k for _, codes, checks in self._log.values() for i, (c, k) in enumerate(zip(codes, checks, strict=True))}
        names, going = [str(k) for k in dict.fromkeys([*keys, *gone]) if k is not None], sorted({str(k) for k in gone if k is not None})
        lists = [*lists, *(1 << i for i in range(self.spec.m))]
        for _ in range(8):
            coded = [self._coded(r) for r in rows]
            wanted = np.unique(np.array(coded, "i8"), axis=0)
            stored = self._stored().select("rid", "_key", *self._codes, *self._checks)
            self.counters["spark_jobs"] += 1
            self.counters["rows_examined"] += sum(r["rows"] for r in self.runs)
            found = validate.rows_ahead(stored, self.spec.m, wanted, lists, names, going)
            codes = np.stack([found[c].to_numpy() for c in self._codes], axis=1) if len(found) else np.empty((0, self.spec.m), "i8")
            for i in range(self.spec.m):
                self._check_of.update(zip(((i, c) for c in found[f"c{i}"].to_pylist()), found[f"k{i}"].to_pylist(), strict=True))
            if not self._add_renamed(self._clashes([(None, None, c, [check for _, check in r]) for c, r in zip(coded, rows, strict=True)], [])):
                break
        else:
            return
        named, going = set(names), set(going)
        stays = np.array([k not in going for k in found["_key"].to_pylist()], bool)
        met = validate.KeysAhead(wanted, lists)
        held = np.array([k in named for k in found["_key"].to_pylist()], bool)
        held[np.flatnonzero(stays)[met.pick(codes[stays])]] = True
        self._remember(found.filter(pa.array(held)))
        self._ahead = _Ahead(wanted, met.there(), named)

    def _representatives(self, asked: list[tuple[int, set]]) -> None:
        stored = self._stored() if sum(r["rows"] for r in self.runs) else None
        if stored is None:
            return
        lists = [lhs for lhs, _ in asked]
        keys = self.spark.createDataFrame([(k, list(key)) for k, (_, found) in enumerate(asked) for key in found], "at int, key array<bigint>")
        near = []  # plain columns first: rows that share the column with the fewest wanted codes
        for lhs, found in asked:
            columns = list(zip(*found, strict=True)) if lhs else []
            if columns:
                i, codes = min(zip(bits(lhs), map(set, columns), strict=True), key=lambda x: len(x[1]))
                near.append(F.col(f"c{i}").isin(sorted(codes)))
        rows = stored.select("rid", *self._codes)
        rows = rows.where(reduce(lambda x, y: x | y, near)) if len(near) == len(asked) else rows
        met = rows.select("rid", F.explode(validate._keys(lists)).alias("k")).select("rid", "k.at", "k.key").join(F.broadcast(keys), ["at", "key"], "left_semi")
        self.counters["spark_jobs"] += 1
        self.counters["rows_examined"] += sum(r["rows"] for r in self.runs)
        self._fetch({r.rid for r in met.groupBy("at", "key").agg(F.min("rid").alias("rid")).collect()})  # a row a wanted key

    def check_one(self, lhs: int, rhs: int) -> tuple[int, int] | None:
        """One candidate, up to its first violation: the driver's rows, then folders of the tables, more each time, then all."""
        self.counters["validations"] += 1
        if bad := self._locally({lhs: 1 << rhs}, None, "none"):
            return bad[lhs, rhs]
        if self.complete:
            return None
        parts = [p for r in self.runs for p in r["parts"]]
        few = 1
        while few < len(parts):
            rows = self._rows_in(set(parts[:few]))
            rows = rows.join(F.broadcast(self.spark.createDataFrame([(x,) for x in self._dead], "rid long")), "rid", "left_anti") if self._dead else rows
            self.counters["spark_jobs"] += 1
            if not any(r.get("dead") for r in self.runs) and (bad := validate.check_level(rows, {lhs: 1 << rhs})):
                return bad[lhs, rhs]
            few *= 8
        return self._on_tables({lhs: 1 << rhs}, None, "none").get((lhs, rhs))

    def agree(self, pairs: list[tuple[int, int]]) -> list[int]:
        self._fetch({r for p in pairs for r in p})
        return self.mem.agree([(self._at[a], self._at[b]) for a, b in pairs])

    def search(self, window: int, first_new: int | None = None, one_sort: bool = False) -> tuple[dict[int, tuple[int, int]], int]:
        """Agree sets of neighbours among the driver's rows, or in the tables if it has none."""
        if self.mem.n > 1:
            first = None if first_new is None else self._first_new
            found, compared = self.mem.search(window, first, one_sort)
            self.counters["pairs_compared"] += compared
            return {mask: (self._rid[a], self._rid[b]) for mask, (a, b) in found.items()}, compared
        attrs = range(1 if one_sort else self.spec.m)
        pairs = reduce(DataFrame.unionByName, (validate.neighbour_pairs(self.rows, i, self.spec.m, window, first_new) for i in attrs))
        self.counters["spark_jobs"] += 1
        rows = validate.agree_sets(pairs).collect()  # different agree sets, not pairs
        compared = sum(r.pairs for r in rows)
        self.counters["pairs_compared"] += compared
        return {validate.join_mask(r.mask): (r.rid_a, r.rid_b) for r in rows}, compared

    def partners(self, first_new: int) -> tuple[dict[int, tuple[int, int]], int]:
        """Agree sets of every new row with the driver's rows that share a value with it."""
        found, compared = self.mem.partners(self._first_new)
        self.counters["pairs_compared"] += compared
        return {mask: (self._rid[a], self._rid[b]) for mask, (a, b) in found.items()}, compared

    # Large batches -------------------------------------------------------------

    def insert_table(self, df: DataFrame) -> int:
        """Appends a DataFrame of any size (the relation's columns and, where rows have keys, ``_key``) as a run; returns the first new id."""
        if "_key" not in df.columns:
            df = df.withColumn("_key", F.col(self.spec.key).cast("string") if self.spec.key else F.lit(None).cast("string"))
        first = (((self.n - 1) >> PART) + 1 << PART) if self.n else 0
        self._write_run(df.select(*self.spec.columns, F.col("_key").cast("string").alias("_key")))
        self._fresh, self._first_new, self._ahead = [], None, None
        self.n = max(self.n, first)
        self.complete = False
        self._folded = True
        return first

    def delete_table(self, keys: DataFrame) -> int:
        """Deletes the rows whose key a DataFrame of one column lists; returns how many. Their ids go to a table, not to the driver."""
        name = keys.columns[0]
        gone = self.rows.join(keys.select(F.col(name).cast("string").alias("_key")).distinct(), "_key", "left_semi").select("rid")
        n = self._next_run
        self._next_run += 1
        gone.write.parquet(f"{self.folder.path}/runs/{n}/dead")
        dead = self._read(f"{self.folder.path}/runs/{n}/dead", T.StructType([T.StructField("rid", T.LongType())]))
        count = dead.count()
        self.runs.append({"n": n, "rows": 0, "parts": [], "buckets": [1] * (self.spec.m + 1), "cells": [0] * (self.spec.m + 1), "dead": count})
        held = self.spark.createDataFrame([(r,) for r in self._at], "rid long")  # the driver's rows, of a fixed number
        here = {r.rid for r in dead.join(F.broadcast(held), "rid", "left_semi").collect()}
        self.mem.drop([self._at[r] for r in here])
        self._log = {r: x for r, x in self._log.items() if r not in here}
        self._key_rid = {k: r for k, r in self._key_rid.items() if r not in here}
        self._key_of = {r: k for r, k in self._key_of.items() if r not in here}
        self._frame, self._folded = None, True
        return count

    def dead_among(self, rids: set[int]) -> set[int]:
        """Which of these rows are deleted."""
        return {r for r in rids if r in self._dead} | self._long_dead(list(rids))

    _folded = False
    indexed = True

    # The log ------------------------------------------------------------------

    def end_batch(self) -> None:
        """Rows that were dealt for the batch's validations go."""
        self._undeal()

    def _state(self) -> dict:
        return {"runs": self.runs, "renamed": [[*k, v] for k, v in self.renamed.items()], "n": self.n, "next_run": self._next_run}

    def commit(self, record, base) -> None:
        """Writes a batch's entry, which makes it last. record() is what the maintainer needs back of it, base() its state as a whole; a new relation starts with that."""
        self._undeal()
        self.seq += 1
        if self.seq == 1 or self._folded or len(self._log) > self.log_rows or len(self._dead) > self.log_rows:
            self._fold(base())
        else:
            added = [[r, *self._log[r]] for r in self._fresh if r in self._log]
            entry = {"rows": added, "dead": self._gone, "renamed": [[*k, v] for k, v in self.renamed.items()], "n": self.n, "record": record()}
            self.counters["bytes_written"] += self.folder.put(f"log/{self.seq}.json", json.dumps(entry))
        self._fresh, self._gone, self._folded = [], [], False

    def _fold(self, base: dict) -> None:
        old = [r["n"] for r in self.runs]
        if self._log:
            schema = self._row_schema
            names = [f.name for f in schema.fields]
            logged = self.spark.createDataFrame([(rid, key, *codes, *checks) for rid, (key, codes, checks) in self._log.items()], schema).select(*names)
            self._write_run(None, logged)
        if self._dead and self.runs:
            last = self.runs[-1]
            self.spark.createDataFrame([(r,) for r in self._dead], "rid long").coalesce(1).write.mode("append").parquet(f"{self.folder.path}/runs/{last['n']}/dead")
            last["dead"] = last.get("dead", 0) + len(self._dead)
        self._log, self._dead = {}, set()
        if not self.complete and self._ahead is None:
            self._check_of = {}  # the index has them now
        self.n = max(self.n, max([-1, *(p for r in self.runs for p in r["parts"])]) + 1 << PART)
        if len(self.runs) > RUNS:
            self._merge()
        self._frame = None
        self.counters["bytes_written"] += self.folder.put(f"base/{self.seq}.json", json.dumps(self._state() | {"record": base}))
        for k in self.folder.names("log"):
            if k <= self.seq:
                self.folder.delete(f"log/{k}.json")
        for k in self.folder.names("base"):
            if k < self.seq:
                self.folder.delete(f"base/{k}.json")
        for n in set(old) - {r["n"] for r in self.runs}:
            self.folder.delete(f"runs/{n}")  # no committed state reads it any more

    def _merge(self) -> None:
        """The smaller runs become one, without the rows that died; the largest are left until the rest is as large."""
        by_size = sorted(self.runs, key=lambda r: -r["rows"])
        keep = []
        while by_size and by_size[0]["rows"] > 2 * sum(r["rows"] for r in by_size[1:]):
            keep.append(by_size.pop(0))
        if keep and any(r.get("dead") for r in by_size):  # deletes of rows in large runs stay listed
            dead = [self._read(f"{self.folder.path}/runs/{r['n']}/dead", T.StructType([T.StructField("rid", T.LongType())])) for r in self.runs if r.get("dead")]
            n = self._next_run
            self._next_run += 1
            reduce(DataFrame.union, dead).write.parquet(f"{self.folder.path}/runs/{n}/dead")
            marks = {"n": n, "rows": 0, "parts": [], "buckets": [1] * (self.spec.m + 1), "cells": [0] * (self.spec.m + 1), "dead": sum(r.get("dead", 0) for r in self.runs)}
        else:
            marks = None
        if len(by_size) < 2:
            return
        live, parts = self._stored(), {p for r in by_size for p in r["parts"]}
        self.runs = [{k: v for k, v in r.items() if k != "dead" or marks is None} for r in keep] + ([marks] if marks else [])
        self._write_run(None, live.where(F.shiftright("rid", PART).isin(sorted(parts))))

    @classmethod
    def reopen(cls, spark: SparkSession, spec: RelationSpec, schema: T.StructType, path: str, key: str | None = None, cache_cells: int = CACHE_CELLS, bucket_cells: int = BUCKET_CELLS, log_rows: int = LOG_ROWS, hot: int = HOT_CLUSTER, code_space: int = CODE_SPACE):
        """The engine as of the last entry, with what the maintainer wrote: (engine, base record, records after it). Unfinished writes are not read."""
        out = cls.__new__(cls)
        out._setup(spark, spec, schema, path, key or spec.key, cache_cells, bucket_cells, log_rows, hot, code_space)
        at = out.folder.names("base")[-1]
        base = json.loads(out.folder.get(f"base/{at}.json"))
        out.runs, out.n, out._next_run, out.seq = base["runs"], base["n"], base["next_run"], at
        out.renamed = {tuple(x[:3]): x[3] for x in base["renamed"]}
        records = []
        for k in out.folder.names("log"):
            if k <= at:
                continue
            e = json.loads(out.folder.get(f"log/{k}.json"))
            out._log |= {rid: (name, codes, checks) for rid, name, codes, checks in e["rows"]}
            for r in e["dead"]:
                out._log.pop(r, None)
                out._dead.add(r)
            out.renamed |= {tuple(x[:3]): x[3] for x in e["renamed"]}
            out.n, out.seq = e["n"], k
            records.append(e["record"])
        while out.folder.exists(f"runs/{out._next_run}"):
            out._next_run += 1  # of a batch that was cut off
        out._load()
        return out, base["record"], records
