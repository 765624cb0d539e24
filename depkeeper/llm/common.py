"""What several operators share: the shared folder, materialised tables, text chunks.

Whitespace everywhere in this package is the six ASCII characters 0x20 and
0x09-0x0D; a word is a maximal run of other characters.
"""

from __future__ import annotations

import ctypes
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that a Python worker holds in its work arrays at a time; a longer text is a chunk of its own.
CHUNK_BYTES = 1 << 21

WORD = r"[^\x20\x09-\x0D]+"


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``, the session's checkpoint folder, or else the warehouse."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root
    known = spark.sparkContext._jsc.sc().getCheckpointDir()
    return known.get() if known.isDefined() else spark.conf.get("spark.sql.warehouse.dir")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Writes a table in the shared folder and reads it back: lineage ends there, and its size is known to the planner."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def materialise_small(df: DataFrame, name: str) -> DataFrame:
    """``materialise`` for rows of some tens of bytes: dealt to a file a core, however many partitions they come in.

    On a local file system Hadoop starts three processes for each file it makes
    (chmod), and while one starts, its JVM's memory counts twice.
    """
    return materialise(df.repartition(df.sparkSession.sparkContext.defaultParallelism), name)


def drop_table(df: DataFrame) -> None:
    """Deletes the files of a table that ``materialise`` made, once nothing reads them any more."""
    spark = df.sparkSession
    jvm = spark._jvm
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lower_ascii(c: Column) -> Column:
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def spare_name(df: DataFrame, wanted: str) -> str:
    """A column name like ``wanted`` that the table does not have."""
    taken = {c.lower() for c in df.columns}
    while wanted.lower() in taken:
        wanted += "_"
    return wanted


def spare_names(df: DataFrame, *wanted: str) -> list[str]:
    return [spare_name(df, w) for w in wanted]


def text_chunks(col: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Yields (first row, row after the last, bytes, offsets) over an Arrow string column; null counts as empty.

    Offsets have one entry more than rows and start at 0. A chunk holds whole texts only.
    """
    if pa.types.is_string(col.type) or pa.types.is_large_string(col.type):
        col = col.cast(pa.large_binary())
    if col.null_count:
        col = pa.compute.fill_null(col, b"")
    offsets = np.frombuffer(col.buffers()[1], "<i8", len(col) + 1, col.offset * 8) if len(col) else np.zeros(1, "<i8")
    data = np.frombuffer(col.buffers()[2], "u1") if len(col) and col.buffers()[2] is not None and col.buffers()[2].size else np.zeros(0, "u1")
    row = 0
    while row < len(col):
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + limit, "right")) - 1)
        yield row, end, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def give_back() -> None:
    """What this process has freed goes back to the system; Arrow's pool and the C library's heap keep it otherwise."""
    RollingHash._powers = None
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):
        trim(0)


def giving_back(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``run`` for ``mapInArrow``; at a task's end its worker, which stays for later tasks, gives back the task's memory: the JVM's stages run beside idle workers."""

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        give_back()

    return whole


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers (the finaliser of a public generator)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class RollingHash:
    """Hashes of any byte range of one array, each in constant time.

    Every byte value has a random 64-bit weight, and position i the factor B**i
    modulo 2**64; a range's hash is the difference of two prefix sums, divided by
    B**start and scrambled together with its length.
    """

    _powers: tuple[np.ndarray, np.ndarray] | None = None

    def __init__(self, data: np.ndarray, seed: int = 42):
        base = 0x9E3779B97F4A7C15
        n = len(data) + 1
        if RollingHash._powers is None or len(RollingHash._powers[0]) < n:
            both = []
            for b in (base, pow(base, -1, 1 << 64)):
                p = np.full(max(n, CHUNK_BYTES + 2), b, "u8")
                p[0] = 1
                both.append(np.multiply.accumulate(p))
            RollingHash._powers = tuple(both)
        self.up, self.down = RollingHash._powers
        weights = np.random.default_rng(seed).integers(0, 1 << 64, 256, dtype="u8")
        self.prefix = np.zeros(n, "u8")
        np.cumsum(weights[data] * self.up[: n - 1], out=self.prefix[1:])

    def ranges(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix64((self.prefix[end] - self.prefix[start]) * self.down[start] + (end - start).astype("u8"))

    def windows(self, width: int) -> np.ndarray:
        """The hash of every range of ``width`` bytes, by its start."""
        n = len(self.prefix) - width
        return mix64((self.prefix[width:] - self.prefix[:n]) * self.down[:n] + np.uint64(width)) if n > 0 else np.zeros(0, "u8")


def sums(mask: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """The sum of ``mask`` between consecutive offsets, of empty ranges too."""
    total = np.zeros(len(mask) + 1, "i8")
    np.cumsum(mask, out=total[1:])
    return total[offsets[1:]] - total[offsets[:-1]]


def string_array(values: list[str]) -> pa.Array:
    return pa.array(values, pa.string())
