"""Helpers shared by the training-data operators of this subpackage.

Every operator takes DataFrames and returns DataFrames. Columns it does not need are dropped on
entry, so extra columns of any name cannot clash with its own. Intermediate results that are read
more than once, or whose recomputation would not be repeatable, are written as Parquet below the
session's ``spark.checkpoint.dir``, which every executor can reach.
"""

from __future__ import annotations

import gc
import math
import tempfile
import time
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_own_dir: str | None = None


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``; in local mode, where unset, one of our own."""
    global _own_dir
    at = spark.conf.get("spark.checkpoint.dir", None)
    if at:
        return at.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    _own_dir = _own_dir or "file://" + tempfile.mkdtemp(prefix="llm-work-")
    return _own_dir


class Stored:
    """A DataFrame written to the shared folder; ``drop()`` removes its files once superseded."""

    def __init__(self, df: DataFrame, tag: str):
        spark = df.sparkSession
        self.path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
        df.write.parquet(self.path)
        self.df = spark.read.schema(df.schema).parquet(self.path)

    def drop(self) -> None:
        spark = self.df.sparkSession
        jvm = spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(self.path)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def store(df: DataFrame, tag: str) -> DataFrame:
    return Stored(df, tag).df


def release(spark: SparkSession) -> None:
    """Lets go of the shuffle files of steps whose results are stored.

    Spark deletes them once the driver's garbage collection finds their plans unused, which by itself may come after the job. The
    first round frees what holds the last plan, the second the plan.
    """
    for _ in range(2):
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.3)


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def id_bucket(column: str, buckets: int):
    """crc32 of the id as text, modulo ``buckets``; a null id falls into bucket -1."""
    return F.coalesce(F.crc32(F.col(column).cast("string").cast("binary")) % buckets, F.lit(-1))


def unit_hash(*columns: str):
    """A repeatable pseudo-random number in [0, 1) from the named columns."""
    return F.pmod(F.xxhash64(*columns), F.lit(1 << 30)) / F.lit(float(1 << 30))


def bound(value: Column, use) -> Column:
    """``use(value)``, with ``value`` computed once, however often a function inside ``use`` reads it."""
    return F.element_at(F.transform(F.array(value), use), 1)


def fresh(documents: DataFrame, *names: str) -> list[str]:
    """The names, each lengthened until no column of ``documents`` has it."""
    taken, out = {c.lower() for c in documents.columns}, []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def mix64(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string column, end to end, and n+1 offsets into them; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    flat = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return flat[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(offsets: np.ndarray, most: int):
    """Ranges (a, b) of documents that hold about ``most`` bytes together; a longer document stands alone."""
    a, n = 0, len(offsets) - 1
    while a < n:
        b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + most, side="right")) - 1)
        yield a, min(b, n)
        a = min(b, n)


def logistic(x: float) -> float:
    if x >= 0:
        return 1.0 / (1.0 + math.exp(-min(x, 700.0)))
    e = math.exp(max(x, -700.0))
    return e / (1.0 + e)


def broadcast_if_small(df: DataFrame, rows: int, most_rows: int) -> DataFrame:
    """Marks ``df`` for broadcast only where its counted rows stay within ``most_rows``; else a shuffled join runs."""
    return F.broadcast(df) if rows <= most_rows else df


def shuffled(df: DataFrame, most_rows: int = -1) -> DataFrame:
    """Marks a side of a join so that neither side is broadcast, if it has more than ``most_rows``.

    For rows whose size Spark takes from before an explode, or from files that pack them several times denser than memory does.
    """
    return df.hint("merge") if most_rows < 0 or df.count() > most_rows else df
