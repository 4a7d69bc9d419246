"""Shared folder, scratch tables and array helpers of the training-data operators."""

from __future__ import annotations

import ctypes
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own_dir: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (``spark.checkpoint.dir``); a temporary one only where that is unset
    and all runs in one local process, else an error: other machines would not see it."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    master = spark.sparkContext.master or ""
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not _own_dir:
        _own_dir.append("file://" + tempfile.mkdtemp(prefix="nnhash-"))
    return _own_dir[0]


class Scratch:
    """Tables written in the shared folder: they cut the lineage and survive a lost executor."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark, self.root, self.paths = spark, f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}", []

    def path(self, name: str) -> str:
        self.paths.append(f"{self.root}/{name}-{len(self.paths)}")
        return self.paths[-1]

    def store(self, df: DataFrame, name: str) -> DataFrame:
        path = self.path(name)
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *keep: str) -> None:
        """Deletes the tables whose name is not in ``keep``."""
        jvm, conf = self.spark._jvm, self.spark._jsc.hadoopConfiguration()
        for p in [p for p in self.paths if p.rsplit("/", 1)[1].rsplit("-", 1)[0] not in keep]:
            path = jvm.org.apache.hadoop.fs.Path(p)
            path.getFileSystem(conf).delete(path, True)
            self.paths.remove(p)

    def free(self, *names: str) -> None:
        """Deletes the tables of these names, which nothing reads any more."""
        self.drop(*({p.rsplit("/", 1)[1].rsplit("-", 1)[0] for p in self.paths} - set(names)))


def file_system(uri: str):
    """(pyarrow's file system, path there) of a URI in the shared folder."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Bounds what one Arrow batch holds, for tables with very long texts."""
    now = int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch", "10000"))
    if now <= 0 or now > rows:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_bytes(col: str = "text"):
    """A text as UTF-8, or bytes as they are; null is empty."""
    return F.coalesce(F.col(col).cast("binary"), F.lit("").cast("binary"))


def lists(values: np.ndarray, lengths, kind: pa.DataType) -> pa.Array:
    """An Arrow list column from concatenated values and the length of each list."""
    offsets = np.zeros(len(lengths) + 1, np.int32)
    np.cumsum(lengths, out=offsets[1:])
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(values, kind))


def spread(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers, so that every input bit moves every output bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def random_u64(seed: int, n: int) -> np.ndarray:
    return np.random.Generator(np.random.PCG64(seed)).integers(0, 2**64, n, dtype=np.uint64)


class Powers:
    """Powers of an odd base modulo 2**64 and of its inverse, for hashes of substrings from prefix sums."""

    def __init__(self, base: int, n: int):
        inv = pow(base, -1, 2**64)
        self.up, self.down = (np.cumprod(np.concatenate([[np.uint64(1)], np.full(n, b, np.uint64)]), dtype=np.uint64) for b in (base, inv))


def lean(fn):
    """Gives the memory of a task's batches back to the system when the task ends: the worker lives on, beside the
    executor's heap, through stages that have no Python part."""

    def run(batches):
        try:
            yield from fn(batches)
        finally:
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL(None).malloc_trim(0)
            except (AttributeError, OSError):  # not glibc
                pass

    return run
