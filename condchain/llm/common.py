"""Shared folders, materialised steps and vectorised hashing of words."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """A new folder that the driver and all executors can read and write.

    It lies under ``spark.checkpoint.dir``; only where that is unset (tests on one
    machine) is a local temporary folder chosen.
    """
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        base = "file://" + tempfile.mkdtemp(prefix="condchain-")
        spark.conf.set("spark.checkpoint.dir", base)
    return f"{base.rstrip('/')}/condchain-{uuid.uuid4().hex}"


def filesystem(uri: str):
    """(pyarrow file system, path) of a folder's URI; a bare path is a local one."""
    from pyarrow import fs

    if "://" not in uri and not uri.startswith("file:"):
        return fs.LocalFileSystem(), uri
    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[len("file:"):].lstrip("/")
    return fs.FileSystem.from_uri(uri)


def small_batches(spark: SparkSession, size: int = 4 << 20) -> None:
    """Bounds the bytes that a task hands to Python at once: a batch is held by the JVM, by Python and by what is made of it.

    It is a setting of the session that may change while it runs; a smaller one stays.
    """
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = spark.conf.get(key).rstrip("b")
    if not now.isdigit() or int(now) > size:
        spark.conf.set(key, str(size))


class Kept:
    """A DataFrame written to the shared folder, and how to remove it again."""

    def __init__(self, df: DataFrame):
        self.spark = df.sparkSession
        self.path = shared_folder(self.spark)
        df.write.parquet(self.path)
        self.df = self.spark.read.schema(df.schema).parquet(self.path)

    def drop(self) -> None:
        remove(self.spark, self.path)


def written(df: DataFrame) -> DataFrame:
    """``df`` written once and read again: lineage is cut and a lost executor costs only a read."""
    return Kept(df).df


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def give_back() -> None:
    """Memory that this Python no longer uses goes back to the system; else it stays with the process for good."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # glibc has it
        ctypes.CDLL(None).malloc_trim(0)


def release(spark: SparkSession) -> None:
    """Lets Spark delete the shuffles of plans that nothing refers to any more, which it does only after a collection in the driver.

    Memory outside the heap that the driver's JVM no longer uses goes back to the system, too, where that JVM has a command for it.
    """
    give_back()
    jvm = spark._jvm
    jvm.System.gc()
    with contextlib.suppress(Py4JError):
        command = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
        gateway = spark.sparkContext._gateway
        given = gateway.new_array(jvm.Object, 4)
        for k, x in enumerate((command, "systemTrimNativeHeap", gateway.new_array(jvm.Object, 0), gateway.new_array(jvm.String, 0))):
            given[k] = x
        # The server's own class isn't open to callers, its interface is.
        for method in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods():
            if method.getName() == "invoke":
                method.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), given)


def n_shuffle(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


# ---------------------------------------------------------------- hashing words

MASK = (1 << 64) - 1
BASE = 0x9E3779B97F4A7C15  # odd, so it has an inverse modulo 2^64
BASE_INVERSE = pow(BASE, -1, 1 << 64)

#: Classes of bytes. Words of near-duplicate search end at ASCII white space; words of
#: benchmark matching are runs of ASCII letters and digits and of non-ASCII bytes.
NOT_SPACE = np.ones(256, bool)
NOT_SPACE[[9, 10, 11, 12, 13, 32]] = False
ALNUM = np.zeros(256, bool)
ALNUM[ord("0"):ord("9") + 1] = ALNUM[ord("a"):ord("z") + 1] = ALNUM[0x80:] = True

LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A"):ord("Z") + 1] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers whose bits depend on all input bits."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Powers:
    """Powers of the base and of its inverse, grown as needed."""

    def __init__(self):
        self.up = self.down = np.ones(1, np.uint64)

    def of(self, n: int):
        if len(self.up) < n:
            n = max(n, 1 << 20)
            steps = np.full(n, BASE, np.uint64)
            back = np.full(n, BASE_INVERSE, np.uint64)
            steps[0] = back[0] = 1
            self.up, self.down = np.cumprod(steps), np.cumprod(back)
        return self.up, self.down


class Rolling:
    """Hashes of any substrings of a byte buffer, by prefix sums modulo 2^64."""

    def __init__(self, data: np.ndarray, powers: Powers):
        up, self.down = powers.of(len(data) + 1)
        self.sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[:len(data)], out=self.sums[1:])

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.down[start])


def text_slices(column: pa.Array, most: int = 1 << 20):
    """Slices of a column of texts with about ``most`` bytes each, at least one text, as
    (first row, byte buffer, offsets of the rows in it and the end). Nulls are empty."""
    column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset:column.offset + n + 1]
    whole = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] else np.zeros(0, np.uint8)
    at = 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, side="right")) - 1)
        yield at, whole[offsets[at]:offsets[to]], offsets[at:to + 1] - offsets[at]
        at = to


def words_of(data: np.ndarray, offsets: np.ndarray, keeps: np.ndarray):
    """Starts and ends of the words in a buffer, and where each row's words begin (with the end).

    A word never crosses from one row into the next.
    """
    inside = keeps[data]
    before = np.zeros(len(data), bool)
    before[1:] = inside[:-1]
    first = offsets[:-1][offsets[:-1] < len(data)]
    before[first] = False
    starts = np.flatnonzero(inside & ~before)
    after = np.zeros(len(data), bool)
    after[:-1] = inside[1:]
    last = offsets[1:] - 1
    after[last[last >= 0]] = False
    ends = np.flatnonzero(inside & ~after) + 1
    return starts, ends, np.searchsorted(starts, offsets)
