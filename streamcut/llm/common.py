"""Shared pieces of the training-data operators: inputs, folders, word hashing."""

from __future__ import annotations

import ctypes
import gc
import time
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space that separates words: space and tab to carriage return.
WORD_GAP = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; a local one only where all runs on this machine."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        folder = "file:///tmp/checkpoints/streamcut"
    return folder.rstrip("/")


class SharedTables:
    """Intermediate tables of one operator run, written as Parquet to the shared folder.

    A written table cuts the lineage, survives a lost executor and can be dropped as
    soon as the steps that read it have been written themselves.
    """

    def __init__(self, spark: SparkSession, tag: str):
        self.spark = spark
        self.root = f"{shared_folder(spark)}/{tag}-{uuid.uuid4().hex[:12]}"

    def put(self, name: str, df: DataFrame) -> DataFrame:
        path = f"{self.root}/{name}"
        began = time.time()
        df.write.mode("overwrite").option("compression", "zstd").parquet(path)
        if time.time() - began > 3:
            self.free()
        return self.spark.read.schema(df.schema).parquet(path)

    def free(self) -> None:
        """Let Spark remove the shuffle files of finished steps now; it does so when the
        driver's garbage is collected, which may otherwise be long after."""
        gc.collect()
        self.spark.sparkContext._jvm.System.gc()

    def drop(self, name: str) -> None:
        jvm = self.spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


#: Rows of documents that go to a Python task at once.
BATCH_ROWS = 2000


def small_batches(spark: SparkSession) -> None:
    """Lets rows go to Python tasks in batches of `BATCH_ROWS` at most, for the session: 10,000 documents
    at once are tens of MB, held by the JVM and by the worker of every task."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]):
    """`run` for mapInArrow, giving back to the system at a task's end what it has freed, as an idle
    worker's memory counts among the executor's."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
            if trim is not None:
                trim(0)

    return task


class _HashCache(dict):
    """Word to 64-bit hash; bounded so that a long task does not collect a vocabulary."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= 400_000:
            self.clear()
        got = self[word] = xxhash.xxh3_64_intdigest(word)
        return got


def hash_words(words: list[bytes], cache: _HashCache) -> np.ndarray:
    return np.fromiter(map(cache.__getitem__, words), np.uint64, len(words))


def new_cache() -> _HashCache:
    return _HashCache()


_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (multiply and shift)."""
    x = x ^ (x >> np.uint64(30))
    x = x * _M1
    x = x ^ (x >> np.uint64(27))
    x = x * _M2
    return x ^ (x >> np.uint64(31))


def window_hashes(h: np.ndarray, size: int, seed: int = 0) -> np.ndarray:
    """Hash of every `size` consecutive entries: a polynomial over 64-bit words, then mixed.

    Built by doubling: log2(size) vector passes instead of `size`.
    """
    if len(h) < size:
        return np.empty(0, np.uint64)
    base = 0x9E3779B97F4A7C15 ^ (seed * 0x2545F4914F6CDD1D & ((1 << 64) - 1)) | 1
    n = len(h) - size + 1
    power, width, block = base, 1, h if not seed else mix(h + np.uint64(seed))
    total, done = None, 0
    left = size
    while left:
        if left & 1:
            part = block[done : done + n]
            total = part if total is None else total * np.uint64(power) + part
            done += width
        left >>= 1
        if left:
            block = block[:-width] * np.uint64(power) + block[width:]
            power = power * power & ((1 << 64) - 1)
            width *= 2
    return mix(total)


def null_safe_text(col: str = "text"):
    return F.coalesce(F.col(col).cast("string"), F.lit(""))


def broadcast_if_small(df: DataFrame, rows: int, limit: int = 400_000) -> DataFrame:
    """Broadcast hint only behind a counted number of rows of fixed width; else Spark chooses."""
    return F.broadcast(df) if rows <= limit else df


def without(docs: DataFrame, key: Column, ids: DataFrame, rows: int, limit: int = 400_000) -> DataFrame:
    """The rows of `docs` whose key is none of the `rows` numbers in `ids` (one column).

    More numbers than `limit` are marked in as many words of bits, which travel: a row whose bit is
    not set stays where it is, and only the others go by an exchange to be compared."""
    (name,) = ids.columns
    if rows <= limit:
        return docs.join(F.broadcast(ids), key == F.col(name), "left_anti")
    place = lambda x: F.pmod(F.xxhash64(x.cast("long")), F.lit(64 * limit)).alias("_place")
    bit = F.expr("shiftleft(1L, cast(_place % 64 as int))")
    marks = ids.select(place(F.col(name))).groupBy(F.shiftright("_place", 6).alias("_word")).agg(F.bit_or(bit).alias("_marks"))
    rows = docs.withColumn("_place", place(key)).join(F.broadcast(marks), F.shiftright("_place", 6) == F.col("_word"), "left")
    named = key.isNotNull() & F.coalesce(F.col("_marks").bitwiseAND(bit) != 0, F.lit(False))
    doubtful = rows.where(named).join(ids, key == F.col(name), "left_anti")
    return rows.where(~named).select(*docs.columns).union(doubtful.select(*docs.columns))
