"""Helpers shared by the training-data operators: shared folder, saved tables, text buffers."""

from __future__ import annotations

import atexit
import ctypes
import gc
import re
import shutil
import tempfile
import uuid
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

M_TRIM_THRESHOLD, M_MMAP_THRESHOLD = -1, -3  # fixed values of mallopt
_own_dir: list[str] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``, which every executor sees; where the
    setting is absent and Spark runs in one process a temporary folder that goes at exit."""
    set_dir = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if set_dir:
        return set_dir.rstrip("/")
    if not re.fullmatch(r"local(\[[^,]*\])?", spark.sparkContext.master):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not _own_dir:
        _own_dir.append(tempfile.mkdtemp(prefix="stratamine-"))
        atexit.register(shutil.rmtree, _own_dir[0], ignore_errors=True)
    return f"file://{_own_dir[0]}"


def shared_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/{label}-{uuid.uuid4().hex}"


#: With it, Spark removes the shuffle files of a job that has ended; else they lie there until the
#: driver happens to collect its garbage.
SHUFFLE_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def save_table(spark: SparkSession, df: DataFrame, label: str) -> DataFrame:
    """Write a step's result to the shared folder and read it back: cuts the lineage, and a
    lost executor costs no recomputation of what came before. The step's shuffle files go."""
    path = shared_path(spark, label)
    before = spark.conf.get(SHUFFLE_CLEANUP, None)
    spark.conf.set(SHUFFLE_CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        if before is None:
            spark.conf.unset(SHUFFLE_CLEANUP)
        else:
            spark.conf.set(SHUFFLE_CLEANUP, before)
    saved = spark.read.schema(df.schema).parquet(path)
    saved.saved_at = path
    return saved


def drop_tables(*saved: DataFrame) -> None:
    """Delete tables of ``save_table`` that nothing reads any more: all that was made from them is
    written, or was never asked for."""
    for df in saved:
        spark = df.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path(df.saved_at)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


@contextmanager
def working_memory():
    """Within one task, let the allocator keep freed blocks of up to 4 MB: arrays of a few hundred KB
    are made again and again, and without this each one is fresh pages from the system. At the
    task's end the limits are the usual ones again and what is free goes back to the system, as
    the worker may serve another stage or lie idle."""
    libc = ctypes.CDLL(None)
    able = hasattr(libc, "mallopt")
    if able:
        libc.mallopt(M_MMAP_THRESHOLD, 1 << 22)
        libc.mallopt(M_TRIM_THRESHOLD, 1 << 24)
    try:
        yield
    finally:
        if able:
            libc.mallopt(M_MMAP_THRESHOLD, 1 << 17)
            libc.mallopt(M_TRIM_THRESHOLD, 1 << 17)
        free_memory()


def free_memory() -> None:
    """Give what is free back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    libc = ctypes.CDLL(None)
    if hasattr(libc, "malloc_trim"):
        libc.malloc_trim(0)


def mix64(h: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash (in place on a fresh array)."""
    h = h ^ (h >> np.uint64(33))
    h *= np.uint64(0xFF51AFD7ED558CCD)
    h ^= h >> np.uint64(33)
    h *= np.uint64(0xC4CEB9FE1A85EC53)
    h ^= h >> np.uint64(33)
    return h


class RollingNames:
    """64-bit names of any byte range of a buffer, by prefix sums of a polynomial modulo 2**64.

    ``name(a, b)`` depends on the bytes alone, not on where they stand, so names made by
    different tasks agree."""

    CHUNK = 1 << 16

    def __init__(self, base: int, seed: int):
        self.base, self.inverse = np.uint64(base), np.uint64(pow(base, -1, 1 << 64))
        self.letters = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed)) | np.uint64(1)
        self._powers = self._inverses = np.ones(1, np.uint64)

    def _reach(self, n: int) -> None:
        if len(self._powers) < n:
            size = max(n, self.CHUNK, 2 * len(self._powers))
            for attr, base in (("_powers", self.base), ("_inverses", self.inverse)):
                p = np.full(size, base, np.uint64)
                p[0] = 1
                setattr(self, attr, np.multiply.accumulate(p))

    def sums(self, data: np.ndarray) -> np.ndarray:
        """Prefix sums of uint8 ``data``, one longer than it."""
        self._reach(len(data) + 1)
        out = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(self.letters[data] * self._powers[: len(data)], out=out[1:])
        return out

    def name(self, sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix64((sums[end] - sums[start]) * self._inverses[start] + (end - start).astype(np.uint64))

    def windows(self, sums: np.ndarray, width: int) -> np.ndarray:
        """Names of all ranges of ``width``, by start."""
        n = len(sums) - width
        if n <= 0:
            return np.empty(0, np.uint64)
        return mix64((sums[width:] - sums[:n]) * self._inverses[:n] + np.uint64(width))
