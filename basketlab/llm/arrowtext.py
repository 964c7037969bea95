"""Vectorised text kernels over Arrow string columns, and small plan helpers.

A *slab* is a run of consecutive rows whose UTF-8 bytes are processed together;
slabs are about a megabyte, so that the eight-byte work arrays stay small.  A
longer text gets a slab of its own: texts are never cut.
"""

from __future__ import annotations

import functools
from uuid import uuid4

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SLAB_BYTES = 1 << 20
_MULT = 0x9E3779B97F4A7C15 | 1
_MASK = (1 << 64) - 1
_INV = pow(_MULT, -1, 1 << 64)

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32

_powers = (np.ones(1, np.uint64), np.ones(1, np.uint64))


def mix64(x: np.ndarray) -> np.ndarray:
    """Finalising bijection on uint64 (wraps silently)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers
    if len(_powers[0]) < n:
        size = max(n, SLAB_BYTES + 1)
        up, down = np.full(size, _MULT, np.uint64), np.full(size, _INV, np.uint64)
        up[0] = down[0] = 1
        tables = np.multiply.accumulate(up), np.multiply.accumulate(down)
        if size <= 4 * SLAB_BYTES:
            _powers = tables
        return tables
    return _powers


def utf8_parts(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, row offsets) of a string column; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    _, off, data = column.buffers()
    offsets = np.frombuffer(off, np.int64, len(column) + 1, column.offset * 8) if len(column) else np.zeros(1, np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return data, offsets


def slabs(offsets: np.ndarray):
    """Ranges [i, j) of rows with about SLAB_BYTES bytes each."""
    n, i = len(offsets) - 1, 0
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + SLAB_BYTES, "right")) - 1
        j = min(n, max(j, i + 1))
        yield i, j
        i = j


def word_hashes(data: np.ndarray, bounds: np.ndarray, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words (runs of non-blank bytes, A-Z lower-cased) of the rows
    that ``bounds`` delimits in ``data``, and for each row the index of its first word."""
    lo, hi = int(bounds[0]), int(bounds[-1])
    b = _LOWER[data[lo:hi]]
    n = len(b)
    if n == 0:
        return np.zeros(0, np.uint64), np.zeros(len(bounds), np.int64)
    ink = ~_SPACE[b]
    cut = np.zeros(n + 1, bool)
    cut[bounds - lo] = True
    before = np.empty(n, bool)
    before[0] = False
    before[1:] = ink[:-1]
    starts = np.flatnonzero(ink & (~before | cut[:n]))
    after = np.empty(n, bool)
    after[-1] = False
    after[:-1] = ink[1:]
    ends = np.flatnonzero(ink & (~after | cut[1:])) + 1
    up, down = _power_tables(n + 1)
    total = np.empty(n + 1, np.uint64)
    total[0] = 0
    np.cumsum((b.astype(np.uint64) + np.uint64(1)) * up[:n], out=total[1:])
    h = (total[ends] - total[starts]) * down[starts]
    h = mix64(h ^ (np.uint64(seed * 0x632BE59BD9B4E019 & _MASK)) ^ ((ends - starts).astype(np.uint64) << np.uint64(48)))
    return h, np.searchsorted(starts, bounds - lo)


def sub_batches(batches, size: int = 2048):
    """Arrow batches cut to at most ``size`` rows."""
    for batch in batches:
        for i in range(0, batch.num_rows, size):
            yield batch.slice(i, size)


def frugal(run):
    """``run`` as a function of batches that gives free memory back to the system at its end:
    workers live on, and what they keep adds up over the stages of a pipeline."""

    def whole(batches):
        try:
            yield from run(batches)
        finally:
            release()

    return whole


@functools.cache
def _trim():
    """malloc_trim, where the process has it; looked up in what is loaded, since a search for the
    library starts other processes in each worker."""
    import ctypes

    return getattr(ctypes.CDLL(None), "malloc_trim", None)


def release() -> None:
    pa.default_memory_pool().release_unused()
    if _trim() is not None:
        _trim()(0)


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster names in ``spark.checkpoint.dir``; where that is unset a
    temporary one is made and set, on a single machine only: executors elsewhere wouldn't see it."""
    sc = spark.sparkContext
    set_ = sc._jsc.sc().getCheckpointDir()
    if set_.isEmpty():
        folder = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
        if folder is None:
            if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            import tempfile

            folder = tempfile.mkdtemp(prefix="checkpoints-")
        sc.setCheckpointDir(folder)
        set_ = sc._jsc.sc().getCheckpointDir()
    return set_.get()


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage by a reliable checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def stage_folder(spark: SparkSession) -> str:
    """A new folder for written stages, under the shared one."""
    return f"{shared_folder(spark)}/stages-{uuid4().hex}"


def written(df: DataFrame) -> tuple[DataFrame, str]:
    """The rows as Parquet in the shared folder, and their place.  For large intermediate
    tables: columns are compressed there, unlike in a checkpoint."""
    path = stage_folder(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.parquet(path), path


def drop(spark: SparkSession, *paths: str) -> None:
    """Delete written tables that nothing will read any more."""
    for path in paths:
        target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def row_sample_rate(df: DataFrame, key: str, per_key: int) -> dict:
    """For every value of ``key`` the share of its rows that leaves about ``per_key``.
    One partial aggregate; the map has one entry per key value (languages, labels)."""
    return {r[0]: min(1.0, per_key / r[1]) for r in df.groupBy(key).agg(F.count("*").alias("n")).collect()}


def unit_hash(*cols) -> F.Column:
    """A deterministic number in [0, 1) of the columns, for sampling of labelled rows."""
    return F.pmod(F.xxhash64(*cols), F.lit(1 << 30)) / F.lit(float(1 << 30))
