"""Helpers shared by the operators: reading tables, cutting lineage, hashing words of Arrow batches."""

from __future__ import annotations

import os
import tempfile
import time
import uuid
import zipfile

import numpy as np
from pyspark.sql import DataFrame, SparkSession, functions as F

MIX1, MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def release() -> None:
    """Give memory that a task no longer needs back to the system: workers are used again and would hold it through later stages."""
    import ctypes
    import gc

    import pyarrow as pa

    POWERS.__init__()
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def tidy(run):
    """For mapInArrow: run, and release memory at the end."""

    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            release()

    return wrapped


def ship(spark: SparkSession) -> None:
    """Send this package to the Python workers, once for each session, so that it need not be installed where they run."""
    sc, top = spark.sparkContext, os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    if getattr(sc, "_rangefold_shipped", False) or not os.path.isdir(top):
        return
    path = os.path.join(tempfile.mkdtemp(prefix="rangefold_"), "rangefold.zip")
    with zipfile.ZipFile(path, "w") as z:
        for folder, _, files in os.walk(top):
            for f in files:
                if f.endswith(".py"):
                    z.write(os.path.join(folder, f), os.path.relpath(os.path.join(folder, f), os.path.dirname(top)))
    sc.addPyFile(path)
    sc._rangefold_shipped = True


#: Rows of an Arrow batch, where the session has Spark's default of 10,000: texts are wide rows, and buffers of some megabytes stay
#: with the executor's allocator after each task.
BATCH_KEY, BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch", 256


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of the folder. Also sends the package to the workers, and bounds their batches if the session leaves that setting alone
    (it may be changed at any time)."""
    ship(spark)
    if spark.conf.get(BATCH_KEY) == "10000":
        spark.conf.set(BATCH_KEY, str(BATCH_ROWS))
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def crc_mod(id_col: str, m: int):
    """crc32 of the id as text, modulo m; a null id counts as the text ''."""
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % m


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder that the cluster names. Only where the master is local, as in tests, may it be unset: a local one serves then."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            return held.get()
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="rangefold_")
        spark.sparkContext.setCheckpointDir(found)
    return found


def written(df: DataFrame, release: bool = False) -> DataFrame:
    """Cut the lineage: write as Parquet to the shared folder and read again. Removed when the session ends.

    `release`: have shuffle files of finished steps deleted now. Spark deletes them after the driver's garbage collection has found their
    plans, which else may come many steps later."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark).rstrip('/')}/cut_{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)
    for _ in range(2 * release):  # what the first collection lets go holds the plans
        jvm.System.gc()
        time.sleep(0.2)
    return spark.read.schema(df.schema).parquet(path)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = (x ^ (x >> np.uint64(30))) * MIX1
    x = (x ^ (x >> np.uint64(27))) * MIX2
    return x ^ (x >> np.uint64(31))


def distinct(x: np.ndarray) -> np.ndarray:
    """The different values, sorted: much faster than by hashing."""
    x = np.sort(x)
    return x[np.append(True, x[1:] != x[:-1])[: len(x)]]


def utf8_buffers(column) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (n + 1) of an Arrow string column; nulls count as empty."""
    import pyarrow as pa
    import pyarrow.compute as pc

    if column.null_count:
        column = pc.fill_null(column, "")
    column = column.cast(pa.large_string())
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    base = at[0] if len(at) else 0
    raw = np.frombuffer(data, np.uint8)[base : at[-1]] if data is not None and len(column) else np.zeros(0, np.uint8)
    return raw, (at - base if len(at) else np.zeros(1, np.int64))


class Powers:
    """Powers of an odd base modulo 2**64, grown on demand."""

    base = np.uint64(0x9E3779B97F4A7C15)
    inverse = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))

    def __init__(self):
        self.up = self.down = np.ones(1, np.uint64)

    def need(self, n: int):
        if len(self.up) < n:
            n = 1 << (int(n) - 1).bit_length()
            for name, b in (("up", self.base), ("down", self.inverse)):
                x = np.full(n, b, np.uint64)
                x[0] = 1
                setattr(self, name, np.multiply.accumulate(x))
        return self.up, self.down


POWERS = Powers()


def byte_sums(raw: np.ndarray) -> np.ndarray:
    """What span_hashes() needs of the bytes before each place; for several calls on the same bytes."""
    up, _ = POWERS.need(len(raw) + 1)
    total = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[: len(raw)], out=total[1:])
    return total


def span_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, total: np.ndarray | None = None) -> np.ndarray:
    """A 64-bit hash of raw[start:end] for each span; equal bytes give equal hashes at any place."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    total = byte_sums(raw) if total is None else total
    _, down = POWERS.need(len(raw) + 1)
    return mix((total[ends] - total[starts]) * down[starts] ^ (ends - starts).astype(np.uint64) * MIX2)


def word_spans(raw: np.ndarray, offsets: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of maximal runs of bytes whose class is True, cut at the rows' borders; and each run's row."""
    if not len(raw):
        z = np.zeros(0, np.int64)
        return z, z, z
    ok = inside[raw]
    first = ok.copy()
    first[1:] &= ~ok[:-1]
    last = ok.copy()
    last[:-1] &= ~ok[1:]
    cut = offsets[1:-1]
    cut = cut[(cut > 0) & (cut < len(raw))]
    first[cut] |= ok[cut]
    last[cut - 1] |= ok[cut - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(offsets, starts, side="right") - 1


SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
WORD = ~SPACE
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
