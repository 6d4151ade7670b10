"""What the training-data operators share: word and line rules, hashes, durable tables."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.shipping import ship_package

# ASCII white space, as the contracts define it.
SPACE_CHARS = " \t\n\x0b\x0c\r"
SPACES = r"[\x20\x09-\x0D]+"
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
RECORDS = "spark.sql.execution.arrow.maxRecordsPerBatch"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(text: Column) -> Column:
    return F.translate(text, UPPER, LOWER)


def words_of(text: Column) -> Column:
    """The array of maximal runs of non-white-space; empty for null."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACES), "")


def word_count(text: Column) -> Column:
    return F.size(words_of(text)).cast("long")


def lines_of(text: Column) -> Column:
    """The lines between \\n; null or empty text is one empty line."""
    return F.split(F.coalesce(text, F.lit("")), "\n")


def held_out(doc_id: Column) -> Column:
    """True for the fold whose labels are never learned from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def hash_order(doc_id: Column, seed: int) -> Column:
    """A repeatable pseudo-random order of ids, for bounded samples."""
    return F.xxhash64(F.lit(seed), doc_id)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only where they are one process may it be unset; then
    it is one of our own."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    sc = spark.sparkContext
    current = sc.getCheckpointDir()
    if current is None:
        if sc.master.split("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="stlayers-"))
        current = sc.getCheckpointDir()
    return current.rstrip("/")


def durable(df: DataFrame, label: str = "t", files: int | None = None) -> DataFrame:
    """Writes df to the shared folder and reads it back: cuts lineage, survives lost executors, is computed once. The shuffle
    files of this one computation go when it ends, by Spark's own setting for that.

    files: at most so many tasks compute and write it, for tables of known modest size; small files cost more than they
    hold. It must grow with the table.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, "false")
    try:
        spark.conf.set(CLEANUP, "true")
        (df.coalesce(files) if files else df.select("*")).write.parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._durable_path = path
    return out


def prepare(spark: SparkSession) -> None:
    """Sends the package to Python workers, and makes Arrow batches smaller where the session has Spark's default: documents are
    long rows, of which each task's two processes hold a batch or more."""
    ship_package(spark)
    if spark.conf.get(RECORDS) == "10000":
        spark.conf.set(RECORDS, "2000")


def trimmed(run):
    """An Arrow function that, at the end of its partition, gives the memory it no longer needs back to the system: workers
    live on beside the stages that follow."""

    def inner(batches):
        yield from run(batches)
        gc.collect()
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except (AttributeError, OSError):  # not glibc
            pass

    return inner


def text_pieces(column, size: int = 1 << 22):
    """(first row, texts) for runs of consecutive rows of an Arrow text column, of about `size` bytes each: a batch of long
    texts is never held as Python strings at once."""
    ends = np.concatenate([[0], np.cumsum(pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False), dtype=np.int64)])
    lo, n = 0, len(column)
    while lo < n:
        hi = min(n, max(lo + 1, int(np.searchsorted(ends, ends[lo] + size, side="right")) - 1))
        yield lo, column.slice(lo, hi - lo).to_pylist()
        lo = hi


def discard(df: DataFrame) -> None:
    """Deletes a durable table that nothing reads any more."""
    path = getattr(df, "_durable_path", None)
    if path:
        jvm = df.sparkSession._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(target, True)
