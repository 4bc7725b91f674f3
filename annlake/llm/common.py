"""Shared helpers: scratch tables in the shared folder, row keys, Arrow streaming."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from contextlib import contextmanager

import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The white space that the contracts strip, and the ASCII letters that they lower.
BLANKS = " \t\n\x0b\x0c\r"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"

_written: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors see: the session's checkpoint dir. Only where driver and executors are one process
    may it be unset; then it is a temporary folder."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        path = spark.conf.get("spark.checkpoint.dir", None)
        if not path and not sc.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(path or tempfile.mkdtemp(prefix="annlake-shared-"))
    return sc.getCheckpointDir()


def table(df: DataFrame, name: str) -> DataFrame:
    """Writes ``df`` once as Parquet in the shared folder and reads it back.

    This cuts lineage like checkpoint() does, survives lost executors and keeps column pruning.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/annlake-{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _written.append(path)
    return spark.read.schema(df.schema).parquet(path)


def release(spark: SparkSession) -> int:
    """Deletes the scratch tables that this process wrote; call it when their results are stored."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    n = len(_written)
    while _written:
        path = jvm.org.apache.hadoop.fs.Path(_written.pop())
        path.getFileSystem(conf).delete(path, True)
    return n


def fresh(df: DataFrame, *names: str) -> list[str]:
    """The names, each with as many underscores before it as keep it apart from the columns of ``df``."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(col: str = "text") -> Column:
    """A null text counts as an empty one."""
    return F.coalesce(F.col(col), F.lit(""))


def ascii_lower(c: Column) -> Column:
    """Lowers A-Z only. Pure ASCII takes the fast path; other strings are translated."""
    return F.when(F.length(c) == F.octet_length(c), F.lower(c)).otherwise(F.translate(c, UPPER, LOWER))


def order_id(col: str = "doc_id") -> Column:
    """doc_id for ordering and joining: a null one comes last."""
    return F.coalesce(F.col(col).cast("long"), F.lit(2**63 - 1))


def row_id() -> Column:
    """Tells rows that repeat a doc_id apart by their text; equal rows share it and get equal results."""
    return F.xxhash64(text_of())


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1000):
    """What runs inside hands rows to Python by at most ``rows``: a batch is held by the JVM and by its worker at once. The
    session's own setting comes back after it."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    most = int(before)
    spark.conf.set(key, str(min(rows, most) if most > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def give_back() -> None:
    """Returns freed memory to the system: an idle worker keeps what its largest batch took, and an executor has several."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
    if trim is not None:
        trim(0)


def slices(batch: pa.RecordBatch, column: str | int, limit: int = 1 << 19):
    """Cuts a batch into pieces of about ``limit`` text bytes: bounds the memory of vectorised kernels. A longer
    text is a piece of its own."""
    col = batch.column(column)
    sizes = pa.compute.fill_null(pa.compute.binary_length(col), 0).to_pylist()
    start = total = 0
    for i, n in enumerate(sizes):
        if total and total + n > limit:
            yield batch.slice(start, i - start)
            start, total = i, 0
        total += n
    if start < len(sizes):
        yield batch.slice(start, len(sizes) - start)
    give_back()
