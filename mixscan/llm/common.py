"""Helpers that the operators of this subpackage share."""

from __future__ import annotations

import contextlib
import ctypes
import re
import sys
import types
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

import mixscan

# Python workers need not have the package on their path.
cloudpickle.register_pickle_by_value(mixscan)

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share. A session whose executors are one process may leave it unset; a cluster must name it."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if not configured and not re.match(r"local(\[|$)", spark.conf.get("spark.master", "")):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return (configured or "/tmp/checkpoints").rstrip("/")


#: A session setting that makes a finished query give its shuffle files back at once.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Rows, at most, that go to a Python worker at once: texts are long.
BATCH, BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch", 2048


def stage(df: DataFrame, tag: str, random: bool = False) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: cuts lineage, survives lost executors.

    random: mostly hashes, which neither a compressor nor a dictionary makes smaller.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/staged/{tag}-{uuid.uuid4().hex}"
    wanted = {CLEANUP: "true", BATCH: str(min(BATCH_ROWS, int(spark.conf.get(BATCH))))}
    before = {k: spark.conf.get(k, None) for k in wanted}
    try:
        for k, v in wanted.items():
            spark.conf.set(k, v)
        df.write.options(**({"compression": "uncompressed", "parquet.enable.dictionary": "false"} if random else {"compression": "zstd"})).parquet(path)
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    back = spark.read.schema(df.schema).parquet(path)
    back.staged_path = path
    return back


def unstage(*frames: DataFrame) -> None:
    """Delete staged tables that nothing reads any more."""
    for df in frames:
        path = getattr(df, "staged_path", None)
        if path:
            jvm = df.sparkSession._jvm
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(where, True)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def text_of(col: Column | str) -> Column:
    col = F.col(col) if isinstance(col, str) else col
    return F.coalesce(col, F.lit(""))


def whole_row(df: DataFrame) -> Column:
    """All columns of ``df`` as one, so that no name of theirs meets a name of ours."""
    return F.struct(*(F.col("`" + c.replace("`", "``") + "`") for c in df.columns)).alias("row")


def address(id_col: str, text_col: str) -> Column:
    """Where a text stands: its document's id and its hash. Null ids equal each other in it, as fields of a struct do."""
    return F.struct(F.col(id_col).cast("long").alias("id"), F.xxhash64(text_of(text_col)).alias("h"))


def fold_ascii(col: Column | str) -> Column:
    """Lower-case A-Z and nothing else. All-ASCII texts take the fast path of lower()."""
    t = text_of(col)
    return F.when(F.length(t) == F.octet_length(t), F.lower(t)).otherwise(F.translate(t, UPPER, LOWER))


def released(kernel: Callable) -> Callable:
    """The same kernel; at a task's end its worker, which goes on to other work, gives back the memory it no longer uses."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from kernel(batches)
        pa.default_memory_pool().release_unused()
        with contextlib.suppress(OSError, AttributeError):
            ctypes.CDLL(None).malloc_trim(0)

    return run


def worker_state(name: str, make):
    """An object that a Python worker keeps from one task to the next."""
    holder = sys.modules.setdefault("_mixscan_worker_state", types.ModuleType("_mixscan_worker_state"))
    if not hasattr(holder, name):
        setattr(holder, name, make())
    return getattr(holder, name)


def ordered_rows(df: DataFrame) -> DataFrame:
    """Adds part (task number) and idx (row number in the task, from 0). Only fixed once the result is staged."""
    mid = F.monotonically_increasing_id()
    return df.withColumn("_mid", mid).select(*df.columns, F.shiftright("_mid", 33).alias("part"), F.col("_mid").bitwiseAND(F.lit((1 << 33) - 1)).alias("idx"))
