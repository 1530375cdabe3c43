"""Written intermediate tables."""

from __future__ import annotations

import re
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share. A session whose executors are one process may leave it unset; a cluster must name it."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if not configured and not re.match(r"local(\[|$)", spark.conf.get("spark.master", "")):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return (configured or "/tmp/checkpoints").rstrip("/")


def checkpointed(df: DataFrame) -> DataFrame:
    """A written copy in the shared folder: cuts lineage between rounds."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/scan-{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back.stored_path = path
    return back


def discarded(*frames: DataFrame) -> None:
    """Deletes copies that nothing reads any more."""
    for df in frames:
        if path := getattr(df, "stored_path", None):
            where = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(where, True)
