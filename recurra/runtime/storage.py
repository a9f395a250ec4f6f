"""Cutting lineage on storage that all executors share.

Every loop of the engine materialises its state with :func:`cut`. The folder is the one that the session names in
``spark.checkpoint.dir``; only a local session that names none gets a temporary folder.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SMALL_ROWS = 10_000


def shared_dir(spark: SparkSession) -> str:
    """The session's shared folder for intermediate tables."""
    context = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if named:
        if context.getCheckpointDir() is None:
            context.setCheckpointDir(named)
        return named
    if not context.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    folder = tempfile.mkdtemp(prefix="recurra-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    context.setCheckpointDir(folder)
    return context.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Materialise ``df`` reliably in the shared folder: one job, constant lineage afterwards, safe against lost executors."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def store(df: DataFrame) -> tuple[DataFrame, str]:
    """Write ``df`` as Parquet in the shared folder and read it again; the path is for :func:`drop`."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/recurra-{uuid4().hex}"
    df.write.parquet(path)
    return spark.read.parquet(path), path


def drop(spark: SparkSession, path: str) -> None:
    """Delete what :func:`store` wrote."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def small(df: DataFrame, rows: int = SMALL_ROWS) -> DataFrame:
    """``df``, which is stored, marked for broadcast when it has at most ``rows`` rows; else as it is, for a shuffled join."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df
