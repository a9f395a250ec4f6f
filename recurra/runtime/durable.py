"""Fixpoints that outlive their driver.

Every round is a Parquet folder ``round=r`` under one path; Spark's own success marker commits it. A run that finds committed
rounds goes on after the last one, so the loss of the driver costs the open round only. The rounds are also the files from
which a failed task's inputs can be read again.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recurra.runtime.loop import counted, fresh


def committed(spark: SparkSession, path: str) -> list[int]:
    """Numbers of the committed rounds, without gaps from zero on."""
    hadoop = spark._jvm.org.apache.hadoop.fs.Path
    root = hadoop(path)
    fs = root.getFileSystem(spark._jsc.hadoopConfiguration())
    number = 0
    while fs.exists(hadoop(f"{path}/round={number}/_SUCCESS")):
        number += 1
    return list(range(number))


def read(spark: SparkSession, path: str, rounds: Sequence[int]) -> DataFrame:
    return spark.read.parquet(*(f"{path}/round={r}" for r in rounds))


def run(
    spark: SparkSession, path: str, seed: Callable[[], DataFrame], step: Callable[[DataFrame, DataFrame], DataFrame], keys: Sequence[str], max_rounds: int = 10_000
) -> tuple[DataFrame, int]:
    """All facts and the number of rounds that this call made. ``step(newest, known)`` gives candidates.

    The last committed round is empty when the fixpoint was reached before.
    """
    done, made = committed(spark, path), 0

    def store(df: DataFrame, number: int) -> int:
        df.select(*keys).write.mode("overwrite").parquet(f"{path}/round={number}")
        return read(spark, path, [number]).count()

    if done:
        number = done[-1]
        size = read(spark, path, [number]).count()
    else:
        number, size, made = 0, store(counted(seed(), keys), 0), 1
    while size:
        if number >= max_rounds:
            raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
        known, newest = read(spark, path, range(number + 1)), read(spark, path, [number])
        number += 1
        size, made = store(fresh(counted(step(newest, known), keys), known, keys), number), made + 1
    return read(spark, path, range(number + 1)), made


def sizes(spark: SparkSession, path: str) -> DataFrame:
    """(round, facts) of the committed rounds."""
    rounds = committed(spark, path)
    rows = [(r, read(spark, path, [r]).count()) for r in rounds]
    return spark.createDataFrame(rows, "round int, facts long").orderBy(F.col("round"))
