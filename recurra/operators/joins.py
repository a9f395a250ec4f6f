"""Joins that the recursive methods' users need beyond plain equality."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def hinted(left: DataFrame, right: DataFrame, on: Column | str | list[str], hint: str, how: str = "inner") -> DataFrame:
    """A join by a stated strategy: broadcast, merge, shuffle_hash or shuffle_replicate_nl."""
    return left.join(right.hint(hint), on, how)


def interval_join(left: DataFrame, right: DataFrame, key: str, at: str, start: str, end: str, width: int) -> DataFrame:
    """Rows of ``left`` whose ``at`` lies in [start, end) of a ``right`` row of the same key, all whole numbers.

    Both sides are dealt into bins of ``width``, so that the join is by equality of key and bin; a right row goes to every bin
    that it touches, and choosing the bins near the usual length keeps those few.
    """
    a = left.withColumn("_bin", F.floor(F.col(at) / width))
    b = right.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor((F.col(end) - 1) / width))))
    return a.join(b, [key, "_bin"]).where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_bin")


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, right_at: str, value: str) -> DataFrame:
    """``left`` with the ``value`` of the latest ``right`` row of its key at or before ``at``: one shuffle of both, no pairs."""
    a = left.withColumn("_side", F.lit(1)).withColumn("_at", F.col(at)).withColumn("_v", F.lit(None).cast(right.schema[value].dataType))
    b = right.select(F.col(key), F.col(right_at).alias("_at"), F.col(value).alias("_v")).withColumn("_side", F.lit(0))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn(value, F.last("_v", ignorenulls=True).over(w)).where("_side = 1").drop("_side", "_at", "_v")


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int, how: str = "inner") -> DataFrame:
    """An equality join whose hot keys are dealt over ``salts`` tasks: the left side at random but reproducibly, the right one copied."""
    a = left.withColumn("_salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))
    b = right.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return a.join(b, [key, "_salt"], how).drop("_salt")


def topk(df: DataFrame, group: str, order: list[Column], k: int) -> DataFrame:
    """The first k rows of each group; Spark cuts each task's rows to k a group before the shuffle."""
    return df.withColumn("_k", F.row_number().over(Window.partitionBy(group).orderBy(*order))).where(F.col("_k") <= k).drop("_k")
