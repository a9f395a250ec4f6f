"""Edge files in and results out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recurra.datalog.ir import Program, parse
from recurra.model import EDGE


def edges_csv(spark: SparkSession, path: str, sep: str = ",", header: bool = True) -> DataFrame:
    return spark.read.schema(EDGE).option("sep", sep).option("header", header).option("mode", "FAILFAST").csv(path)


def edges_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(EDGE).option("mode", "FAILFAST").json(path)


def edges_text(spark: SparkSession, path: str) -> DataFrame:
    """Lines of two numbers apart by white space; lines that start with # are comments."""
    parts = F.split(F.trim("value"), r"\s+")
    return spark.read.text(path).where(~F.col("value").startswith("#") & (F.trim("value") != "")).select(parts[0].cast("long").alias("src"), parts[1].cast("long").alias("dst"))


def edges_stream(spark: SparkSession, path: str, per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(EDGE).option("maxFilesPerTrigger", per_batch).parquet(path)


def program_file(spark: SparkSession, path: str) -> Program:
    """A program text; programs are small and read on the driver through Spark's file systems."""
    return parse("\n".join(r.value for r in spark.read.text(path, wholetext=True).collect()))


def write_levels(df: DataFrame, path: str, level: int) -> None:
    """Append a round's facts as a partition of its own."""
    df.withColumn("level", F.lit(level)).write.mode("append").partitionBy("level").parquet(path)


def write_bucketed(df: DataFrame, table: str, column: str, buckets: int) -> None:
    """A table whose joins on the column need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, column).sortBy(column).saveAsTable(table)


def write_report(rows: DataFrame, path: str) -> None:
    rows.coalesce(1).write.mode("overwrite").json(path)
