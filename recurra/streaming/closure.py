"""Closure of a growing edge stream, one micro-batch at a time.

The stored closure is closed; a batch starts the nonlinear loop with the new edges as the newest facts and ends closed again.
Each batch writes its level and its number in one folder; a batch number that is already there is ignored, so a replay changes
nothing. Only streams that never take an edge back qualify.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recurra.closure.methods import PAIR, compose
from recurra.model import EDGE, edge_set
from recurra.runtime.loop import Levels, RoundLog, advance
from recurra.runtime.storage import cut


class GrowingClosure:
    """Closure under a folder: one Parquet folder for each batch, ``batch=n``."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def done(self) -> set[int]:
        fs_path = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        fs = fs_path.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not fs.exists(fs_path):
            return set()
        parts = [s.getPath() for s in fs.listStatus(fs_path)]
        marked = [p for p in parts if fs.exists(self.spark._jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS"))]
        return {int(p.getName().removeprefix("batch=")) for p in marked if p.getName().startswith("batch=")}

    def read(self) -> DataFrame:
        batches = sorted(self.done())
        if not batches:
            return self.spark.createDataFrame([], EDGE)
        return self.spark.read.schema(EDGE).parquet(*(f"{self.path}/batch={b}" for b in batches))

    def add(self, edges: DataFrame, batch: int) -> int:
        """Fold a batch of edges in; returns the new pairs."""
        if batch in self.done():
            return 0
        closed = self.read()
        known, log, fresh = Levels([(closed, 1)]), RoundLog(), []
        new, n = advance(edge_set(edges), closed, PAIR, log, 0)
        number, total = 0, 0
        while n:
            fresh.append(new)
            total += n
            known.add(new, n)
            number += 1
            old = known.before_last()
            new, n = advance(compose(new, known.all()).union(compose(old, new)), known.all(), PAIR, log, number)
        level = fresh[0] if fresh else new
        for f in fresh[1:]:
            level = level.union(f)
        level.coalesce(max(1, total // 1_000_000)).write.mode("overwrite").parquet(f"{self.path}/batch={batch}")
        return total

    def follow(self, source: str, checkpoint: str, per_batch: int = 1, interval: str | None = None):
        """Read edge files until none is left; with an ``interval`` ("30 seconds") go on and return the running query."""
        stream = self.spark.readStream.schema(EDGE).option("maxFilesPerTrigger", per_batch).parquet(source)
        writer = stream.writeStream.foreachBatch(lambda df, n: (self.add(df, n), None)[1]).option("checkpointLocation", checkpoint)
        if interval:
            return writer.trigger(processingTime=interval).start()
        writer.trigger(availableNow=True).start().awaitTermination()
        return None


def events_stream(spark: SparkSession, source: str, per_batch: int = 1) -> DataFrame:
    """Event files as a stream, with an event time that watermarks accept."""
    schema = spark.read.parquet(source).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_batch).parquet(source)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def run_to_table(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run an aggregated stream over what is there, into memory, and read the table."""
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return cut(stream.sparkSession.table(name))
