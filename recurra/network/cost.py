"""Costs from ledgers, failure arithmetic, placement."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from recurra.functions.hashing import bucket

ROW_BYTES = 16


def data_volume(ledger: DataFrame, unit: str = "rows", per_file: int = 0, mode: str = "floor", row_bytes: int = ROW_BYTES) -> DataFrame:
    """(volume): the sum of all task inputs. ``per_file`` is charged at least (floor) or on top (additive) for each file."""
    size = F.col("rows") if unit == "rows" else F.col("rows") * row_bytes
    charged = F.greatest(size, F.lit(per_file)) if mode == "floor" else size + per_file
    return ledger.agg(F.coalesce(F.sum(charged), F.lit(0)).cast("long").alias("volume"))


def task_input(ledger: DataFrame) -> DataFrame:
    return ledger.groupBy("step", "kind", F.col("dst_task").alias("task")).agg(F.sum("rows").alias("rows"))


def max_task_input(ledger: DataFrame) -> DataFrame:
    """(rows): the greatest input of a task over the whole job."""
    return ledger.groupBy("kind", "dst_task").agg(F.sum("rows").alias("rows")).agg(F.max("rows").cast("long").alias("rows"))


def min_tasks(total_rows: int, cap: int) -> int:
    """Fewest tasks that keep an even share below the cap."""
    return max(1, math.ceil(total_rows / cap))


def min_prefix_tasks(df: DataFrame, column: str, cap: int, most_bits: int = 10, kind: str = "md5") -> int | None:
    """Fewest tasks by hash prefix whose greatest input is within the cap, as the rows really fall; None where no split helps.

    Only the counts of the finest tasks reach the driver.
    """
    load = [0] * (1 << most_bits)
    for r in df.groupBy(bucket(F.col(column), most_bits, kind).alias("task")).count().collect():
        load[r.task] = r["count"]
    for bits in range(most_bits + 1):
        width = 1 << (most_bits - bits)
        if max(sum(load[i : i + width]) for i in range(0, len(load), width)) <= cap:
            return 1 << bits
    return None


def channel_report(ledger: DataFrame) -> DataFrame:
    return ledger.groupBy("kind").agg(F.sum("rows").cast("long").alias("rows"), F.count("*").alias("files"))


def volume_ratio(ledger: DataFrame, derivations: int) -> float:
    return data_volume(ledger).first()[0] / derivations if derivations else 0.0


def files_per_step(ledger: DataFrame) -> DataFrame:
    return ledger.groupBy("step", "kind").agg(F.count("*").alias("files"), F.sum("rows").alias("rows"))


def file_count(tasks: int, nodes: int | None = None, hubs: int | None = None) -> int:
    """Files of a round: between all task pairs, between node pairs, or by way of hubs."""
    if hubs is not None:
        return 2 * tasks * hubs
    return (nodes if nodes is not None else tasks) ** 2


def idle(ledger: DataFrame) -> DataFrame:
    """(step, idle): rows that tasks wait for while the one with the greatest input works, with synchronous rounds."""
    w = Window.partitionBy("step", "kind")
    own = task_input(ledger).withColumn("slowest", F.max("rows").over(w))
    return own.groupBy("step").agg(F.sum(F.col("slowest") - F.col("rows")).cast("long").alias("idle"))


def node_pair_files(ledger: DataFrame, nodes: int) -> DataFrame:
    """The ledger with one file for each pair of nodes; task t runs on node t mod nodes."""
    on = lambda c: F.pmod(F.col(c), F.lit(nodes)).cast("int")
    return ledger.groupBy("step", "kind", on("src_task").alias("src_task"), on("dst_task").alias("dst_task")).agg(F.sum("rows").alias("rows"))


def hub_files(ledger: DataFrame, hubs: int) -> DataFrame:
    """The ledger when files go to a hub first, which bundles them by destination: two hops."""
    hub = F.pmod(F.col("dst_task"), F.lit(hubs)).cast("int")
    up = ledger.groupBy("step", "kind", "src_task", hub.alias("hub")).agg(F.sum("rows").alias("rows")).select("step", F.concat("kind", F.lit("_up")).alias("kind"), "src_task", F.col("hub").alias("dst_task"), "rows")
    down = ledger.groupBy("step", "kind", hub.alias("hub"), "dst_task").agg(F.sum("rows").alias("rows")).select("step", F.concat("kind", F.lit("_down")).alias("kind"), F.col("hub").alias("src_task"), "dst_task", "rows")
    return up.union(down)


def stage_metrics(spark: SparkSession) -> dict[tuple[int, int], tuple[int, int, int]]:
    """By stage and attempt, as Spark keeps them: milliseconds that tasks ran, rows in and out of them, and rows shuffled."""
    store = spark.sparkContext._jsc.sc().statusStore()
    found, out = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), spark._jvm.java.util.ArrayList()), {}
    for i in range(found.size()):
        x = found.apply(i)
        moved = x.shuffleReadRecords() + x.shuffleWriteRecords()
        out[(x.stageId(), x.attemptId())] = (x.executorRunTime(), x.inputRecords() + x.outputRecords() + moved, x.shuffleWriteRecords())
    return out


def task_seconds(spark: SparkSession, work: Callable[[], object]) -> dict[str, float]:
    """Seconds that the tasks of ``work`` ran, the rent of their machines, against the rows that they read, wrote and shipped.

    From the metrics of its stages, so it counts tasks and not the wall clock.
    """
    before = stage_metrics(spark)
    work()
    made = [v for k, v in stage_metrics(spark).items() if k not in before]
    seconds, rows = sum(v[0] for v in made) / 1000, sum(v[1] for v in made)
    return {"stages": len(made), "seconds": seconds, "rows": rows, "shipped": sum(v[2] for v in made), "seconds_per_row": seconds / rows if rows else 0.0}


def checkpoint_interval(nodes: int, p_fail: float, target: float) -> float:
    """Supersteps between checkpoints so that a failure falls between them with probability ``target`` at most."""
    return math.log1p(-target) / (nodes * math.log1p(-p_fail))


def restart_probability(p_fail: float, tasks: int, rounds: int, replicas: int = 1) -> float:
    """Chance that a job must start over: a unit of work is lost only when all its replicas fail in the same round."""
    return -math.expm1(tasks * rounds * math.log1p(-(p_fail**replicas)))


def expected_runs(p_fail: float, tasks: int) -> float:
    """Runs of a job that starts over after any task failure."""
    return (1 - p_fail) ** -tasks


def survives(placement: list[tuple[str, int, int, int]], failed_racks: set[int]) -> bool:
    """Whether a placement (kind, task, node, rack) recovers from the loss of racks: some kind keeps every one of its tasks."""
    kinds = {k for k, *_ in placement}
    lost = {k for k, _, _, rack in placement if rack in failed_racks}
    return len(lost) < len(kinds) or not lost
