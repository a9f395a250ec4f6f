"""Other ways to run recursion and map-reduce, for comparison."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from recurra.closure.methods import PAIR
from recurra.model import edge_set
from recurra.network.cost import task_seconds
from recurra.runtime.loop import Fixpoint, Levels, RoundLog
from recurra.runtime.storage import cut

SERIAL_CAP = 2_000_000


def iterated_passes(edges: DataFrame, locality: bool = False, max_rounds: int = 10_000) -> Fixpoint:
    """A sequence of blocking map-reduce passes: every pass reads the whole result again and writes it anew.

    ``locality`` keeps the edges dealt out by the join key where they are used, so that they are not shipped again. The log
    holds what the stages of each pass measured: candidates of the join, rows shipped, and seconds.
    """
    spark, e = edges.sparkSession, cut(edge_set(edges))
    size, log, p = e.count(), RoundLog(), e
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    held = e.repartition(n, "src").persist() if locality else e
    try:
        if locality:
            held.count()
        for number in range(1, max_rounds + 1):
            start, seen = time.time(), Observation()
            ahead = p.select("src", F.col("dst").alias("mid")).repartition(n, "mid") if locality else p.select("src", F.col("dst").alias("mid"))
            made = ahead.join(held.select(F.col("src").alias("mid"), "dst").hint("merge"), "mid").select("src", "dst").observe(seen, F.count(F.lit(1)).alias("n"))
            grown: list[DataFrame] = []
            measured = task_seconds(spark, lambda grown=grown, made=made, p=p: grown.append(cut(made.union(p).distinct())))
            p = grown[0]
            new = p.count()
            log.add(round=number, candidates=seen.get["n"], distinct=new, fresh=new - size, seconds=time.time() - start, shipped=measured["shipped"], task_seconds=measured["seconds"])
            if new == size:
                return Fixpoint(p, log, Levels([(p, size)]))
            size = new
    finally:
        if locality:
            held.unpersist()
    raise RuntimeError("no fixpoint")


def sql_recursive_closure(edges: DataFrame, view: str = "recurra_edges") -> DataFrame:
    """The engine's own recursive SQL: linear, without duplicate elimination inside, so acyclic graphs and 100 levels only."""
    edge_set(edges).createOrReplaceTempView(view)
    return edges.sparkSession.sql(f"WITH RECURSIVE p(src, dst) AS (SELECT src, dst FROM {view} UNION ALL SELECT p.src, e.dst FROM p JOIN {view} e ON p.dst = e.src) SELECT DISTINCT src, dst FROM p")


def serial_closure(edges: DataFrame, cap: int = SERIAL_CAP) -> set[tuple[int, int]]:
    """Closure in the driver's memory, for small graphs; more than ``cap`` edges are refused."""
    rows = edges.select(*PAIR).limit(cap + 1).collect()
    if len(rows) > cap:
        raise ValueError(f"more than {cap} edges")
    out: dict[int, set[int]] = {}
    for r in rows:
        out.setdefault(r.src, set()).add(r.dst)
    pairs = set()
    for s in out:
        todo, seen = list(out[s]), set()
        while todo:
            x = todo.pop()
            if x not in seen:
                seen.add(x)
                todo.extend(out.get(x, ()))
        pairs.update((s, x) for x in seen)
    return pairs


def map_reduce(df: DataFrame, mapper: Callable[[pa.RecordBatch], Iterable[pa.RecordBatch]], mapped: str, key: str, reducer: Callable[[pa.Table], pa.Table], reduced: str) -> DataFrame:
    """The generic two-phase job with a mapper of batches and a reducer of a key's rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield from mapper(b)

    return df.mapInArrow(run, mapped).groupBy(key).applyInArrow(lambda table: reducer(table), reduced)


# Relational algebra as a map key and a reduce rule, in native form.


def mr_select(df: DataFrame, condition: str) -> DataFrame:
    return df.where(condition)


def mr_project(df: DataFrame, *columns: str) -> DataFrame:
    """Map to the kept columns, reduce equal rows to one."""
    return df.select(*columns).groupBy(*columns).agg(F.count("*").alias("_n")).drop("_n")


def _tagged(a: DataFrame, b: DataFrame) -> DataFrame:
    columns = a.columns
    both = a.withColumn("_tag", F.lit(1)).unionByName(b.select(*columns).withColumn("_tag", F.lit(2)))
    return both.groupBy(*columns).agg(F.bit_or("_tag").alias("_tag"))


def mr_union(a: DataFrame, b: DataFrame) -> DataFrame:
    return _tagged(a, b).drop("_tag")


def mr_intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    return _tagged(a, b).where("_tag = 3").drop("_tag")


def mr_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    return _tagged(a, b).where("_tag = 1").drop("_tag")


def mr_join(a: DataFrame, b: DataFrame, key: str) -> DataFrame:
    return a.join(b, key)


def mr_group(df: DataFrame, keys: list[str], *aggs: Column) -> DataFrame:
    return df.groupBy(*keys).agg(*aggs)
