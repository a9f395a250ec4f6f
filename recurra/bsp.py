"""Vertex supersteps with combined messages, periodic checkpoints and global rollback."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from recurra.runtime.storage import cut


@dataclass
class Supersteps:
    vertices: DataFrame
    steps: int
    messages: int
    report: dict[str, int] = field(default_factory=dict)


def run(
    vertices: DataFrame, edges: DataFrame, message: Callable[[Column], Column], combine: Callable[[Column], Column], apply: Callable[[Column, Column], Column],
    checkpoint_every: int = 3, faults: Iterable[int] = (), max_steps: int = 1_000,
) -> Supersteps:
    """``vertices`` (id, state) until no state changes. Only vertices whose state changed send along their edges (src, dst).

    A fault in a superstep throws every vertex back to the last checkpoint.
    """
    e, state = cut(edges.select("src", "dst")), cut(vertices.select("id", "state", F.lit(True).alias("active")))
    saved, faults, step, sent, redone = (0, state), set(faults), 0, 0, 0
    while step < max_steps:
        step += 1
        if step in faults:
            faults.remove(step)
            redone += step - 1 - saved[0]
            step, state = saved
            continue
        mail = state.where("active").join(e, F.col("id") == F.col("src")).groupBy("dst").agg(combine(message(F.col("state"))).alias("mail"), F.count("*").alias("n"))
        mail = cut(mail)
        sent += mail.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
        met = state.join(mail, F.col("id") == F.col("dst"), "left")
        new = F.when(F.col("mail").isNull(), F.col("state")).otherwise(apply(F.col("state"), F.col("mail")))
        state = cut(met.select("id", new.alias("state"), (~new.eqNullSafe(F.col("state"))).alias("active")))
        if step % checkpoint_every == 0:
            saved = (step, state)
        if not state.where("active").limit(1).count():
            break
    return Supersteps(state.select("id", "state"), step, sent, {"steps_redone": redone, "checkpoint_every": checkpoint_every})


def least_labels(edges: DataFrame, **options) -> Supersteps:
    """Every vertex takes the least id among those that reach it over the given edges."""
    ids = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct().withColumn("state", F.col("id"))
    return run(ids, edges, lambda s: s, F.min, F.least, **options)
