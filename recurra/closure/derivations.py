"""Derivation counts of the closure rules in closed form, from degrees and reach counts, and of runs from their logs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.closure.methods import distances
from recurra.closure.strong import reach_counts
from recurra.model import COUNT, edge_set
from recurra.runtime.loop import Fixpoint


def _by(df: DataFrame, end: str, name: str) -> DataFrame:
    return df.groupBy(F.col(end).alias("node")).agg(F.count("*").alias(name))


def _product(a: DataFrame, b: DataFrame, x: str, y: str) -> DataFrame:
    return a.join(b, "node").agg(F.coalesce(F.sum(F.col(x).cast(COUNT) * F.col(y)), F.lit(0)).cast("long").alias("derivations"))


def _reach(edges: DataFrame, closure: DataFrame | None, name: str) -> DataFrame:
    """(node, name): from ``closure``, or counted by strong components."""
    return reach_counts(edges).select("node", name) if closure is None else _by(closure, {"reached": "src", "reaching": "dst"}[name], name)


def left_linear(edges: DataFrame, closure: DataFrame | None = None) -> DataFrame:
    """Sum over nodes of edges in times nodes reached: assignments of the rule with the edge atom first."""
    e = edge_set(edges)
    return _product(_by(e, "dst", "indegree"), _reach(e, closure, "reached"), "indegree", "reached")


def right_linear(edges: DataFrame, closure: DataFrame | None = None) -> DataFrame:
    """Sum over nodes of nodes that reach it times edges out."""
    e = edge_set(edges)
    return _product(_reach(e, closure, "reaching"), _by(e, "src", "outdegree"), "reaching", "outdegree")


def nonlinear(edges: DataFrame, closure: DataFrame | None = None) -> DataFrame:
    """Sum over nodes of nodes that reach it times nodes reached."""
    if closure is None:
        both = reach_counts(edges)
        return _product(both.select("node", "reaching"), both.select("node", "reached"), "reaching", "reached")
    return _product(_by(closure, "dst", "reaching"), _by(closure, "src", "reached"), "reaching", "reached")


def basis(edges: DataFrame) -> DataFrame:
    """Assignments of the basis rule: the edges."""
    return edge_set(edges).agg(F.count("*").alias("derivations"))


def doubling(edges: DataFrame, dist: DataFrame | None = None) -> DataFrame:
    """Sum over nodes c and powers 2^i of nodes at shortest distance 2^i to c times nodes c reaches no farther than 2^i, itself included."""
    d = distances(edges) if dist is None else dist
    at = d.where(F.col("dist").bitwiseAND(F.col("dist") - 1) == 0).groupBy(F.col("dst").alias("node"), F.col("dist").alias("power")).agg(F.count("*").alias("before"))
    near = d.groupBy(F.col("src").alias("node"), "dist").agg(F.count("*").alias("n"))
    met = at.join(near, "node", "left").groupBy("node", "power", "before").agg((1 + F.coalesce(F.sum(F.when(F.col("dist") <= F.col("power"), F.col("n"))), F.lit(0))).alias("after"))
    return met.agg(F.coalesce(F.sum(F.col("before").cast(COUNT) * F.col("after")), F.lit(0)).cast("long").alias("derivations"))


def of_run(run: Fixpoint, include_identity: bool = False) -> int:
    """Derivations of the recursive rule that a run made."""
    return run.log.derivations + (sum(r.get("identity", 0) for r in run.log.rows) if include_identity else 0)


def duplication(run: Fixpoint) -> float:
    """Derivations a distinct fact."""
    facts = run.facts.count()
    return run.log.derivations / facts if facts else 0.0
