"""Sparse algebra, PageRank, path counts, communities and centralities over relations."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.closure.methods import distances, doubling_closure
from recurra.model import COUNT, edge_set, nodes
from recurra.operators.components import components
from recurra.runtime.storage import cut


def spmv(matrix: DataFrame, vector: DataFrame) -> DataFrame:
    """(idx, val): matrix (row, col, val) times vector (idx, val)."""
    v = vector.select(F.col("idx").alias("col"), F.col("val").alias("x"))
    return matrix.join(v, "col").groupBy(F.col("row").alias("idx")).agg(F.sum(F.col("val") * F.col("x")).alias("val"))


def spmm(a: DataFrame, b: DataFrame) -> DataFrame:
    """(row, col, val): product of two sparse matrices."""
    left = a.select("row", F.col("col").alias("k"), F.col("val").alias("x"))
    right = b.select(F.col("row").alias("k"), "col", F.col("val").alias("y"))
    return left.join(right, "k").groupBy("row", "col").agg(F.sum(F.col("x") * F.col("y")).alias("val"))


def pagerank(edges: DataFrame, damping: float = 0.85, rounds: int = 10, tol: float | None = None) -> DataFrame:
    """(node, rank) with ranks that sum to one; weights from a column ``val`` where there is one; dangling rank is shared by all."""
    val = F.col("val").cast("double") if "val" in edges.columns else F.lit(1.0)
    e = cut(edges.select(F.col("src").cast("long"), F.col("dst").cast("long"), val.alias("val")))
    out = e.groupBy("src").agg(F.sum("val").alias("all"))
    share = cut(e.join(out, "src").select(F.col("dst").alias("row"), F.col("src").alias("col"), (F.col("val") / F.col("all")).alias("val")))
    every = cut(nodes(e).join(out.select(F.col("src").alias("node"), F.lit(True).alias("gives")), "node", "left"))
    n = every.count()
    rank = every.select("node", "gives", F.lit(1.0 / max(n, 1)).alias("rank"))
    for _ in range(rounds):
        lost = rank.where("gives is null").agg(F.coalesce(F.sum("rank"), F.lit(0.0))).first()[0]
        got = spmv(share, rank.select(F.col("node").alias("idx"), F.col("rank").alias("val"))).withColumnRenamed("idx", "node")
        new = every.join(got, "node", "left").select("node", "gives", (F.lit((1 - damping) / n + damping * lost / n) + damping * F.coalesce("val", F.lit(0.0))).alias("rank"))
        new = cut(new)
        if tol is not None:
            moved = new.join(rank.select("node", F.col("rank").alias("before")), "node").agg(F.max(F.abs(F.col("rank") - F.col("before")))).first()[0]
            rank = new
            if moved is None or moved < tol:
                break
        rank = new
    return rank.select("node", "rank")


def count_paths(edges: DataFrame, max_len: int | None = None) -> DataFrame:
    """(src, dst, m): number of paths; each round extends every path by one edge, exactly once. Cyclic graphs need ``max_len``."""
    e = cut(edge_set(edges))
    newest = cut(e.withColumn("m", F.lit(1).cast(COUNT)))
    total, length = [newest], 1
    while newest.limit(1).count() and (max_len is None or length < max_len):
        length += 1
        if length > 10_000:
            raise RuntimeError("paths do not end: the graph is cyclic")
        grown = newest.withColumnRenamed("dst", "mid").join(e.withColumnRenamed("src", "mid"), "mid")
        newest = cut(grown.groupBy("src", "dst").agg(F.sum("m").cast(COUNT).alias("m")))
        total.append(newest)
    out = total[0]
    for t in total[1:]:
        out = out.union(t)
    return out.groupBy("src", "dst").agg(F.sum("m").cast(COUNT).alias("m"))


def count_reachable(edges: DataFrame) -> DataFrame:
    """(node, n): nodes that each node reaches."""
    return doubling_closure(edges).facts.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("n"))


def communities(edges: DataFrame) -> DataFrame:
    """(node, community): connected parts, direction ignored."""
    return components(edges).withColumnRenamed("component", "community")


def reach_centrality(edges: DataFrame) -> DataFrame:
    """(node, n): nodes that reach each node, itself left out."""
    return distances(edges).groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("n"))


def harmonic_centrality(edges: DataFrame) -> DataFrame:
    """(node, centrality): sum of inverse distances from the nodes that reach it."""
    return distances(edges).groupBy(F.col("dst").alias("node")).agg(F.sum(1.0 / F.col("dist")).alias("centrality"))
