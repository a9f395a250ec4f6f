"""Strong components, condensation, and closure through them; choice of a method."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.closure import packed
from recurra.closure.methods import balanced_closure, doubling_closure, linear_closure, nonlinear_closure
from recurra.model import edge_set, nodes
from recurra.operators.components import components
from recurra.runtime.loop import Fixpoint
from recurra.runtime.storage import cut

STEPS = 4  # edges that one job follows
SERIAL = 200_000  # edges whose components one task finds, without rounds
HOT = 64  # members from which a component's rows are dealt out
FAIR = 0.1
INNER = {"doubling": doubling_closure, "nonlinear": nonlinear_closure, "balanced": balanced_closure, "left": linear_closure}


def strong_components(edges: DataFrame, method: str = "forward_backward", serial: int = SERIAL, most: int = packed.EDGES) -> DataFrame:
    """(node, component) with the least node of each strong component.

    ``closure`` intersects the closure with its reverse: block by block of sources up to ``most`` edges, else as stored pairs.
    ``forward_backward`` never forms pairs: it trims nodes without edges
    in or out, colours each node with the least node that reaches it, and takes from each colour what reaches its root back.
    Its rounds follow the length of paths; up to ``serial`` edges one task searches in depth instead.
    """
    e = cut(edge_set(edges))
    if method == "closure":
        graph = packed.pack(e, most)
        if graph is not None:
            return packed.mutual(e, graph)
        p = doubling_closure(e).facts
        mutual = p.join(p.select(F.col("src").alias("dst"), F.col("dst").alias("src")), ["src", "dst"])
        least = mutual.groupBy(F.col("src").alias("node")).agg(F.min("dst").alias("low"))
        return nodes(e).join(least, "node", "left").select("node", F.least("node", F.coalesce("low", "node")).alias("component"))
    if method != "forward_backward":
        raise ValueError("method is forward_backward or closure")
    if e.limit(serial + 1).count() <= serial:
        return e.repartition(1).mapInArrow(_in_depth, "node long, component long")
    every, done = nodes(e), None
    left = cut(e.where("src <> dst"))
    while left.limit(1).count():
        left = _trim(left)
        if not left.limit(1).count():
            break
        colour = _spread_least(left)
        same = left.join(colour.select(F.col("node").alias("src"), F.col("colour").alias("a")), "src").join(colour.select(F.col("node").alias("dst"), F.col("colour").alias("b")), "dst").where("a = b")
        inside = cut(same.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("a").alias("colour")))
        if not inside.limit(1).count():
            break  # nodes of one component share a colour, so there are no cycles left
        found = _reach_back(inside)
        done = found if done is None else cut(done.union(found))
        gone = found.select("node")
        left = cut(same.join(gone.withColumnRenamed("node", "src"), "src", "left_anti").join(gone.withColumnRenamed("node", "dst"), "dst", "left_anti").select("src", "dst"))
    if done is None:
        return every.select("node", F.col("node").alias("component"))
    return every.join(done, "node", "left").select("node", F.coalesce("component", "node").alias("component"))


def _in_depth(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, component) of all edges of one task, by a search in depth that numbers nodes as it enters them."""
    parts = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches if b.num_rows]
    if not parts:
        return
    src, dst = (np.concatenate(x) for x in zip(*parts, strict=True))
    ids, place = np.unique(np.concatenate([src, dst]), return_inverse=True)
    n = len(ids)
    starts, ends = (x.tolist() for x in packed.csr(place[: len(src)], place[len(src) :], n))
    number, low, component, count = [-1] * n, [0] * n, [-1] * n, 0
    nxt, waiting = starts[:n], []
    for root in range(n):
        path = [root] if number[root] < 0 else []
        while path:
            x = path[-1]
            if number[x] < 0:
                number[x] = low[x] = count
                count += 1
                waiting.append(x)
            if nxt[x] < starts[x + 1]:
                y = ends[nxt[x]]
                nxt[x] += 1
                if number[y] < 0:
                    path.append(y)
                elif component[y] < 0:
                    low[x] = min(low[x], number[y])
                continue
            path.pop()
            if path:
                low[path[-1]] = min(low[path[-1]], low[x])
            if low[x] == number[x]:
                k = len(waiting) - 1
                while waiting[k] != x:
                    k -= 1
                least = min(waiting[k:])
                for y in waiting[k:]:
                    component[y] = least
                del waiting[k:]
    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(ids[component])], names=["node", "component"])


def _trim(e: DataFrame) -> DataFrame:
    """Drop nodes without edges in or out, STEPS layers a job, while that takes away a fair share of the edges.

    Trimming only saves work later, so long tails are left to the colouring, which settles many of them at once.
    """
    n = e.count()
    while n:
        rest = e
        for _ in range(STEPS):
            rest = rest.join(rest.select(F.col("dst").alias("src")).distinct(), "src", "left_semi").join(rest.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst")
        e = cut(rest)
        m = e.count()
        if m > n * (1 - FAIR):
            break
        n = m
    return e


def _spread_least(e: DataFrame) -> DataFrame:
    """(node, colour): the least node that reaches each node; STEPS edges a job."""
    state = cut(nodes(e).withColumn("colour", F.col("node")))
    total = None
    while True:
        for _ in range(STEPS):
            offers = e.join(state.select(F.col("node").alias("src"), "colour"), "src").select(F.col("dst").alias("node"), "colour")
            state = state.union(offers).groupBy("node").agg(F.min("colour").alias("colour"))
        state = cut(state)
        now = state.agg(F.sum(F.col("colour").cast("decimal(38,0)"))).first()[0]
        if now == total:
            return state
        total = now


def _reach_back(inside: DataFrame) -> DataFrame:
    """(node, component): over reversed edges within a colour, what its root reaches; STEPS edges a job."""
    found = cut(inside.select(F.col("colour").alias("node"), F.col("colour").alias("component")).distinct())
    newest = found
    while newest.limit(1).count():
        front, every = newest, newest.where("false")
        for _ in range(STEPS):
            front = inside.join(front.select(F.col("node").alias("src"), "component"), "src").select(F.col("dst").alias("node"), "component").distinct()
            every = every.union(front)
        newest = cut(every.distinct().join(found, ["node", "component"], "left_anti"))
        found = cut(found.union(newest))
    return found


def condense(edges: DataFrame, parts: DataFrame) -> DataFrame:
    """Edges between different strong components."""
    a, b = parts.select(F.col("node").alias("src"), F.col("component").alias("a")), parts.select(F.col("node").alias("dst"), F.col("component").alias("b"))
    return edges.join(a, "src").join(b, "dst").where("a <> b").select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()


def condensed_closure(edges: DataFrame, inner: str = "doubling", method: str = "forward_backward") -> Fixpoint:
    """Collapse strong components, close the acyclic rest, expand the pairs again."""
    parts, closed, pairs = _condensed(edges, inner, method)
    sizes = parts.groupBy("component").agg(F.count("*").alias("n"))
    pairs = _expanded(pairs, "src", parts, sizes)
    return Fixpoint(_expanded(pairs, "dst", parts, sizes).select("src", "dst"), closed.log, closed.levels)


def _condensed(edges: DataFrame, inner: str, method: str) -> tuple[DataFrame, Fixpoint, DataFrame]:
    """The stored strong components, the closure of the edges between them, and all pairs (src, dst) of components that reach."""
    e = cut(edge_set(edges))
    parts = cut(strong_components(e, method))
    closed = INNER[inner](condense(e, parts))
    sizes = parts.groupBy("component").agg(F.count("*").alias("n"))
    cyclic = sizes.where("n > 1").select("component").union(e.where("src = dst").join(parts.withColumnRenamed("node", "src"), "src").select("component")).distinct()
    return parts, closed, closed.facts.union(cyclic.select("component", "component"))


def _expanded(pairs: DataFrame, end: str, parts: DataFrame, sizes: DataFrame) -> DataFrame:
    """``pairs`` with the component at ``end`` replaced by each of its nodes; rows of a large one are dealt out, and so are its nodes."""
    count = int(pairs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    held = parts.join(sizes, "component").withColumn("_salt", F.explode(F.when(F.col("n") > HOT, F.sequence(F.lit(0), F.lit(2 * count - 1))).otherwise(F.array(F.lit(0)))))
    held = held.select(F.col("component").alias(end), "_salt", "node")
    hot = sizes.where(F.col("n") > HOT).select(F.col("component").alias(end), F.lit(2 * count).alias("_salts"))
    dealt = pairs.join(hot, end, "left").withColumn("_salt", F.pmod(F.xxhash64("src", "dst"), F.coalesce("_salts", F.lit(1))).cast("int")).drop("_salts")
    # By number, so that Spark does not join small partitions which grow large here.
    return dealt.repartition(count, end, "_salt").join(held.hint("merge"), [end, "_salt"]).drop(end, "_salt").withColumnRenamed("node", end)


def reach_counts(edges: DataFrame) -> DataFrame:
    """(node, reached, reaching): how many nodes each reaches by an edge or more, and is reached from, without pairs of nodes."""
    parts, _, pairs = _condensed(edges, "doubling", "forward_backward")
    pairs = cut(pairs)
    sizes = cut(parts.groupBy("component").agg(F.count("*").alias("n")))
    there = pairs.join(sizes.withColumnRenamed("component", "dst"), "dst").groupBy(F.col("src").alias("component")).agg(F.sum("n").alias("reached"))
    back = pairs.join(sizes.withColumnRenamed("component", "src"), "src").groupBy(F.col("dst").alias("component")).agg(F.sum("n").alias("reaching"))
    return parts.join(there, "component", "left").join(back, "component", "left").na.fill(0).select("node", "reached", "reaching")


def symmetrize(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst").union(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()


def undirected_components(edges: DataFrame) -> DataFrame:
    return components(edges)


def auto(edges: DataFrame, dense: float = 4.0, sample: float = 1.0, seed: int = 7) -> tuple[str, Fixpoint]:
    """A method by the graph: condensation where cycles meet many edges a node, else doubling, which needs fewest rounds.

    Edges a node and nodes left after trimming are measured, on a sample of the edges where ``sample`` is below one.
    """
    e = cut(edge_set(edges))
    part = e if sample >= 1 else e.sample(sample, seed)
    core = _trim(cut(part.where("src <> dst")))
    n, m = nodes(core).count(), core.count()
    name = "condensed" if n and m / n * (1 / sample if sample < 1 else 1) >= dense else "doubling"
    return name, condensed_closure(e) if name == "condensed" else doubling_closure(e)
