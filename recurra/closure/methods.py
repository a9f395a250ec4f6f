"""Transitive closure in its forms. Every method takes distinct edges (src, dst) and returns a :class:`Fixpoint`.

``left`` means that the edge atom comes first in the recursive rule, ``right`` that it comes second. The log's ``candidates``
of rounds 1 and on are the derivations of the recursive rule.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.closure import packed
from recurra.model import edge_set
from recurra.operators.joins import salted_join
from recurra.runtime.loop import Fixpoint, Levels, RoundLog, advance, fixpoint
from recurra.runtime.storage import cut

PAIR = ["src", "dst"]


def compose(first: DataFrame, second: DataFrame) -> DataFrame:
    """(x, y) for every (x, z) of the first and (z, y) of the second: one row per derivation."""
    a = first.select(F.col("src"), F.col("dst").alias("mid"))
    b = second.select(F.col("src").alias("mid"), F.col("dst"))
    return a.join(b, "mid").select("src", "dst")


def compose_salted(first: DataFrame, second: DataFrame, heavy: int = 1_000_000, salts: int = 16) -> DataFrame:
    """As :func:`compose`, with the nodes whose edges in times edges out exceed ``heavy`` dealt over ``salts`` tasks.

    Adaptive execution splits one side of a hot key; a hub's pair product is hot on both, so the first side is dealt out and
    the second one copied, for the heavy nodes only.
    """
    a = first.select("src", F.col("dst").alias("mid"))
    b = second.select(F.col("src").alias("mid"), "dst")
    weight = a.groupBy("mid").agg(F.count("*").alias("i")).join(b.groupBy("mid").agg(F.count("*").alias("o")), "mid")
    hubs = cut(weight.where(F.col("i").cast("double") * F.col("o") > heavy).select("mid"))
    light = a.join(hubs, "mid", "left_anti").join(b, "mid")
    return light.select("src", "dst").union(salted_join(a.join(hubs, "mid", "left_semi"), b.join(hubs, "mid", "left_semi"), "mid", salts).select("src", "dst"))


def linear_closure(edges: DataFrame, side: str = "left", max_rounds: int | None = None, sources: DataFrame | None = None) -> Fixpoint:
    """Linear recursion: each round lengthens the newest pairs by one edge, in front (left) or behind (right).

    ``sources`` (node) binds the first argument; it needs the edge behind, so that the newest pairs keep their source.
    """
    if side not in ("left", "right"):
        raise ValueError("side is left or right")
    e = cut(edge_set(edges))
    seed = e
    if sources is not None:
        if side == "left":
            raise ValueError("bound sources need side='right'")
        seed = e.join(sources.select(F.col("node").alias("src")).distinct(), "src", "left_semi")
    step = (lambda r, new, known: compose(e, new)) if side == "left" else (lambda r, new, known: compose(new, e))
    return fixpoint(seed, step, PAIR, max_rounds)


def nonlinear_closure(edges: DataFrame, max_rounds: int | None = None) -> Fixpoint:
    """Nonlinear recursion, semi-naive: every two pairs are combined once, in the round in which the later one is new."""

    def step(r: int, new: DataFrame, known: Levels) -> DataFrame:
        old = known.before_last()
        if old is None:
            return compose(new, new)
        return compose(new, known.all()).union(compose(old, new))

    return fixpoint(edge_set(edges), step, PAIR, max_rounds)


def naive_closure(edges: DataFrame, form: str = "nonlinear", max_rounds: int | None = None) -> Fixpoint:
    """All pairs are combined again in every round; the contrast to semi-naive evaluation."""
    e = cut(edge_set(edges))
    steps = {"nonlinear": lambda r, p, known: compose(p, p), "left": lambda r, p, known: compose(e, p), "right": lambda r, p, known: compose(p, e)}
    return fixpoint(e, steps[form], PAIR, max_rounds, semi_naive=False)


def doubling_closure(edges: DataFrame, reflexive: bool = False, max_rounds: int | None = None) -> Fixpoint:
    """Recursive doubling: P holds the pairs nearer than a power of two, Q those at it.

    A round lengthens Q by P, adds Q and that to P, and squares Q less P. Loops are dropped at the start, so cycles do no
    harm; identity pairs stay virtual: the log's ``identity`` counts the joins with them that a literal run makes. With
    ``reflexive`` (x, x) is returned for every node, else for nodes on cycles only.
    """
    given = cut(edge_set(edges))
    log, known = RoundLog(), Levels()
    apart = "src <> dst"
    q, n = advance(given, None, PAIR, log, 0, apart)
    number = 0
    while n and (max_rounds is None or number < max_rounds):
        number += 1
        near = known.all() if known.parts else None
        longer = q.selectExpr("src", "dst", "0 as m")
        if near is not None:
            longer = longer.union(compose(q, near).selectExpr("src", "dst", "1 as m"))
        level, size = advance(longer, near, PAIR, log, number, apart, part="extend", identity=n)
        known.add(level, size)
        q, n = advance(compose(q, q), known.all(), PAIR, log, number, apart, part="double", identity=0)
    facts = known.all() if known.parts else given.where("false")
    return Fixpoint(finish(facts, given, reflexive), log, known)


def finish(pairs: DataFrame, given: DataFrame, reflexive: bool) -> DataFrame:
    """Pairs of different nodes with (x, x) for all nodes, or for those on a cycle."""
    if reflexive:
        loops = given.select(F.explode(F.array("src", "dst")).alias("src")).distinct().select("src", F.col("src").alias("dst"))
    else:
        back = given.join(pairs.select(F.col("src").alias("dst"), F.col("dst").alias("src")), PAIR, "left_semi").select("src")
        loops = back.union(given.where("src = dst").select("src")).distinct().select("src", F.col("src").alias("dst"))
    return pairs.union(loops)


def balanced_closure(edges: DataFrame, with_distance: bool = False, max_rounds: int | None = None) -> Fixpoint:
    """Every length is split in one way: two equal parts, or the first one longer by one; pairs carry their exact distance."""
    given = cut(edge_set(edges))
    log, known = RoundLog(), Levels()
    first, n = advance(given.where("src <> dst"), None, PAIR, log, 0)
    known.add(first.withColumn("dist", F.lit(1)), n)
    number, reach = 0, 1
    while n and (max_rounds is None or number < max_rounds):
        number += 1
        p = known.all()
        a = p.where(2 * F.col("dist") > reach).select("src", F.col("dst").alias("mid"), F.col("dist").alias("d1"))
        b = p.where(2 * F.col("dist") + 1 > reach).select(F.col("src").alias("mid"), "dst", F.col("dist").alias("d2"), F.explode(F.array("dist", F.col("dist") + 1)).alias("d1"))
        length = F.col("d1") + F.col("d2")
        met = a.join(b, ["mid", "d1"]).where((length > reach) & (length <= 2 * reach)).select("src", "dst", length.alias("dist"))
        level, n = advance(met, p, PAIR, log, number, "src <> dst", ["dist"])
        known.add(level, n)
        reach *= 2
    pairs = known.all()
    return Fixpoint(pairs if with_distance else finish(pairs.select(*PAIR), given, False), log, known)


def distances(edges: DataFrame, sources: DataFrame | None = None, max_depth: int | None = None) -> DataFrame:
    """(src, dst, dist) of different nodes: the round in which the linear form first finds a pair.

    From all sources, edges that every task can hold are searched in place, so that no pairs are stored between rounds.
    """
    e = cut(edge_set(edges).where("src <> dst"))
    graph = packed.pack(e) if sources is None else None
    if graph is not None:
        return packed.distances(e, graph, max_depth)
    seed = e if sources is None else e.join(sources.select(F.col("node").alias("src")).distinct(), "src", "left_semi")
    found = fixpoint(seed, lambda r, new, known: compose(new, e).where("src <> dst"), PAIR, None if max_depth is None else max_depth - 1)
    out = found.history[0].withColumn("dist", F.lit(1))
    for k, level in enumerate(found.history[1:], 2):
        out = out.union(level.withColumn("dist", F.lit(k)))
    return out


def reach_from(edges: DataFrame, sources: DataFrame) -> DataFrame:
    """(node) that a source reaches by at least one edge: a frontier of nodes, never of pairs."""
    e = cut(edge_set(edges))
    step_from = lambda nodes: e.join(nodes.select(F.col("node").alias("src")), "src").select(F.col("dst").alias("node"))
    return fixpoint(step_from(sources.distinct()), lambda r, new, known: step_from(new), ["node"]).facts
