"""Late rounds with little to do: fewer nodes, hubs, another algorithm."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.closure.methods import PAIR, compose
from recurra.model import edge_set
from recurra.runtime.loop import Fixpoint, Levels, fixpoint
from recurra.runtime.storage import cut

LOCAL_CAP = 200_000  # rows that one node may finish


@dataclass(frozen=True)
class FewerNodes:
    """Partitions by the rows of a round: a power of two, at least one, at most ``most``."""

    target_rows: int = 100_000
    most: int = 1 << 16

    def partitions(self, rows: int) -> int:
        n = 1
        while n < self.most and n * self.target_rows < rows:
            n *= 2
        return n


@dataclass(frozen=True)
class Hubs:
    """Two-step delivery: rows are stored at one of ``hubs`` partitions first, which ship them on by the key of their use."""

    hubs: int = 4

    def deliver(self, df: DataFrame, key: str, partitions: int) -> DataFrame:
        task = F.pmod(F.xxhash64(key), F.lit(partitions))
        return cut(df.repartition(self.hubs, F.pmod(task, F.lit(self.hubs)))).repartition(partitions, key)


def meet(first: DataFrame, second: DataFrame) -> DataFrame:
    """Pairs over a shared node of sides that are already dealt out by it, ``first`` by dst and ``second`` by src."""
    return first.join(second.select(F.col("src").alias("dst"), F.col("dst").alias("end")).hint("merge"), "dst").select("src", F.col("end").alias("dst"))


def closure(edges: DataFrame, technique: str = "fewer", target_rows: int = 100_000, hubs: int = 4, cap: int = LOCAL_CAP, broadcast_cap: int = 1_000_000) -> Fixpoint:
    """The nonlinear closure with one endgame technique, and in the log the ``way`` and ``partitions`` of each round.

    fewer: the round's joins and its duplicate elimination run on as many partitions as its newest rows need. hubs: the newest
    rows go through hub partitions, and the joins use the dealing of the second step. switch: by the newest rows a round is
    shuffled, broadcasts them, or is finished by one task in memory.
    """
    if technique not in ("fewer", "hubs", "switch"):
        raise ValueError("technique is fewer, hubs or switch")
    shrink, relay, e = FewerNodes(target_rows), Hubs(hubs), cut(edge_set(edges))
    plan: dict[int, tuple[str, int]] = {}

    def step(number: int, new: DataFrame, known: Levels) -> DataFrame:
        rows, n = known.parts[-1][1], shrink.partitions(known.parts[-1][1])
        old, every = known.before_last(), known.all()
        if technique == "switch":
            way = switch(rows, broadcast_cap, cap)
            rest = finish_local(e, new, max(cap, LOCAL_CAP)) if way == "local" else None
            plan[number] = (way if way != "local" or rest is not None else "broadcast", n)
            if rest is not None:
                return rest
            if plan[number][0] == "broadcast":
                new = F.broadcast(new)
            made = compose(new, every)
            return made if old is None else made.union(compose(old, new))
        plan[number] = (technique, n)
        deal = (lambda df, key: relay.deliver(df, key, n)) if technique == "hubs" else (lambda df, key: df.repartition(n, key))
        made = meet(deal(new, "dst"), every.repartition(n, "src"))
        if old is not None:
            made = made.union(meet(old.repartition(n, "dst"), deal(new, "src")))
        return made.repartition(n, *PAIR)

    run = fixpoint(e, step, PAIR)
    for row in run.log.rows:
        row["way"], row["partitions"] = plan.get(row["round"], ("shuffle", 0))
    return run


def finish_local(edges: DataFrame, newest: DataFrame, cap: int = LOCAL_CAP) -> DataFrame | None:
    """The pairs that the newest ones still lead to, by one task in memory; None when edges and pairs exceed the cap."""
    e, n = edges.limit(cap + 1).collect(), newest.limit(cap + 1).collect()
    if len(e) + len(n) > cap:
        return None
    out: dict[int, list[int]] = {}
    for r in e:
        out.setdefault(r.src, []).append(r.dst)
    todo, seen = [(r.src, r.dst) for r in n], set()
    while todo:
        x, y = todo.pop()
        for z in out.get(y, ()):
            if (x, z) not in seen:
                seen.add((x, z))
                todo.append((x, z))
    return edges.sparkSession.createDataFrame(sorted(seen), "src long, dst long")


def curve(run: Fixpoint) -> list[int]:
    """Fresh facts by round."""
    return [r["fresh"] for r in run.log.rows]


def switch(delta_rows: int, broadcast_cap: int = 1_000_000, local_cap: int = LOCAL_CAP) -> str:
    """How to run a round with so many new rows: shuffle, broadcast, or local."""
    return "local" if delta_rows <= local_cap else "broadcast" if delta_rows <= broadcast_cap else "shuffle"


