"""Closure by a network of Join and Dup-elim tasks, as columns: tasks are hash values, files are rows with an identifier.

Dup-elim tasks own pairs and pass on what is new; Join tasks own nodes, store the pairs that touch them and match them in both
roles. Spark runs the work as it likes; the ledger holds every (step, kind, source, destination, rows) that the tasks would ship,
which gives the costs. Its size, and what the driver decides on, is bounded by the square of the number of tasks a step.

A file is known by its sender, the step it was made in, and its destination. A task that fails has shipped some of its files
and loses the rest, its own memory and what it had not shipped. Its inputs are read again from its senders' files, its memory
and all its files are made anew from them, and every file is shipped again. The master's list of shipped files holds repeats
back before they travel, a recipient's list of received ones drops them on arrival; without either list repeats are counted
twice, which only sets bear.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.functions.hashing import bucket, pair_bucket
from recurra.model import COUNT, edge_set
from recurra.network.cost import ROW_BYTES
from recurra.network.policies import Fault, Rounds, drained
from recurra.runtime.storage import cut

LEDGER = "step int, kind string, src_task int, dst_task int, rows long, resent boolean"
RECOVERY = ("idempotent", "master", "recipient", "rollback", "restart", "unsafe")
FILE = ["src_task", "made", "dst_task"]


@dataclass
class Run:
    """Facts, ledger rows, and what recovery cost."""

    facts: DataFrame
    ledger_rows: list[tuple] = field(default_factory=list)
    recovery: dict[str, int] = field(default_factory=lambda: defaultdict(int))
    steps: int = 0

    @property
    def ledger(self) -> DataFrame:
        return self.facts.sparkSession.createDataFrame(self.ledger_rows, LEDGER)

    def checkpointed(self, *states: DataFrame) -> None:
        """Note a checkpoint and the bytes that it stores."""
        self.recovery["checkpoints"] += 1
        self.recovery["checkpoint_bytes"] += sum(df.count() for df in states) * ROW_BYTES


def _pending(df: DataFrame) -> dict[tuple[int, int], int]:
    return {(r[0], r[1]): int(r[2]) for r in df.groupBy("src_task", "dst_task").agg(F.sum("m")).collect()}


def _table(df: DataFrame, keys: Iterable[tuple], columns: list[str]) -> DataFrame:
    """Identifiers as a table: at most the square of the number of tasks a step."""
    return F.broadcast(df.sparkSession.createDataFrame(sorted(keys), ", ".join(f"{c} int" for c in columns)))


def _only(df: DataFrame, keys: set[tuple], columns: list[str]) -> DataFrame:
    return df.join(_table(df, keys, columns), columns, "left_semi") if keys else df.where("false")


def _without(df: DataFrame, keys: set[tuple], columns: list[str]) -> DataFrame:
    return df.join(_table(df, keys, columns), columns, "left_anti") if keys else df


PAIR = ["src_task", "dst_task"]


class Channel:
    """One kind of files: how they are delivered, and the two lists that tell repeated ones."""

    def __init__(self, run: Run, mode: str, lists: bool = True, nodes: int | None = None):
        self.run, self.mode, self.lists = run, mode, lists
        self.nodes = nodes  # where given, one file travels between two nodes, and task t runs on node t mod nodes
        self.shipped: set[tuple] = set()  # the master's list
        self.received: set[tuple] = set()  # the recipients' lists, each of which holds its own destination

    def deliver(self, df: DataFrame, pairs: set[tuple[int, int]], kind: str, step: int, failed: list[int], fraction: dict[int, float], remake: Callable[[int], DataFrame]) -> DataFrame:
        """What arrives of the chosen files of ``df``, failed senders' second shipment included."""
        rows = _only(df, pairs, PAIR)
        for task in failed:
            files = sorted(p for p in pairs if p[0] == task)
            lost = set(files[int(len(files) * fraction[task]) :])
            rows = _without(rows, lost, PAIR)
        rows = cut(rows)
        arrived, again = self.send(rows, kind, step, False), []
        for task in failed:
            again.append(self.send(cut(remake(task)), kind, step, True))
        for df_ in again:
            arrived = arrived.unionByName(df_.select(*arrived.columns))
        return arrived

    def send(self, rows: DataFrame, kind: str, step: int, resent: bool) -> DataFrame:
        """Ship files through the lists; returns the rows that their destinations take in."""
        files = {tuple(r[:3]): int(r[3]) for r in rows.groupBy(*FILE).agg(F.sum("m")).collect()}
        if self.mode == "master" and self.lists:
            known = self.shipped & set(files)
            self.run.recovery["suppressed_files"] += len(known)
            rows, files = _without(rows, known, FILE), {f: n for f, n in files.items() if f not in known}
        self.shipped |= set(files)
        size: dict[tuple[int, int], int] = defaultdict(int)
        for (a, _, b), n in files.items():
            size[(a, b) if self.nodes is None else (a if a < 0 else a % self.nodes, b % self.nodes)] += n
        self.run.ledger_rows += [(step, kind, a, b, n, resent) for (a, b), n in sorted(size.items())]
        if resent:
            self.run.recovery["resent_rows"] += sum(files.values())
        if self.mode == "recipient" and self.lists:
            known = self.received & set(files)
            self.run.recovery["dropped_files"] += len(known)
            rows = _without(rows, known, FILE)
        self.received |= set(files)
        return rows


def _union(dfs: list[DataFrame]) -> DataFrame:
    out = dfs[0]
    for df in dfs[1:]:
        out = out.unionByName(df)
    return out


def _failing(faults: list[Fault], step: int, kind: str) -> tuple[list[int], dict[int, float]]:
    own = [f for f in faults if f.step == step and f.kind == kind]
    return [f.task for f in own], {f.task: f.fraction for f in own}


def run_pair_network(
    edges: DataFrame, join_bits: int = 4, dup_bits: int = 4, hash_fn: str = "md5", policy=None, faults: Iterable[Fault] = (), recovery: str = "idempotent", checkpoint_every: int = 2, max_steps: int = 1_000, nodes: int | None = None
) -> Run:
    """The nonlinear closure on two kinds of tasks. Results are the same for every policy and recovery mode.

    With ``nodes`` the tasks' files between two nodes are bundled into one and sorted out where they arrive: the ledger then
    has a row for each pair of nodes.

    A failed Join task has lost the pairs that it stored, a Dup-elim task those that it knows: both are read from the files of
    their senders, which hold every pair with the step that shipped it.
    """
    if recovery not in RECOVERY:
        raise ValueError(f"recovery is one of {RECOVERY}")
    policy, faults = policy or Rounds(), list(faults)
    e = cut(edge_set(edges))
    run = Run(e)
    owner, join_task = pair_bucket(F.col("src"), F.col("dst"), dup_bits, hash_fn), lambda c: bucket(F.col(c), join_bits, hash_fn)
    one = F.lit(1).cast("long").alias("m")
    routes = F.explode(F.array_distinct(F.array(join_task("src"), join_task("dst")))).alias("dst_task")
    to_dup = cut(e.select(F.lit(-1).alias("src_task"), F.lit(0).alias("made"), owner.alias("dst_task"), "src", "dst", one))
    nothing = e.select(F.lit(0).alias("task"), "src", "dst", F.lit(0).alias("step")).where("false")
    # ``known`` and ``stored`` are the tasks' memories: pairs by task, with the step in which their file came.
    state = {"known": nothing, "stored": nothing, "to_dup": to_dup, "to_join": to_dup.where("false"), "for_dup": [], "for_join": []}
    channels = {"join": Channel(run, recovery, nodes=nodes), "dup": Channel(run, recovery, nodes=nodes)}
    first, saved, step = dict(state), (0, dict(state)), 0

    def of_join(task: int) -> DataFrame:
        """All files of a Join task, from the pairs that its senders' files hold; its memory is set to them."""
        came = _union(state["for_join"]).where(F.col("dst_task") == task).groupBy("src", "dst").agg(F.min("step").alias("step")) if state["for_join"] else nothing.select("src", "dst", "step")
        mine = cut(came.select(F.lit(task).alias("task"), "src", "dst", "step"))
        run.recovery["rebuilt_rows"] += mine.count()
        state["stored"] = cut(state["stored"].where(F.col("task") != task).unionByName(mine))
        a, b = mine.where(F.col("task") == join_task("dst")).alias("a"), mine.where(F.col("task") == join_task("src")).alias("b")
        made = a.join(b, F.col("a.dst") == F.col("b.src")).select(F.col("a.src").alias("src"), F.col("b.dst").alias("dst"), F.greatest("a.step", "b.step").alias("made"))
        return made.groupBy("src", "dst", "made").agg(F.count("*").alias("m")).select(F.lit(task).alias("src_task"), "made", owner.alias("dst_task"), "src", "dst", "m")

    def of_dup(task: int) -> DataFrame:
        """All files of a Dup-elim task: each pair of its inputs once, made in the step in which it first came."""
        came = _union(state["for_dup"]).where(F.col("dst_task") == task).groupBy("src", "dst").agg(F.min("step").alias("step"))
        mine = cut(came.select(F.lit(task).alias("task"), "src", "dst", "step"))
        run.recovery["rebuilt_rows"] += mine.count()
        state["known"] = cut(state["known"].where(F.col("task") != task).unionByName(mine))
        return mine.select(F.col("task").alias("src_task"), F.col("step").alias("made"), routes, "src", "dst", one)

    while True:
        step += 1
        if step > max_steps:
            raise RuntimeError("the network did not come to rest")
        if recovery in ("rollback", "restart") and any(f.step == step for f in faults):
            faults = [f for f in faults if f.step != step]
            back, kept = saved if recovery == "rollback" else (0, first)
            state = dict(kept)
            run.recovery["steps_redone"] += step - 1 - back
            run.recovery["discarded_rows"] += sum(r[4] for r in run.ledger_rows if r[0] > back)
            run.ledger_rows = [r for r in run.ledger_rows if r[0] <= back] if recovery == "restart" else run.ledger_rows
            step = back
            continue
        waiting, waiting_join = _pending(state["to_dup"]), _pending(state["to_join"])
        pairs, pairs_join = policy.flush(waiting, step), policy.flush(waiting_join, step)
        if not pairs and not pairs_join:
            if not waiting and not waiting_join:
                break
            pairs, pairs_join = (drained(waiting), set()) if waiting else (set(), drained(waiting_join))
        new = nothing
        if pairs:
            kind = "init" if all(p[0] == -1 for p in pairs) else "join_dup"
            failed, fraction = _failing(faults, step, "join")
            arrived = cut(channels["join"].deliver(state["to_dup"], pairs, kind, step, failed, fraction, of_join))
            state["to_dup"] = cut(_without(state["to_dup"], pairs, PAIR).where(~F.col("src_task").isin(failed)))
            state["for_dup"] = [*state["for_dup"], arrived.select("dst_task", "src", "dst", F.lit(step).alias("step"))]
            new = arrived.select(F.col("dst_task").alias("task"), "src", "dst").distinct().join(state["known"], ["task", "src", "dst"], "left_anti")
            new = cut(new.withColumn("step", F.lit(step)))
            state["known"] = cut(state["known"].unionByName(new))
        routed = new.select(F.col("task").alias("src_task"), F.lit(step).alias("made"), routes, "src", "dst", one)
        state["to_join"] = cut(state["to_join"].unionByName(routed))
        waiting_join = _pending(state["to_join"])
        pairs_join = policy.flush(waiting_join, step) if pairs or pairs_join else set()
        if not pairs and not pairs_join and waiting_join:
            pairs_join = drained(waiting_join)
        if pairs_join:
            failed, fraction = _failing(faults, step, "dup")
            arrived = cut(channels["dup"].deliver(state["to_join"], pairs_join, "dup_join", step, failed, fraction, of_dup))
            state["to_join"] = cut(_without(state["to_join"], pairs_join, PAIR).where(~F.col("src_task").isin(failed)))
            state["for_join"] = [*state["for_join"], arrived.select("dst_task", "src", "dst", F.lit(step).alias("step"))]
            came = arrived.select(F.col("dst_task").alias("task"), "src", "dst").distinct().join(state["stored"], ["task", "src", "dst"], "left_anti")
            came = cut(came.withColumn("step", F.lit(step)))
            made = matches(came, state["stored"], join_task).select(F.col("task").alias("src_task"), F.lit(step).alias("made"), owner.alias("dst_task"), "src", "dst", "m")
            state["to_dup"] = cut(state["to_dup"].unionByName(made))
            state["stored"] = cut(state["stored"].unionByName(came))
        if recovery == "rollback" and step % checkpoint_every == 0:
            saved = (step, dict(state))
            run.checkpointed(state["known"], state["stored"], state["to_dup"], state["to_join"])
    run.facts, run.steps = state["known"].select("src", "dst"), step - 1
    return run


def matches(came: DataFrame, stored: DataFrame, join_task) -> DataFrame:
    """(task, src, dst, m): new pairs in both roles against stored and new ones, within the task of the shared node."""
    first = lambda df: df.where(F.col("task") == join_task("dst")).select("task", F.col("dst").alias("mid"), F.col("src"))
    second = lambda df: df.where(F.col("task") == join_task("src")).select("task", F.col("src").alias("mid"), F.col("dst"))
    on = ["task", "mid"]
    made = first(came).join(second(came), on).unionByName(first(came).join(second(stored), on)).unionByName(first(stored).join(second(came), on))
    return made.groupBy("task", "src", "dst").agg(F.count("*").alias("m"))


def run_fused_network(edges: DataFrame, bits: int = 4, hash_fn: str = "md5", max_steps: int = 1_000) -> Run:
    """One kind of task: the task of a node eliminates duplicates itself. A hop less; files to oneself cannot be replayed."""
    e = cut(edge_set(edges))
    run, task = Run(e), lambda c: bucket(F.col(c), bits, hash_fn)
    spread = lambda df, sender: df.select(sender.alias("src_task"), F.explode(F.array_distinct(F.array(task("src"), task("dst")))).alias("dst_task"), "src", "dst", "m")
    moving = cut(spread(e.withColumn("m", F.lit(1).cast("long")), F.lit(-1)))
    stored = e.select(F.lit(0).alias("task"), "src", "dst").where("false")
    for step in range(1, max_steps):
        waiting = _pending(moving)
        if not waiting:
            break
        run.ledger_rows += [(step, "init" if a < 0 else "join_join", a, b, n, False) for (a, b), n in sorted(waiting.items())]
        run.recovery["self_rows"] += sum(n for (a, b), n in waiting.items() if a == b)
        came = cut(moving.select(F.col("dst_task").alias("task"), "src", "dst").distinct().join(stored, ["task", "src", "dst"], "left_anti"))
        made = matches(came, stored, task)
        stored = cut(stored.union(came))
        moving = cut(spread(made, F.col("task")))
        run.steps = step
    run.facts = stored.select("src", "dst").distinct()
    return run


def run_counting_network(
    edges: DataFrame, bits: int = 4, hash_fn: str = "md5", faults: Iterable[Fault] = (), recovery: str = "recipient", checkpoint_every: int = 2, max_steps: int = 1_000, lists: bool = True
) -> Run:
    """Number of paths between nodes, a non-idempotent recursion: the task of a node extends the paths that end there.

    ``master`` and ``recipient`` recover exactly, by their lists of files (``lists`` false takes them away); ``unsafe`` has
    none, and counts paths twice.
    """
    faults = list(faults)
    e = cut(edge_set(edges))
    run, task = Run(e), lambda c: bucket(F.col(c), bits, hash_fn)
    moving = cut(e.select(F.lit(-1).alias("src_task"), F.lit(1).alias("made"), task("dst").alias("dst_task"), "src", "dst", F.lit(1).cast(COUNT).alias("m")))
    total: list[DataFrame] = []
    saved, step, channel = (0, moving, 0), 0, Channel(run, recovery, lists)

    def extended(came: DataFrame) -> DataFrame:
        """The files that tasks make of paths with the step they came in."""
        grown = came.select("step", "src", F.col("dst").alias("mid"), "m").join(e.withColumnRenamed("src", "mid"), "mid")
        return grown.groupBy(task("mid").alias("src_task"), (F.col("step") + 1).alias("made"), task("dst").alias("dst_task"), "src", "dst").agg(F.sum("m").cast(COUNT).alias("m"))

    def remake(failed: int) -> DataFrame:
        """All files of a task, from those of its senders."""
        came = cut(_union(total).where(F.col("dst_task") == failed)) if total else moving.withColumn("step", F.lit(0)).where("false")
        run.recovery["rebuilt_rows"] += came.count()
        return extended(came)

    while True:
        step += 1
        if step > max_steps:
            raise RuntimeError("paths do not end: the graph is cyclic")
        if recovery in ("rollback", "restart") and any(f.step == step for f in faults):
            faults = [f for f in faults if f.step != step]
            run.recovery["steps_redone"] += step - 1 - saved[0]
            run.recovery["discarded_rows"] += sum(r[4] for r in run.ledger_rows if r[0] > saved[0])
            step, moving, keep = saved
            total = total[:keep]
            continue
        waiting = _pending(moving)
        if not waiting:
            break
        failed, fraction = _failing(faults, step, "count")
        came = cut(channel.deliver(moving, set(waiting), "count", step, failed, fraction, remake).select("dst_task", "src", "dst", "m", F.lit(step).alias("step")))
        total.append(came)
        moving = cut(extended(came))
        if recovery == "rollback" and step % checkpoint_every == 0:
            saved = (step, moving, len(total))
            run.checkpointed(moving, *total)
    run.facts, run.steps = _union(total).groupBy("src", "dst").agg(F.sum("m").cast(COUNT).alias("m")), step - 1
    return run
