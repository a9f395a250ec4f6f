"""When to change the number of tasks: online work functions against static, greedy and offline choices."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.closure.methods import PAIR
from recurra.endgame import meet
from recurra.functions.hashing import bucket
from recurra.model import edge_set
from recurra.runtime.loop import Fixpoint, Levels, fixpoint
from recurra.runtime.storage import cut


def round_costs(rows: int, tasks: Sequence[int], rate: float, per_file: float) -> list[float]:
    """What a round of so many rows would take with each number of tasks: the largest share, and every file's least cost."""
    return [rows / t / rate + t * t * per_file for t in tasks]


def switch_matrix(tasks: Sequence[int], stored: int, move_cost: float) -> list[list[float]]:
    """Cost between configurations: half of the rows change place for each doubling; the same both ways, so a metric."""
    out = []
    for a in tasks:
        row = []
        for b in tasks:
            low, high = sorted((a, b))
            steps = 0
            while low < high:
                low, steps = low * 2, steps + 1
            row.append(move_cost * stored * steps / 2)
        out.append(row)
    return out


def what_if(load: Sequence[int], tasks: Sequence[int], per_file: float) -> list[float]:
    """Cost of a round for each number of tasks, from the measured rows of the finest tasks: the busiest task's rows, and a
    charge for every file between tasks. Coarser tasks are runs of finer ones, so nothing has to be measured again."""
    out = []
    for t in tasks:
        width = len(load) // t
        out.append(max(sum(load[i : i + width]) for i in range(0, len(load), width)) + t * t * per_file)
    return out


@dataclass
class WorkFunction:
    """The work-function rule: with k configurations it pays at most 2k - 1 times the best offline cost, plus a constant."""

    switch: list[list[float]]
    start: int = 0
    work: list[float] = field(default_factory=list)
    at: int = 0

    def __post_init__(self) -> None:
        self.work, self.at = list(self.switch[self.start]), self.start

    def step(self, costs: Sequence[float]) -> int:
        """Take in a step's costs and return the configuration for it."""
        k = range(len(self.work))
        paid = [self.work[t] + costs[t] for t in k]
        new = [min(paid[t] + self.switch[t][s] for t in k) for s in k]
        held = [s for s in k if new[s] == paid[s]] or list(k)
        self.work = new
        self.at = min(held, key=lambda s: (new[s] + self.switch[self.at][s], s))
        return self.at


def cost_of(path: Sequence[int], trace: Sequence[Sequence[float]], switch: list[list[float]], start: int = 0) -> float:
    total, at = 0.0, start
    for s, costs in zip(path, trace, strict=True):
        total += switch[at][s] + costs[s]
        at = s
    return total


def online(trace, switch, start: int = 0) -> list[int]:
    rule = WorkFunction(switch, start)
    return [rule.step(c) for c in trace]


def static(trace, switch, start: int = 0) -> list[int]:
    """The one configuration that is best for the whole trace."""
    k = range(len(switch))
    best = min(k, key=lambda s: switch[start][s] + sum(c[s] for c in trace))
    return [best] * len(trace)


def greedy(trace, switch, start: int = 0) -> list[int]:
    """The cheapest configuration of each step, whatever the switch costs."""
    return [min(range(len(c)), key=lambda s: (c[s], s)) for c in trace]


def offline(trace, switch, start: int = 0) -> list[int]:
    """The cheapest path in hindsight, by dynamic programming."""
    k = range(len(switch))
    best, back = [switch[start][s] for s in k], []
    for n, costs in enumerate(trace):
        if n:
            came = [min(k, key=lambda t, s=s: (best[t] + switch[t][s], t)) for s in k]
            back.append(came)
            best = [best[came[s]] + switch[came[s]][s] + costs[s] for s in k]
        else:
            best = [best[s] + costs[s] for s in k]
    if not trace:
        return []
    path = [min(k, key=lambda s: (best[s], s))]
    for came in reversed(back):
        path.append(came[path[-1]])
    return path[::-1]


def competitive_ratio(trace, switch, start: int = 0) -> float:
    best = cost_of(offline(trace, switch, start), trace, switch, start)
    return cost_of(online(trace, switch, start), trace, switch, start) / best if best else 1.0


def run(edges: DataFrame, tasks: Sequence[int] = (64, 32, 16, 8), per_file: float = 1.0, move_cost: float = 0.5) -> tuple[Fixpoint, list[dict]]:
    """The nonlinear closure whose number of tasks follows the rule while it runs; and by round the loads and choices.

    Each round the rows of the finest tasks are counted, the what-if costs of all configurations go into the work function, and
    the round's joins run on the number of tasks it names. Tasks are hash prefixes, so a change splits or merges neighbours.
    """
    finest = max(tasks)
    bits = finest.bit_length() - 1
    e, trace = cut(edge_set(edges)), []
    rule: list[WorkFunction] = []

    def step(number: int, new: DataFrame, known: Levels) -> DataFrame:
        load = [0] * finest
        for r in new.groupBy(bucket(F.col("dst"), bits).alias("task")).count().collect():
            load[r.task] = r["count"]
        if not rule:
            rule.append(WorkFunction(switch_matrix(tasks, sum(load), move_cost)))
        costs = what_if(load, tasks, per_file)
        chosen = tasks[rule[0].step(costs)]
        trace.append({"round": number, "rows": sum(load), "costs": costs, "tasks": chosen})
        made = meet(new.repartition(chosen, "dst"), known.all().repartition(chosen, "src"))
        old = known.before_last()
        return made if old is None else made.union(meet(old.repartition(chosen, "dst"), new.repartition(chosen, "src")))

    return fixpoint(e, step, PAIR), trace
