"""Multi-attribute hashing of a rule body: every fact goes to each task whose bucket vector agrees with its hashed values."""

from __future__ import annotations

from itertools import product
from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from recurra.datalog.evaluate import bind, project
from recurra.datalog.ir import Atom, Rule
from recurra.functions.hashing import hash32


def bucket_of(variable: str, share: int, kind: str = "md5") -> Column:
    return F.pmod(hash32(F.col(variable), kind), F.lit(share)).cast("int")


def route(df: DataFrame, atom: Atom, shares: dict[str, int], kind: str = "md5") -> DataFrame:
    """The atom's facts with ``task``, one row for every bucket vector they agree with."""
    rows, task, radix = bind(atom, df), F.lit(0), 1
    for v, share in shares.items():
        if v in atom.variables:
            part = bucket_of(v, share, kind)
        else:
            rows = rows.withColumn(f"_{v}", F.explode(F.sequence(F.lit(0), F.lit(share - 1))))
            part = F.col(f"_{v}")
        task = task + part * radix
        radix *= share
    return rows.withColumn("task", task).select(*atom.variables, "task")


def evaluate_rule(rule: Rule, tables: dict[str, DataFrame], shares: dict[str, int], kind: str = "md5", distinct: bool = True) -> DataFrame:
    """The rule's heads by one shuffle of routed facts: all joins are on (task, variable) within the same partitioning."""
    tasks, out = prod(shares.values()), None
    for atom in rule.body:
        part = route(tables[atom.name], atom, shares, kind).repartition(tasks, "task")
        out = part if out is None else out.join(part, ["task", *(v for v in atom.variables if v in out.columns)])
    heads = project(rule, out)
    return heads.distinct() if distinct else heads


def replication(rule: Rule, shares: dict[str, int]) -> dict[str, int]:
    """Copies of a fact of each atom."""
    return {a.name: prod(s for v, s in shares.items() if v not in a.variables) for a in rule.body}


def shipped(rule: Rule, shares: dict[str, int], sizes: dict[str, int]) -> int:
    return sum(n * sizes[name] for name, n in replication(rule, shares).items())


def optimize(rule: Rule, sizes: dict[str, int], tasks: int) -> tuple[dict[str, int], int]:
    """The shares of the joining variables, with product ``tasks``, that ship the fewest facts."""
    joining = [v for v in dict.fromkeys(v for a in rule.body for v in a.variables) if sum(v in a.variables for a in rule.body) > 1]
    divisors = [d for d in range(1, tasks + 1) if tasks % d == 0]
    best = None
    for split in product(divisors, repeat=len(joining)):
        if prod(split) == tasks:
            shares = dict(zip(joining, split, strict=True))
            cost = shipped(rule, shares, sizes)
            if best is None or cost < best[1]:
                best = (shares, cost)
    return best
