"""The fixpoint driver that every recursive method shares.

A round turns the newest facts into candidates with multiplicities, drops those already known, and stores the rest as the
next level: one action a round, whose observed counts are the round's derivations, distinct candidates and fresh facts. Levels
are append-only; when there are many of about one size they are merged, so a round reads a number of stored parts that grows
with the logarithm of the rounds.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from recurra.model import COUNT
from recurra.runtime.storage import cut

MERGE_AT = 8


@dataclass
class RoundLog:
    """What each round did."""

    rows: list[dict] = field(default_factory=list)

    def add(self, **row) -> None:
        self.rows.append(row)

    @property
    def derivations(self) -> int:
        return sum(r["candidates"] for r in self.rows if r["round"] > 0)

    @property
    def rounds(self) -> int:
        return max((r["round"] for r in self.rows), default=0)

    def to_df(self, spark: SparkSession) -> DataFrame:
        kind = "round int, candidates long, distinct long, fresh long, seconds double"
        return spark.createDataFrame([(r["round"], r["candidates"], r["distinct"], r["fresh"], r["seconds"]) for r in self.rows], kind)


@dataclass
class Levels:
    """Known facts as stored levels with their sizes."""

    parts: list[tuple[DataFrame, int]] = field(default_factory=list)

    def add(self, df: DataFrame, rows: int) -> None:
        if rows or not self.parts:
            self.parts.append((df, rows))
        if len(self.parts) > MERGE_AT:
            self.merge()

    def merge(self) -> None:
        """Merge all parts but the largest and the newest, as a log-structured store does."""
        order = sorted(self.parts[:-1], key=lambda p: -p[1])
        rest = order[1:]
        joined = rest[0][0]
        for df, _ in rest[1:]:
            joined = joined.unionByName(df)
        self.parts = [order[0], (cut(joined), sum(n for _, n in rest)), self.parts[-1]]

    def all(self) -> DataFrame:
        return _union([df for df, _ in self.parts])

    def before_last(self) -> DataFrame | None:
        return _union([df for df, _ in self.parts[:-1]]) if len(self.parts) > 1 else None


def _union(dfs: Sequence[DataFrame]) -> DataFrame:
    out = dfs[0]
    for df in dfs[1:]:
        out = out.unionByName(df)
    return out


@dataclass
class Fixpoint:
    """All facts and the log of the rounds."""

    facts: DataFrame
    log: RoundLog
    levels: Levels
    history: list[DataFrame] = field(default_factory=list)


def counted(candidates: DataFrame, keys: Sequence[str], values: Sequence[str] = ()) -> DataFrame:
    """Candidates by key with the sum of their multiplicities ``m`` (one each where there is no such column)."""
    m = F.sum("m") if "m" in candidates.columns else F.count("*")
    return candidates.groupBy(*keys).agg(m.cast(COUNT).alias("m"), *(F.min(v).alias(v) for v in values))


def fresh(candidates: DataFrame, known: DataFrame | None, keys: Sequence[str]) -> DataFrame:
    """Candidates whose key is not known."""
    return candidates if known is None else candidates.join(known.select(*keys), list(keys), "left_anti")


def advance(candidates: DataFrame, known: DataFrame | None, keys: Sequence[str], log: RoundLog, number: int, keep: str = "true", values: Sequence[str] = (), **extra) -> tuple[DataFrame, int]:
    """One round: count, drop what is known or fails ``keep``, store; returns the new facts and how many they are.

    ``values`` are further columns of the facts, of which a key keeps the least.
    """
    start, seen, new = time.time(), Observation(), Observation()
    grouped = counted(candidates, keys, values).observe(seen, F.coalesce(F.sum("m"), F.lit(0)).cast("long").alias("m"), F.count(F.lit(1)).alias("n"))
    stored = cut(fresh(grouped.where(keep), known, keys).select(*keys, *values).observe(new, F.count(F.lit(1)).alias("n")))
    n = new.get["n"]
    log.add(round=number, candidates=seen.get["m"], distinct=seen.get["n"], fresh=n, seconds=time.time() - start, **extra)
    return stored, n


def fixpoint(
    seed: DataFrame,
    step: Callable[[int, DataFrame, Levels], DataFrame | None],
    keys: Sequence[str],
    max_rounds: int | None = None,
    guard: int = 10_000,
    semi_naive: bool = True,
) -> Fixpoint:
    """Repeat ``step(round, newest, known)`` until nothing is new, or for ``max_rounds`` rounds; past ``guard`` it fails.

    With ``semi_naive`` false the step is given all facts as the newest ones.
    """
    log, levels = RoundLog(), Levels()
    newest, n = advance(seed, None, keys, log, 0)
    levels.add(newest, n)
    history, number = [newest], 0
    while n and (max_rounds is None or number < max_rounds):
        number += 1
        if number > guard:
            raise RuntimeError(f"no fixpoint after {guard} rounds")
        candidates = step(number, newest if semi_naive else levels.all(), levels)
        if candidates is None:
            break
        newest, n = advance(candidates, levels.all(), keys, log, number)
        levels.add(newest, n)
        history.append(newest)
    return Fixpoint(levels.all(), log, levels, history)
