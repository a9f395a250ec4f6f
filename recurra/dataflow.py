"""Acyclic networks of blocking stages: each stage's output is stored before its consumers start."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame

from recurra.runtime.storage import cut


@dataclass(frozen=True)
class Stage:
    name: str
    inputs: tuple[str, ...]
    work: Callable[..., DataFrame]


def run(stages: list[Stage], tables: dict[str, DataFrame], blocking: bool = True) -> dict[str, DataFrame]:
    """All results by name. With ``blocking`` false the stages stay one lazy plan."""
    have, left = dict(tables), list(stages)
    while left:
        ready = [s for s in left if all(i in have for i in s.inputs)]
        if not ready:
            raise ValueError(f"stages {[s.name for s in left]} wait for each other or for missing tables")
        for s in ready:
            out = s.work(*(have[i] for i in s.inputs))
            have[s.name] = cut(out) if blocking and s is not stages[-1] else out
        left = [s for s in left if s not in ready]
    return have
