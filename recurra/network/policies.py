"""When files between tasks are shipped. A policy sees the pending rows of each (source task, destination task) and the step."""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass

Pending = dict[tuple[int, int], int]


@dataclass(frozen=True)
class Rounds:
    """Ship everything at the end of every round."""

    def flush(self, pending: Pending, step: int) -> set[tuple[int, int]]:
        return set(pending)


@dataclass(frozen=True)
class FileSize:
    """The sender ships a file when it holds ``rows``."""

    rows: int

    def flush(self, pending: Pending, step: int) -> set[tuple[int, int]]:
        return {k for k, n in pending.items() if n >= self.rows}


@dataclass(frozen=True)
class SenderTotal:
    """The sender ships all its files when they hold ``rows`` together."""

    rows: int

    def flush(self, pending: Pending, step: int) -> set[tuple[int, int]]:
        total: dict[int, int] = defaultdict(int)
        for (src, _), n in pending.items():
            total[src] += n
        return {k for k in pending if total[k[0]] >= self.rows}


@dataclass(frozen=True)
class Interval:
    """The master has everything shipped every ``steps`` steps."""

    steps: int

    def flush(self, pending: Pending, step: int) -> set[tuple[int, int]]:
        return set(pending) if step % self.steps == 0 else set()


@dataclass(frozen=True)
class GlobalTotal:
    """The master has everything shipped when ``rows`` rows wait anywhere."""

    rows: int

    def flush(self, pending: Pending, step: int) -> set[tuple[int, int]]:
        return set(pending) if sum(pending.values()) >= self.rows else set()


@dataclass(frozen=True)
class MinPacket:
    """Another policy, less the files below ``rows`` rows; those wait for the final drain."""

    inner: object
    rows: int

    def flush(self, pending: Pending, step: int) -> set[tuple[int, int]]:
        return {k for k in self.inner.flush(pending, step) if pending[k] >= self.rows}


def drained(pending: Pending) -> set[tuple[int, int]]:
    """The largest files, for when nothing else would move."""
    most = max(pending.values(), default=0)
    return {k for k, n in pending.items() if 2 * n >= most}


@dataclass(frozen=True)
class Fault:
    """A task of one kind fails in a step after shipping a fraction of its files, by destination."""

    step: int
    kind: str  # join or dup
    task: int
    fraction: float = 0.5
