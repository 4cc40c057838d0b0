"""How long a task may work: by expansions, by elapsed time, or until a deadline that the driver set.

Budgets are looked at between expansions only; an expansion that runs is never cut.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass


@dataclass(frozen=True)
class Count:
    """At most ``most`` expansions; deterministic."""

    most: int

    def open(self, clock: Callable[[], float] = time.time) -> Callable[[int], bool]:
        return lambda done: done >= self.most


@dataclass(frozen=True)
class Elapsed:
    """``seconds`` from the task's own start."""

    seconds: float

    def open(self, clock: Callable[[], float] = time.time) -> Callable[[int], bool]:
        end = clock() + self.seconds
        return lambda done: clock() >= end


@dataclass(frozen=True)
class Deadline:
    """Until the driver's ``start`` plus ``seconds``, and never longer than ``seconds`` by the task's own clock: late tasks stop with the others, wrong clocks cannot stretch a round."""

    start: float
    seconds: float

    def open(self, clock: Callable[[], float] = time.time) -> Callable[[int], bool]:
        end = min(self.start, clock()) + self.seconds
        return lambda done: clock() >= end


@dataclass(frozen=True)
class Unlimited:
    def open(self, clock: Callable[[], float] = time.time) -> Callable[[int], bool]:
        return lambda done: False


@dataclass(frozen=True)
class RoundBudget:
    """What each round gives its tasks: ``count`` expansions, or ``seconds`` with or without a common deadline."""

    count: int | None = None
    seconds: float | None = None
    deadline: bool = True

    def for_round(self, start: float, scale: float = 1.0):
        if self.count is not None:
            return Count(max(1, int(self.count * scale)))
        if self.seconds is None:
            return Unlimited()
        return Deadline(start, self.seconds * scale) if self.deadline else Elapsed(self.seconds * scale)
