from __future__ import annotations

from typing import Any

from treesearch import order as orders
from treesearch.budget import Unlimited
from treesearch.codec import ROOT
from treesearch.contract import Delta, Hints, RunResult
from treesearch.tree import Node, explore


class SequentialEngine:
    """One loop in this process."""

    def __init__(self, order: str = "hybrid", tau: float = 2000, budget: Any = None, keep_closed: bool = False):
        self.order, self.tau, self.budget, self.keep_closed = order, tau, budget or Unlimited(), keep_closed

    def run(self, root: Delta, state: Any, solver: Any, hints: Hints | None = None) -> RunResult:
        closed: set | None = set() if self.keep_closed else None
        left, counters = explore([Node(ROOT, None, root)], orders.make(self.order, self.tau), state, solver, hints or Hints(), self.budget.open(), closed=closed)
        counters["open"] = len(left)
        return RunResult(state, status(left, hints or Hints()), counters, [], closed)


def status(left: list, hints: Hints) -> str:
    return "stopped" if left else "certified" if hints.epsilon else "optimal"
