"""Which open node comes next: shallow first, deep first, either by a threshold, or by bound."""

from __future__ import annotations

import heapq
import math
from collections import deque
from typing import Any


class ByDepth:
    """Open nodes in a queue for each depth. Deep first while more than ``tau`` are open, else shallow first; judged anew at every pick."""

    def __init__(self, tau: float):
        self.tau, self.size = tau, 0
        self.queues: dict[int, deque] = {}

    def push(self, node: Any) -> None:
        self.queues.setdefault(node.depth, deque()).append(node)
        self.size += 1

    def pick(self) -> Any:
        deep = self.size > self.tau
        level = (max if deep else min)(self.queues)
        q = self.queues[level]
        node = q.pop() if deep else q.popleft()
        if not q:
            del self.queues[level]
        self.size -= 1
        return node

    def drain(self) -> list:
        out = [n for level in sorted(self.queues) for n in self.queues[level]]
        self.queues.clear()
        self.size = 0
        return out

    def __len__(self) -> int:
        return self.size


class ByBound:
    """Smallest lower bound first, ties by position."""

    def __init__(self):
        self.heap: list = []

    def push(self, node: Any) -> None:
        heapq.heappush(self.heap, (node.lb, node.path, node))

    def pick(self) -> Any:
        return heapq.heappop(self.heap)[2]

    def drain(self) -> list:
        out = [x[2] for x in sorted(self.heap)]
        self.heap.clear()
        return out

    def __len__(self) -> int:
        return len(self.heap)


def make(name: str, tau: float = 2000, tasks_a_machine: int = 1, tau_scope: str = "task"):
    """``bfs``, ``dfs``, ``hybrid`` or ``best``; with ``tau_scope='machine'`` the tasks of a machine share the threshold."""
    if name == "best":
        return ByBound()
    share = tau / tasks_a_machine if tau_scope == "machine" else tau
    return ByDepth({"bfs": math.inf, "dfs": -1, "hybrid": share}[name])
