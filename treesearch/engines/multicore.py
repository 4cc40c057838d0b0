"""Rounds over the cores of one machine, with a flag by which an idle worker asks for a new deal.

Workers are processes (forked, so that they see what the parent holds) or threads, which give a further core only to
solvers that release the interpreter's lock.
"""

from __future__ import annotations

import multiprocessing
import pickle
import threading
import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from typing import Any

from treesearch import balance, counters, order as orders
from treesearch.budget import Unlimited
from treesearch.codec import ROOT
from treesearch.contract import Delta, Hints, RunResult
from treesearch.engines.sequential import status
from treesearch.tree import Node, explore, flatten, rebuild


def _work(leaves, order, state, solver, hints, spent, born, keep_closed, idle):
    closed: set | None = set() if keep_closed else None
    left, count = explore(leaves, order, state, solver, hints, spent, born, closed, idle.is_set)
    if not left:
        idle.set()
    return left, count, state, closed


def _in_process(connection, args) -> None:
    """The state goes as its own bytes and nodes as plain rows, so classes of a user's script need no name that the parent can import."""
    try:
        left, count, state, closed = _work(*args)
        connection.send_bytes(pickle.dumps(("ok", (flatten(left), count, state.dump(), closed))))
    except BaseException as e:  # noqa: BLE001  handed to the parent, which raises it
        connection.send_bytes(pickle.dumps(("error", repr(e))))
    finally:
        connection.close()


def loop(leaves: list[Node], state: Any, solver: Any, hints: Hints, outer: Callable[[int], bool], workers: int, inner: Callable[[], Any], order: str = "hybrid", tau: float = 2000, mode: str = "process", born: int = 0, closed: set | None = None, seed: int = 0, target_open: int | None = None) -> tuple[list[Node], dict[str, float]]:
    """Deal the leaves to workers at random, let them work an inner budget, merge, and again until the outer budget ends or nothing is open."""
    total: dict[str, float] = {"solved": 0.0, "created": 0.0, "inner_rounds": 0.0}
    turn = 0
    while leaves and not outer(int(total["solved"])) and (target_open is None or len(leaves) < target_open):
        c = min(workers, len(leaves))
        routes = balance.assign_routes(len(leaves), c, seed * 7919 + turn)
        parts: list[list[Node]] = [[] for _ in range(c)]
        for x, r in zip(leaves, routes, strict=True):
            parts[r].append(x)
        done_before = int(total["solved"])

        def spent_by(budget_spent):
            return lambda n: budget_spent(n) or outer(done_before + n)

        jobs = []
        for part in parts:
            own = type(state).load(state.dump())
            jobs.append((part, orders.make(order, tau), own, solver, hints, spent_by(inner().open()), born, closed is not None))
        if c == 1:
            results = [_work(*jobs[0], threading.Event())]
        elif mode == "thread":
            idle = threading.Event()
            with ThreadPoolExecutor(c) as pool:
                results = [f.result() for f in [pool.submit(_work, *j, idle) for j in jobs]]
        else:
            context = multiprocessing.get_context("fork")
            idle = context.Event()
            pipes = []
            for j in jobs:
                here, there = context.Pipe(False)
                p = context.Process(target=_in_process, args=(there, (*j, idle)), daemon=True)
                p.start()
                there.close()
                pipes.append((p, here))
            results = []
            for p, here in pipes:
                said, value = pickle.loads(here.recv_bytes())
                p.join()
                if said == "error":
                    raise RuntimeError(value)
                left, count, own, seen = value
                results.append((rebuild(left), count, type(state).load(own), seen))
        leaves = []
        for left, count, own, seen in results:
            leaves += left
            counters.merge(total, count)
            state.absorb(own)
            if closed is not None:
                closed |= seen
        total["inner_rounds"] += 1
        turn += 1
    total["ran_dry"] = float(not leaves)
    return leaves, total


class MulticoreEngine:
    def __init__(self, workers: int = 4, inner_seconds: float = 0.5, mode: str = "process", order: str = "hybrid", tau: float = 2000, budget: Any = None, keep_closed: bool = False):
        self.workers, self.inner_seconds, self.mode, self.order, self.tau, self.budget, self.keep_closed = workers, inner_seconds, mode, order, tau, budget or Unlimited(), keep_closed

    def run(self, root: Delta, state: Any, solver: Any, hints: Hints | None = None) -> RunResult:
        from treesearch.budget import Elapsed

        hints, closed = hints or Hints(), set() if self.keep_closed else None
        began = time.perf_counter()
        left, count = loop([Node(ROOT, None, root)], state, solver, hints, self.budget.open(), self.workers, lambda: Elapsed(self.inner_seconds), self.order, self.tau, self.mode, closed=closed, seed=hints.seed)
        count |= {"open": len(left), "wall_s": time.perf_counter() - began}
        return RunResult(state, status(left, hints), count, [], closed)
