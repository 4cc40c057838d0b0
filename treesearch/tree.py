"""Open nodes and the loop that expands them: the common core of all engines."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable
from typing import Any

from treesearch import codec
from treesearch.contract import Delta, Hints


class Node:
    """A node of the search tree, linked to its parent; an inner node is shared by all nodes below it."""

    __slots__ = ("path", "parent", "delta", "lb", "born", "depth")

    def __init__(self, path: bytes, parent: Node | None, delta: Delta, born: int = 0):
        self.path, self.parent, self.delta, self.born = path, parent, delta, born
        self.lb = delta.lb
        self.depth = 0 if parent is None else parent.depth + 1

    def chain(self) -> list[Delta]:
        out, at = [], self
        while at is not None:
            out.append(at.delta)
            at = at.parent
        return out[::-1]

    def ancestors(self) -> list[Node]:
        out, at = [], self.parent
        while at is not None:
            out.append(at)
            at = at.parent
        return out[::-1]


def flatten(leaves: list[Node]) -> list[tuple]:
    """Leaves and the inner nodes they need as plain rows (parent's place or -1, path, delta, born, is a leaf), parents first: for another process."""
    place: dict[int, int] = {}
    rows: list[tuple] = []
    for leaf in leaves:
        for node in [*leaf.ancestors(), leaf]:
            if id(node) not in place:
                place[id(node)] = len(rows)
                rows.append((place[id(node.parent)] if node.parent is not None else -1, node.path, node.delta, node.born, node.depth, node is leaf))
    return rows


def rebuild(rows: list[tuple]) -> list[Node]:
    nodes, leaves = [], []
    for parent, path, delta, born, depth, is_leaf in rows:
        node = Node(path, nodes[parent] if parent >= 0 else None, delta, born)
        node.depth = depth
        nodes.append(node)
        if is_leaf:
            leaves.append(node)
    return leaves


def explore(leaves: Iterable[Node], order: Any, state: Any, solver: Any, hints: Hints, spent: Callable[[int], bool], born: int = 0, closed: set | None = None, stop: Callable[[], bool] | None = None, target_open: int | None = None) -> tuple[list[Node], dict[str, float]]:
    """Expand nodes in ``order`` until nothing is open or the budget is spent; open nodes and counters come back."""
    for x in leaves:
        order.push(x)
    began, solve_s, cpu_s, solved, created, peak, height = time.perf_counter(), 0.0, 0.0, 0, 0, len(order), 0
    of_depth: dict[int, list] = {}
    while len(order) and not spent(solved) and not (stop and stop()):
        if target_open is not None and len(order) >= target_open:
            break
        node = order.pick()
        t, cpu = time.perf_counter(), time.thread_time()
        children = solver.expand(node.chain(), state, hints)
        took = time.perf_counter() - t
        solve_s += took
        cpu_s += time.thread_time() - cpu
        solved += 1
        level = of_depth.setdefault(node.depth, [0, 0.0])
        level[0] += 1
        level[1] += took
        if closed is not None:
            closed.add(node.path)
        for i, delta in enumerate(children):
            order.push(Node(codec.child(node.path, i), node, delta, born))
        created += len(children)
        height = max(height, node.depth + bool(children))
        peak = max(peak, len(order))
    counters = {"solved": solved, "created": created, "total_s": time.perf_counter() - began, "solve_s": solve_s, "cpu_s": cpu_s, "peak_open": peak, "height": height, "ran_dry": float(not len(order))}
    for depth, (n, seconds) in of_depth.items():
        counters[f"solved@{depth}"], counters[f"solve_s@{depth}"] = n, seconds
    return order.drain(), counters
