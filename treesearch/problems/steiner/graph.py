from __future__ import annotations

import bisect
import heapq
import math
from collections.abc import Callable, Iterable
from dataclasses import dataclass

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import DataFrame

#: Edges that one instance may bring to the driver; larger graphs are to be reduced first (``operators.graphs``).
MOST_EDGES = 20_000_000


@dataclass
class Graph:
    """``names``: the caller's vertex keys in rising order; vertices are their positions. ``edges``: (u, v, w), u < v."""

    names: list[int]
    edges: list[tuple[int, int, int]]
    terminals: frozenset[int]

    def __post_init__(self):
        best: dict[tuple[int, int], int] = {}
        for u, v, w in self.edges:
            if u != v:
                key = (min(u, v), max(u, v))
                best[key] = min(w, best.get(key, w))
        if any(w <= 0 for w in best.values()):
            raise ValueError("costs must be positive")
        self.edges = sorted((u, v, w) for (u, v), w in best.items())
        self.adj: list[list[tuple[int, int, int]]] = [[] for _ in self.names]
        for i, (u, v, w) in enumerate(self.edges):
            self.adj[u].append((v, w, i))
            self.adj[v].append((u, w, i))

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "_arcs"}

    def arcs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(head, tail, cost, edge) of the arcs of both directions, by head and tail."""
        if "_arcs" not in self.__dict__:
            u, v, w = np.array(self.edges, np.int64).reshape(-1, 3).T
            head, tail = np.concatenate([u, v]), np.concatenate([v, u])
            order = np.lexsort((tail, head))
            self._arcs = head[order], tail[order], np.concatenate([w, w])[order], order % max(1, len(u))
        return self._arcs

    @classmethod
    def from_rows(cls, edges: Iterable[tuple[int, int, int]], terminals: Iterable[int], vertices: Iterable[int] = ()) -> Graph:
        edges, terminals = list(edges), list(terminals)
        names = sorted({*vertices, *terminals, *(u for u, _, _ in edges), *(v for _, v, _ in edges)})
        at = {k: i for i, k in enumerate(names)}
        return cls(names, [(at[u], at[v], int(w)) for u, v, w in edges], frozenset(at[t] for t in terminals))

    @classmethod
    def from_frames(cls, vertices: DataFrame, edges: DataFrame, most_edges: int = MOST_EDGES) -> Graph:
        """``vertices(v, is_terminal)``, ``edges(u, v, w)``: the instance only, counted before it is fetched."""
        kept = edges.select("u", "v", "w").persist(StorageLevel.MEMORY_AND_DISK)  # made once, for the count and for the rows
        try:
            n = kept.count()
            if n > most_edges:
                raise ValueError(f"{n} edges; reduce the graph first")
            e = kept.toArrow()
        finally:
            kept.unpersist()
        v = vertices.select("v", "is_terminal").toArrow()
        keys = v.column("v").to_pylist()
        return cls.from_rows(zip(*(e.column(c).to_pylist() for c in ("u", "v", "w")), strict=True), [k for k, t in zip(keys, v.column("is_terminal").to_pylist(), strict=True) if t], keys)


class View:
    """A graph with some vertices and edges gone and a set of terminals of its own."""

    __slots__ = ("g", "alive", "cut", "terminals")

    def __init__(self, g: Graph):
        self.g, self.alive, self.cut, self.terminals = g, bytearray(b"\1" * len(g.names)), set(), set(g.terminals)

    def copy(self) -> View:
        x = View.__new__(View)
        x.g, x.alive, x.cut, x.terminals = self.g, bytearray(self.alive), set(self.cut), set(self.terminals)
        return x

    def apply(self, steps: Iterable[tuple[int, int, int]]) -> View:
        for op, a, b in steps:
            if op == 1:
                self.terminals.add(a)
            elif op == 2:
                self.alive[a] = 0
            else:
                self.cut.add((min(a, b), max(a, b)))
        return self

    def neighbours(self, u: int):
        alive, cut = self.alive, self.cut
        if not cut:
            return [x for x in self.g.adj[u] if alive[x[0]]]
        return [x for x in self.g.adj[u] if alive[x[0]] and ((u, x[0]) if u < x[0] else (x[0], u)) not in cut]

    def arcs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(head, tail, cost) of what is left, by head and tail."""
        head, tail, cost, edge = self.g.arcs()
        alive = np.frombuffer(self.alive, np.uint8).astype(bool)
        kept = alive[head] & alive[tail]
        if self.cut:
            whole, known = np.ones(len(self.g.edges), bool), self.g.edges
            for u, v in self.cut:
                at = bisect.bisect_left(known, (u, v))
                if at < len(known) and known[at][:2] == (u, v):
                    whole[at] = False
            kept &= whole[edge]
        return head[kept], tail[kept], cost[kept]

    def connected(self) -> bool:
        """All terminals alive and in one part."""
        if not self.terminals:
            return True
        if any(not self.alive[t] for t in self.terminals):
            return False
        start = min(self.terminals)
        seen, todo = {start}, [start]
        while todo:
            for v, _, _ in self.neighbours(todo.pop()):
                if v not in seen:
                    seen.add(v)
                    todo.append(v)
        return self.terminals <= seen

    def distances(self, sources: Iterable[int], forbidden: set[int] | None = None, within: float = math.inf, until: Callable[[int], bool] | None = None) -> tuple[list[float], list[int]]:
        """(distance, previous vertex) from the nearest source; final below ``within`` and up to the first vertex, in the order of distances, that ``until`` is true of."""
        n = len(self.g.names)
        dist, prev = [math.inf] * n, [-1] * n
        heap = []
        for s in sources:
            dist[s] = 0
            heap.append((0, s))
        heapq.heapify(heap)
        while heap:
            d, u = heapq.heappop(heap)
            if d > dist[u]:
                continue
            if until and until(u):
                break
            for v, w, _ in self.neighbours(u):
                if d + w < dist[v] and d + w < within:
                    dist[v], prev[v] = d + w, u
                    heapq.heappush(heap, (d + w, v))
        return dist, prev


def tree_cost(edges: Iterable[tuple[int, int, int]]) -> int:
    return sum(w for _, _, w in edges)


def check_tree(g: Graph, edges: Iterable[tuple[int, int, int]]) -> dict[str, bool]:
    """Is it connected, without cycles, does it join all terminals, and are its costs those of the graph?"""
    edges = list(edges)
    own = {(u, v): w for u, v, w in g.edges}
    parent: dict[int, int] = {}

    def find(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    acyclic = True
    for u, v, _ in edges:
        a, b = find(u), find(v)
        acyclic &= a != b
        parent[a] = b
    roots = {find(x) for x in [*parent, *g.terminals]}
    return {"connected": len(roots) <= 1, "acyclic": acyclic, "covers": len({find(t) for t in g.terminals}) <= 1, "cost": all(own.get((u, v)) == w for u, v, w in edges)}
