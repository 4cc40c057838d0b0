"""Bounds, heuristics, reductions and branching for one Steiner subproblem."""

from __future__ import annotations

import heapq
import math
from collections import OrderedDict

import numpy as np

from treesearch.bounds import fathom
from treesearch.contract import EXCLUDE, INCLUDE, Delta, Hints, Incumbent
from treesearch.problems.steiner.graph import Graph, View, tree_cost


def span_and_prune(view: View, vertices: set[int]) -> list[tuple[int, int, int]] | None:
    """Least spanning tree of the subgraph on ``vertices``, without branches that end in no terminal; None if it is in parts."""
    if not vertices:
        return []
    start = min(vertices)
    joined, tree, heap = {start}, [], [(w, start, v) for v, w, _ in view.neighbours(start) if v in vertices]
    heapq.heapify(heap)
    while heap and len(joined) < len(vertices):
        w, u, v = heapq.heappop(heap)
        if v in joined:
            continue
        joined.add(v)
        tree.append((min(u, v), max(u, v), w))
        for x, wx, _ in view.neighbours(v):
            if x in vertices and x not in joined:
                heapq.heappush(heap, (wx, v, x))
    if not view.terminals <= joined:
        return None
    degree: dict[int, int] = {}
    at: dict[int, list] = {}
    for e in tree:
        for x in e[:2]:
            degree[x] = degree.get(x, 0) + 1
            at.setdefault(x, []).append(e)
    gone, leaves = set(), [x for x, d in degree.items() if d == 1 and x not in view.terminals]
    while leaves:
        x = leaves.pop()
        for e in at[x]:
            if e not in gone:
                gone.add(e)
                y = e[0] if e[1] == x else e[1]
                degree[y] -= 1
                if degree[y] == 1 and y not in view.terminals:
                    leaves.append(y)
    kept = [e for e in tree if e not in gone]
    touched = {x for e in kept for x in e[:2]}
    return kept if len(view.terminals) < 2 or view.terminals <= touched else None


def by_shortest_paths(view: View, start: int) -> set[int]:
    """Vertices of the tree that grows from ``start`` by the path to its nearest terminal, again and again."""
    tree, left = {start}, set(view.terminals) - {start}
    far = set(left)

    def all_met(x: int) -> bool:
        far.discard(x)
        return not far

    dist, prev = view.distances([start], until=all_met)
    while left:
        t = min(left, key=lambda x: (dist[x], x))
        if math.isinf(dist[t]):
            break
        new = []
        while t not in tree:
            new.append(t)
            tree.add(t)
            t = prev[t]
        left -= tree
        heap = [(0, x) for x in new]
        for x in new:
            dist[x] = 0
        heapq.heapify(heap)
        most = max((dist[x] for x in left), default=0)  # no path to a terminal leads through what is as far
        while heap:
            d, u = heapq.heappop(heap)
            if d > dist[u]:
                continue
            for v, w, _ in view.neighbours(u):
                if d + w < dist[v] and d + w < most:
                    dist[v], prev[v] = d + w, u
                    heapq.heappush(heap, (d + w, v))
    return tree


def construct(view: View, starts: int = 4) -> list[tuple[int, int, int]] | None:
    best = None
    for s in sorted(view.terminals)[:: max(1, len(view.terminals) // starts)][:starts]:
        tree = span_and_prune(view, by_shortest_paths(view, s))
        if tree is not None and (best is None or (tree_cost(tree), sorted(tree)) < (tree_cost(best), sorted(best))):
            best = tree
    return best


def improve(view: View, tree: list[tuple[int, int, int]], passes: int = 2) -> list[tuple[int, int, int]]:
    """Local search: put in or take out one inner vertex, or exchange a key path (cut between key vertices and rejoin the two parts by their shortest path)."""
    for _ in range(passes):
        before = tree_cost(tree)
        used = {x for e in tree for x in e[:2]} | view.terminals
        for v in sorted(used - view.terminals):
            other = span_and_prune(view, used - {v})
            if other is not None and tree_cost(other) < tree_cost(tree):
                tree = other
                used = {x for e in tree for x in e[:2]} | view.terminals
        for v in range(len(view.g.names)):
            if view.alive[v] and v not in used and sum(x in used for x, _, _ in view.neighbours(v)) >= 2:
                other = span_and_prune(view, used | {v})
                if other is not None and tree_cost(other) < tree_cost(tree):
                    tree = other
                    used = {x for e in tree for x in e[:2]} | view.terminals
        tree = _exchange_paths(view, tree)
        if tree_cost(tree) >= before:
            break
    return tree


def _exchange_paths(view: View, tree: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    degree: dict[int, int] = {}
    for u, v, _ in tree:
        degree[u], degree[v] = degree.get(u, 0) + 1, degree.get(v, 0) + 1
    key = {x for x, d in degree.items() if d > 2 or x in view.terminals}
    done: set = set()
    for e in list(tree):
        if e not in tree or e in done:
            continue
        path, ends = {e}, []
        for at, came in ((e[0], e), (e[1], e)):
            while at not in key:
                nxt = next((x for x in tree if x != came and at in x[:2]), None)
                if nxt is None:
                    break
                path.add(nxt)
                at, came = (nxt[0] if nxt[1] == at else nxt[1]), nxt
            ends.append(at)
        done |= path
        rest = [x for x in tree if x not in path]
        parts = []
        for end in ends:
            part, todo = {end}, [end]
            while todo:
                x = todo.pop()
                for u, v, _ in rest:
                    y = v if u == x else u if v == x else None
                    if y is not None and y not in part:
                        part.add(y)
                        todo.append(y)
            parts.append(part)
        if parts[0] & parts[1]:
            continue
        length = sum(w for _, _, w in path)
        dist, prev = view.distances(parts[0], within=length, until=parts[1].__contains__)
        goal = min(parts[1], key=lambda x: (dist[x], x))
        if dist[goal] < length:
            vertices = parts[0] | parts[1]
            while goal not in parts[0]:
                vertices.add(goal)
                goal = prev[goal]
            other = span_and_prune(view, vertices)
            if other is not None and tree_cost(other) < tree_cost(tree):
                return other
    return tree


def heuristic(view: View, starts: int = 4) -> list[tuple[int, int, int]] | None:
    tree = construct(view, starts)
    return None if tree is None else improve(view, tree)


def dual_ascent(view: View, root: int) -> tuple[int, dict[tuple[int, int], int]]:
    """(lower bound, slack of each arc). While a terminal cannot be reached from the root over arcs without slack, the smallest cut around one is raised by its least slack.

    Slack only falls, so that what lies inside a terminal's cut only grows: it is kept, with the arcs into it, from one raise to the next.
    """
    n = len(view.g.names)
    head, tail, slack = view.arcs()
    first = np.searchsorted(head, np.arange(n + 1))
    total = 0
    entering = {t: np.arange(first[t], first[t + 1]) for t in sorted(view.terminals) if t != root}
    inside = {t: np.zeros(n, bool) for t in entering}
    for t in entering:
        inside[t][t] = True

    def cut_of(t: int) -> np.ndarray | None:
        """The arcs into the cut around ``t``; None if it holds the root."""
        own, into = inside[t], entering[t]
        fresh = into
        while len(fresh):
            new = np.unique(tail[fresh[slack[fresh] == 0]])
            new = new[~own[new]]
            if own[root] or (new == root).any():
                return None
            own[new] = True
            if len(new) < 16:
                fresh = np.concatenate([np.arange(first[u], first[u + 1]) for u in new.tolist()]) if len(new) else into[:0]
            else:
                n_in = first[new + 1] - first[new]
                fresh = np.repeat(first[new] - n_in.cumsum() + n_in, n_in) + np.arange(n_in.sum())
            into = np.concatenate([into, fresh])
        entering[t] = into[~own[tail[into]]]
        return entering[t]

    def left() -> dict[tuple[int, int], int]:
        return dict(zip(zip(tail.tolist(), head.tolist(), strict=True), slack.tolist(), strict=True))

    heap = [(len(into), t) for t, into in entering.items()]
    heapq.heapify(heap)
    while heap:
        _, t = heapq.heappop(heap)
        into = cut_of(t)
        if into is None:
            continue
        if not len(into):
            return math.inf, left()
        if heap and len(into) > heap[0][0]:
            heapq.heappush(heap, (len(into), t))
            continue
        least = slack[into].min()
        total += least.item()
        slack[into] -= least
        heapq.heappush(heap, (len(into), t))
    return total, left()


def reduce_by_slack(view: View, root: int, lower: int, slack: dict, upper: float) -> list[tuple[int, int, int]]:
    """Edits that drop what no tree cheaper than ``upper`` can use: vertices of degree 1, and vertices and edges whose detour lifts the bound to ``upper``."""
    steps: list[tuple[int, int, int]] = []
    if math.isfinite(upper):
        room = upper - lower
        away, back = _reach(view, [root], slack, True), _reach(view, sorted(view.terminals - {root}), slack, False)
        for v in range(len(view.g.names)):
            if view.alive[v] and v not in view.terminals and away[v] + back[v] >= room:
                view.alive[v] = 0
                steps.append((EXCLUDE, v, 0))
        for u in range(len(view.g.names)):
            if view.alive[u]:
                for v, _, _ in view.neighbours(u):
                    if u < v and away[u] + slack[(u, v)] + back[v] >= room and away[v] + slack[(v, u)] + back[u] >= room:
                        view.cut.add((u, v))
                        steps.append((3, u, v))
    todo = [v for v in range(len(view.g.names)) if view.alive[v] and v not in view.terminals]
    while todo:
        v = todo.pop()
        if view.alive[v] and v not in view.terminals:
            near = view.neighbours(v)
            if len(near) <= 1:
                view.alive[v] = 0
                steps.append((EXCLUDE, v, 0))
                todo += [x for x, _, _ in near]
    return steps


def _reach(view: View, sources: list[int], slack: dict, forward: bool) -> list[float]:
    dist = [math.inf] * len(view.g.names)
    heap = []
    for s in sources:
        dist[s] = 0
        heap.append((0, s))
    while heap:
        d, u = heapq.heappop(heap)
        if d > dist[u]:
            continue
        for v, _, _ in view.neighbours(u):
            w = slack[(u, v)] if forward else slack[(v, u)]
            if d + w < dist[v]:
                dist[v] = d + w
                heapq.heappush(heap, (d + w, v))
    return dist


class SteinerSolver:
    """Expands a subproblem: feasibility, dual ascent from some roots, heuristic tree, reductions, then up to ``branching`` children with disjoint solutions."""

    deterministic = True

    def __init__(self, graph: Graph, roots: int = 2, starts: int = 3, cache: int = 64, use_reductions: bool = True, use_heuristic: bool = True):
        self.graph, self.roots, self.starts, self.cache_size = graph, roots, starts, cache
        self.use_reductions, self.use_heuristic = use_reductions, use_heuristic
        self._views: OrderedDict = OrderedDict()

    def __getstate__(self):
        return {**self.__dict__, "_views": OrderedDict()}

    def view(self, chain: list[Delta]) -> View:
        """The subproblem from its deltas; recent parents are kept."""
        steps = tuple(s for d in chain[:-1] for s in d.steps)
        parent = self._views.get(steps)
        if parent is None:
            parent = View(self.graph).apply(steps)
            self._views[steps] = parent
            while len(self._views) > self.cache_size:
                self._views.popitem(last=False)
        return parent.copy().apply(chain[-1].steps)

    def expand(self, chain: list[Delta], state: Incumbent, hints: Hints) -> list[Delta]:
        view = self.view(chain)
        if not view.connected():
            return []
        if len(view.terminals) <= 1:
            state.offer(0, ())
            return []
        lower = max(0, chain[-1].lb if math.isfinite(chain[-1].lb) else 0)
        terminals = sorted(view.terminals)
        best = None
        for r in terminals[:: max(1, len(terminals) // self.roots)][: self.roots]:
            bound, slack = dual_ascent(view, r)
            if best is None or bound > best[0]:
                best = (bound, slack, r)
        lower = max(lower, best[0])
        if fathom(lower, state.value, hints.epsilon):
            return []
        tree = heuristic(view, self.starts)
        if tree is None:
            return []
        cost = tree_cost(tree)
        if self.use_heuristic:
            names = self.graph.names
            state.offer(cost, tuple(sorted((names[u], names[v], w) for u, v, w in tree)))
        if cost <= lower:
            if not self.use_heuristic:
                state.offer(cost, tuple(sorted((self.graph.names[u], self.graph.names[v], w) for u, v, w in tree)))
            return []
        if fathom(lower, state.value, hints.epsilon):
            return []
        steps: list = []
        if self.use_reductions:
            steps = reduce_by_slack(view, best[2], best[0], best[1], state.value)
            if not view.connected():
                return []
        return branch(view, tree, tuple(steps), lower, hints.branching)


def preference(view: View, tree: list[tuple[int, int, int]]) -> list[int]:
    """Vertices to branch on: those of the heuristic tree by falling degree, then all others; ties by number."""
    used = {x for e in tree for x in e[:2]}
    free = [v for v in range(len(view.g.names)) if view.alive[v] and v not in view.terminals]
    return sorted(free, key=lambda v: (v not in used, -len(view.neighbours(v)), v))


def branch(view: View, tree: list, steps: tuple, lower: float, beta: int) -> list[Delta]:
    """Splits the shallowest child in two, by the next vertex, until there are ``beta``; include and exclude keep the solutions disjoint."""
    order = preference(view, tree)
    if not order:  # every vertex is decided: the spanning tree of the terminals is the answer
        return []
    children: list[tuple] = [()]
    while len(children) < max(2, beta):
        at = min(range(len(children)), key=lambda i: (len(children[i]), i))
        own = children[at]
        if len(own) >= len(order):
            break
        v = order[len(own)]
        children[at : at + 1] = [(*own, (INCLUDE, v, 0)), (*own, (EXCLUDE, v, 0))]
    return [Delta(steps + c, lower) for c in children]


def subset_dp(g: Graph) -> float:
    """The exact optimum by dynamic programming over sets of terminals; for few terminals."""
    terminals = sorted(g.terminals)
    if len(terminals) <= 1:
        return 0
    view, k, n = View(g), len(terminals) - 1, len(g.names)
    dp = [[math.inf] * n for _ in range(1 << k)]
    for i in range(k):
        dp[1 << i] = view.distances([terminals[i]])[0]
    for mask in range(1, 1 << k):
        if mask & (mask - 1) == 0:
            continue
        row, sub = dp[mask], (mask - 1) & mask
        while sub > mask ^ sub:
            a, b = dp[sub], dp[mask ^ sub]
            for v in range(n):
                if a[v] + b[v] < row[v]:
                    row[v] = a[v] + b[v]
            sub = (sub - 1) & mask
        heap = [(d, v) for v, d in enumerate(row) if math.isfinite(d)]
        heapq.heapify(heap)
        while heap:
            d, u = heapq.heappop(heap)
            if d > row[u]:
                continue
            for v, w, _ in g.adj[u]:
                if d + w < row[v]:
                    row[v] = d + w
                    heapq.heappush(heap, (d + w, v))
    return dp[-1][terminals[k]]

