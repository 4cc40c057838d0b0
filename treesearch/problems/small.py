"""Further problems on the same contract. All costs are integers; larger-is-better problems search negated values."""

from __future__ import annotations

import hashlib
import math
import time

import numpy as np

from treesearch.bounds import fathom
from treesearch.contract import Delta, Hints, Incumbent


def _chain(chain: list[Delta]) -> list[tuple[int, int, int]]:
    return [s for d in chain for s in d.steps]


class _Grow:
    """Splits nodes until there are ``branching`` children; a subclass gives ``split(steps) -> list of one-step tuples``."""

    deterministic = True

    def children(self, steps: list, split, lower: float, beta: int) -> list[Delta]:
        out = [()]
        while len(out) < beta:
            at = min(range(len(out)), key=lambda i: (len(out[i]), i))
            more = split(steps + list(out[at]))
            if not more:
                break
            out[at : at + 1] = [(*out[at], m) for m in more]
        return [Delta(tuple(c), lower) for c in out if c]


def _best_by_weight(w: np.ndarray, v: np.ndarray, room: int) -> tuple[int, np.ndarray]:
    """(best value within ``room``, places of the items that give it)."""
    best, took = np.zeros(room + 1, np.int64), []
    for a, b in zip(w.tolist(), v.tolist(), strict=True):
        better = np.zeros(room + 1, bool)
        if a <= room:
            more = best[: room + 1 - a] + b
            better[a:] = more > best[a:]
            best[a:] = np.maximum(best[a:], more)
        took.append(np.packbits(better))
    at, chosen = room, []
    for i in range(len(w) - 1, -1, -1):
        if took[i][at >> 3] >> (7 - (at & 7)) & 1:
            chosen.append(i)
            at -= int(w[i])
    return int(best[room]), np.array(chosen, np.int64)


class Knapsack(_Grow):
    """0/1 knapsack; ``items``: (key, weight, value). State value = -best. Bound: fractional fill by density.

    With ``table`` above 0 a node is finished without children where that takes a table of so many cells at most:
    items whose other choice cannot beat the best value are fixed by their reduced values, and the best value for
    each weight of the others is exact.
    """

    def __init__(self, items: list[tuple[int, int, int]], capacity: int, table: int = 0):
        self.table = table
        self.items, self.capacity = sorted(items, key=lambda x: (-x[2] / max(x[1], 1e-9), x[0])), capacity

    def expand(self, chain: list[Delta], state: Incumbent, hints: Hints) -> list[Delta]:
        steps = _chain(chain)
        weight, value = 0, 0
        for _, i, take in steps:
            if take:
                weight += self.items[i][1]
                value += self.items[i][2]
        if weight > self.capacity:
            return []
        left, high, low = self.capacity - weight, value, value
        picked, full = [], True
        for i in range(len(steps), len(self.items)):
            _, w, v = self.items[i]
            if w <= left and full:
                left -= w
                high += v
                low += v
                picked.append(i)
            elif full:
                high += left * v // w if w else 0
                full = False
        state.offer(-low, tuple(sorted(self.items[i][0] for i in [*(s[1] for s in steps if s[2]), *picked])))
        if full or fathom(-high, state.value, hints.epsilon):
            return []
        if self.table and self._finish(len(steps), self.capacity - weight, value, [s[1] for s in steps if s[2]], state):
            return []
        return self.children(steps, lambda s: [(1, len(s), 1), (1, len(s), 0)] if len(s) < len(self.items) else [], -high, hints.branching)

    def _finish(self, start: int, left: int, base: int, taken: list[int], state: Incumbent) -> bool:
        """Offers the best completion by the items from ``start`` on, unless it takes too large a table. The items nearest to the break come first: what they give fixes most others."""
        w, v = np.array([x[1:] for x in self.items[start:]], object).T
        if int(w.sum() + left) * int(v.max(initial=0)) + int(v.sum()) * int(w.max(initial=0)) >= 1 << 62:
            return False
        w, v = w.astype(np.int64), v.astype(np.int64)
        at = int(np.searchsorted(np.cumsum(w), left, side="right"))
        each, worth = int(w[at]), int(v[at])  # the item that no longer fits
        reduced = v * each - worth * w
        bound = worth * left + int(reduced[reduced > 0].sum())  # of all completions, times ``each``
        inside = (reduced > 0) | ((reduced == 0) & (np.arange(len(w)) < at))
        order = np.argsort(np.abs(reduced), kind="stable")
        apart = np.abs(reduced)[order]
        k = 64
        while True:
            free = int(np.searchsorted(-((bound - apart) // each + base), state.value, side="left"))  # others can't beat the best value
            if not free:
                return True
            core = order[: min(k, free)]
            rest = inside.copy()
            rest[core] = False
            room = left - int(w[rest].sum())
            if room >= 0:
                room = min(room, int(w[core].sum()))
                if len(core) * (room + 1) > self.table:
                    return False
                value, chosen = _best_by_weight(w[core], v[core], room)
                found = [*np.flatnonzero(rest).tolist(), *core[chosen].tolist()]
                state.offer(-(base + int(v[rest].sum()) + value), tuple(sorted(self.items[i][0] for i in [*taken, *(start + i for i in found)])))
            if k >= free:
                return True
            k *= 4

    def check(self, solution: tuple) -> bool:
        own = {k: w for k, w, _ in self.items}
        return sum(own[k] for k in solution) <= self.capacity


class Cover(_Grow):
    """Least-cost sets that cover all elements; ``sets``: (key, cost, members). Bound: for each open element its cheapest share."""

    def __init__(self, sets: list[tuple[int, int, frozenset]]):
        self.sets = sorted(sets, key=lambda s: s[0])
        self.universe = frozenset().union(*(m for _, _, m in sets)) if sets else frozenset()

    def expand(self, chain: list[Delta], state: Incumbent, hints: Hints) -> list[Delta]:
        steps = _chain(chain)
        cost, covered, out = 0, set(), set()
        for _, i, take in steps:
            out.add(i)
            if take:
                cost += self.sets[i][1]
                covered |= self.sets[i][2]
        left = self.universe - covered
        taken = [s[1] for s in steps if s[2]]
        if not left:
            state.offer(cost, tuple(sorted(self.sets[i][0] for i in taken)))
            return []
        free = [i for i in range(len(self.sets)) if i not in out and self.sets[i][2] & left]
        share: dict = {}
        for i in free:
            own = self.sets[i][2] & left
            for e in own:
                share[e] = min(share.get(e, math.inf), self.sets[i][1] / len(own))
        if len(share) < len(left):
            return []
        lower = cost + sum(share.values())
        greedy, todo, total = list(taken), set(left), cost
        while todo:
            i = min((j for j in free if self.sets[j][2] & todo), key=lambda j: (self.sets[j][1] / len(self.sets[j][2] & todo), j))
            greedy.append(i)
            total += self.sets[i][1]
            todo -= self.sets[i][2]
        state.offer(total, tuple(sorted(self.sets[i][0] for i in greedy)))
        if fathom(lower, state.value, hints.epsilon):
            return []
        order = sorted(free, key=lambda i: (self.sets[i][1] / len(self.sets[i][2] & left), i))

        def split(s):
            done = {x[1] for x in s}
            i = next((j for j in order if j not in done), None)
            return [] if i is None else [(1, i, 1), (1, i, 0)]

        return self.children(steps, split, lower, hints.branching)


class Assignment(_Grow):
    """Rows to distinct columns at least cost. Bound: each open row's least open column."""

    def __init__(self, costs: list[list[int]]):
        self.costs = costs

    def expand(self, chain: list[Delta], state: Incumbent, hints: Hints) -> list[Delta]:
        steps, n = _chain(chain), len(self.costs)
        used = {b for _, _, b in steps}
        cost = sum(self.costs[a][b] for _, a, b in steps)
        rest = [[c for b, c in enumerate(self.costs[r]) if b not in used] for r in range(len(steps), n)]
        if any(not x for x in rest):
            return []
        lower = cost + sum(map(min, rest))
        if not rest:
            state.offer(cost, tuple(b for _, _, b in steps))
            return []
        if fathom(lower, state.value, hints.epsilon):
            return []
        r = len(steps)
        return [Delta(((1, r, b),), lower) for b in sorted((b for b in range(len(self.costs[r])) if b not in used), key=lambda b: (self.costs[r][b], b))]


class Clique(_Grow):
    """Largest clique; state value = -size. Bound: colours that a greedy colouring of the candidates takes."""

    def __init__(self, adjacency: dict[int, set[int]]):
        self.adj = adjacency

    def expand(self, chain: list[Delta], state: Incumbent, hints: Hints) -> list[Delta]:
        members, gone = set(), set()
        for op, a, _ in _chain(chain):
            (members if op == 1 else gone).add(a)
        free = sorted(set(self.adj) - members - gone) if not members else sorted(set.intersection(*(self.adj[m] for m in members)) - gone)
        colours: list[set[int]] = []
        for v in sorted(free, key=lambda v: (-len(self.adj[v]), v)):
            for c in colours:
                if not self.adj[v] & c:
                    c.add(v)
                    break
            else:
                colours.append({v})
        state.offer(-len(members), tuple(sorted(members)))
        if not free or fathom(-(len(members) + len(colours)), state.value, hints.epsilon):
            return []
        v = max(free, key=lambda x: (len(self.adj[x] & set(free)), -x))
        return [Delta(((1, v, 0),), -(len(members) + len(colours))), Delta(((2, v, 0),), -(len(members) + len(colours)))]


class Sudoku(_Grow):
    """``clues``: {(row, column): digit}, side 4 or 9. Feasibility as cost 0; propagation, then the cell with fewest candidates."""

    def __init__(self, side: int, clues: dict[tuple[int, int], int]):
        self.side, self.box, self.clues = side, math.isqrt(side), dict(clues)

    def peers(self, r: int, c: int):
        b = self.box
        yield from ((r, x) for x in range(self.side) if x != c)
        yield from ((x, c) for x in range(self.side) if x != r)
        yield from ((y, x) for y in range(r // b * b, r // b * b + b) for x in range(c // b * b, c // b * b + b) if (y, x) != (r, c))

    def expand(self, chain: list[Delta], state: Incumbent, hints: Hints) -> list[Delta]:
        if state.value == 0:
            return []
        cells = {(r, c): set(range(1, self.side + 1)) for r in range(self.side) for c in range(self.side)}
        todo = [*self.clues.items(), *(((a // self.side, a % self.side), d) for _, a, d in _chain(chain))]
        fixed: dict = {}
        while todo:
            cell, d = todo.pop()
            if fixed.get(cell) == d:
                continue
            if d not in cells[cell]:
                return []
            cells[cell], fixed[cell] = {d}, d
            for p in self.peers(*cell):
                if d in cells[p]:
                    cells[p] = cells[p] - {d}
                    if not cells[p]:
                        return []
                    if len(cells[p]) == 1:
                        todo.append((p, next(iter(cells[p]))))
        if len(fixed) == self.side**2:
            state.offer(0, tuple((r, c, fixed[(r, c)]) for r, c in sorted(fixed)))
            return []
        (r, c), options = min(((k, v) for k, v in cells.items() if k not in fixed), key=lambda x: (len(x[1]), x[0]))
        return [Delta(((1, r * self.side + c, d),), 0) for d in sorted(options)]


class Routing(_Grow):
    """Capacitated routing: ``distance`` matrix with the depot at 0, ``demand`` of stops. A node is a sequence of stops, 0 for a return to the depot.

    Bound: cost so far plus the cheapest way out of the place where the vehicle stands and of each open
    stop, and of the depot for each further vehicle that the open demand needs.
    """

    def __init__(self, distance: list[list[int]], demand: list[int], capacity: int):
        self.d, self.demand, self.capacity = distance, demand, capacity
        self.out = [min((x for j, x in enumerate(row) if j != i), default=0) for i, row in enumerate(distance)]

    def expand(self, chain: list[Delta], state: Incumbent, hints: Hints) -> list[Delta]:
        at, load, cost, seen = 0, 0, 0, set()
        tour = []
        for _, stop, _ in _chain(chain):
            cost += self.d[at][stop]
            load = 0 if stop == 0 else load + self.demand[stop]
            at = stop
            tour.append(stop)
            seen.add(stop)
        left = [s for s in range(1, len(self.d)) if s not in seen]
        if not left:
            state.offer(cost + self.d[at][0], tuple([*tour, 0]) if at else tuple(tour))
            return []
        spare = self.capacity - load if at else 0
        trips = max(0, math.ceil((sum(self.demand[s] for s in left) - spare) / self.capacity))
        lower = cost + sum(self.out[s] for s in left) + (self.out[at] if at else 0) + self.out[0] * max(0, trips - (0 if at else 1)) + (0 if at else self.out[0])
        if fathom(lower, state.value, hints.epsilon):
            return []
        go = sorted((s for s in left if self.demand[s] <= (self.capacity - load if at else self.capacity)), key=lambda s: (self.d[at][s], s))
        if at == 0 and len(tour) > 1:  # routes in rising order of their first stop: each set of routes once
            starts = [i for i in range(len(tour) - 1) if i == 0 or tour[i - 1] == 0]
            first = tour[starts[-1]]
            go = [s for s in go if s > first]
        return [Delta(((1, s, 0),), lower) for s in go] + ([Delta(((1, 0, 0),), lower)] if at else [])


class SlowedSolver:
    """Another solver whose nodes take ``seconds`` longer: by computing, so that cores are really used."""

    deterministic = True

    def __init__(self, inner, seconds: float):
        self.inner, self.seconds = inner, seconds

    def expand(self, chain: list[Delta], state: Incumbent, hints: Hints) -> list[Delta]:
        end = time.perf_counter() + self.seconds
        while time.perf_counter() < end:
            sum(range(500))
        return self.inner.expand(chain, state, hints)


class SyntheticTree:
    """An unbalanced tree without a problem: a node of depth below ``depth`` has ``least`` to ``most`` children, by a hash of its position."""

    deterministic = True

    def __init__(self, depth: int, least: int = 0, most: int = 4, seed: int = 0):
        self.depth, self.least, self.most, self.seed = depth, least, most, seed

    def expand(self, chain: list[Delta], state: Incumbent, hints: Hints) -> list[Delta]:
        at = tuple(s[1] for s in _chain(chain))
        if len(at) >= self.depth:
            return []
        n = self.least + hashlib.md5(f"{self.seed}{at}".encode()).digest()[0] % (self.most - self.least + 1)
        return [Delta(((1, i, 0),)) for i in range(n if at else self.most)]
