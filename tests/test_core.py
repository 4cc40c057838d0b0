from __future__ import annotations

import heapq
import itertools
import math
import random
import time

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from treesearch import balance, bounds, budget, codec, order as orders
from treesearch.contract import Delta, Hints, Incumbent, assert_semilattice
from treesearch.engines.multicore import MulticoreEngine
from treesearch.engines.sequential import SequentialEngine
from treesearch.problems.small import Assignment, Clique, Cover, Knapsack, Routing, Sudoku
from treesearch.problems.steiner import Graph, SteinerSolver, check_tree, heuristic
from treesearch.problems.steiner.graph import View, tree_cost
from treesearch.problems.steiner.solver import branch, dual_ascent, subset_dp
from treesearch.tree import Node, explore


@st.composite
def graphs(draw):
    n = draw(st.integers(2, 8))
    edges = [(u, v, draw(st.integers(1, 9))) for u in range(n) for v in range(u + 1, n) if draw(st.booleans())]
    terminals = draw(st.sets(st.integers(0, n - 1), min_size=1, max_size=4))
    return Graph.from_rows(edges, terminals, range(n))


@given(graphs())
@settings(max_examples=60, deadline=None)
def test_bounds_enclose_the_optimum(g):
    opt = subset_dp(g)
    view = View(g)
    if len(g.terminals) < 2 or not view.connected():
        return
    for r in g.terminals:
        assert dual_ascent(view, r)[0] <= opt
    tree = heuristic(view)
    assert tree_cost(tree) >= opt
    assert all(check_tree(g, tree).values())


@given(graphs(), st.sampled_from([2, 4, 8]))
@settings(max_examples=60, deadline=None)
def test_children_part_the_solutions(g, beta):
    view = View(g)
    if len(g.terminals) < 2 or not view.connected():
        return
    children = branch(view, heuristic(view), (), 0, beta)
    if not children:
        return
    best = []
    for c in children:
        v = View(g).apply(c.steps)
        own = Graph(g.names, [(a, b, w) for a, b, w in g.edges if v.alive[a] and v.alive[b]], frozenset(v.terminals))
        best.append(subset_dp(own) if v.connected() else math.inf)
    assert min(best) == subset_dp(g)
    decided = [frozenset(c.steps) for c in children]
    for a, b in itertools.combinations(decided, 2):  # some vertex is in one and out of the other
        assert any((3 - op, v, 0) in b for op, v, _ in a)


@pytest.mark.parametrize("order", ["bfs", "dfs", "hybrid", "best"])
@pytest.mark.parametrize("beta", [2, 4, 8])
def test_orders_and_branching_agree(order, beta):
    rng = random.Random(beta)
    for _ in range(15):
        n = rng.randint(3, 9)
        g = Graph.from_rows([(u, v, rng.randint(1, 9)) for u in range(n) for v in range(u + 1, n) if rng.random() < 0.6], rng.sample(range(n), 3), range(n))
        r = SequentialEngine(order, 3).run(Delta(), Incumbent(), SteinerSolver(g), Hints(branching=beta))
        assert r.value == subset_dp(g) and r.status == "optimal"
        assert r.counters["height"] <= len(g.names) - len(g.terminals)  # each level decides a vertex that is no terminal


def test_heuristic_bound_and_shuffled_children():
    from treesearch import baselines, measures

    class Shuffled(SteinerSolver):
        deterministic = False

        def expand(self, chain, state, hints):
            children = super().expand(chain, state, hints)
            random.shuffle(children)
            return children

    rng = random.Random(9)
    for _ in range(8):
        g = Graph.from_rows([(u, v, rng.randint(1, 9)) for u in range(9) for v in range(u + 1, 9) if rng.random() < 0.6], rng.sample(range(9), 3), range(9))
        opt = subset_dp(g)
        assert baselines.heuristic_only(SteinerSolver(g)) >= opt
        assert SequentialEngine("bfs").run(Delta(), Incumbent(), Shuffled(g), Hints()).value == opt
    with pytest.raises(ValueError, match="deterministic"):
        measures.same_nodes(None, None, Shuffled(g))


def test_given_optimum_closes_the_same_nodes_and_an_infeasible_value_finds_nothing():
    rng = random.Random(3)
    g = Graph.from_rows([(u, v, rng.randint(1, 5)) for u in range(12) for v in range(u + 1, 12) if rng.random() < 0.4], [0, 3, 7, 11], range(12))
    opt = subset_dp(g)
    closed = {o: SequentialEngine(o, keep_closed=True).run(Delta(), Incumbent(opt), SteinerSolver(g), Hints()).closed for o in ("bfs", "dfs")}
    assert closed["bfs"] == closed["dfs"]
    r = SequentialEngine("bfs").run(Delta(), Incumbent(opt - 1), SteinerSolver(g), Hints())
    assert r.value == opt - 1 and r.state.solution is None


@pytest.mark.parametrize("epsilon", [0.01, 0.05, 0.2])
def test_tolerance_certifies(epsilon):
    rng = random.Random(5)
    for _ in range(10):
        g = Graph.from_rows([(u, v, rng.randint(50, 99)) for u in range(10) for v in range(u + 1, 10) if rng.random() < 0.5], [0, 4, 9], range(10))
        opt = subset_dp(g)
        if math.isinf(opt):
            continue
        r = SequentialEngine("bfs").run(Delta(), Incumbent(), SteinerSolver(g), Hints(epsilon=epsilon))
        assert r.status == "certified" and bounds.certified(r.value, epsilon) <= opt <= r.value


def test_corner_graphs():
    tri = [(0, 1, 1), (1, 2, 1), (0, 2, 5)]
    assert subset_dp(Graph.from_rows(tri, [])) == 0
    for terminals, want in (([1], 0), ([0, 2], 2), ([0, 1, 2], 2)):
        assert SequentialEngine().run(Delta(), Incumbent(), SteinerSolver(Graph.from_rows(tri, terminals)), Hints()).value == want
    apart = Graph.from_rows([(0, 1, 1), (2, 3, 1)], [0, 3])
    r = SequentialEngine().run(Delta(), Incumbent(), SteinerSolver(apart), Hints())
    assert math.isinf(r.value) and r.status == "optimal"


@pytest.mark.parametrize("mode", ["thread", "process"])
def test_multicore_agrees(mode):
    rng = random.Random(8)
    items = [(i, rng.randint(5, 30), rng.randint(5, 60)) for i in range(14)]
    want = SequentialEngine("best").run(Delta(), Incumbent(), Knapsack(items, 120), Hints()).value
    r = MulticoreEngine(3, 0.05, mode).run(Delta(), Incumbent(), Knapsack(items, 120), Hints())
    assert r.value == want and r.status == "optimal"


def test_incumbent_is_a_semilattice():
    rng = random.Random(1)
    assert_semilattice(Incumbent, lambda: Incumbent(rng.choice([1, 2, math.inf]), rng.choice([None, (1,), (2, 3)])))


def test_positions():
    p = codec.child(codec.child(b"", 3), 254)
    assert codec.prefixes(p) == [b"", b"\x03"] and codec.is_ancestor(b"\x03", p) and not codec.is_ancestor(p, p)
    many = [codec.child(b"\x07", i) for i in (0, 1, 254, 255, 256, 70_000)]
    assert many == sorted(many) and not any(codec.is_ancestor(a, b) for a in many for b in many)
    deep = codec.child(codec.child(many[-1], 2), 300)
    assert codec.depth(deep) == 4 and codec.prefixes(deep) == [b"", b"\x07", many[-1], codec.child(many[-1], 2)]


@given(st.integers(0, 200), st.integers(1, 17), st.integers(0, 9))
@settings(max_examples=80, deadline=None)
def test_splits_are_even(n, k, seed):
    routes = balance.assign_routes(n, k, seed)
    sizes = [routes.count(i) for i in range(k)]
    assert max(sizes) - min(sizes) <= 1
    assert routes == balance.assign_routes(n, k, seed)


def test_siblings_stay_together():
    units = [i // 3 for i in range(60)]
    routes = balance.assign_routes(60, 4, 1, units=units)
    assert all(len({routes[i] for i in range(60) if units[i] == u}) == 1 for u in range(20))
    sizes = [routes.count(i) for i in range(4)]
    assert max(sizes) - min(sizes) <= 3


def test_deadlines_with_wrong_clocks():
    clock = [100.0]
    late = budget.Deadline(90.0, 10.0).open(lambda: clock[0])
    assert late(0)  # started after the deadline: stops at once
    slow = budget.Deadline(500.0, 10.0).open(lambda: clock[0])  # this task's clock is behind the driver's
    assert not slow(0)
    clock[0] = 110.0
    assert slow(0)
    own = budget.Elapsed(5).open(lambda: clock[0])
    clock[0] = 114.0
    assert not own(0)
    clock[0] = 115.0
    assert own(0)
    assert budget.RoundBudget(seconds=3, deadline=False).for_round(0.0) == budget.Elapsed(3)


def test_hybrid_goes_deep_above_the_threshold():
    o = orders.make("hybrid", 2)
    root = Node(b"", None, Delta())
    one = [Node(bytes([i]), root, Delta()) for i in range(2)]
    deep = Node(b"\x00\x00", one[0], Delta())
    for x in (*one, deep):
        o.push(x)
    assert o.pick() is deep and o.pick() is one[0]


class Full:
    """A full tree; counts are known in closed form."""

    deterministic = True

    def __init__(self, beta, depth):
        self.beta, self.depth = beta, depth

    def expand(self, chain, state, hints):
        return [] if sum(len(d.steps) for d in chain) >= self.depth else [Delta(((1, i, 0),)) for i in range(self.beta)]


def test_depth_first_memory():
    left, c = explore([Node(b"", None, Delta())], orders.make("dfs"), Incumbent(), Full(3, 6), Hints(), lambda n: False)
    assert not left and c["solved"] == (3**7 - 1) // 2 and c["peak_open"] <= 6 * 3


def _subsets(n):
    return itertools.chain.from_iterable(itertools.combinations(range(n), r) for r in range(n + 1))


@pytest.mark.parametrize("seed", range(12))
def test_small_problems_against_enumeration(seed):
    rng = random.Random(seed)
    run = lambda s: SequentialEngine(rng.choice(["bfs", "dfs", "best"])).run(Delta(), Incumbent(), s, Hints(branching=rng.choice([2, 4]))).value
    items = [(i, rng.randint(1, 9), rng.randint(1, 20)) for i in range(8)]
    assert -run(Knapsack(items, 20)) == max(sum(items[i][2] for i in s) for s in _subsets(8) if sum(items[i][1] for i in s) <= 20)
    sets = [(i, rng.randint(1, 9), frozenset(rng.sample(range(6), rng.randint(1, 4)))) for i in range(7)]
    everything = frozenset().union(*(m for _, _, m in sets))
    assert run(Cover(sets)) == min(sum(sets[i][1] for i in s) for s in _subsets(7) if frozenset().union(*(sets[i][2] for i in s)) == everything)
    m = [[rng.randint(1, 30) for _ in range(5)] for _ in range(5)]
    assert run(Assignment(m)) == min(sum(m[i][p[i]] for i in range(5)) for p in itertools.permutations(range(5)))
    adj = {i: set() for i in range(8)}
    for a, b in itertools.combinations(range(8), 2):
        if rng.random() < 0.5:
            adj[a].add(b)
            adj[b].add(a)
    assert -run(Clique(adj)) == max(len(s) for s in _subsets(8) if all(b in adj[a] for a, b in itertools.combinations(s, 2)))
    points = [(rng.randint(0, 30), rng.randint(0, 30)) for _ in range(5)]
    d = [[int(math.dist(a, b)) for b in points] for a in points]
    demand, cap = [0, *(rng.randint(1, 5) for _ in range(4))], 7

    def cost(p):
        f = [0] + [math.inf] * 4
        for i in range(4):
            for j in range(i, 4):
                if sum(demand[x] for x in p[i : j + 1]) <= cap:
                    tour = [0, *p[i : j + 1], 0]
                    f[j + 1] = min(f[j + 1], f[i] + sum(d[x][y] for x, y in itertools.pairwise(tour)))
        return f[4]

    assert run(Routing(d, demand, cap)) == min(map(cost, itertools.permutations(range(1, 5))))


def test_sudoku():
    r = SequentialEngine("dfs").run(Delta(), Incumbent(), Sudoku(4, {(0, 0): 1, (1, 2): 2, (2, 1): 3}), Hints())
    cells = {(a, b): v for a, b, v in r.state.solution}
    assert cells[(0, 0)] == 1 and all({cells[(i, j)] for j in range(4)} == {1, 2, 3, 4} for i in range(4))


def test_vector_pairs_of_many_vectors(spark, tmp_path):
    """Exact neighbours of more vectors than one block, or one small table, holds."""
    import numpy as np

    from treesearch import instances

    n, m = 4100, 3
    x = np.random.default_rng(5).standard_normal((n, 3))
    spark.createDataFrame([(i, v) for i, v in enumerate(x.tolist())] + [(n, None), (n + 1, [0.0] * 3)], "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    got = {(r["a"], r["b"], r["n"]) for r in instances.vector_pairs(spark, str(tmp_path), m).collect()}
    unit = x / np.sqrt((x * x).sum(axis=1, keepdims=True))
    d = np.maximum(1, np.floor(1000 * (1 - np.round(unit @ unit.T, 9)) + 0.5)).astype(int)
    np.fill_diagonal(d, 10_000)
    near = np.argsort(d, axis=1, kind="stable")[:, :m]
    assert got == {(min(p, q), max(p, q), int(d[p, q])) for p in range(n) for q in near[p].tolist()}


def test_common_strings_join_documents(spark, tmp_path, monkeypatch):
    """Copies form a class, and a passage of many documents joins all of them, in blocks."""
    from pyspark.sql import functions as F

    from treesearch.operators import graphs

    monkeypatch.setattr(graphs, "STRING_BLOCK", 4)
    common = " ".join(f"c{i}" for i in range(10))
    texts = {d: f"{common} own{d} " + " ".join(f"w{d // 2}x{i}" for i in range(8)) for d in range(20)} | {100 + d: "the same nine words in a text of many" for d in range(12)} | {200: None, 201: "short"}
    spark.createDataFrame(list(texts.items()), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    classes = {r["doc_id"]: r["rep"] for r in graphs.doc_classes(spark, str(tmp_path)).collect()}
    assert classes == {d: d for d in range(20)} | {100 + d: 100 for d in range(12)}
    strings = graphs.word_strings(spark.read.parquet(f"{tmp_path}/documents.parquet")).filter(F.col("doc_id").isin(list(set(classes.values()))))
    got = {(r["u"], r["v"]): r["n"] for r in graphs.shared_strings(strings).collect()}
    words = {d: texts[d].split() for d in set(classes.values())}
    sets = {d: {tuple(w[i : i + 8]) for i in range(len(w) - 7)} for d, w in words.items()}
    want = {(u, v): len(sets[u] & sets[v]) for u in sets for v in sets if u < v and sets[u] & sets[v]}
    assert got == want and len(got) == 190


def test_links_of_classes(spark, tmp_path):
    """One row for each document, with the links of its class to all others; copies, repeated and null ids, short and null texts included."""
    from treesearch.operators import graphs

    common = " ".join(f"c{i}" for i in range(10))
    rows = [(d, f"{common} own{d} " + " ".join(f"w{d // 2}x{i}" for i in range(8))) for d in range(40)] + [(100 + d, f"{common}\t last") for d in range(12)]
    rows += [(200, None), (201, "short"), (None, common), (None, f"{common} y"), (300, "a b c d e f g h"), (300, common), (301, None), (301, "a b c d e f g h")]
    spark.createDataFrame(rows, "doc_id long, text string").repartition(5).write.parquet(f"{tmp_path}/documents.parquet")
    sets: dict = {}
    for d, text in rows:
        w = (text or "").split()
        sets.setdefault(d, set()).update(tuple(w[i : i + 8]) for i in range(len(w) - 7))
    classes: dict = {}
    for d, x in sets.items():
        classes.setdefault(frozenset(x) or d, []).append(d)
    want = {}
    for x, members in classes.items():
        shared = [x & y for y in classes if isinstance(x, frozenset) and isinstance(y, frozenset) and y != x]
        for d in members:
            want[d] = (min((m for m in members if m is not None), default=None), len(set().union(*shared)), sum(map(len, shared)))
    got = [(r["doc_id"], r["class_id"], r["n_strings"], r["n_links"]) for r in graphs.doc_class_pairs(spark, str(tmp_path)).collect()]
    assert len(got) == len(want) and {d: tuple(x) for d, *x in got} == want


def test_fleets_report_no_stopped_search(spark, monkeypatch):
    """A registered fleet searches each instance to its end, whatever the cap of nodes is."""
    import random

    from treesearch import workloads
    from treesearch.budget import Count
    from treesearch.engines import fleet

    monkeypatch.setattr(fleet, "Count", lambda n: Count(2))
    rng = random.Random(3)
    items = [(g, k, rng.randint(20, 60), rng.randint(1, 97)) for g in range(12) for k in range(10)]
    got = {r["g"]: r["opt"] for r in workloads._fleet_opt(spark.createDataFrame(items, "g long, k long, w long, v long"), "g").collect()}
    for g in range(12):
        own = [(w, v) for h, _, w, v in items if h == g]
        sums = [(sum(w for i, (w, _) in enumerate(own) if m >> i & 1), sum(v for i, (_, v) in enumerate(own) if m >> i & 1)) for m in range(1 << 10)]
        assert got[g] == max(v for w, v in sums if w <= sum(w for w, _ in own) // 2)


def plain_dual_ascent(view: View, root: int):
    """Each cut anew from its terminal."""
    n = len(view.g.names)
    slack = {(u, v): w for u in range(n) if view.alive[u] for v, w, _ in view.neighbours(u)}
    into = [[u for u in range(n) if (u, v) in slack] for v in range(n)]
    total, heap = 0, sorted((len(into[t]), t) for t in view.terminals if t != root)
    while heap:
        _, t = heapq.heappop(heap)
        inside, todo = {t}, [t]
        while todo:
            v = todo.pop()
            new = {u for u in into[v] if slack[(u, v)] == 0} - inside
            inside |= new
            todo += new
        if root in inside:
            continue
        entering = [(u, v) for v in inside for u in into[v] if u not in inside]
        if not entering:
            return math.inf, slack
        if heap and len(entering) > heap[0][0]:
            heapq.heappush(heap, (len(entering), t))
            continue
        least = min(slack[a] for a in entering)
        total += least
        for a in entering:
            slack[a] -= least
        heapq.heappush(heap, (len(entering), t))
    return total, slack


def test_dual_ascent_keeps_its_cuts():
    """The same bound and slack as from cuts that are made anew for each raise, in much less time on a graph of some size."""
    for n, m, k in ((8, 14, 3), (30, 70, 6), (400, 3000, 25)):
        rng = random.Random(n)
        ends = {tuple(sorted(rng.sample(range(n), 2))) for _ in range(m)} | {(i, i + 1) for i in range(n - 1)}
        view = View(Graph.from_rows([(u, v, rng.randrange(95, 306)) for u, v in sorted(ends)], rng.sample(range(n), k)))
        view.apply([(2, next(v for v in range(n) if v not in view.terminals), 0), (3, *max(ends))])
        root = min(view.terminals)
        times = []
        for ascend in (dual_ascent, plain_dual_ascent):
            start = time.process_time()
            times.append((ascend(view, root), time.process_time() - start))
        assert times[0][0] == times[1][0]
    assert times[0][1] < times[1][1] / 3


def test_whole_knapsack_is_finished_by_a_table():
    rng = random.Random(4)
    for n, most_w, most_v in ((1, 4, 9), (9, 5, 9), (12, 9, 60), (14, 3, 500_000)):
        for _ in range(40):
            items = [(i, rng.randrange(0, most_w + 1), rng.randrange(0, most_v + 1)) for i in range(n)]
            room = sum(w for _, w, _ in items) // 2
            best = {0: 0}
            for _, w, v in items:
                for a, b in sorted(best.items(), reverse=True):
                    if a + w <= room:
                        best[a + w] = max(best.get(a + w, 0), b + v)
            problem = Knapsack(items, room, 1 << 20)
            r = SequentialEngine("dfs").run(Delta(), Incumbent(), problem, Hints())
            assert -r.value == max(best.values()) and problem.check(r.state.solution)
            assert sum(v for k, _, v in items if k in r.state.solution) == -r.value
            assert SequentialEngine("dfs").run(Delta(), Incumbent(), Knapsack(items, room, 8), Hints()).value == r.value  # too small a table branches
    items = [(i, rng.randrange(1, 29), rng.randrange(1, 98)) for i in range(20_000)]
    problem = Knapsack(items, sum(w for _, w, _ in items) // 2, 1 << 26)
    r = SequentialEngine("dfs", budget=budget.Count(2000)).run(Delta(), Incumbent(), problem, Hints())
    assert r.status == "optimal" and r.counters["solved"] == 1


def test_bounded_distances():
    """Below ``within`` and up to the vertex that ``until`` names, distances and ways are those of the whole graph, and nothing else is looked at."""
    draw = random.Random(4)
    g = Graph.from_rows([(draw.randrange(300), draw.randrange(300), draw.randrange(1, 9)) for _ in range(900)], [0])
    dist, prev = View(g).distances([0])
    near, way = View(g).distances([0], within=12)
    assert [d < 12 for d in near] == [d < 12 for d in dist]
    assert all((near[x], way[x]) == (dist[x], prev[x]) for x in range(len(g.names)) if dist[x] < 12) and max(d for d in near if d < math.inf) < 12
    goal = min((x for x in range(1, len(g.names)) if dist[x] > 8), key=lambda x: (dist[x], x))
    seen = []
    near, way = View(g).distances([0], until=lambda x: seen.append(x) or x == goal)
    assert (near[goal], way[goal]) == (dist[goal], prev[goal]) and len(seen) < len(g.names) // 2


def test_arcs_of_a_view():
    """Arcs from arrays are those that the neighbours tell, after vertices and edges are gone."""
    draw = random.Random(6)
    g = Graph.from_rows([(draw.randrange(40), draw.randrange(40), draw.randrange(1, 9)) for _ in range(150)], [0, 1])
    view = View(g).apply([(2, 7, 0), (2, 30, 0), *((3, u, v) for u, v, _ in g.edges[::5]), (3, 0, 39)])
    want = sorted((v, u, w) for u in range(len(g.names)) if view.alive[u] for v, w, _ in view.neighbours(u))
    assert list(zip(*(x.tolist() for x in view.arcs()), strict=True)) == want
    assert [len(x) for x in View(Graph([1, 2], [], frozenset())).arcs()] == [0, 0, 0]
