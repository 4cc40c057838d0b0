from __future__ import annotations

import os
import random
import subprocess
import sys
import time
from pathlib import Path

import pytest

from tests.test_core import Full
from treesearch import baselines, experiments, measures
from treesearch.budget import RoundBudget
from treesearch.contract import Delta, Hints, Incumbent
from treesearch.engines.cluster import ClusterEngine, slots
from treesearch.engines.relational import knapsack_levels
from treesearch.engines.sequential import SequentialEngine
from treesearch.problems.small import Knapsack
from treesearch.problems.steiner import Graph, SteinerSolver
from treesearch.problems.steiner.solver import subset_dp
from treesearch.store import RoundStore, shared_dir

SIZE = (3**7 - 1) // 2


def engine(spark, **options):
    return ClusterEngine(spark, **({"bundles": 3, "budget": RoundBudget(count=60), "warm_up_open": 5, "warm_up_count": 20, "beta": (2, 2)} | options))


@pytest.mark.parametrize("options", [{}, {"layout": "full"}, {"order": "dfs"}, {"bundles": 7}, {"route_unit": "siblings"}, {"route_mode": "contiguous"}, {"cores": 2}, {"cores": 2, "core_mode": "thread"}, {"window": 5}, {"warm_up_workers": 2, "warm_up_count": None, "warm_up_seconds": 0.5}], ids=str)
def test_every_node_once(spark, options):
    r = engine(spark, keep_closed=True, budget=RoundBudget(count=200), **options).run(Delta(), Incumbent(), Full(3, 6), Hints())
    assert r.status == "optimal" and r.counters["solved"] == SIZE == r.closed.distinct().count() == r.closed.count()
    assert measures.conserved(r.counters)


def test_bundles_are_disjoint_even_and_free_of_prefixes(spark):
    from treesearch.operators.windows import prefix_violations

    root = shared_dir(spark)
    r = engine(spark, root_dir=root, max_rounds=2, keep_rounds=9).run(Delta(), Incumbent(), Full(3, 6), Hints())
    store = RoundStore(spark, root)
    for n in range(3):
        f = store.read(n)
        assert measures.duplicated_open(f) == 0
        bad = prefix_violations(f.filter("kind = 'open'").select("path")).first()
        assert bad["n_violations"] == 0
        assert bad["n_open"] == store.summary(n)["open"]
        inner, need = {bytes(x["path"]) for x in f.filter("kind = 'anc'").collect()}, {bytes(x["path"])[:i] for x in f.filter("kind = 'open'").collect() for i in range(len(x["path"]))}
        assert inner == need
        assert measures.balance_spread(f).first()["spread"] <= r.rounds[0]["k"]
    assert r.status == "stopped" and r.counters["open"] > 0


def test_resume_from_the_last_commit(spark):
    root = shared_dir(spark)
    engine(spark, root_dir=root, max_rounds=1, budget=RoundBudget(count=10)).run(Delta(), Incumbent(), Full(3, 6), Hints())
    with pytest.raises(ValueError):
        engine(spark, root_dir=root).run(Delta(), Incumbent(), Full(3, 6), Hints())
    # a round that died before its manifest is written anew
    store = RoundStore(spark, root)
    store.write(store.read(store.latest()).limit(1), store.latest() + 1)
    r = engine(spark, root_dir=root, bundles=5, budget=RoundBudget(count=500)).resume(Incumbent(), Full(3, 6), Hints())
    assert r.status == "optimal" and r.counters["solved"] == SIZE


def fail_first(route, attempt):
    if attempt == 0 and route in (0, 2):
        raise RuntimeError("injected")


def test_failed_tasks_lose_and_double_nothing(spark):
    r = engine(spark, probe=fail_first, keep_closed=True, budget=RoundBudget(count=300)).run(Delta(), Incumbent(), Full(3, 6), Hints())
    assert r.counters["solved"] == SIZE == r.closed.distinct().count() == r.closed.count()
    assert any(t["attempt"] > 0 for x in r.rounds for t in x.get("tasks") or [])
    assert measures.per_round(measures.timeline(spark, r)).filter("again > 0").count() > 0


def sleep_past(route, attempt):
    if route == 1:
        time.sleep(0.7)


def test_late_tasks_pass_their_work_on(spark):
    r = engine(spark, probe=sleep_past, budget=RoundBudget(seconds=0.5), keep_closed=True).run(Delta(), Incumbent(), Full(3, 6), Hints())
    assert r.counters["solved"] == SIZE == r.closed.distinct().count() == r.closed.count() and r.status == "optimal"


def test_tiny_budgets_still_progress(spark):
    r = engine(spark, budget=RoundBudget(seconds=1e-6), warm_up_count=1, max_rounds=60).run(Delta(), Incumbent(), Full(2, 3), Hints())
    assert r.status == "optimal" and r.counters["solved"] == 15


def test_counted_runs_repeat(spark):
    runs = [engine(spark, keep_closed=True).run(Delta(), Incumbent(), Full(3, 5), Hints(seed=4)) for _ in range(2)]
    assert [x["open"] for x in runs[0].rounds] == [x["open"] for x in runs[1].rounds]


def test_unsafe_rounds_lose_nodes_and_are_noticed(spark):
    lost, doubled, noticed = experiments.unsafe(spark)
    assert lost > 0 and doubled > 0 and noticed
    assert experiments.unsafe(spark, ClusterEngine) == (0, 0, False)


class Payloads:
    """Looks at the chain: children's payloads name their parents, and steps tell nothing."""

    deterministic = True

    def __init__(self, depth: int, width: int = 3):
        self.depth, self.width = depth, width

    def expand(self, chain, state, hints):
        told = [d.payload for d in chain[1:]]
        assert all(x.startswith(y or b"") for y, x in zip([b"", *told], told, strict=False)) and len(told) == (len(told[-1]) if told else 0)
        return [] if len(chain) > self.depth else [Delta((), payload=(told[-1] if told else b"") + bytes([65 + i])) for i in range(self.width)]


@pytest.mark.parametrize("layout", ["shared", "full"])
def test_layouts_keep_payloads_and_chains(spark, layout):
    r = engine(spark, layout=layout, keep_closed=True).run(Delta(), Incumbent(), Payloads(4), Hints())
    assert r.status == "optimal" and r.counters["solved"] == (3**5 - 1) // 2 == r.closed.distinct().count()


def test_many_children(spark):
    r = engine(spark, bundles=2, keep_closed=True, budget=RoundBudget(count=400)).run(Delta(), Incumbent(), Full(300, 1), Hints())
    assert r.counters["solved"] == 301 == r.closed.distinct().count()


def test_solver_of_a_script(tmp_path):
    """Classes that stand in the user's own script reach the tasks, and the processes within them."""
    script = tmp_path / "mine.py"
    script.write_text("""
from pyspark.sql import SparkSession
from treesearch.budget import RoundBudget
from treesearch.contract import Delta, Hints, Incumbent, solve
from treesearch.engines.cluster import ClusterEngine, slots

class Best(Incumbent):
    pass

class Bits:
    deterministic = True
    def expand(self, chain, state, hints):
        bits = [s[1] for d in chain for s in d.steps]
        state.offer(sum(b << i for i, b in enumerate(bits)), tuple(bits))
        return [Delta(((1, b, 0),), 63.0) for b in (0, 1)] if len(bits) < 6 else []

if __name__ == "__main__":
    spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").config("spark.checkpoint.dir", "file://%s").getOrCreate()
    for cores in (1, 2):
        r = solve(ClusterEngine(spark, bundles=2, cores=cores, budget=RoundBudget(count=30), warm_up_count=3), Bits(), state=Best(), sense="max")
        print("found", r.value, r.counters["solved"])
""" % tmp_path)
    env = {**os.environ, "PYTHONPATH": str(Path(__file__).resolve().parent.parent)}
    done = subprocess.run([sys.executable, str(script)], capture_output=True, text=True, timeout=300, env=env)
    assert done.stdout.count("found 63 127") == 2, done.stdout + done.stderr[-2000:]


def test_stops_and_checks(spark):
    r = engine(spark, budget=RoundBudget(count=1), probe=None, patience=2, warm_up_count=1, order="bfs").run(Delta(), Incumbent(), Full(2, 3), Hints())
    assert r.status == "optimal"
    stuck = engine(spark, budget=RoundBudget(seconds=-1e9), patience=2, warm_up_count=1).run(Delta(), Incumbent(), Full(2, 3), Hints())
    assert stuck.status == "stopped" and stuck.counters["open"] > 0 and len(stuck.rounds) == 3
    with pytest.raises(ValueError, match="barrier"):
        engine(spark, barrier=True, bundles=1000).run(Delta(), Incumbent(), Full(2, 3), Hints())
    assert engine(spark, barrier=True, bundles=2).run(Delta(), Incumbent(), Full(2, 4), Hints()).counters["solved"] == 31
    assert slots(spark) == 4 and engine(spark, bundles=None)._k() == 4


def test_measures_of_a_run(spark):
    r = engine(spark).run(Delta(), Incumbent(), Full(3, 4), Hints())
    by = {x["depth"]: x["nodes"] for x in measures.per_depth(spark, r).collect()}
    assert by == {d: 3**d for d in range(5)}
    row = measures.run_row("x", r, 3)
    assert row["bytes"] > 0 and row["gap"] == 0 and row["contention"] > 0
    assert measures.per_round(measures.timeline(spark, r)).filter("idle_s < -0.01").count() == 0


def test_steiner_on_the_cluster_and_pruned_scans(spark):
    rng = random.Random(11)
    g = Graph.from_rows([(u, v, rng.randint(90, 110)) for u in range(25) for v in range(u + 1, 25) if rng.random() < 0.2], list(range(0, 25, 4)), range(25))
    want = subset_dp(g)
    for options in ({}, {"engine_prune": True}, {"order": "best"}):
        r = engine(spark, warm_up_count=1, budget=RoundBudget(count=3), **options).run(Delta(), Incumbent(), SteinerSolver(g), Hints())
        assert r.value == want
    r = engine(spark, gap=0.9, warm_up_count=1, budget=RoundBudget(count=1)).run(Delta(), Incumbent(), SteinerSolver(g, use_reductions=False), Hints())
    assert r.value >= want


def test_baselines_agree(spark):
    rng = random.Random(2)
    items = [(i, rng.randint(20, 40), rng.randint(20, 60)) for i in range(12)]
    s = Knapsack(items, 150)
    want = SequentialEngine().run(Delta(), Incumbent(), s, Hints()).value
    for name in ("sequential", "multicore", "count_budget", "no_deadline", "dfs", "beta8", "contiguous_split"):
        assert baselines.run(name, spark, Delta(), Incumbent(), s, bundles=2).value == want, name
    r = baselines.run("static_split", spark, Delta(), Incumbent(), s, bundles=2)
    assert r.status == "optimal" and len(r.rounds) <= 2
    assert -want == knapsack_levels(spark, items, 150)[0]
    row = measures.table(spark, [measures.run_row("x", r, 2, 1.0)]).first()
    assert row["opt"] == want and row["nodes"] == r.counters["solved"]


def test_simulators_order():
    times, children = baselines.recorded_tree(Delta(), Incumbent(), Full(3, 4))
    ones = dict.fromkeys(times, 1.0)
    ideal = baselines.work_stealing_sim(ones, children, 4)
    wall, rounds = baselines.rounds_sim(ones, children, 4, budget=10)
    assert sum(ones.values()) / 4 <= ideal <= wall and rounds > 1
    assert measures.estimate_nodes(Delta(), Incumbent(), Full(3, 4), 5) == len(times)
