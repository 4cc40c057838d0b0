"""Rounds on the cluster: read the frontier, one task for each bundle, expand under a budget, deal anew, commit."""

from __future__ import annotations

import math
import pickle
import random
import time
import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field, replace
from typing import Any

import pyarrow as pa
from pyspark import TaskContext, cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treesearch import balance, bundle, counters, order as orders
from treesearch.budget import Elapsed, RoundBudget, Unlimited
from treesearch.codec import ROOT
from treesearch.contract import Delta, Hints, RunResult
from treesearch.engines import multicore
from treesearch.store import FRONTIER, RoundStore, temporary_dir
from treesearch.tree import Node, explore

#: States and counters that the driver folds are a row for each task and have to stay small.
MOST_STATE_BYTES = 64 << 20


def slots(spark: SparkSession) -> int:
    """Tasks that the executors alive now can run at once."""
    sc = spark.sparkContext._jsc.sc()
    return max(1, sc.maxNumConcurrentTasks(sc.resourceProfileManager().defaultResourceProfile()))


#: Sums of position digests are kept below this, so that they stay whole numbers in the counters of up to 8,192 tasks.
MARKS = 1 << 40


def marks_of(nodes: list[Node]) -> int:
    """A digest of a set of positions, in any order: what a round leaves open the next one has to meet."""
    return sum(zlib.crc32(x.path) for x in nodes) % MARKS


@dataclass
class ClusterEngine:
    """``bundles`` None: as many as there are task slots, judged anew in each round.

    ``window``: leaves that a task holds at most; the rest of its input passes through. ``cores`` above 1
    runs the multi-core loop inside each task (the nested engine), in processes or (``core_mode``) threads;
    ``profile`` reserves the cores. ``warm_up_workers``: processes of the driver that share the warm-up.
    ``tripwire``: a round that did not meet exactly the nodes that the one before left open ends the search with an error.
    ``patience``: rounds in a row that expand nothing, after which the search stops. ``keep_closed``: the result names
    all expanded nodes, as a frame. ``probe`` is called in a task before it works, for tests of failures.
    """

    spark: SparkSession
    bundles: int | None = None
    budget: RoundBudget = field(default_factory=lambda: RoundBudget(seconds=20.0))
    order: str = "hybrid"
    tau: float = 2000
    tau_scope: str = "task"
    beta: tuple[int, int] = (2, 8)
    layout: str = "shared"
    route_mode: str = "random"
    route_unit: str = "leaf"
    warm_up_open: int = 64
    warm_up_seconds: float = 2.0
    warm_up_count: int | None = None
    warm_up_workers: int = 1
    window: int = 200_000
    max_rounds: int = 10_000
    max_seconds: float = math.inf
    gap: float | None = None
    engine_prune: bool = False
    cores: int = 1
    core_mode: str = "process"
    profile: Any = None
    patience: int = 24
    tripwire: bool = True
    inner_fraction: float = 1 / 8
    barrier: bool = False
    static: bool = False
    keep_closed: bool = False
    root_dir: str | None = None
    keep_rounds: int = 2
    report: Callable[[dict], None] | None = None
    probe: Callable[[int, int], None] | None = None

    def run(self, root: Delta, state: Any, solver: Any, hints: Hints | None = None) -> RunResult:
        began, hints = time.perf_counter(), hints or Hints()
        store = self._store()
        if store.latest() is not None:
            raise ValueError("the folder holds a search; use resume")
        closed: set | None = set() if self.keep_closed else None
        leaves, count = self._warm_up([Node(ROOT, None, root)], state, solver, hints, closed)
        k = self._k()
        routes = balance.assign_routes(len(leaves), k, hints.seed) if leaves else []
        rows = [r for b in bundle.emit(leaves, routes, self.layout) for r in b.to_pylist()]
        rows += [bundle.state_row(state), bundle.stat_row(count)]
        store.write(self.spark.createDataFrame(pa.Table.from_pylist(rows, schema=bundle.ROWS), FRONTIER), 0)
        store.commit(0, self._summary(0, k, len(leaves), count, count, state, time.perf_counter() - began, store.bytes(0), marks_of(leaves)))
        return self._loop(store, state, solver, hints, began, closed)

    def resume(self, state: Any, solver: Any, hints: Hints | None = None) -> RunResult:
        """Goes on from the newest committed round in ``root_dir``."""
        return self._loop(self._store(), state, solver, hints or Hints(), time.perf_counter(), None)

    def _store(self) -> RoundStore:
        root = self.root_dir or (temporary_dir(self.spark, "search") if self.keep_closed else None)  # read after the search
        return RoundStore(self.spark, root, 1 << 30 if self.keep_closed else self.keep_rounds)

    def _k(self) -> int:
        k = self.bundles or max(1, slots(self.spark) // self.cores)
        if self.barrier and k * self.cores > slots(self.spark):
            raise ValueError(f"a barrier needs all {k} tasks of {self.cores} cores at once; there are {slots(self.spark)} slots")
        return k

    def _transform(self, store: RoundStore, dealt: DataFrame, task: _Task, n: int) -> None:
        """A round's output is made once and stored before anything reads it."""
        store.write(dealt.mapInArrow(task, FRONTIER, barrier=self.barrier, profile=self.profile), n)

    def _warm_up(self, leaves, state, solver, hints, closed):
        spent = RoundBudget(count=self.warm_up_count).for_round(0).open() if self.warm_up_count is not None else Elapsed(self.warm_up_seconds).open()
        if self.warm_up_workers > 1:
            return multicore.loop(leaves, state, solver, replace(hints, branching=self.beta[1]), spent, self.warm_up_workers, lambda: Elapsed(0.2), "bfs", closed=closed, seed=hints.seed, target_open=self.warm_up_open)
        return explore(leaves, orders.make("bfs"), state, solver, replace(hints, branching=self.beta[1]), spent, 0, closed, target_open=self.warm_up_open)

    @staticmethod
    def _summary(n, k, open_, count, total, state, wall, size, marks) -> dict:
        return {"round": n, "k": k, "open": open_, "counters": count, "total": total, "state": state.dump().decode("latin-1"), "wall_s": wall, "bytes": size, "marks": marks}

    def _loop(self, store: RoundStore, state: Any, solver: Any, hints: Hints, began: float, closed: set | None) -> RunResult:
        n = store.latest()
        if n is None:
            raise ValueError("no committed round")
        last = store.summary(n)
        state.absorb(type(state).load(last["state"].encode("latin-1")))
        rounds, total, scale, first = [last], dict(last["total"]), 1.0, n
        shared = self.spark.sparkContext.broadcast(cloudpickle.dumps(solver))  # by value, if its class stands in the user's script
        idle = 0
        status = "optimal" if not hints.epsilon else "certified"
        while last["open"]:
            if n - first >= self.max_rounds or time.perf_counter() - began > self.max_seconds:
                status = "stopped"
                break
            if self.gap is not None and self._gap(store, n, state) <= self.gap:
                status = "certified"
                break
            start = time.time()
            k = self._k()
            beta = balance.adapt_beta(last["open"], k, *self.beta)
            task = _Task(shared, state.dump(), type(state), replace(hints, branching=beta), Unlimited() if self.static else self.budget.for_round(start, scale), n + 1, k, hints.seed, self)
            frame = store.read(n, ["open", "anc"])
            if self.engine_prune:
                frame = frame.filter((F.col("kind") == "anc") | (F.col("lb") < state.value))
            dealt = frame.withColumn("route", F.col("route") % k).repartitionById(k, F.col("route")).sortWithinPartitions("instance_id", "path", "kind")
            self._transform(store, dealt, task, n + 1)
            n += 1
            size = store.bytes(n, "state")
            if size > MOST_STATE_BYTES:
                raise ValueError(f"the states of {k} tasks take {size} bytes; keep solutions outside of the state")
            got = store.read(n, ["state", "stat"]).select("kind", "state", "counters").collect()  # a state and a stat row for each task
            for r in got:
                if r["kind"] == "state":
                    state.absorb(type(state).load(bytes(r["state"])))
            stats = [r["counters"] for r in got if r["kind"] == "stat"]
            count = counters.total(stats)
            open_, met, marks = int(count.pop("left", 0)), int(count.pop("met", 0)) % MARKS, int(count.pop("marks", 0)) % MARKS
            if self.tripwire and last.get("marks") is not None and met != last["marks"] and not self.engine_prune:
                raise RuntimeError(f"round {n} did not meet the nodes that round {n - 1} left: some were lost or doubled")
            counters.merge(total, count)
            idle = 0 if count.get("solved") else idle + 1
            if idle:
                scale *= 2  # nobody came to expand a node: give more
            last = self._summary(n, k, open_, count, total, state, time.time() - start, store.bytes(n), marks)
            last["tasks"] = [{x: s.get(x) for x in ("solved", "solve_s", "total_s", "ran_dry", "t_start", "t_end", "attempt", "route", "left")} for s in stats]
            store.commit(n, {**last, "tasks": None})
            rounds.append(last)
            if self.report:
                self.report(last)
            if self.static or (idle >= self.patience and open_):
                status = status if not open_ else "stopped"
                break
        total |= {"open": last["open"], "wall_s": time.perf_counter() - began, "rounds": n}
        if last["open"] and hasattr(state, "value"):
            total["gap"] = self._gap(store, n, state)
        elif hasattr(state, "value"):
            total["gap"] = hints.epsilon
        result = RunResult(state, status, total, rounds, None if closed is None else self._closed(store, first, n, closed))
        if self.root_dir is None and closed is None:
            store.drop()
        return result

    def _closed(self, store: RoundStore, first: int, last: int, warm: set) -> DataFrame:
        """``path`` of each expansion: those of the warm-up, which are few, and those that tasks wrote."""
        out = self.spark.createDataFrame(pa.table({"path": pa.array(sorted(warm), pa.binary())}))
        for n in range(first + 1, last + 1):
            out = out.unionByName(store.read(n, ["closed"]).select("path"))
        return out

    @staticmethod
    def _gap(store: RoundStore, n: int, state: Any) -> float:
        from treesearch.bounds import global_gap

        return global_gap(store.read(n, ["open"]), state.value)


class _Task:
    """What a task does with its bundle."""

    def __init__(self, solver, state: bytes, state_type: type, hints: Hints, budget: Any, n: int, k: int, seed: int, engine: ClusterEngine):
        self.solver, self.state, self.state_type, self.hints, self.budget, self.n, self.k, self.seed = solver, state, state_type, hints, budget, n, k, seed
        e = engine
        self.order, self.layout, self.route_mode, self.route_unit, self.window = (e.order, e.tau, e.cores, e.tau_scope), e.layout, e.route_mode, e.route_unit, e.window
        self.cores, self.core_mode, self.inner_fraction, self.keep_closed, self.probe = e.cores, e.core_mode, e.inner_fraction, e.keep_closed, e.probe
        self.seconds = getattr(budget, "seconds", None)

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        context = TaskContext.get()
        route, attempt = context.partitionId(), context.attemptNumber()
        t_start, spent = time.time(), self.budget.open()
        if self.probe:
            self.probe(route, attempt)
        state, solver = self.state_type.load(self.state), pickle.loads(self.solver.value)
        met = 0

        def read() -> Iterator[Node]:
            nonlocal met
            for node in bundle.merge_stream(batches):
                met = (met + zlib.crc32(node.path)) % MARKS
                yield node

        nodes = read()
        held: list[Node] = []
        for node in nodes:
            held.append(node)
            if len(held) >= self.window:
                break
        closed: set | None = set() if self.keep_closed else None
        seed = (self.seed * 1_000_003 + self.n) * 1_000_003 + route  # not the attempt: a counted budget gives the same again
        hints = replace(self.hints, seed=seed)
        if self.cores > 1:
            inner = (lambda: Elapsed(max(0.05, self.seconds * self.inner_fraction))) if self.seconds else Unlimited
            left, count = multicore.loop(held, state, solver, hints, spent, self.cores, inner, self.order[0], self.order[1], self.core_mode, self.n, closed, seed)
        else:
            left, count = explore(held, orders.make(*self.order), state, solver, hints, spent, self.n, closed)
        passed, marks = 0, marks_of(left)
        yield from self._deal(left, seed)
        while True:  # beyond the window: dealt anew without work, a window at a time
            more = [x for _, x in zip(range(self.window), nodes, strict=False)]
            if not more:
                break
            passed += len(more)
            marks = (marks + marks_of(more)) % MARKS
            yield from self._deal(more, seed + passed)
        count |= {"left": len(left) + passed, "met": met, "marks": marks, "passed": passed, "t_start": t_start, "t_end": time.time(), "attempt": attempt, "route": route}
        count.pop("ran_dry_s", None)
        rows = [bundle.state_row(state), bundle.stat_row(count)]
        if closed:
            rows += [{**dict.fromkeys(bundle.ROWS.names), "kind": "closed", "path": p} for p in sorted(closed)]
        yield bundle.batch(rows)

    def _deal(self, leaves: list[Node], seed: int) -> Iterator[pa.RecordBatch]:
        if not leaves:
            return
        if self.route_mode == "random" and self.route_unit == "leaf":
            random.Random(seed).shuffle(leaves)
        units = [x.parent.path if x.parent is not None else x.path for x in leaves] if self.route_unit == "siblings" else None
        yield from bundle.emit(leaves, balance.assign_routes(len(leaves), self.k, seed, self.route_mode, units), self.layout)
