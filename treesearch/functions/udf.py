"""User-defined functions: the cost of a tree, children of a subproblem, and a whole search from SQL."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.types import Row

from treesearch.contract import Delta, Hints, Incumbent
from treesearch.engines.sequential import SequentialEngine
from treesearch.problems.steiner import Graph, SteinerSolver


@F.pandas_udf(T.LongType())
def tree_cost(costs: pd.Series) -> pd.Series:
    """The cost of each list of edge costs."""
    return costs.map(lambda c: int(sum(c)))


class ExpandKnapsack:
    """Children of a node of a knapsack: ``expand_knapsack(level, weight, value, item_weight, item_value, capacity)``."""

    def eval(self, level: int, weight: int, value: int, item_weight: int, item_value: int, capacity: int) -> Iterator[tuple]:
        if weight + item_weight <= capacity:
            yield level + 1, weight + item_weight, value + item_value, True
        yield level + 1, weight, value, False


class SolveSteiner:
    """``SELECT * FROM solve_steiner(TABLE(edges) WITH SINGLE PARTITION)``: rows ``u, v, w, t`` (is u a terminal, is v one); one instance, which has to fit one task."""

    def __init__(self):
        self.edges: list[tuple[int, int, int]] = []
        self.terminals: set[int] = set()

    def eval(self, row: Row) -> None:
        self.edges.append((row["u"], row["v"], row["w"]))
        self.terminals |= {row[k] for k, t in (("u", row["tu"]), ("v", row["tv"])) if t}

    def terminate(self) -> Iterator[tuple]:
        g = Graph.from_rows(self.edges, self.terminals)
        r = SequentialEngine("bfs").run(Delta(), Incumbent(), SteinerSolver(g), Hints())
        yield int(r.value), int(r.counters["solved"])


def register(spark: SparkSession) -> None:
    spark.udtf.register("expand_knapsack", F.udtf(ExpandKnapsack, returnType="level int, weight long, value long, taken boolean"))
    spark.udtf.register("solve_steiner", F.udtf(SolveSteiner, returnType="opt long, nodes long"))
    spark.udf.register("tree_cost", tree_cost)
