"""Many small instances, each searched as a whole within one group; what goes beyond the node cap is handed to the caller."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame

from treesearch.budget import Count
from treesearch.contract import Hints
from treesearch.engines.sequential import SequentialEngine


def run_fleet(instances: DataFrame, key: str, build: Callable[[pd.DataFrame], tuple[Any, Any, Any]], node_cap: int | None = 100_000, order: str = "dfs", hints: Hints | None = None) -> DataFrame:
    """``key, opt, nodes, status`` for each group of ``instances``.

    ``build(rows) -> (root, state, solver)``. One shuffle by key; instances are independent, so groups are
    small by nature. Status ``stopped`` marks an instance above the cap, which the cluster engine can finish;
    with no cap every instance is searched to its end.
    """
    kind = dict(instances.dtypes)[key]
    hints = hints or Hints()

    def solve(rows: pd.DataFrame) -> pd.DataFrame:
        root, state, solver = build(rows)
        r = SequentialEngine(order, budget=None if node_cap is None else Count(node_cap)).run(root, state, solver, hints)
        return pd.DataFrame({key: [rows[key].iloc[0]], "opt": [float(r.state.value)], "nodes": [int(r.counters["solved"])], "status": [r.status]})

    return instances.groupBy(key).applyInPandas(solve, f"{key} {kind}, opt double, nodes long, status string")


def run_array_fleet(instances: DataFrame, key: str, columns: list[str], build: Callable[[dict], tuple[Any, Any, Any]], node_cap: int | None = 100_000, order: str = "dfs", hints: Hints | None = None) -> DataFrame:
    """As :func:`run_fleet` for instances that are one row each (arrays in ``columns``): no shuffle at all."""
    import pyarrow as pa

    kind = dict(instances.dtypes)[key]
    hints = hints or Hints()

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keys, out = b.column(0), []
            for i in range(b.num_rows):  # an instance at a time: as Python objects they are many times as large
                r = b.slice(i, 1).to_pylist()[0]
                root, state, solver = build(r)
                x = SequentialEngine(order, budget=None if node_cap is None else Count(node_cap)).run(root, state, solver, hints)
                out.append((float(x.state.value), int(x.counters["solved"]), x.status))
            yield pa.RecordBatch.from_arrays([keys, pa.array([x[0] for x in out], pa.float64()), pa.array([x[1] for x in out], pa.int64()), pa.array([x[2] for x in out], pa.string())], names=[key, "opt", "nodes", "status"])

    return instances.select(key, *columns).mapInArrow(solve, f"{key} {kind}, opt double, nodes long, status string")
