"""Runs the headline queries at ``$BENCH_SF_DIR`` on ``local[$BENCH_CPUS]`` and prints one JSON line.

Besides seconds a query it reports the published measures (OPT, NODES, RND, CPU, WALL, RATIO, utilisation, speedup) by
machines and cores on an unbalanced tree with an artificial node time, since the given graphs close fast, and on the graphs.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

HEADLINE = [
    "steiner_nation_opt", "steiner_brand_opt", "steiner_brand_full_opt", "steiner_region_fleet", "knapsack_fleet", "monthly_instances",
    "g_nation_edges", "g_brand_edges", "g_supplier_edges", "incumbent_merge", "stats_cube", "asof_incumbent", "word_mapreduce", "top_partners",
]


def _plain(rows: list[dict], *names: str) -> list[dict]:
    return [{x: round(r[x], 3) if isinstance(r[x], float) else r[x] for x in names} for r in rows]


def measured(spark: SparkSession, sf: str) -> dict[str, list[dict]]:
    """The published tables' measures: the graphs' run table, machines x cores, branching, deadline against own start, open instances, layouts."""
    from treesearch import experiments as e
    from treesearch import instances
    from treesearch.budget import RoundBudget
    from treesearch.problems.steiner import SteinerSolver

    parts = {
        "scaling": lambda: _plain(e.cores(spark), "name", "nodes", "rnd", "cpu_s", "wall_s", "ratio", "utilisation", "speedup", "contention", "cpu_growth"),
        "run_table": lambda: _plain(e.run_table(spark, sf), "name", "opt", "nodes", "rnd", "cpu_s", "wall_s", "ratio", "height", "s_per_node"),
        "branching": lambda: _plain(e.branching(spark, SteinerSolver(instances.steiner(spark, sf, "supplier", 4, 12)), budget=RoundBudget(count=6), warm_up_count=2), "beta", "opt", "nodes", "rnd", "dry", "busy_share", "idle_s"),
        "deadline": lambda: _plain(e.deadlines(spark), "name", "nodes", "rnd", "wall_s", "longest_round_s", "utilisation"),
        "open": lambda: _plain(e.open_instances(spark, sf, nodes=20, most_rounds=3), "name", "epsilon", "known", "opt", "lower", "gap", "gain", "nodes", "status"),
        "layouts": lambda: e.layout_rows(spark, sf),
    }
    out = {}
    for name, run in parts.items():
        try:
            out[name] = run()
        except Exception as x:  # noqa: BLE001  a bench goes on and says what failed
            out[name] = [{"failed": str(x).split("\n")[0][:200]}]
    return out


def main() -> None:
    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from treesearch import registry

    queries = registry.load()[0]
    spark.range(1000).selectExpr("sum(id)").collect()
    took, failed = {}, {}
    for name in HEADLINE:
        t = time.perf_counter()
        try:
            queries[name](spark, sf).write.format("noop").mode("overwrite").save()
            took[name] = round(time.perf_counter() - t, 3)
        except Exception as e:  # noqa: BLE001  a bench goes on and says what failed
            failed[name] = str(e).split("\n")[0][:200]
    line = {"metric": "headline_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf, "failed": failed} | measured(spark, sf)
    print(json.dumps(line))
    sys.stdout.flush()
    spark.stop()


if __name__ == "__main__":
    main()
