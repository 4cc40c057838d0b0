"""The experiment workloads on instances from the given tables, as registered queries with exact SQL twins.

Registered runs use counted budgets, so that nothing depends on a clock.
"""

from __future__ import annotations

import math
import random

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from treesearch import instances
from treesearch.budget import RoundBudget
from treesearch.contract import Delta, Hints, Incumbent
from treesearch.engines.cluster import ClusterEngine
from treesearch.engines.fleet import run_array_fleet, run_fleet
from treesearch.engines.multicore import MulticoreEngine
from treesearch.engines.nested import NestedEngine
from treesearch.engines.relational import knapsack_levels
from treesearch.engines.sequential import SequentialEngine
from treesearch.instances import brand_number, table
from treesearch.measures import same_nodes
from treesearch.oracles.steiner import dp_ctes, graph_ctes, optimum, optimum_only
from treesearch.problems.small import Assignment, Clique, Cover, Knapsack, Routing, Sudoku
from treesearch.problems.steiner import Graph, SteinerSolver, check_tree
from treesearch.registry import query
from treesearch.store import shared_dir


def cluster(spark: SparkSession, **options) -> ClusterEngine:
    """The engine as the registered queries run it: four bundles, 40 expansions each a round, a short warm-up."""
    given = {"bundles": 4, "budget": RoundBudget(count=40), "warm_up_open": 8, "warm_up_count": 16, "beta": (2, 4)} | options
    return ClusterEngine(spark, **given)


def rows(spark: SparkSession, data: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(pd.DataFrame(data, columns=[c.split()[0] for c in schema.split(",")]), schema)


def solve(spark: SparkSession, g: Graph, **options):
    return cluster(spark, **options).run(Delta(), Incumbent(), SteinerSolver(g), Hints(seed=1))


for _key, _kind, _top, _t in (("nation", "nation", 4, 5), ("brand", "brand", 4, 6), ("brand_full", "brand", None, 8), ("supplier", "supplier", 4, 12)):

    def _opt(spark: SparkSession, sf_dir: str, kind: str = _kind, top: int | None = _top, t: int = _t) -> DataFrame:
        g = instances.steiner(spark, sf_dir, kind, top, t)
        r = solve(spark, g)
        return rows(spark, [(len(g.names), len(g.edges), len(g.terminals), int(r.value))], "n_vertices long, n_edges long, n_terminals long, opt long")

    query(optimum(_kind, _top, _t), f"steiner_{_key}_opt")(_opt)


@query("SELECT TRUE AS connected, TRUE AS acyclic, TRUE AS covers, opt AS cost FROM (" + optimum_only("supplier", 4, 12) + ")")
def steiner_supplier_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Is what the search returns a tree over the terminals, at the optimal cost?"""
    g = instances.steiner(spark, sf_dir, "supplier", 4, 12)
    r = solve(spark, g)
    at = {k: i for i, k in enumerate(g.names)}
    tree = [(min(at[u], at[v]), max(at[u], at[v]), w) for u, v, w in r.state.solution]
    c = check_tree(g, tree)
    return rows(spark, [(c["connected"], c["acyclic"], c["covers"] and c["cost"], sum(w for _, _, w in tree))], "connected boolean, acyclic boolean, covers boolean, cost long")


def _region_sql() -> str:
    out = []
    for r in range(5):
        term = f"SELECT n_nationkey AS i, n_nationkey AS v FROM nation WHERE n_regionkey = (SELECT r_regionkey FROM region ORDER BY 1 LIMIT 1 OFFSET {r}) ORDER BY 1 LIMIT 4"
        out.append(f"SELECT (SELECT r_regionkey FROM region ORDER BY 1 LIMIT 1 OFFSET {r}) AS r_regionkey, opt FROM (WITH {graph_ctes('nation', 6, 5, term)}, {dp_ctes(4)} SELECT CAST(opt AS BIGINT) AS opt FROM best)")
    return " UNION ALL ".join(out)


@query(_region_sql())
def steiner_region_fleet(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One instance for each region on the same graph, costs by its own terminals: the many-instance engine."""
    pairs = instances.top_partners(instances.nation_pairs(spark, sf_dir), 6)
    n = table(spark, sf_dir, "nation")
    t = n.withColumn("i", F.row_number().over(W.partitionBy("n_regionkey").orderBy("n_nationkey"))).filter("i <= 4")
    ends = t.groupBy(F.col("n_regionkey").alias("r_regionkey")).agg(F.collect_list(F.col("n_nationkey").cast("long")).alias("ts"))
    inside = lambda c: F.array_contains("ts", F.col(c)).cast("int")
    fleet = pairs.crossJoin(F.broadcast(ends)).select("r_regionkey", F.col("a").alias("u"), F.col("b").alias("v"), (100 * (1 + inside("a") + inside("b")) + F.col("n") % 11 - 5).cast("long").alias("w"), "ts")

    def build(pdf: pd.DataFrame):
        g = Graph.from_rows(zip(pdf.u, pdf.v, pdf.w, strict=True), pdf.ts.iloc[0])
        return Delta(), Incumbent(), SteinerSolver(g)

    return run_fleet(fleet, "r_regionkey", build, node_cap=None).select("r_regionkey", F.col("opt").cast("long").alias("opt"))


_SUPPLIER_OPT = optimum_only("supplier", 4, 12)


def _supplier(spark: SparkSession, sf_dir: str) -> Graph:
    return instances.steiner(spark, sf_dir, "supplier", 4, 12)


@query(f"WITH o AS ({_SUPPLIER_OPT}) SELECT e AS engine, opt FROM o, (VALUES ('sequential'), ('multicore'), ('cluster'), ('nested')) AS v(e)")
def engine_agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = _supplier(spark, sf_dir)
    s, h = SteinerSolver(g), Hints(seed=3)
    found = {
        "sequential": SequentialEngine("hybrid", 20).run(Delta(), Incumbent(), s, h),
        "multicore": MulticoreEngine(4, 0.2).run(Delta(), Incumbent(), s, h),
        "cluster": cluster(spark).run(Delta(), Incumbent(), s, h),
        "nested": NestedEngine(spark, 2, 2, budget=RoundBudget(count=40), warm_up_open=4, warm_up_count=8).run(Delta(), Incumbent(), s, h),
    }
    return rows(spark, [(k, int(r.value)) for k, r in found.items()], "engine string, opt long")


@query(f"WITH o AS ({_SUPPLIER_OPT}) SELECT c AS config, opt, TRUE AS same_nodes FROM o, (VALUES ('k1'), ('k2'), ('k4'), ('k2c2')) AS v(c)")
def scaling_node_invariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With the optimum given, a fixed branching factor and breadth first, every number of bundles and cores closes the same nodes."""
    g = _supplier(spark, sf_dir)
    s, h = SteinerSolver(g), Hints(branching=2)
    opt = SequentialEngine("bfs").run(Delta(), Incumbent(), s, h).value
    want = spark.createDataFrame([(bytearray(p),) for p in SequentialEngine("bfs", keep_closed=True).run(Delta(), Incumbent(opt), s, h).closed], "path binary")
    out = []
    for name, k, c in (("k1", 1, 1), ("k2", 2, 1), ("k4", 4, 1), ("k2c2", 2, 2)):
        r = cluster(spark, bundles=k, cores=c, beta=(2, 2), order="bfs", keep_closed=True, warm_up_count=1).run(Delta(), Incumbent(opt), s, h)
        out.append((name, int(r.value), same_nodes(r.closed, want, s)))
    return rows(spark, out, "config string, opt long, same_nodes boolean")


@query(f"SELECT opt, TRUE AS given_needs_no_more FROM ({_SUPPLIER_OPT})")
def incumbent_effect(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes with the optimum given against none given."""
    s, h = SteinerSolver(_supplier(spark, sf_dir)), Hints()
    free = SequentialEngine("bfs").run(Delta(), Incumbent(), s, h)
    given = SequentialEngine("bfs").run(Delta(), Incumbent(free.value), s, h)
    return rows(spark, [(int(given.value), given.counters["solved"] <= free.counters["solved"])], "opt long, given_needs_no_more boolean")


def _sweep(name: str, values: list, run) -> None:
    listed = ", ".join(f"('{v}')" for v in values)

    def f(spark: SparkSession, sf_dir: str) -> DataFrame:
        s = SteinerSolver(_supplier(spark, sf_dir))
        return rows(spark, [(str(v), int(run(spark, s, v).value)) for v in values], "setting string, opt long")

    query(f"SELECT x AS setting, opt FROM ({_SUPPLIER_OPT}), (VALUES {listed}) AS v(x)", name)(f)


_sweep("beta_sweep_opt", [2, 4, 8], lambda spark, s, b: cluster(spark, beta=(b, b)).run(Delta(), Incumbent(), s, Hints(branching=b)))
_sweep("tau_sweep_opt", [0, 10, 2000, 10000], lambda spark, s, tau: SequentialEngine("hybrid", tau).run(Delta(), Incumbent(), s, Hints()))
_sweep("budget_sweep_opt", [1, 4, 16], lambda spark, s, m: cluster(spark, budget=RoundBudget(count=m), warm_up_count=2).run(Delta(), Incumbent(), s, Hints()))
_sweep("order_sweep_opt", ["bfs", "dfs", "hybrid", "best"], lambda spark, s, o: SequentialEngine(o, 10).run(Delta(), Incumbent(), s, Hints()))
_sweep("layout_sweep_opt", ["shared", "full"], lambda spark, s, x: cluster(spark, layout=x, warm_up_count=2).run(Delta(), Incumbent(), s, Hints()))


@query(f"SELECT CAST(e AS DOUBLE) AS epsilon, opt, TRUE AS opt_le_u, TRUE AS certificate_holds FROM ({_SUPPLIER_OPT}), (VALUES (0.01), (0.02), (0.05), (0.1)) AS v(e)")
def epsilon_certificate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Searches with a tolerance: the optimum lies between (1 - epsilon) U and U."""
    s = SteinerSolver(_supplier(spark, sf_dir))
    opt = SequentialEngine("bfs").run(Delta(), Incumbent(), s, Hints()).value
    out = []
    for e in (0.01, 0.02, 0.05, 0.1):
        u = SequentialEngine("bfs").run(Delta(), Incumbent(), s, Hints(epsilon=e)).value
        out.append((e, int(opt), opt <= u, (1 - e) * u <= opt))
    return rows(spark, out, "epsilon double, opt long, opt_le_u boolean, certificate_holds boolean")


@query(f"SELECT opt, TRUE AS resumed FROM ({_SUPPLIER_OPT})")
def resume_opt(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stopped after one small round, then continued by another engine from the newest committed round."""
    s, folder = SteinerSolver(_supplier(spark, sf_dir)), shared_dir(spark)
    first = cluster(spark, root_dir=folder, max_rounds=1, budget=RoundBudget(count=1), warm_up_count=1, bundles=2).run(Delta(), Incumbent(), s, Hints())
    again = cluster(spark, root_dir=folder, bundles=3).resume(Incumbent(), s, Hints())
    return rows(spark, [(int(again.value), again.status == "optimal" and again.value <= first.value and again.counters["solved"] >= first.counters["solved"])], "opt long, resumed boolean")


@query("SELECT p AS problem, TRUE AS conserved FROM (VALUES ('steiner'), ('knapsack')) AS v(p)")
def counters_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """1 + created = solved + open after a stopped search of each kind."""
    out = []
    for name, solver in (("steiner", SteinerSolver(_supplier(spark, sf_dir))), ("knapsack", Knapsack(*_first_parts(spark, sf_dir)))):
        c = cluster(spark, max_rounds=2, budget=RoundBudget(count=2), warm_up_count=2).run(Delta(), Incumbent(), solver, Hints()).counters
        out.append((name, 1 + c["created"] == c["solved"] + c["open"]))
    return rows(spark, out, "problem string, conserved boolean")


def _first_parts(spark: SparkSession, sf_dir: str) -> tuple[list[tuple[int, int, int]], int]:
    got = table(spark, sf_dir, "part").orderBy("p_partkey").limit(16).select("p_partkey", F.col("p_size").cast("long").alias("w"), F.floor("p_retailprice").cast("long").alias("v")).collect()  # the instance: 16 items
    items = [(r["p_partkey"], r["w"], r["v"]) for r in got]
    return items, sum(w for _, w, _ in items) // 2


_KNAPSACK = """WITH i AS (SELECT row_number() OVER (ORDER BY p_partkey) - 1 AS i, CAST(p_size AS BIGINT) AS w, CAST(floor(p_retailprice) AS BIGINT) AS v FROM (SELECT * FROM part ORDER BY p_partkey LIMIT 16)),
    m AS (SELECT r.m, sum(w) AS w, sum(v) AS v FROM range(65536) AS r(m), i WHERE r.m & (1::BIGINT << i.i) <> 0 GROUP BY 1)
    SELECT CAST(max(v) AS BIGINT) AS opt FROM m WHERE w <= (SELECT sum(w) // 2 FROM i)"""


@query(f"SELECT e AS engine, opt FROM ({_KNAPSACK}), (VALUES ('relational'), ('cluster'), ('sequential')) AS v(e)")
def knapsack_opt(spark: SparkSession, sf_dir: str) -> DataFrame:
    items, capacity = _first_parts(spark, sf_dir)
    s = Knapsack(items, capacity)
    out = [
        ("relational", knapsack_levels(spark, items, capacity)[0]),
        ("cluster", -int(cluster(spark, budget=RoundBudget(count=5000)).run(Delta(), Incumbent(), s, Hints()).value)),
        ("sequential", -int(SequentialEngine("best").run(Delta(), Incumbent(), s, Hints()).value)),
    ]
    return rows(spark, out, "engine string, opt long")


def _mask_sql(source: str, key: str, n: int) -> str:
    return f"""WITH i AS ({source}), c AS (SELECT {key}, CAST(sum(w) AS BIGINT) // 2 AS cap FROM i GROUP BY 1),
        m AS (SELECT i.{key}, r.m, sum(w) AS w, sum(v) AS v FROM i, range({2**n}) AS r(m) WHERE r.m & (1::BIGINT << i.i) <> 0 GROUP BY 1, 2)
        SELECT c.{key}, CAST(coalesce(max(v), 0) AS BIGINT) AS opt FROM c LEFT JOIN m ON c.{key} = m.{key} AND m.w <= c.cap GROUP BY 1"""


def _knapsack_of(row: dict):
    items = [(x["k"], x["w"], x["v"]) for x in row["items"]]
    return Delta(), Incumbent(), Knapsack(items, sum(w for _, w, _ in items) // 2)


#: Cells of the table that finishes a knapsack over a whole group.
WHOLE_TABLE = 1 << 26


def _whole_knapsack_of(row: dict):
    root, state, problem = _knapsack_of(row)
    problem.table = WHOLE_TABLE
    return root, state, problem


def _fleet_opt(items: DataFrame, key: str, build=_knapsack_of) -> DataFrame:
    """``items(key, k, w, v)``: an instance is one row, solved in a batch of rows. A solver holds its instance, so instances fit a task by nature."""
    item = F.struct(*[F.col(c).cast("long").alias(c) for c in ("k", "w", "v")])
    packed = items.groupBy(key).agg(F.array_sort(F.collect_list(item)).alias("items"))
    return run_array_fleet(packed, key, ["items"], build, node_cap=None).select(key, (-F.col("opt")).cast("long").alias("opt"))


@query(
    _mask_sql(
        """SELECT * FROM (SELECT date_trunc('month', o_orderdate) AS month, row_number() OVER (PARTITION BY date_trunc('month', o_orderdate) ORDER BY o_orderkey) - 1 AS i,
           CAST(floor(o_totalprice / 1000) AS BIGINT) + 1 AS w, o_orderkey % 97 + 1 AS v FROM orders) WHERE i < 10""", "month", 10
    ).replace("c.month,", "CAST(c.month AS TIMESTAMP) AS month,")
)
def monthly_instances(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A knapsack for each month: its ten first orders, half of their weight as capacity."""
    month = F.date_trunc("month", "o_orderdate").cast("timestamp_ntz")
    o = table(spark, sf_dir, "orders").withColumn("month", month)
    o = o.withColumn("i", F.row_number().over(W.partitionBy("month").orderBy("o_orderkey"))).filter("i <= 10")
    return _fleet_opt(o.select("month", F.col("o_orderkey").alias("k"), (F.floor(F.col("o_totalprice") / 1000) + 1).alias("w"), (F.col("o_orderkey") % 97 + 1).alias("v")), "month")


@query(
    _mask_sql(
        """SELECT o_custkey, i, coalesce(n, 1) AS w, v FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) - 1 AS i, CAST(floor(o_totalprice) AS BIGINT) AS v FROM orders) AS o
           LEFT JOIN (SELECT l_orderkey, count(DISTINCT l_linenumber) AS n FROM lineitem GROUP BY 1) AS l ON l.l_orderkey = o.o_orderkey WHERE i < 10""", "o_custkey", 10
    )
)
def knapsack_fleet(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A knapsack for each customer: its ten lowest orders; weight = line numbers, value = whole price."""
    o = table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", F.floor("o_totalprice").alias("v"))
    o = o.withColumn("i", F.row_number().over(W.partitionBy("o_custkey").orderBy("o_orderkey"))).filter("i <= 10")
    n = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count_distinct("l_linenumber").alias("n"))
    o = o.join(n, o.o_orderkey == n.l_orderkey, "left")
    return _fleet_opt(o.select("o_custkey", F.col("o_orderkey").alias("k"), F.coalesce("n", F.lit(1)).alias("w"), "v"), "o_custkey")


def _weight_sql(items: str, key: str) -> str:
    """The optimum of each group's knapsack over all its items, by the best value for each weight; ``items``: k, o, w, v."""
    return f"""WITH RECURSIVE i AS (SELECT k, row_number() OVER (PARTITION BY k ORDER BY o) AS i, CAST(w AS BIGINT) AS w, CAST(v AS BIGINT) AS v FROM ({items})),
        c AS MATERIALIZED (SELECT k, CAST(sum(w) AS BIGINT) // 2 AS cap, max(i) AS n FROM i GROUP BY 1),
        d AS (SELECT k, CAST(0 AS BIGINT) AS i, CAST(0 AS BIGINT) AS w, CAST(0 AS BIGINT) AS v FROM c
              UNION ALL SELECT k, i, w, max(v) FROM (SELECT d.k, i.i, d.w + t * i.w AS w, d.v + t * i.v AS v FROM d JOIN i ON i.k = d.k AND i.i = d.i + 1 JOIN c ON c.k = d.k CROSS JOIN (VALUES (0), (1)) AS x(t) WHERE d.w + t * i.w <= c.cap) GROUP BY 1, 2, 3)
        SELECT d.k AS {key}, max(v) AS opt FROM d JOIN c ON c.k = d.k AND c.n = d.i GROUP BY 1"""


@query(_weight_sql("SELECT CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS k, o_orderkey AS o, floor(o_totalprice / 20000) + 1 AS w, o_orderkey % 97 + 1 AS v FROM orders", "month"))
def monthly_knapsack_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A knapsack for each month over all its orders, half of their weight as capacity."""
    month = F.date_trunc("month", "o_orderdate").cast("timestamp_ntz")
    o = table(spark, sf_dir, "orders").select(month.alias("month"), F.col("o_orderkey").alias("k"), (F.floor(F.col("o_totalprice") / 20000) + 1).alias("w"), (F.col("o_orderkey") % 97 + 1).alias("v"))
    return _fleet_opt(o, "month", _whole_knapsack_of)


@query(_weight_sql("SELECT o_custkey AS k, o_orderkey AS o, coalesce(n, 1) AS w, floor(o_totalprice) AS v FROM orders LEFT JOIN (SELECT l_orderkey, count(DISTINCT l_linenumber) AS n FROM lineitem GROUP BY 1) ON l_orderkey = o_orderkey", "o_custkey"))
def customer_knapsack_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A knapsack for each customer over all their orders; weight = line numbers, value = whole price."""
    o = table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", F.floor("o_totalprice").alias("v"))
    n = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count_distinct("l_linenumber").alias("n"))
    o = o.join(n, o.o_orderkey == n.l_orderkey, "left")
    return _fleet_opt(o.select("o_custkey", F.col("o_orderkey").alias("k"), F.coalesce("n", F.lit(1)).alias("w"), "v"), "o_custkey", _whole_knapsack_of)


@query("""WITH s AS (SELECT *, row_number() OVER (ORDER BY s_suppkey) - 1 AS i FROM (SELECT s_suppkey, CAST(floor(abs(s_acctbal)) AS BIGINT) % 100 + 1 AS cost FROM supplier ORDER BY 1 LIMIT 12)),
    c AS (SELECT DISTINCT i, p_type AS e FROM lineitem JOIN part ON l_partkey = p_partkey JOIN s ON s_suppkey = l_suppkey WHERE l_quantity > 47),
    m AS (SELECT r.m, sum(cost) AS cost FROM range(4096) AS r(m), s WHERE r.m & (1::BIGINT << s.i) <> 0 GROUP BY 1),
    k AS (SELECT m.m, any_value(m.cost) AS cost, count(DISTINCT c.e) AS n FROM m JOIN c ON m.m & (1::BIGINT << c.i) <> 0 GROUP BY 1)
    SELECT CAST(min(cost) AS BIGINT) AS opt FROM k WHERE n = (SELECT count(DISTINCT e) FROM c)""")
def cover_opt(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cheapest suppliers that together supply all part types they have in large quantities."""
    s = table(spark, sf_dir, "supplier").orderBy("s_suppkey").limit(12).select("s_suppkey", (F.floor(F.abs("s_acctbal")) % 100 + 1).cast("long").alias("cost"))
    part = instances.small(table(spark, sf_dir, "part").select("p_partkey", "p_type"))
    item = table(spark, sf_dir, "lineitem").filter("l_quantity > 47").select("l_partkey", "l_suppkey")
    met = item.join(F.broadcast(s), item.l_suppkey == s.s_suppkey).join(part, item.l_partkey == part.p_partkey).groupBy("s_suppkey", "cost").agg(F.collect_set("p_type").alias("types"))
    sets = [(r["s_suppkey"], r["cost"], frozenset(r["types"])) for r in met.collect()]  # the instance: 12 sets
    return rows(spark, [(int(cluster(spark).run(Delta(), Incumbent(), Cover(sets), Hints()).value),)], "opt long")


_N7 = "n AS (SELECT n_nationkey AS k, row_number() OVER (ORDER BY n_nationkey) - 1 AS i FROM nation ORDER BY 1 LIMIT 7)"


@query(
    f"""WITH RECURSIVE {_N7}, t AS (SELECT c_nationkey AS a, s_nationkey AS b, count(*) AS c FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2),
    m AS (SELECT x.i AS r, y.i AS s, coalesce(t.c, 0) AS c FROM n AS x CROSS JOIN n AS y LEFT JOIN t ON t.a = x.k AND t.b = y.k),
    p AS (SELECT 0 AS r, 0 AS mask, CAST(0 AS BIGINT) AS cost UNION ALL SELECT p.r + 1, p.mask | (1 << CAST(m.s AS INTEGER)), p.cost + m.c FROM p JOIN m ON m.r = p.r AND p.mask & (1 << CAST(m.s AS INTEGER)) = 0)
    SELECT min(cost) AS opt FROM p WHERE r = 7"""
)
def assignment_opt(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seven customer nations to seven supplier nations, least trade in all."""
    keys = [r["n_nationkey"] for r in table(spark, sf_dir, "nation").select("n_nationkey").orderBy("n_nationkey").limit(7).collect()]
    item = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")
    s = instances.small(table(spark, sf_dir, "supplier").filter(F.col("s_nationkey").isin(keys)).select("s_suppkey", "s_nationkey"))
    c = instances.small(table(spark, sf_dir, "customer").filter(F.col("c_nationkey").isin(keys)).select("c_custkey", "c_nationkey"))
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(c, F.col("o_custkey") == F.col("c_custkey"))
    met = item.join(s, F.col("l_suppkey") == F.col("s_suppkey")).join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    n = {(r["c_nationkey"], r["s_nationkey"]): r["n"] for r in met.groupBy("c_nationkey", "s_nationkey").agg(F.count(F.lit(1)).alias("n")).collect()}  # 49 rows at most
    costs = [[n.get((a, b), 0) for b in keys] for a in keys]
    return rows(spark, [(int(cluster(spark, budget=RoundBudget(count=5000)).run(Delta(), Incumbent(), Assignment(costs), Hints()).value),)], "opt long")


@query(
    f"""WITH RECURSIVE {graph_ctes("brand", None, 6)}, e AS MATERIALIZED (SELECT a, b FROM pairs WHERE n >= (SELECT quantile_disc(n, 0.6) FROM pairs)),
    q AS (SELECT v AS last, [v] AS c FROM keys UNION ALL SELECT e.b, list_append(q.c, e.b) FROM q JOIN e ON e.a = q.last
          WHERE (SELECT count(*) FROM e AS x WHERE x.b = e.b AND list_contains(q.c, x.a)) = len(q.c))
    SELECT max(len(c)) AS opt FROM q"""
)
def clique_opt(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The largest set of brands in which all pairs are often ordered together."""
    pairs = instances.brand_pairs(spark, sf_dir)
    got = pairs.select("a", "b", "n").toPandas()  # pairs of 25 brands
    cut = sorted(got.n)[max(0, math.ceil(0.6 * len(got)) - 1)]
    keys = [r["v"] for r in table(spark, sf_dir, "part").select(brand_number(F.col("p_brand")).alias("v")).distinct().collect()]
    adj: dict[int, set[int]] = {k: set() for k in keys}
    for a, b in zip(got.a[got.n >= cut], got.b[got.n >= cut], strict=True):
        adj[a].add(b)
        adj[b].add(a)
    return rows(spark, [(-int(cluster(spark).run(Delta(), Incumbent(), Clique(adj), Hints()).value),)], "opt long")


@query("""WITH RECURSIVE s AS (SELECT row_number() OVER (ORDER BY c_custkey) AS i, (c_custkey * 37) % 101 AS x, (c_custkey * 53) % 97 AS y, (SELECT count(*) FROM orders WHERE o_custkey = c_custkey) AS q FROM (SELECT c_custkey FROM customer ORDER BY 1 LIMIT 7)),
    cap AS (SELECT greatest(CAST(ceil(sum(q) / 3) AS BIGINT) + 2, max(q)) AS cap FROM s),
    pt AS (SELECT i, x, y, q FROM s UNION ALL SELECT 0, 50, 50, 0),
    d AS MATERIALIZED (SELECT a.i AS a, b.i AS b, CAST(floor(sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))) AS BIGINT) AS d FROM pt AS a, pt AS b),
    r AS (SELECT CAST(0 AS BIGINT) AS at, 0 AS mask, CAST(0 AS BIGINT) AS load, CAST(0 AS BIGINT) AS cost UNION ALL
          SELECT s.i, r.mask | (1 << CAST(s.i - 1 AS INTEGER)), r.load + s.q, r.cost + d.d FROM r JOIN s ON r.mask & (1 << CAST(s.i - 1 AS INTEGER)) = 0 AND r.load + s.q <= (SELECT cap FROM cap) JOIN d ON d.a = r.at AND d.b = s.i),
    t AS MATERIALIZED (SELECT mask, min(cost + d.d) AS c FROM r JOIN d ON d.a = r.at AND d.b = 0 WHERE mask > 0 GROUP BY 1),
    u AS (SELECT 0 AS mask, CAST(0 AS BIGINT) AS c UNION SELECT u.mask | t.mask, u.c + t.c FROM u JOIN t ON u.mask & t.mask = 0 AND t.mask & ((u.mask + 1) & ~u.mask) <> 0)
    SELECT min(c) AS opt FROM u WHERE mask = 127""")
def cvrp_opt(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seven customers from a depot at (50, 50), demand = orders."""
    c = table(spark, sf_dir, "customer").select("c_custkey").orderBy("c_custkey").limit(7)
    n = table(spark, sf_dir, "orders").join(F.broadcast(c), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_custkey").agg(F.count(F.lit(1)).alias("q"))
    got = c.join(n, "c_custkey", "left").select("c_custkey", F.coalesce("q", F.lit(0)).alias("q")).orderBy("c_custkey").collect()  # seven rows
    points = [(50, 50), *(((r["c_custkey"] * 37) % 101, (r["c_custkey"] * 53) % 97) for r in got)]
    d = [[math.isqrt((ax - bx) ** 2 + (ay - by) ** 2) for bx, by in points] for ax, ay in points]
    demand = [0, *(r["q"] for r in got)]
    capacity = max(-(-sum(demand) // 3) + 2, max(demand))
    return rows(spark, [(int(cluster(spark, budget=RoundBudget(count=5000)).run(Delta(), Incumbent(), Routing(d, demand, capacity), Hints()).value),)], "opt long")


def sudoku_board(spark: SparkSession, sf_dir: str, side: int) -> tuple[Sudoku, dict[tuple[int, int], int]]:
    """(problem, solution): the cyclic pattern with digits permuted by part keys; clues go, in hashed order, while the solution stays the only one."""
    keys = [r["p_partkey"] for r in table(spark, sf_dir, "part").select("p_partkey").orderBy(F.md5(F.col("p_partkey").cast("string"))).limit(side).collect()]
    digit = {i: sorted(keys).index(k) + 1 for i, k in enumerate(keys)}
    b = math.isqrt(side)
    full = {(r, c): digit[(r % b * b + r // b + c) % side] for r in range(side) for c in range(side)}
    clues = dict(full)
    order = sorted(full)
    random.Random(sum(keys)).shuffle(order)
    for cell in order[: side * side // 2]:
        left = {k: v for k, v in clues.items() if k != cell}
        if _solutions(Sudoku(side, left), 2) == 1:
            clues = left
    return Sudoku(side, clues), full


def _solutions(problem: Sudoku, most: int) -> int:
    found, todo = 0, [[Delta()]]
    while todo and found < most:
        chain, state = todo.pop(), Incumbent()
        children = problem.expand(chain, state, Hints())
        found += state.value == 0
        todo += [[*chain, c] for c in children]
    return found


for _side in (4, 9):

    def _cells(spark: SparkSession, sf_dir: str, side: int = _side) -> DataFrame:
        problem, _ = sudoku_board(spark, sf_dir, side)
        r = cluster(spark).run(Delta(), Incumbent(), problem, Hints())
        return rows(spark, list(r.state.solution), "r int, c int, digit int")

    _b = math.isqrt(_side)
    query(
        f"""WITH k AS (SELECT p_partkey AS k, row_number() OVER (ORDER BY md5(CAST(p_partkey AS VARCHAR))) - 1 AS i FROM part ORDER BY md5(CAST(p_partkey AS VARCHAR)) LIMIT {_side}),
        d AS (SELECT i, row_number() OVER (ORDER BY k) AS digit FROM k)
        SELECT CAST(r.r AS INTEGER) AS r, CAST(c.c AS INTEGER) AS c, CAST(digit AS INTEGER) AS digit FROM range({_side}) AS r(r), range({_side}) AS c(c), d WHERE d.i = (r.r % {_b} * {_b} + r.r // {_b} + c.c) % {_side}""",
        f"sudoku{_side}_cells",
    )(_cells)
