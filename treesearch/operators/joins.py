"""Joins around a search: frontiers with incumbents, as-of values, overlaps, live and orphaned inner nodes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from treesearch import instances
from treesearch.instances import table
from treesearch.oracles.steiner import graph_ctes
from treesearch.registry import query


def open_with_incumbent(nodes: DataFrame, incumbents: DataFrame, key: str) -> DataFrame:
    """Open nodes that can still win: each node meets its instance's incumbent. A small incumbent side is broadcast by its size at run time."""
    return nodes.join(incumbents, key).filter(F.col("lb") < F.col("ub"))


@query("""SELECT o_custkey, count(*) FILTER (o_totalprice < m) AS n_open, round(max(m), 2) AS ub
          FROM (SELECT *, max(o_totalprice) OVER (PARTITION BY o_custkey) AS m FROM orders) GROUP BY 1 HAVING count(*) FILTER (o_totalprice < m) > 0""")
def frontier_with_incumbent(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").select("o_custkey", F.col("o_totalprice").alias("lb"))
    best = o.groupBy("o_custkey").agg(F.max("lb").alias("ub"))
    return open_with_incumbent(o, best, "o_custkey").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n_open"), F.round(F.max("ub"), 2).alias("ub"))


def range_join(left: DataFrame, right: DataFrame, x: str, y: str, width: float, on: list[str]) -> DataFrame:
    """Pairs with equal ``on`` and |x - y| <= width: bins of that width make it an equi-join; each left row meets three bins."""
    cell = lambda c: F.floor(F.col(c) / width).cast("long")
    l3 = left.withColumn("_cell", F.explode(F.array(cell(x) - 1, cell(x), cell(x) + 1)))
    return l3.join(right.withColumn("_cell", cell(y)), [*on, "_cell"]).filter(F.abs(F.col(x) - F.col(y)) <= width).drop("_cell")


@query("""SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier AS a JOIN supplier AS b
          ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) <= 750""")
def range_fit_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = table(spark, sf_dir, "supplier")
    left = s.select("s_nationkey", F.col("s_suppkey").alias("a"), F.col("s_acctbal").alias("x"))
    right = s.select("s_nationkey", F.col("s_suppkey").alias("b"), F.col("s_acctbal").alias("y"))
    return range_join(left, right, "x", "y", 750.0, ["s_nationkey"]).filter("a < b").select("a", "b")


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation AS a, nation AS b WHERE a.n_nationkey < b.n_nationkey")
def nation_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nested loop over a dimension of counted size."""
    n = table(spark, sf_dir, "nation")
    return n.select(F.col("n_nationkey").alias("a")).join(instances.small(n.select(F.col("n_nationkey").alias("b")), 10_000), F.col("a") < F.col("b"))


# A tree of three levels: line items are leaves, orders and customers the inner nodes above them.
_UP = "SELECT o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE (l_orderkey + l_linenumber) % 7 = 0"


def _open_ancestors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``c_custkey``: two levels above each open leaf; a seventh of the line items is open."""
    leaves = table(spark, sf_dir, "lineitem").filter((F.col("l_orderkey") + F.col("l_linenumber")) % 7 == 0).select(F.col("l_orderkey").alias("o_orderkey"))
    return table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("c_custkey")).join(leaves, "o_orderkey", "left_semi").select("c_custkey")


@query(f"SELECT count(*) AS n FROM customer WHERE c_custkey IN ({_UP})")
def live_ancestors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Inner nodes, two levels up, that some open leaf still needs: semi-joins."""
    return table(spark, sf_dir, "customer").join(_open_ancestors(spark, sf_dir), "c_custkey", "left_semi").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT count(*) AS n FROM customer AS c WHERE NOT EXISTS (SELECT 1 FROM ({_UP}) AS u WHERE u.o_custkey = c.c_custkey)")
def orphan_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Inner nodes without an open leaf below: an anti-join."""
    return table(spark, sf_dir, "customer").join(_open_ancestors(spark, sf_dir), "c_custkey", "left_anti").agg(F.count(F.lit(1)).alias("n"))


_TRACE = "PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND "


@query(f"SELECT o_orderkey, round(o_totalprice, 2) AS value, round(min(o_totalprice) OVER ({_TRACE} 1 PRECEDING), 2) AS best_so_far FROM orders")
def asof_incumbent(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The incumbent that a node met: the best value strictly before it, per instance."""
    by = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    o = table(spark, sf_dir, "orders")
    return o.select("o_orderkey", F.round("o_totalprice", 2).alias("value"), F.round(F.min("o_totalprice").over(by.rowsBetween(W.unboundedPreceding, -1)), 2).alias("best_so_far"))


@query("""WITH s AS (SELECT user_id, CAST(ts AS DATE) AS d, min(ts) AS a, max(ts) AS b FROM events GROUP BY 1, 2)
          SELECT h AS hour, count(*) AS n_active FROM s, unnest(generate_series(date_trunc('hour', a), date_trunc('hour', b), INTERVAL 1 HOUR)) AS g(h) GROUP BY 1""")
def interval_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tasks (here: a user's day) that are active in each hour: an interval is spread over the hours it touches, at most 24."""
    e = table(spark, sf_dir, "events")
    s = e.groupBy("user_id", F.to_date("ts").alias("d")).agg(F.min("ts").alias("a"), F.max("ts").alias("b"))
    hours = s.select(F.explode(F.expr("sequence(date_trunc('hour', a), date_trunc('hour', b), interval 1 hour)")).alias("hour")).select(F.col("hour").cast("timestamp_ntz").alias("hour"))
    return hours.groupBy("hour").agg(F.count(F.lit(1)).alias("n_active"))


for _kind, _top, _t in (("nation", 4, 5), ("brand", 4, 6), ("supplier", 4, 12)):

    def _edges(spark: SparkSession, sf_dir: str, kind: str = _kind, top: int = _top, t: int = _t) -> DataFrame:
        return instances.edges(spark, sf_dir, kind, top, t)

    query(f"WITH {graph_ctes(_kind, _top, _t)} SELECT u, v, n, w FROM edges", f"g_{_kind}_edges")(_edges)


@query(f"WITH {graph_ctes('nation', None, 5)} SELECT CAST(a AS BIGINT) AS a, CAST(b AS BIGINT) AS b, n FROM pairs")
def edges_canonical(spark: SparkSession, sf_dir: str) -> DataFrame:
    return instances.nation_pairs(spark, sf_dir)


@query("""WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings),
          n AS (SELECT a.vec_id AS p, b.vec_id AS q, CAST(greatest(1, round(1000 * (1 - round(list_cosine_similarity(a.x, b.x), 9)))) AS BIGINT) AS n FROM v AS a JOIN v AS b ON a.vec_id <> b.vec_id),
          k AS (SELECT *, row_number() OVER (PARTITION BY p ORDER BY n, q) AS r FROM n)
          SELECT DISTINCT least(p, q) AS u, greatest(p, q) AS v, n, n AS w FROM k WHERE r <= 4""")
def vector_knn_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return instances.edges(spark, sf_dir, "vectors", 4, 8)
