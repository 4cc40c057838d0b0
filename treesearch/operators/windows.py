"""Windows: partner ranks, even splits, the prefix test of a frontier, traces and moving averages, best-first pages."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from treesearch import balance, instances
from treesearch.instances import table
from treesearch.oracles.steiner import graph_ctes
from treesearch.registry import query


@query(f"""WITH {graph_ctes("supplier", None, 12)}, two AS (SELECT a AS u, b AS v, n FROM pairs UNION ALL SELECT b, a, n FROM pairs)
          SELECT * FROM (SELECT u, v, n, row_number() OVER (PARTITION BY u ORDER BY n DESC, v) AS rk FROM two) WHERE rk <= 3""")
def top_partners(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = instances.supplier_pairs(spark, sf_dir)
    both = pairs.select(F.col("a").alias("u"), F.col("b").alias("v"), "n").unionByName(pairs.select(F.col("b").alias("u"), F.col("a").alias("v"), "n"))
    return both.withColumn("rk", F.row_number().over(W.partitionBy("u").orderBy(F.col("n").desc(), "v")).cast("long")).filter("rk <= 3")


@query("""WITH h AS (SELECT p_partkey, md5('11:' || p_partkey) AS h FROM part),
          r AS (SELECT p_partkey, (row_number() OVER (PARTITION BY h[1:2] ORDER BY h, p_partkey) - 1 + CAST('0x' || h[1:2] AS INTEGER)) % 7 AS route FROM h)
          SELECT CAST(route AS INTEGER) AS route, count(*) AS n FROM r GROUP BY 1""")
def balanced_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    return balance.split_frame(table(spark, sf_dir, "part").select("p_partkey"), "p_partkey", 7, 11).groupBy("route").agg(F.count(F.lit(1)).alias("n"))


def prefix_violations(open_paths: DataFrame) -> DataFrame:
    """``n_open, n_violations``: open positions that are equal to or above another one. Sorted within the part of each first byte; the root alone may be above all."""
    first = F.substring("path", 1, 1)
    after = F.lead("path").over(W.partitionBy(first).orderBy("path"))
    marked = open_paths.withColumn("_bad", F.startswith(after, F.col("path")) | (F.length("path") == 0))
    got = marked.agg(F.count(F.lit(1)).alias("n_open"), F.count_if("_bad").alias("b"), F.count_if(F.length("path") == 0).alias("roots"))
    return got.select("n_open", F.when((F.col("roots") == 1) & (F.col("n_open") == 1), 0).otherwise(F.col("b")).cast("long").alias("n_violations"))


def part_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A frontier from part keys: a position of three bytes for each key, all of one depth."""
    k = F.col("p_partkey")
    return table(spark, sf_dir, "part").select("p_partkey", F.unhex(F.lpad(F.hex(k), 6, "0")).alias("path"))


@query("SELECT count(*) AS n_open, CAST(0 AS BIGINT) AS n_violations FROM part")
def prefix_free_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prefix_violations(part_paths(spark, sf_dir).select("path"))


@query("""SELECT o_orderkey, round(o_totalprice, 2) AS value, round(min(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS best_so_far FROM orders""")
def best_so_far(spark: SparkSession, sf_dir: str) -> DataFrame:
    by = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(W.unboundedPreceding, 0)
    return table(spark, sf_dir, "orders").select("o_orderkey", F.round("o_totalprice", 2).alias("value"), F.round(F.min("o_totalprice").over(by), 2).alias("best_so_far"))


@query("""WITH d AS (SELECT CAST(ts AS DATE) AS d, count(*) AS n FROM events GROUP BY 1)
          SELECT d, n, round(avg(n) OVER (ORDER BY d ROWS BETWEEN 6 PRECEDING AND CURRENT ROW), 6) AS avg7 FROM d""")
def moving_utilisation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts are summed by day first; the window sees a row for each day."""
    d = table(spark, sf_dir, "events").groupBy(F.to_date("ts").alias("d")).agg(F.count(F.lit(1)).alias("n"))
    return d.withColumn("avg7", F.round(F.avg("n").over(W.orderBy("d").rowsBetween(-6, 0)), 6))


@query("SELECT p_partkey, CAST(floor(p_retailprice) AS BIGINT) AS lb FROM part ORDER BY lb, p_partkey LIMIT 20")
def best_first_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A page of the best open nodes: a top-k, not a sort."""
    return table(spark, sf_dir, "part").select("p_partkey", F.floor("p_retailprice").alias("lb")).orderBy("lb", "p_partkey").limit(20)


@query("SELECT l_orderkey, min(l_linenumber) AS depth FROM lineitem GROUP BY 1 ORDER BY depth, l_orderkey LIMIT 20")
def breadth_first_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.min("l_linenumber").alias("depth")).orderBy("depth", "l_orderkey").limit(20)
