"""Aggregates: merged states and counters, distinct counts, cubes and percentiles of a log of work."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treesearch.instances import brand_number, table
from treesearch.registry import query

_MERGED = "SELECT o_custkey, round(min(o_totalprice), 2) AS best_value, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS best_key FROM orders GROUP BY 1"


@query(_MERGED)
def incumbent_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The join of many incumbents, value with its solution, ties to the smaller: a native minimum by a pair."""
    o = table(spark, sf_dir, "orders")
    return o.groupBy("o_custkey").agg(F.round(F.min("o_totalprice"), 2).alias("best_value"), F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("best_key"))


@query(_MERGED)
def state_merge_udaf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same merge through a user's own state class, folded a row at a time by group; partial states are merged natively first."""
    from treesearch.contract import Incumbent

    o = table(spark, sf_dir, "orders").withColumn("salt", F.pmod(F.xxhash64("o_orderkey"), F.lit(8)))
    partial = o.groupBy("o_custkey", "salt").agg(F.min(F.struct("o_totalprice", "o_orderkey")).alias("s"))

    @F.pandas_udf("string")
    def merged(value: pd.Series, key: pd.Series) -> str:
        state = Incumbent()
        for v, k in zip(value, key, strict=True):
            state.absorb(Incumbent(v, (int(k),)))
        return state.dump().decode()

    got = partial.groupBy("o_custkey").agg(merged("s.o_totalprice", "s.o_orderkey").alias("m"))
    value, key = F.get_json_object("m", "$[0]").cast("double"), F.get_json_object("m", "$[1][0]").cast("long")
    return got.select("o_custkey", F.round(value, 2).alias("best_value"), key.alias("best_key"))


@query("""SELECT count(DISTINCT l_suppkey) AS n_suppliers, count(DISTINCT l_partkey) AS n_parts, count(DISTINCT l_orderkey) AS n_orders, TRUE AS approx_within FROM lineitem""")
def distinct_vertices(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact distinct counts, and whether the sketches are within five standard errors of 1 %. The sketches have a pass of their own: beside a distinct count every key would hold one."""
    item = table(spark, sf_dir, "lineitem")
    cols = {"n_suppliers": "l_suppkey", "n_parts": "l_partkey", "n_orders": "l_orderkey"}
    exact = item.agg(*[F.count_distinct(c).alias(n) for n, c in cols.items()])
    got = exact.crossJoin(item.agg(*[F.approx_count_distinct(c, 0.01).alias(f"a_{n}") for n, c in cols.items()]))  # a row each
    near = [F.abs(F.col(f"a_{n}") - F.col(n)) <= 0.05 * F.col(n) for n in cols]
    return got.select(*cols, (near[0] & near[1] & near[2]).alias("approx_within"))


_SUMS = "CAST(sum(l_quantity) AS BIGINT) AS solved, count(*) AS n"


def _log(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").select("l_returnflag", "l_linestatus", "l_quantity", "l_linenumber")


def _sums() -> list:
    return [F.sum("l_quantity").cast("long").alias("solved"), F.count(F.lit(1)).alias("n")]


@query(f"SELECT l_returnflag, l_linestatus, {_SUMS} FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def stats_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _log(spark, sf_dir).cube("l_returnflag", "l_linestatus").agg(*_sums())


@query(f"SELECT l_returnflag, l_linestatus, {_SUMS} FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def stats_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _log(spark, sf_dir).rollup("l_returnflag", "l_linestatus").agg(*_sums())


@query(f"SELECT l_returnflag, l_linestatus, {_SUMS} FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def stats_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = F.col("l_returnflag"), F.col("l_linestatus")
    return _log(spark, sf_dir).groupingSets([[a], [b], []], a, b).agg(*_sums())


@query("""SELECT l_linenumber, CAST(sum(l_quantity) FILTER (l_linestatus = 'F') AS BIGINT) AS f, CAST(sum(l_quantity) FILTER (l_linestatus = 'O') AS BIGINT) AS o
          FROM lineitem GROUP BY 1""")
def stats_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = _log(spark, sf_dir).groupBy("l_linenumber").pivot("l_linestatus", ["F", "O"]).agg(F.sum("l_quantity").cast("long"))
    return got.select("l_linenumber", F.col("F").alias("f"), F.col("O").alias("o"))


@query("SELECT round(quantile_cont(l_quantity, 0.5), 6) AS p50, round(quantile_cont(l_quantity, 0.9), 6) AS p90, round(quantile_cont(l_quantity, 0.99), 6) AS p99 FROM lineitem")
def node_cost_percentiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact percentiles from counts of distinct costs; costs are whole numbers here, so the state stays small."""
    counts = table(spark, sf_dir, "lineitem").groupBy("l_quantity").agg(F.count(F.lit(1)).alias("n"))
    return counts.agg(*[F.round(F.percentile("l_quantity", F.lit(q), F.col("n")), 6).alias(f"p{round(q * 100)}") for q in (0.5, 0.9, 0.99)])


@query(r"SELECT p_partkey, CAST(regexp_extract(p_brand, '#([0-9]+)$', 1) AS BIGINT) AS brand FROM part", "brand_number")
def brand_numbers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select("p_partkey", brand_number(F.col("p_brand")).alias("brand"))
