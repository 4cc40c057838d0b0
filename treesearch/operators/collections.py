"""The collection operators of a batch dataflow: map, filter, group, aggregate; filters of a frontier; sets of frontiers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treesearch.bounds import fathom_column
from treesearch.instances import table
from treesearch.registry import query


@query("SELECT w AS word, count(*) AS n FROM (SELECT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS w FROM documents) GROUP BY 1")
def word_mapreduce(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Flat-map, group, aggregate; counts are combined before the shuffle."""
    words = table(spark, sf_dir, "documents").select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("word"))
    return words.groupBy("word").agg(F.count(F.lit(1)).alias("n"))


_U = 950


def _fathom(spark: SparkSession, sf_dir: str, epsilon: float) -> DataFrame:
    lb = F.floor("p_retailprice")
    drop = fathom_column(lb, F.lit(float(_U)), epsilon)
    return table(spark, sf_dir, "part").agg(F.count_if(~drop).alias("kept"), F.count_if(drop).alias("dropped"))


@query(f"SELECT count(*) FILTER (floor(p_retailprice) < {_U}) AS kept, count(*) FILTER (floor(p_retailprice) >= {_U}) AS dropped FROM part")
def fathom_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _fathom(spark, sf_dir, 0.0)


@query(f"SELECT count(*) FILTER (floor(p_retailprice) < 0.98 * {_U}) AS kept, count(*) FILTER (floor(p_retailprice) >= 0.98 * {_U}) AS dropped FROM part")
def fathom_epsilon(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _fathom(spark, sf_dir, 0.02)


def _two(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    item = table(spark, sf_dir, "lineitem")
    return tuple(item.filter(F.col("l_linenumber") == i).select(F.col("l_partkey").alias("k")) for i in (1, 2))


_A, _B = (f"SELECT l_partkey AS k FROM lineitem WHERE l_linenumber = {i}" for i in (1, 2))


@query(f"{_A} UNION {_B}")
def frontier_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _two(spark, sf_dir)
    return a.unionByName(b).distinct()


@query(f"{_A} INTERSECT {_B}")
def frontier_intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _two(spark, sf_dir)
    return a.intersect(b)


@query(f"{_A} EXCEPT {_B}")
def frontier_except(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _two(spark, sf_dir)
    return a.subtract(b)
