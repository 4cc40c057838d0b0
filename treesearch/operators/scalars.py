"""Positions, chains, properties and user functions as columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treesearch import functions as fn
from treesearch import instances
from treesearch.functions import udf
from treesearch.instances import table
from treesearch.oracles.steiner import graph_ctes, optimum_only
from treesearch.oracles.trees import paths
from treesearch.registry import query
from treesearch.sources.formats import position


@query(paths("orders", "o_orderkey"))
def path_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An order's position: that of the node of the full tree of three children that its key numbers."""
    path, _ = position(F.col("o_orderkey"))
    return table(spark, sf_dir, "orders").select(path.alias("path")).select(F.hex("path").alias("path_hex"), F.length("path").alias("depth"))


@query(f"WITH p AS ({paths('part', 'p_partkey')}) SELECT path_hex, path_hex[1:2 * k] AS prefix_hex FROM p, range(40) AS r(k) WHERE k < depth")
def path_prefixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ancestors of each part's position, which its key numbers."""
    path, depth = position(F.col("p_partkey"))
    t = table(spark, sf_dir, "part").filter(depth > 0).select(path.alias("path"))
    return t.select(F.hex("path").alias("path_hex"), F.explode(fn.path_prefixes(F.col("path"))).alias("p")).select("path_hex", F.hex("p").alias("prefix_hex"))


@query("SELECT l_orderkey AS id, CAST(count(*) FILTER (l_linenumber % 2 = 1) AS INTEGER) AS n_included, CAST(count(*) FILTER (l_linenumber % 2 = 0) AS INTEGER) AS n_excluded FROM lineitem GROUP BY 1")
def chain_replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Chains of edits as arrays, replayed with higher-order functions."""
    step = F.struct(F.when(F.col("l_linenumber") % 2 == 1, 1).otherwise(2).alias("op"), F.col("l_suppkey").alias("a"))
    chains = table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("id")).agg(F.collect_list(step).alias("steps"))
    return chains.select("id", fn.count_steps(F.col("steps"), 1).alias("n_included"), fn.count_steps(F.col("steps"), 2).alias("n_excluded"))


@query("SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def event_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select(F.from_json("props", "k long").getField("k").alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_returnflag || l_linestatus AS name, CAST(sum(l_quantity) AS BIGINT) AS total FROM lineitem GROUP BY 1")
def counter_maps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User counters in maps: a map for each line number, merged key by key, flattened."""
    log = table(spark, sf_dir, "lineitem").groupBy("l_linenumber", F.concat("l_returnflag", "l_linestatus").alias("name")).agg(F.sum("l_quantity").alias("q"))
    maps = log.groupBy("l_linenumber").agg(F.map_from_entries(F.collect_list(F.struct("name", "q"))).alias("m"))
    merged = maps.agg(F.collect_list("m").alias("ms")).select(F.aggregate("ms", F.expr("cast(map() as map<string,double>)"), fn.merge_counters).alias("m"))
    return merged.select(F.explode("m").alias("name", "q")).select("name", F.col("q").cast("long").alias("total"))


@query("""SELECT o_orderkey, k.taken, CASE WHEN k.taken THEN w ELSE 0 END AS weight
          FROM (SELECT o_orderkey, CAST(floor(o_totalprice / 1000) AS BIGINT) + 1 AS w FROM orders), (VALUES (TRUE), (FALSE)) AS k(taken) WHERE NOT k.taken OR w <= 200""")
def expand_udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two children of each node through a table function with a lateral join."""
    udf.register(spark)
    nodes = table(spark, sf_dir, "orders").select("o_orderkey", (F.floor(F.col("o_totalprice") / 1000) + 1).cast("long").alias("w"))
    expand = F.udtf(udf.ExpandKnapsack, returnType="level int, weight long, value long, taken boolean")
    children = expand(F.lit(0), F.lit(0).cast("long"), F.lit(0).cast("long"), F.col("w").outer(), F.col("w").outer(), F.lit(200).cast("long"))
    return nodes.lateralJoin(children).select("o_orderkey", "taken", "weight")


@query(optimum_only("brand", 4, 6))
def sql_solve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A search from SQL, with the graph as a table argument."""
    udf.register(spark)
    v = instances.vertices(spark, sf_dir, "brand", 6)
    e = instances.edges(spark, sf_dir, "brand", 4, 6, v)
    t = v.filter("is_terminal").select(F.col("v").alias("t"))
    marked = e.join(t.withColumnRenamed("t", "a"), F.col("u") == F.col("a"), "left").join(t.withColumnRenamed("t", "b"), F.col("v") == F.col("b"), "left")
    marked = marked.select("u", "v", "w", F.col("a").isNotNull().alias("tu"), F.col("b").isNotNull().alias("tv"))
    solve = F.udtf(udf.SolveSteiner, returnType="opt long, nodes long")
    return solve(marked.asTable().withSinglePartition()).select("opt")


@query(f"WITH {graph_ctes('supplier', 4, 12)} SELECT u, CAST(sum(w) AS BIGINT) AS cost FROM edges GROUP BY 1")
def tree_cost_udf(spark: SparkSession, sf_dir: str) -> DataFrame:
    stars = instances.edges(spark, sf_dir, "supplier", 4, 12).groupBy("u").agg(F.collect_list("w").alias("ws"))
    return stars.select("u", udf.tree_cost("ws").alias("cost"))
