"""Scans and sinks."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treesearch import instances
from treesearch.instances import table
from treesearch.oracles.steiner import graph_ctes
from treesearch.oracles.trees import FIRSTS
from treesearch.registry import query
from treesearch.sources import formats
from treesearch.store import RoundStore, shared_dir

# The given tables.
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


@query(" UNION ALL ".join(f"SELECT '{t}' AS table_name, count(*) AS n FROM {t}" for t in TABLES))
def scan_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reduce(DataFrame.unionByName, [table(spark, sf_dir, t).agg(F.lit(t).alias("table_name"), F.count(F.lit(1)).alias("n")) for t in TABLES])


@query(f"SELECT CAST(len(list_filter({FIRSTS}, lambda x: x <= o_orderkey)) - 1 AS INTEGER) AS depth, count(*) AS n FROM orders GROUP BY 1")
def tree_generator(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes of each level: an order is a node of the full tree of three children, numbered by its key."""
    _, depth = formats.position(F.col("o_orderkey"))
    return table(spark, sf_dir, "orders").groupBy(depth.alias("depth")).agg(F.count(F.lit(1)).alias("n"))


@query("""SELECT array_to_string(list_transform([81, 27, 9, 3, 1], lambda p: printf('%02X', (i // p) % 3)), '') AS path_hex, 5 AS depth, count(p_partkey) AS n
          FROM range(243) AS r(i) LEFT JOIN part ON p_partkey % 243 = i GROUP BY i""")
def tree_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The leaves of a full tree through a Python data source, each with its parts: a part falls to a leaf by its key."""
    spark.dataSource.register(formats.TreeSource)
    leaves = spark.read.format("search_tree").option("beta", 3).option("depth", 5).load()
    held = table(spark, sf_dir, "part").filter("p_partkey >= 0").groupBy((F.col("p_partkey") % 243).alias("i")).agg(F.count(F.lit(1)).alias("k"))
    path, _ = formats.position(121 + F.col("i"))  # 121 nodes are above the leaves
    held = held.select(path.alias("path"), "k")
    return leaves.join(held, "path", "left").select(F.hex("path").alias("path_hex"), "depth", F.coalesce("k", F.lit(0)).cast("long").alias("n"))


@query("SELECT 'open' AS kind, CAST(4 AS INTEGER) AS depth, CAST(81 AS BIGINT) AS n")
def frontier_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A round with open and inner nodes, read back with the kind as a partition filter."""
    nodes = formats.complete_tree(spark, 3, 4)
    rows = formats.as_frontier(nodes.filter("depth = 4")).unionByName(formats.as_frontier(nodes.filter("depth < 4"), "anc"))
    store = RoundStore(spark)
    store.write(rows, 0)
    store.commit(0, {"round": 0, "open": 81})
    return store.read(store.latest(), ["open"]).groupBy("kind", "depth").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {graph_ctes('brand', 4, 6)} SELECT u, v, w FROM edges")
def edge_list_parse(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_dir(spark, "edge-list")
    formats.write_edge_list(instances.edges(spark, sf_dir, "brand", 4, 6), path)
    return formats.read_edge_list(spark, path)["edges"]


@query("SELECT f AS form, l_returnflag, l_linestatus, CAST(sum(l_quantity) AS BIGINT) AS solved FROM lineitem, (VALUES ('csv'), ('json')) AS v(f) GROUP BY 1, 2, 3")
def report_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    log = table(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").cast("long").alias("solved"))
    out = []
    for form in ("csv", "json"):
        path = shared_dir(spark, f"report-{form}")
        formats.write_report(log, path, form)
        out.append(formats.read_report(spark, path, form, "l_returnflag string, l_linestatus string, solved long").withColumn("form", F.lit(form)))
    return out[0].unionByName(out[1]).select("form", "l_returnflag", "l_linestatus", "solved")
