"""Graph iterations at table size: components, shortest paths, spanning trees, degree reductions. Every round is written to the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from treesearch import instances
from treesearch.oracles.steiner import graph_ctes
from treesearch.registry import query
from treesearch.store import shared_dir


def settle(df: DataFrame, kind: str = "graph") -> DataFrame:
    path = shared_dir(df.sparkSession, kind)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def _both(e: DataFrame) -> DataFrame:
    return e.select("u", "v", "w").unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v"), "w"))


def component_labels(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """``v, comp``: the smallest key each vertex reaches; labels spread along edges and then jump to the label of their label."""
    both = settle(_both(edges).select("u", "v"))
    labels = settle(vertices.select("v", F.col("v").alias("comp")))
    while True:
        near = both.join(labels, "v").groupBy("u").agg(F.min("comp").alias("c"))
        new = labels.join(near, labels.v == near.u, "left").select("v", F.least("comp", F.coalesce("c", "comp")).alias("comp"), F.col("comp").alias("old"))
        jump = new.select(F.col("v").alias("at"), F.col("comp").alias("to"))
        new = settle(new.join(jump, new.comp == jump["at"], "left").select("v", F.least("comp", F.coalesce("to", "comp")).alias("comp"), "old"))
        if new.filter("comp <> old").isEmpty():
            return new.select("v", "comp")
        labels = new.select("v", "comp")


def distances(edges: DataFrame, source: int) -> DataFrame:
    """``v, dist`` from ``source``; rounds relax only what got nearer in the round before."""
    both = settle(_both(edges))
    spark = edges.sparkSession
    dist = spark.range(1).select(F.lit(source).cast("long").alias("v"), F.lit(0).cast("long").alias("dist"))
    moved = dist
    while True:
        step = moved.join(both, moved.v == both.u).select(both.v, (F.col("dist") + F.col("w")).alias("d")).groupBy("v").agg(F.min("d").alias("d"))
        new = settle(dist.join(step, "v", "full").select("v", F.least("dist", "d").alias("dist"), (F.col("dist").isNull() | (F.col("d") < F.col("dist"))).alias("moved")))
        moved = new.filter("moved").select("v", "dist")
        dist = new.select("v", "dist")
        if moved.isEmpty():
            return dist


def spanning_forest(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """``u, v, w`` of a least spanning forest: each part takes its cheapest way out (ties by ends), parts merge, and again."""
    labels = settle(vertices.select("v", F.col("v").alias("comp")))
    chosen = None
    edges = settle(edges.select("u", "v", "w"))
    while True:
        named = edges.join(labels.withColumnsRenamed({"v": "u", "comp": "cu"}), "u").join(labels.withColumnsRenamed({"v": "v", "comp": "cv"}), "v").filter("cu <> cv")
        out = named.select(F.explode(F.array("cu", "cv")).alias("c"), F.struct("w", "u", "v").alias("e")).groupBy("c").agg(F.min("e").alias("e"))
        picked = settle(out.select("e.u", "e.v", "e.w").distinct())
        if picked.isEmpty():
            return chosen if chosen is not None else picked
        chosen = picked if chosen is None else settle(chosen.unionByName(picked))
        labels = settle(component_labels(vertices, chosen))


def strip_leaves(vertices: DataFrame, edges: DataFrame, rounds: int) -> DataFrame:
    """``v, degree_after``: vertices without a terminal mark and of degree 1 or 0 go, ``rounds`` times."""
    alive, e = vertices, edges.select("u", "v")
    for _ in range(rounds):
        degree = e.select(F.explode(F.array("u", "v")).alias("v")).groupBy("v").agg(F.count(F.lit(1)).alias("d"))
        alive = settle(alive.join(degree, "v", "left").filter("is_terminal or coalesce(d, 0) > 1").select("v", "is_terminal"))
        e = settle(e.join(alive.select(F.col("v").alias("u")), "u", "left_semi").join(alive.select("v"), "v", "left_semi").select("u", "v"))
    degree = e.select(F.explode(F.array("u", "v")).alias("v")).groupBy("v").agg(F.count(F.lit(1)).alias("d"))
    return alive.join(degree, "v", "left").select("v", F.coalesce("d", F.lit(0)).cast("long").alias("degree_after"))


_SUPPLIERS = graph_ctes("supplier", 1, 12)
_REACH = "reach AS (SELECT v AS a, v AS b FROM keys UNION SELECT r.a, e.v FROM reach AS r JOIN (SELECT u, v FROM edges UNION ALL SELECT v, u FROM edges) AS e ON r.b = e.u)"


@query(f"WITH RECURSIVE {_SUPPLIERS}, {_REACH} SELECT a AS v, min(b) AS comp FROM reach GROUP BY 1")
def components(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = instances.vertices(spark, sf_dir, "supplier", 12)
    return component_labels(v, instances.edges(spark, sf_dir, "supplier", 1, 12, v))


_BRANDS = graph_ctes("brand", 4, 6)
_SQUARES = ", ".join(
    ["d0 AS MATERIALIZED (SELECT u, v, min(w) AS d FROM (SELECT u, v, w FROM edges UNION ALL SELECT v, u, w FROM edges UNION ALL SELECT v, v, 0 FROM keys) GROUP BY 1, 2)"]
    + [f"d{i + 1} AS MATERIALIZED (SELECT a.u, b.v, min(a.d + b.d) AS d FROM d{i} AS a JOIN d{i} AS b ON a.v = b.u GROUP BY 1, 2)" for i in range(5)]
)


@query(f"WITH {_BRANDS}, {_SQUARES} SELECT u AS src, v, CAST(d AS BIGINT) AS dist FROM d5 WHERE u = (SELECT min(v) FROM keys)")
def shortest_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = instances.vertices(spark, sf_dir, "brand", 6)
    source = v.agg(F.min("v")).first()[0]
    return distances(instances.edges(spark, sf_dir, "brand", 4, 6, v), source).select(F.lit(source).cast("long").alias("src"), "v", "dist")


# The cost of a least spanning tree without building one: each step of the cost lowers the number of parts.
_PARTS = """steps AS MATERIALIZED (SELECT DISTINCT w FROM edges),
    reach AS (SELECT s.w, k.v AS a, k.v AS b FROM steps AS s, keys AS k UNION
              SELECT r.w, r.a, e.v FROM reach AS r JOIN (SELECT u, v, w FROM edges UNION ALL SELECT v, u, w FROM edges) AS e ON r.b = e.u AND e.w <= r.w),
    parts AS (SELECT w, count(DISTINCT m) AS n FROM (SELECT w, a, min(b) AS m FROM reach GROUP BY 1, 2) GROUP BY 1),
    drops AS (SELECT w, coalesce(lag(n) OVER (ORDER BY w), (SELECT count(*) FROM keys)) - n AS k FROM parts)"""


@query(f"WITH RECURSIVE {_BRANDS}, {_PARTS} SELECT CAST(sum(w * k) AS BIGINT) AS cost, CAST(sum(k) AS BIGINT) AS n_edges FROM drops")
def mst_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = instances.vertices(spark, sf_dir, "brand", 6)
    forest = spanning_forest(v, instances.edges(spark, sf_dir, "brand", 4, 6, v))
    return forest.agg(F.sum("w").alias("cost"), F.count(F.lit(1)).alias("n_edges"))


def _strip_sql(rounds: int) -> str:
    out = ["a0 AS MATERIALIZED (SELECT v, v IN (SELECT v FROM term) AS t FROM keys)", "e0 AS MATERIALIZED (SELECT u, v FROM edges)"]
    for i in range(rounds):
        out.append(f"a{i + 1} AS MATERIALIZED (SELECT * FROM a{i} AS a WHERE t OR (SELECT count(*) FROM e{i} AS e WHERE e.u = a.v OR e.v = a.v) > 1)")
        out.append(f"e{i + 1} AS MATERIALIZED (SELECT * FROM e{i} WHERE u IN (SELECT v FROM a{i + 1}) AND v IN (SELECT v FROM a{i + 1}))")
    return ", ".join(out)


@query(f"WITH {_SUPPLIERS}, {_strip_sql(3)} SELECT v, (SELECT count(*) FROM e3 AS e WHERE e.u = a.v OR e.v = a.v) AS degree_after FROM a3 AS a")
def degree_prune(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = instances.vertices(spark, sf_dir, "supplier", 12)
    return strip_leaves(v, instances.edges(spark, sf_dir, "supplier", 1, 12, v), 3)


_RARE = """w AS (SELECT doc_id, list_filter(string_split_regex(text, '[ \\t\\n\\r\\x0B\\f]+'), lambda x: x <> '') AS ws FROM documents),
    s AS (SELECT DISTINCT doc_id, array_to_string(ws[i:i + 7], ' ') AS s FROM w, unnest(range(1, greatest(len(ws) - 6, 1))) AS r(i)),
    f AS (SELECT s FROM s GROUP BY 1 HAVING count(*) BETWEEN 2 AND 8)"""


_CLASSES = (
    _RARE.partition("f AS")[0]
    + """k AS (SELECT doc_id, string_agg(s, chr(1) ORDER BY s) AS k FROM s GROUP BY 1),
    c AS (SELECT doc_id, min(doc_id) OVER (PARTITION BY k) AS rep FROM k)"""
)
#: Documents of one string that meet as many others at once.
STRING_BLOCK = 256


def word_strings(docs: DataFrame) -> DataFrame:
    """``doc_id, s``: the distinct strings of eight words of each document, hashed."""
    words = docs.select("doc_id", F.expr(r"filter(split(text, '[ \\t\\n\\r\\x0B\\f]+'), x -> x <> '')").alias("ws"))
    at = F.explode(F.sequence(F.lit(1), F.size("ws") - 7)).alias("i")
    return words.filter(F.size("ws") >= 8).select("doc_id", "ws", at).select("doc_id", F.md5(F.array_join(F.slice("ws", F.col("i"), 8), " ")).alias("s")).distinct()


def string_classes(strings: DataFrame) -> DataFrame:
    """``doc_id, rep``: the least document with the same set of strings."""
    keys = settle(strings.groupBy("doc_id").agg(F.sha2(F.array_join(F.array_sort(F.collect_list("s")), ""), 256).alias("k")))
    return keys.join(keys.groupBy("k").agg(F.min("doc_id").alias("rep")), "k").select("doc_id", "rep")


def shared_strings(strings: DataFrame) -> DataFrame:
    """``u, v, n``: all pairs of documents that share strings, however common; the documents of a common string meet in blocks, and strings of the same documents once."""
    counted = strings.groupBy("s").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    block = F.pmod(F.xxhash64("doc_id"), F.ceil(F.col("n") / STRING_BLOCK)).alias("k")
    blocks = strings.join(counted, "s").select("s", "doc_id", "n", block).groupBy("s", "k").agg(F.array_sort(F.collect_list("doc_id")).alias("a"), F.first("n").alias("n"))
    blocks = settle(blocks)
    few = blocks.filter(F.col("n") <= STRING_BLOCK).select("a", F.col("a").alias("b"), F.lit(True).alias("same"))
    many = blocks.filter(F.col("n") > STRING_BLOCK).select("s", "k", "a")
    met = many.join(many.select("s", F.col("k").alias("k2"), F.col("a").alias("b")), "s").filter("k <= k2").select("a", "b", (F.col("k") == F.col("k2")).alias("same"))
    weighed = few.unionByName(met).groupBy("a", "b", "same").agg(F.count(F.lit(1)).alias("n"))
    pairs = weighed.select(F.explode("a").alias("x"), "b", "same", "n").select("x", F.explode("b").alias("y"), "same", "n").filter("x < y or (not same and x > y)")
    return pairs.groupBy(F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v")).agg(F.sum("n").alias("n"))


@query(f"WITH {_RARE} SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS n FROM f JOIN s AS a USING (s) JOIN s AS b USING (s) WHERE a.doc_id < b.doc_id GROUP BY 1, 2")
def doc_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that share a rare string of eight words: one that stands in two to eight documents. Common strings join nothing, so the pairs of a string are few; ``doc_class_pairs`` has all strings."""
    shingles = word_strings(instances.table(spark, sf_dir, "documents"))
    counted = shingles.groupBy("s").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("low")).filter("n between 2 and 8").select("s")
    rare = shingles.join(counted, "s").groupBy("s").agg(F.array_sort(F.collect_list("doc_id")).alias("ds"))
    first = rare.select("ds", F.posexplode("ds").alias("i", "u"))
    pairs = first.select("u", F.explode(F.slice("ds", F.col("i") + 2, F.greatest(F.size("ds") - F.col("i") - 1, F.lit(0)))).alias("v"))
    return pairs.groupBy("u", "v").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {_CLASSES} SELECT doc_id, rep FROM c")
def doc_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with the same strings of eight words, by the least of them; documents of fewer words have none."""
    return string_classes(word_strings(instances.table(spark, sf_dir, "documents")))


def string_sets(docs: DataFrame) -> DataFrame:
    """``doc_id, h``: the sorted distinct strings of eight words of each document, hashed to 64 bits; rows that repeat a doc_id are one document. No shuffle but of doc_ids, and of the texts of repeated ones."""
    docs = docs.select("doc_id", F.array("text").alias("texts"))
    again = settle(docs.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select(F.col("doc_id").alias("id")))
    if not again.isEmpty():
        same = F.col("doc_id").eqNullSafe(F.col("id"))
        many = docs.join(again, same, "left_semi").groupBy("doc_id").agg(F.flatten(F.collect_list("texts")).alias("texts"))
        docs = docs.join(again, same, "left_anti").unionByName(many)
    words = F.transform("texts", lambda t: F.filter(F.split(F.coalesce(t, F.lit("")), r"[ \t\n\r\x0B\f]+"), lambda x: x != ""))
    places = lambda ws: F.when(F.size(ws) >= 8, F.sequence(F.lit(1), F.size(ws) - 7)).otherwise(F.array().cast("array<int>"))
    strings = lambda ws: F.transform(places(ws), lambda i: F.xxhash64(F.array_join(F.slice(ws, i, 8), " ")))
    sets = docs.select("doc_id", words.alias("ws")).select("doc_id", F.array_sort(F.array_distinct(F.flatten(F.transform("ws", strings)))).alias("h"))
    return sets.select("doc_id", F.explode(F.array("h")).alias("h"))  # a plan that uses h more than once would else work it out as often


def class_links(docs: DataFrame) -> DataFrame:
    """``doc_id, class_id, n_strings, n_links`` of each document: the least document with the same set of strings, how many of its strings
    other classes have too, and its links: each such string once for each other class that has it, so the sum of ``n`` over all pairs of its class.

    Pairs are never listed. A string goes once with each class and map task to the task that counts it, at 8 bytes for each; sums come back.
    A clash of two of n strings adds a link with probability under n^2 / 2^65.
    """
    digest = F.when(F.size("h") > 0, F.sha2(F.array_join(F.col("h").cast("array<string>"), ","), 256)).alias("k")
    sets = string_sets(docs).select("doc_id", "h", digest).withColumn("c", F.xxhash64("k"))
    keys = settle(sets.select("doc_id", "k", "c"))
    least = keys.filter("k is not null").groupBy("k").agg(F.min("doc_id").alias("rep"))
    n = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    met = sets.filter("k is not null").select("c", F.explode("h").alias("s")).repartition(n, "s").distinct()
    often = met.withColumn("n", F.count(F.lit(1)).over(W.partitionBy("s"))).filter("n > 1")
    links = settle(often.groupBy("c").agg(F.count(F.lit(1)).alias("n_strings"), F.sum(F.col("n") - 1).alias("n_links")))
    zero = lambda c: F.coalesce(c, F.lit(0).cast("long")).alias(c)
    return keys.join(least, "k", "left").join(links, "c", "left").select("doc_id", F.when(F.col("k").isNull(), F.col("doc_id")).otherwise(F.col("rep")).alias("class_id"), zero("n_strings"), zero("n_links"))


@query(
    f"""WITH {_CLASSES}, q AS (SELECT doc_id, md5(k) AS m FROM k), e AS (SELECT m, min(doc_id) AS rep FROM q GROUP BY 1),
    r AS (SELECT DISTINCT m, s FROM q JOIN s ON q.doc_id IS NOT DISTINCT FROM s.doc_id), f AS (SELECT s, count(*) AS n FROM r GROUP BY 1),
    l AS (SELECT m, count(*) FILTER (n > 1) AS n_strings, sum(n - 1) AS n_links FROM r JOIN f USING (s) GROUP BY 1)
    SELECT d.doc_id, CASE WHEN q.m IS NULL THEN d.doc_id ELSE rep END AS class_id, coalesce(n_strings, 0) AS n_strings, CAST(coalesce(n_links, 0) AS BIGINT) AS n_links
    FROM (SELECT DISTINCT doc_id FROM documents) AS d LEFT JOIN q ON d.doc_id IS NOT DISTINCT FROM q.doc_id LEFT JOIN e ON e.m = q.m LEFT JOIN l ON l.m = q.m"""
)
def doc_class_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shared strings of eight words, rare or common: each document with its class and the links of that to all other classes."""
    return class_links(instances.table(spark, sf_dir, "documents"))
