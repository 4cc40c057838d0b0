"""Problem instances from tables: plain aggregations that shrink the data before anything reaches the driver."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from treesearch.problems.steiner.graph import Graph

#: Rows of a dimension that a join may send to every executor; checked by counting.
MOST_BROADCAST_ROWS = 200_000
#: Vectors that are compared with as many others at once.
VECTOR_BLOCK = 1024
#: Rows of the table for each bucket of pairs, and pairs that a task holds before it deals or counts them.
BUCKET_ROWS = 300_000
HELD_PAIRS = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small(df: DataFrame, most: int = MOST_BROADCAST_ROWS) -> DataFrame:
    """A broadcast hint for a table of counted size (a count reads Parquet footers only), none beyond ``most``."""
    return F.broadcast(df) if df.count() <= most else df


def brand_number(brand: Column) -> Column:
    return F.regexp_extract(brand, r"#(\d+)$", 1).cast("long")


def unordered(a: Column, b: Column) -> list[Column]:
    return [F.least(a, b).alias("a"), F.greatest(a, b).alias("b")]


def nation_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``a, b, n``: line items traded between the nations of customer and supplier, without direction.

    Line items are counted per order and supplier nation first, so the joins after that carry counts.
    """
    item = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")
    supplier = small(table(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").alias("sn")))
    order = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    customer = small(table(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").alias("cn")))
    sold = item.join(supplier, item.l_suppkey == supplier.s_suppkey).groupBy("l_orderkey", "sn").agg(F.count(F.lit(1)).alias("n"))
    placed = order.join(customer, order.o_custkey == customer.c_custkey).select("o_orderkey", "cn")
    met = sold.join(placed, sold.l_orderkey == placed.o_orderkey).filter("cn <> sn")
    return met.groupBy(*unordered(F.col("cn").cast("long"), F.col("sn").cast("long"))).agg(F.sum("n").alias("n"))


def _pairs_within(rows: DataFrame, group: str, member: str) -> DataFrame:
    """Pairs that share a group, by its set of members: one shuffle by group, no self-join; groups are orders."""
    sets = rows.groupBy(group).agg(F.array_sort(F.collect_set(member)).alias("s")).filter(F.size("s") > 1)
    first = sets.select("s", F.posexplode("s").alias("i", "a"))
    pairs = first.select("a", F.explode(F.slice("s", F.col("i") + 2, F.greatest(F.size("s") - F.col("i") - 1, F.lit(0)))).alias("b"))
    return pairs.groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"))


def brand_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = small(table(spark, sf_dir, "part").select("p_partkey", brand_number(F.col("p_brand")).alias("brand")))
    item = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    return _pairs_within(item.join(part, item.l_partkey == part.p_partkey), "l_orderkey", "brand")


def supplier_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs_within(table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_suppkey").cast("long").alias("supp")), "l_orderkey", "supp")


def _pairs_of(group: np.ndarray, member: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs of different members that share a group, each once, the smaller one first."""
    order = np.lexsort((member, group))
    g, m = group[order], member[order]
    first = np.ones(len(g), bool)
    first[1:] = (g[1:] != g[:-1]) | (m[1:] != m[:-1])
    g, m = g[first], m[first]
    for step in range(1, len(g)):
        met = g[step:] == g[:-step]
        if not met.any():
            return
        yield m[:-step][met], m[step:][met]


def _dealt_pairs(batches: Iterator[pa.RecordBatch], buckets: int) -> Iterator[pa.RecordBatch]:
    """``bucket, pairs`` from rows ``group, member`` in the order of groups: pairs in both directions, by the bucket of their first end."""

    def whole_groups() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        g = m = np.zeros(0, np.int64)
        for batch in batches:
            if batch.num_rows:
                g, m = (np.concatenate([x, batch.column(i).to_numpy()]) for i, x in enumerate((g, m)))
                at = int(np.searchsorted(g, g[-1]))  # the last group may go on
                yield g[:at], m[:at]
                g, m = g[at:], m[at:]
        yield g, m

    def deal(held: list[np.ndarray]) -> pa.RecordBatch:
        pairs = np.concatenate(held)
        to = (pairs[:, 0].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)) % np.uint64(buckets)
        order = np.argsort(to.astype(np.uint16) if buckets <= 1 << 16 else to, kind="stable")
        pairs, (at, start) = pairs[order], np.unique(to[order], return_index=True)
        blobs = [x.tobytes() for x in np.split(pairs, start[1:])]
        return pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(blobs, pa.binary())], names=["bucket", "pairs"])

    held, n = [], 0
    for g, m in whole_groups():
        for a, b in _pairs_of(g, m):
            held += [np.column_stack([a, b]), np.column_stack([b, a])]
            n += 2 * len(a)
            if n >= HELD_PAIRS:
                yield deal(held)
                held, n = [], 0
    if held:
        yield deal(held)


def _counted(u: np.ndarray, p: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Each ``u, p`` once, in their order, with its sum of ``n``."""
    order = np.lexsort((p, u))
    u, p, n = u[order], p[order], n[order]
    first = np.ones(len(u), bool)
    first[1:] = (u[1:] != u[:-1]) | (p[1:] != p[:-1])
    at = np.flatnonzero(first)
    return u[at], p[at], np.add.reduceat(n, at) if len(at) else n


def _ranked_pairs(batches: Iterator[pa.RecordBatch], top: int) -> Iterator[pa.RecordBatch]:
    """``u, p, n, rk``: the ``top`` strongest partners of each ``u`` (ties to the smaller key); all pairs of a ``u`` are in one task."""
    known, held, n = (np.zeros(0, np.int64),) * 3, [], 0

    def merged() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        new = np.concatenate([np.zeros((0, 2), np.int64), *held])
        return _counted(*(np.concatenate([x, y]) for x, y in zip(known, (new[:, 0], new[:, 1], np.ones(len(new), np.int64)), strict=True)))

    for batch in batches:
        for blob in batch.column("pairs"):
            held.append(np.frombuffer(blob.as_py(), "<i8").reshape(-1, 2))
            n += len(held[-1])
            if n >= max(HELD_PAIRS, len(known[0])):
                known, held, n = merged(), [], 0
    u, p, n = merged()
    order = np.lexsort((-n, u))
    u, p, n = u[order], p[order], n[order]
    rank = 1 + np.arange(len(u)) - np.searchsorted(u, u)
    kept = rank <= top
    yield pa.RecordBatch.from_arrays([pa.array(x[kept]) for x in (u, p, n, rank)], names=["u", "p", "n", "rk"])


def _strongest_within(rows: DataFrame, group: str, member: str, top: int) -> DataFrame:
    """``a, b, n, rk`` of :func:`_pairs_within`, only pairs among the ``top`` strongest of either end, whose better rank is ``rk``.

    Groups are read in their order; pairs go as bytes to the bucket of their first end, which counts and ranks them.
    """
    buckets = max(1, -(-rows.count() // BUCKET_ROWS))
    items = rows.select(F.col(group).cast("long"), F.col(member).cast("long")).dropna()
    dealt = items.repartition(F.col(group)).sortWithinPartitions(group).mapInArrow(lambda batches: _dealt_pairs(batches, buckets), "bucket int, pairs binary")
    ranked = dealt.repartitionById(buckets, F.col("bucket")).mapInArrow(lambda batches: _ranked_pairs(batches, top), "u long, p long, n long, rk long")
    return _by_better_rank(ranked)


def _by_better_rank(ranked: DataFrame) -> DataFrame:
    return ranked.groupBy(*unordered(F.col("u"), F.col("p")), "n").agg(F.min("rk").alias("rk"))


def _vector_blocks(vectors: DataFrame) -> DataFrame:
    """``vec_id, x, norm`` as rows of up to VECTOR_BLOCK vectors, by key, each of length 1."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, VECTOR_BLOCK):
                part = batch.slice(start, VECTOR_BLOCK).sort_by("vec_id")
                x = np.array(part.column("x").to_pylist(), "<f8") / part.column("norm").to_numpy()[:, None]
                yield pa.RecordBatch.from_pydict({"ids": [part.column("vec_id").to_pylist()], "x": pa.array([x.tobytes()], pa.binary())})

    return vectors.mapInArrow(run, "ids array<long>, x binary")


def _nearest_of_blocks(pairs: DataFrame, m: int) -> DataFrame:
    """``p, q, n`` of pairs of blocks: for each vector of a left block the m nearest of the right blocks that follow each other beside it."""
    none = np.int16(np.iinfo(np.int16).max)

    def emit(ids: np.ndarray, n: np.ndarray, q: np.ndarray) -> pa.RecordBatch:
        met = n < none
        return pa.RecordBatch.from_arrays([pa.array(np.broadcast_to(ids[:, None], n.shape)[met]), pa.array(q[met]), pa.array(n[met].astype(np.int64))], names=["p", "q", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        left, best = None, None
        for batch in batches:
            for i in range(batch.num_rows):
                r = batch.slice(i, 1).to_pylist()[0]
                a, b = (np.array(r[k], np.int64) for k in ("ids", "ids2"))
                x, y = (np.frombuffer(r[k], "<f8").reshape(len(ids), -1) for k, ids in (("x", a), ("x2", b)))
                n = np.maximum(1, np.floor(1000 * (1 - np.round(x @ y.T, 9)) + 0.5)).astype(np.int16)
                n[a[:, None] == b] = none
                at = np.argsort(n, axis=1, kind="stable")[:, :m]
                n, q = np.take_along_axis(n, at, axis=1), b[at]
                if best is not None and r["x"] == left[1] and np.array_equal(a, left[0]):
                    n, q = np.hstack([best[0], n]), np.hstack([best[1], q])
                    at = np.lexsort((q, n), axis=1)[:, :m]
                    n, q = np.take_along_axis(n, at, axis=1), np.take_along_axis(q, at, axis=1)
                elif best is not None:
                    yield emit(left[0], *best)
                left, best = (a, r["x"]), (n, q)
        if best is not None:
            yield emit(left[0], *best)

    return pairs.mapInArrow(run, "p long, q long, n long")


def vector_pairs(spark: SparkSession, sf_dir: str, m: int) -> DataFrame:
    """``a, b, n``: n = round(1000 x (1 - cosine)), at least 1, of the m nearest of each vector; exact at every size: blocks of vectors meet all blocks and keep the m best."""
    v = table(spark, sf_dir, "embeddings").filter("embedding is not null").select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("x"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    blocks = _vector_blocks(v.withColumn("norm", F.sqrt(dot("x", "x"))).filter("norm > 0"))
    near = _nearest_of_blocks(blocks.crossJoin(blocks.select(F.col("ids").alias("ids2"), F.col("x").alias("x2"))), m)
    kept = near.withColumn("r", F.row_number().over(W.partitionBy("p").orderBy("n", "q"))).filter(F.col("r") <= m)
    return kept.select(*unordered(F.col("p"), F.col("q")), "n").distinct()


PAIRS = {"nation": nation_pairs, "brand": brand_pairs, "supplier": supplier_pairs}


def vertices(spark: SparkSession, sf_dir: str, kind: str, terminals: int) -> DataFrame:
    """``v, is_terminal``: the keys of the dimension; terminals are spread evenly over the sorted keys (nations: the first ones)."""
    keys = {
        "nation": lambda: table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("v")),
        "brand": lambda: table(spark, sf_dir, "part").select(brand_number(F.col("p_brand")).alias("v")).distinct(),
        "supplier": lambda: table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("v")),
        "vectors": lambda: table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("v")),
    }[kind]()
    if kind == "nation":
        return keys.withColumn("is_terminal", F.col("v") < terminals)
    n = keys.count()
    at = [i * n // terminals for i in range(terminals)]
    ranked = keys.withColumn("i", F.row_number().over(W.orderBy("v")) - 1)
    return ranked.select("v", F.col("i").isin(at).alias("is_terminal"))


def ranked_partners(pairs: DataFrame, top: int) -> DataFrame:
    """``a, b, n, rk``: pairs that are among the ``top`` strongest of either end (ties to the smaller key), with the better of the two ranks."""
    both = pairs.select(F.col("a").alias("u"), F.col("b").alias("p"), "n").unionByName(pairs.select(F.col("b").alias("u"), F.col("a").alias("p"), "n"))
    rank = F.row_number().over(W.partitionBy("u").orderBy(F.col("n").desc(), "p"))
    return _by_better_rank(both.withColumn("rk", rank).filter(F.col("rk") <= top))


def top_partners(pairs: DataFrame, top: int | None) -> DataFrame:
    """Pairs that are among the ``top`` strongest of either end (ties to the smaller key)."""
    return pairs if top is None else ranked_partners(pairs, top).drop("rk")


def _strongest(spark: SparkSession, sf_dir: str, kind: str, top: int) -> DataFrame:
    if kind == "supplier":
        return _strongest_within(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey"), "l_orderkey", "l_suppkey", top)
    return ranked_partners(PAIRS[kind](spark, sf_dir), top)


def edges(spark: SparkSession, sf_dir: str, kind: str, top: int | None, terminals: int, ends: DataFrame | None = None) -> DataFrame:
    """``u, v, n, w``; the cost rises with the number of terminal ends: 100 x (1 + ends) + n mod 11 - 5."""
    if kind == "vectors":
        return vector_pairs(spark, sf_dir, top or 4).select(F.col("a").alias("u"), F.col("b").alias("v"), "n", F.col("n").alias("w"))
    ends = ends if ends is not None else vertices(spark, sf_dir, kind, terminals)
    return _with_costs(PAIRS[kind](spark, sf_dir) if top is None else _strongest(spark, sf_dir, kind, top), ends).drop("rk")


def _with_costs(pairs: DataFrame, ends: DataFrame) -> DataFrame:
    t = F.broadcast(ends.filter("is_terminal").select(F.col("v").alias("t")))  # as many rows as there are terminals
    marked = pairs.join(t.withColumnRenamed("t", "ta"), F.col("a") == F.col("ta"), "left").join(t.withColumnRenamed("t", "tb"), F.col("b") == F.col("tb"), "left")
    ends_in = F.col("ta").isNotNull().cast("int") + F.col("tb").isNotNull().cast("int")
    return marked.withColumn("w", (100 * (1 + ends_in) + F.col("n") % 11 - 5).cast("long")).drop("ta", "tb").withColumnsRenamed({"a": "u", "b": "v"})


def steiner(spark: SparkSession, sf_dir: str, kind: str, top: int | None, terminals: int) -> Graph:
    v = vertices(spark, sf_dir, kind, terminals)
    return Graph.from_frames(v, edges(spark, sf_dir, kind, top, terminals, v))


def steiner_by_top(spark: SparkSession, sf_dir: str, kind: str, tops: Sequence[int], terminals: int) -> Iterator[Graph]:
    """:func:`steiner` for each of ``tops``, from pairs that are counted and ranked once."""
    v = vertices(spark, sf_dir, kind, terminals)
    ranked = _with_costs(_strongest(spark, sf_dir, kind, max(tops)), v).persist(StorageLevel.MEMORY_AND_DISK)
    try:
        for top in tops:
            yield Graph.from_frames(v, ranked.filter(F.col("rk") <= top))
    finally:
        ranked.unpersist()
