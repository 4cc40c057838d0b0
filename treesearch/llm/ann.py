"""Nearest neighbours by inner product with a forest of sorted hash prefixes, dealt over the cluster by prefix.

A tree sorts all vectors by a string of sign bits: random projections of the vector with one more component
that makes all norms equal, so that nearness of directions is order of inner products. The bits of a tree
are drawn, in an order of its own, from a pool of projections that all trees share. Each tree's sorted array
is cut into blocks at quantiles; a vector goes once to its block in each tree, never to others.

A query descends in each tree to its longest matching prefix; then all trees ascend together, one bit at
a time, until the prefixes hold enough rows (the last bit only in as many trees as it takes). It is sent only to the blocks that its prefixes reach, where it is
scored, exactly and in double precision, with the rows under the prefix, which stand together. The answers are
merged by rank.

Cuts, counts under prefixes, the number of trees and how many rows are enough are fitted on a bounded sample of
vectors: on it the nearest rows of some sampled vectors are known, and the cheapest setting that finds ``RECALL`` of
them is taken. More trees, whose prefixes are longer, pay where there are many rows. So where
directions have structure a query sees a small part of the rows, and where they have none it sees as much as it takes.
Neighbours in a sample lie farther off than in the whole table, so the share errs to the large side.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from treesearch.llm.common import hottest, join_unique, lean, materialize

#: Numbers of trees that may be taken, and how many at most unless the caller allows more: each is a copy of all vectors on disk. Bits of a hash string, projections of the pool.
TREES, MOST_TREES, BITS, POOL = (8, 16, 32, 64), 16, 32, 512
#: Rows of a block, vectors of the sample for each length of vector (in all at most ``SAMPLE_ALL``), and of these the ones whose neighbours are sought.
BLOCK_ROWS, SAMPLE, SAMPLE_ALL, PROBES = 8192, 16_384, 65_536, 96
#: The share of true neighbours that the sample's own search has to find, and the shares of rows, counted in each tree, that are tried.
RECALL = 0.93
SHARES = tuple(0.002 * 1.15**i for i in range(75)) + (65.0,)
#: What a further tree costs for each row, in products of two vectors.
TREE_COST = 3
NEIGHBOURS, QUERY_EVERY, QUERY_BLOCK = 20, 20, 512
SEED = 5


def projections(dim: int) -> tuple[np.ndarray, np.ndarray]:
    """(the pool of projections of vectors with one more component, the bits of each tree as numbers in the pool)."""
    rng = np.random.default_rng([SEED, dim])
    return rng.standard_normal((POOL, dim + 1)), np.stack([rng.permutation(POOL)[:BITS] for _ in range(TREES[-1])])


def hash_strings(x: np.ndarray, planes: np.ndarray, bits: np.ndarray) -> np.ndarray:
    """Trees x vectors: the bits of each tree as one number, the first bit highest."""
    scale = np.abs(x).max(axis=1, keepdims=True)
    signs = ((x / np.where(scale > 0, scale, 1)) @ planes.T > 0).T.astype(np.uint64)
    weights = np.uint64(1) << np.arange(BITS - 1, -1, -1, dtype=np.uint64)
    return np.stack([weights @ signs[b] for b in bits])


@dataclass
class Forest:
    """What is fitted for vectors of one length.

    ``rows`` of the table; ``radius``: square of the largest norm; ``codes``: the sample's sorted arrays, trees x sample; ``scale``: rows
    of the table for each of the sample; ``cuts``: first codes of the blocks of each tree; ``parts``: by how
    many each block is split because its rows share one code; ``enough``: rows under all prefixes, as a share of all rows.
    """

    rows: int
    radius: float
    planes: np.ndarray
    bits: np.ndarray
    codes: np.ndarray
    scale: float
    cuts: list[np.ndarray]
    parts: list[np.ndarray]
    enough: float = SHARES[-1]
    recall: float = 1.0
    scored: float = 1.0

    @classmethod
    def fit(cls, sample: np.ndarray, rows: int, radius: float, block_rows: int = BLOCK_ROWS, recall: float = RECALL, k: int = NEIGHBOURS, most_trees: int = MOST_TREES) -> Forest:
        planes, bits = projections(sample.shape[1])
        n = len(sample)
        f = cls(rows, radius, planes, bits, np.zeros((TREES[-1], n), np.uint64), rows / max(1, n), [], [])
        codes = f.of_rows(sample)
        order = np.argsort(codes, axis=1, kind="stable")
        f.codes = np.take_along_axis(codes, order, axis=1)
        f._calibrate(sample, order, recall, k, most_trees)
        blocks = max(1, -(-rows // block_rows))
        for c in f.codes:
            cut = np.unique(np.append(np.uint64(0), c[(np.arange(1, min(blocks, n)) * n) // min(blocks, n)] if n else c))
            held = np.diff(np.append(np.searchsorted(c, cut, side="left"), n)) * f.scale
            f.cuts.append(cut)
            f.parts.append(np.maximum(1, np.ceil(held / (2 * block_rows))).astype(np.int64))
        return f

    def of_rows(self, x: np.ndarray) -> np.ndarray:
        extra = np.sqrt(np.maximum(self.radius - (x**2).sum(axis=1), 0.0))
        return hash_strings(np.column_stack([x, extra]), self.planes, self.bits)

    def of_queries(self, x: np.ndarray) -> np.ndarray:
        return hash_strings(np.column_stack([x, np.zeros(len(x))]), self.planes, self.bits)

    def ranges(self, codes: np.ndarray, enough: float, least: int = 1) -> tuple[np.ndarray, np.ndarray]:
        """(first code, last code) under each tree's prefix, trees x queries, where the prefixes of all trees together hold ``enough`` of the sample, and one of them about ``least`` rows of the table."""
        n = self.codes.shape[1]
        need, least = enough * n, min(n, max(1, -(-least // max(1.0, self.scale))))
        low, high = codes.copy(), codes.copy()
        below = np.zeros(codes.shape, np.int64)  # rows one bit further down
        open_at = np.arange(codes.shape[1])
        for depth in range(BITS, -1, -1):  # ascending together from the longest prefixes
            width = np.uint64(1) << np.uint64(BITS - depth)
            start = codes[:, open_at] // width * width
            stop = start + (width - np.uint64(1))
            held = np.stack([np.searchsorted(c, b, side="right") - np.searchsorted(c, a, side="left") for c, a, b in zip(self.codes, start, stop, strict=True)])
            # the trees ascend by this bit one after the other, and stop as soon as there is enough
            together = np.cumsum(held - below[:, open_at], axis=0) + below[:, open_at].sum(axis=0)
            fine = (together >= need) & (np.maximum(np.maximum.accumulate(held, axis=0), below[:, open_at].max(axis=0)) >= least)
            done = fine[-1] | (depth == 0)
            upto = np.where(done, np.where(fine.any(axis=0), fine.argmax(axis=0), len(held) - 1), len(held) - 1)
            moves = np.arange(len(held))[:, None] <= upto
            low[:, open_at], high[:, open_at] = np.where(moves, start, low[:, open_at]), np.where(moves, stop, high[:, open_at])
            below[:, open_at] = np.where(moves, held, below[:, open_at])
            open_at = open_at[~done]
            if not len(open_at):
                break
        return low, high

    def _calibrate(self, sample: np.ndarray, order: np.ndarray, recall: float, k: int, most_trees: int) -> None:
        """Takes the number of trees and, of ``SHARES``, the least that finds ``recall`` of the true neighbours of some sampled vectors, at the least cost."""
        n, all_codes = len(sample), self.codes
        if n < 2:
            self.codes, self.bits = all_codes[: TREES[0]], self.bits[: TREES[0]]
            return
        probes = np.random.default_rng(SEED).permutation(n)[:PROBES]
        scores = sample[probes] @ sample.T
        scores[np.arange(len(probes)), probes] = -np.inf
        k = min(k, n - 1)
        bound = np.partition(scores, n - k, axis=1)[:, n - k]  # of rows that tie with the last neighbour any would do
        codes = self.of_queries(sample[probes])

        def tried(share: float) -> tuple[float, float, float]:
            low, high = self.ranges(codes[: len(self.codes)], share, 2 * k + 1)
            hit, seen, work = 0, 0, 0
            for q in range(len(probes)):
                met = np.zeros(n, bool)
                for t, c in enumerate(self.codes):
                    a, b = np.searchsorted(c, low[t, q], side="left"), np.searchsorted(c, high[t, q], side="right")
                    met[order[t, a:b]] = True
                    work += int(b - a)
                seen += int(met.sum())
                hit += min(k, int((scores[q, met] >= bound[q]).sum()))
            return hit / (k * len(probes)), seen / (n * len(probes)), work / (n * len(probes))

        best = None
        for trees in [t for t in TREES if t <= max(most_trees, TREES[0])]:
            self.codes = all_codes[:trees]
            at, most = 0, len(SHARES) - 1
            while at < most:  # more rows never find less
                middle = (at + most) // 2
                at, most = (at, middle) if tried(SHARES[middle])[0] >= recall else (middle + 1, most)
            found, seen, work = tried(SHARES[at])
            cost = trees * TREE_COST + work * self.rows / QUERY_EVERY
            if best is None or cost < best[0]:
                best = cost, trees, SHARES[at], found, seen
        _, trees, self.enough, self.recall, self.scored = best
        self.codes, self.bits = all_codes[:trees], self.bits[:trees]

    def places(self, codes: np.ndarray, salts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Trees x vectors: (block, part) of each vector in each tree."""
        block = np.stack([np.searchsorted(cut, c, side="right") - 1 for cut, c in zip(self.cuts, codes, strict=True)])
        return block, np.stack([salts % p[b] for p, b in zip(self.parts, block, strict=True)])

    def visits(self, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(query, tree, block, part) of all blocks that the codes ``low..high`` reach."""
        out = []
        for t, (cut, parts) in enumerate(zip(self.cuts, self.parts, strict=True)):
            a, b = np.searchsorted(cut, low[t], side="right") - 1, np.searchsorted(cut, high[t], side="right")
            n = b - a
            query = np.repeat(np.arange(len(n)), n)
            block = np.repeat(a - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            m = parts[block]
            part = np.arange(int(m.sum())) - np.repeat(np.cumsum(m) - m, m)
            out.append((np.repeat(query, m), np.full(int(m.sum()), t), np.repeat(block, m), part))
        return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def usable(vectors: DataFrame) -> DataFrame:
    """``vec_id long, v, dim`` of the rows that take part: no null, empty, zero or non-finite vector. A repeated vec_id is one row, its largest vector."""
    v = F.col("v")
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    given = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").alias("v")).filter("vec_id is not null and v is not null").filter(fine)
    return given.groupBy("vec_id").agg(F.max("v").alias("v")).withColumn("dim", F.size("v"))


def fit(rows: DataFrame, block_rows: int = BLOCK_ROWS, recall: float = RECALL, k: int = NEIGHBOURS, most_trees: int = MOST_TREES) -> dict[int, Forest]:
    """A forest for each length of vector among ``vec_id, v, dim``, from the vectors of least hash: ``SAMPLE`` of each length, ``SAMPLE_ALL`` of all."""
    square = F.aggregate("v", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
    counted = {r["dim"]: (r["n"], r["radius"]) for r in rows.groupBy("dim").agg(F.count(F.lit(1)).alias("n"), F.max(square).alias("radius")).collect()}  # one for each length
    if not counted:
        return {}
    most = max(1, min(SAMPLE, SAMPLE_ALL // len(counted)))
    by = W.partitionBy("dim").orderBy(F.xxhash64("vec_id"), "vec_id")
    taken = rows.withColumn("i", F.row_number().over(by)).filter(F.col("i") <= most).select("dim", "vec_id", F.col("v").cast("array<double>").alias("v")).toArrow()
    out = {}
    for dim, (n, radius) in sorted(counted.items()):
        own = taken.filter(pa.compute.equal(taken.column("dim"), dim)).sort_by("vec_id")
        out[dim] = Forest.fit(_matrix(own.column("v").combine_chunks(), dim), n, radius, block_rows, recall, k, most_trees)
    return out


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64, copy=False).reshape(len(column), dim)


PLACED = "dim int, tree int, block int, part int, kind int, code long, last long, vec_id long, v %s"


def _deal(forests, element: pa.DataType, queries: bool, k: int, wider: float = 1.0):
    """``vec_id, v, dim`` -> rows of blocks: vectors by code (kind 0), or queries (kind 1) with the codes that they seek, ``wider`` than fitted."""
    schema = pa.schema([*((c, pa.int32()) for c in ("dim", "tree", "block", "part", "kind")), ("code", pa.int64()), ("last", pa.int64()), ("vec_id", pa.int64()), ("v", pa.list_(element))])

    def rows(dim: int, batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        f, x, ids = forests.value[dim], _matrix(batch.column("v"), dim), batch.column("vec_id").to_numpy()
        if queries:
            low, high = f.ranges(f.of_queries(x), f.enough * wider, (2 * k + 1) * wider)
            who, tree, block, part = f.visits(low, high)
            code, last = low[tree, who].astype(np.int64), high[tree, who].astype(np.int64)
        else:
            codes = f.of_rows(x)
            salts = (ids.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)).astype(np.int64)
            block, part = (a.ravel() for a in f.places(codes, salts))
            who, tree = np.tile(np.arange(len(ids)), len(codes)), np.repeat(np.arange(len(codes)), len(ids))
            code = last = codes.ravel().astype(np.int64)
        for a in range(0, len(who), 4096):
            own = slice(a, a + 4096)
            small = [pa.array(c.astype(np.int32)) for c in (np.full(len(who[own]), dim), tree[own], block[own], part[own], np.full(len(who[own]), int(queries)))]
            yield pa.RecordBatch.from_arrays([*small, pa.array(code[own]), pa.array(last[own]), pa.array(ids[who[own]]), batch.column("v").take(pa.array(who[own])).cast(schema.field("v").type)], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            dims = batch.column("dim").to_numpy()
            for dim in np.unique(dims).tolist():
                part = batch.filter(pa.array(dims == dim))
                for a in range(0, part.num_rows, QUERY_BLOCK):
                    yield from rows(dim, part.slice(a, QUERY_BLOCK))

    return run


FOUND = "query long, vec_id long, score double"
_FOUND = pa.schema([("query", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])


def _answers(ids: np.ndarray, vectors: np.ndarray, codes: np.ndarray, asked: pa.RecordBatch, k: int) -> pa.RecordBatch:
    """The at most ``k`` best rows of a block, sorted by code, for each query; ties to the smaller id."""
    q = _matrix(asked.column("v"), vectors.shape[1])
    q_ids = asked.column("vec_id").to_numpy()
    low, high = np.searchsorted(codes, asked.column("code").to_numpy(), side="left"), np.searchsorted(codes, asked.column("last").to_numpy(), side="right")
    pair = low * (len(ids) + 1) + high
    by = np.argsort(pair, kind="stable")
    out: list[tuple] = []
    for group in np.split(by, np.flatnonzero(np.diff(pair[by])) + 1):
        a, b = int(low[group[0]]), int(high[group[0]])
        if a == b:
            continue
        near = q[group] @ vectors[a:b].T
        if b - a > k:
            bound = np.partition(near, b - a - k, axis=1)[:, b - a - k]
            near[near < (bound - 1e-9 * (1 + np.abs(bound)))[:, None]] = -np.inf  # near ties are settled below
        who, at = np.nonzero(near > -np.inf)
        exact = (vectors[a + at] * q[group[who]]).sum(axis=1)
        found = ids[a + at]
        best = np.lexsort((found, -exact, who))
        head = np.searchsorted(who[best], np.arange(len(group)))
        best = best[np.arange(len(best)) - head[who[best]] < k]
        out.append((q_ids[group[who[best]]], found[best], exact[best]))
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate([x[i] for x in out]) if out else [], t.type) for i, t in enumerate(_FOUND)], schema=_FOUND)


def _search(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, ids, mats, codes = None, [], [], []
        for batch in batches:
            parts = np.stack([batch.column(c).to_numpy().astype(np.int64) for c in ("dim", "tree", "block", "part", "kind")])
            cuts = [0, *(np.flatnonzero(np.diff(parts, axis=1).any(axis=0)) + 1).tolist(), batch.num_rows]
            for a, b in zip(cuts, cuts[1:], strict=False):
                if a == b:
                    continue
                *block, kind = parts[:, a].tolist()
                if block != key:
                    key, ids, mats, codes = block, [], [], []
                part = batch.slice(a, b - a)
                if kind == 0:
                    ids.append(part.column("vec_id").to_numpy())
                    mats.append(_matrix(part.column("v"), block[0]))
                    codes.append(part.column("code").to_numpy())
                elif ids:
                    if len(ids) > 1:
                        ids, mats, codes = [np.concatenate(ids)], [np.concatenate(mats)], [np.concatenate(codes)]
                    for i in range(0, part.num_rows, QUERY_BLOCK):
                        yield _answers(ids[0], mats[0], codes[0], part.slice(i, QUERY_BLOCK), k)

    return run


def nearest(vectors: DataFrame, k: int = NEIGHBOURS, every: int = QUERY_EVERY, recall: float = RECALL, block_rows: int = BLOCK_ROWS, most_trees: int = MOST_TREES) -> DataFrame:
    """``query_id, rank, vec_id, score``: for each row whose id ``every`` divides, its ``k`` nearest other rows found.

    Reads ``vec_id, embedding`` (other columns are ignored). Vectors of another length than the query's are
    never compared; rows that repeat a vec_id are one, its largest vector; fewer than k candidates give all;
    no usable row gives no rows. Equal vectors, of which there may be very many, are searched for once: of
    each only the k + 1 smallest ids can be among the nearest of any query, and only these become candidates.
    """
    spark = vectors.sparkSession
    rows = materialize(usable(vectors), "vectors")
    kind = rows.schema["v"].dataType.simpleString()
    element = pa.float32() if "float" in kind else pa.float64()
    if kind not in ("array<float>", "array<double>"):
        rows, kind = rows.withColumn("v", F.col("v").cast("array<double>")), "array<double>"
    ranked = F.row_number().over(W.partitionBy("v").orderBy("vec_id"))
    few = materialize(rows.withColumn("i", ranked).filter(F.col("i") <= k + 1).select("vec_id", "v", "dim"), "vectors-distinct")
    fitted = fit(few, block_rows, recall, k, most_trees)
    forests = spark.sparkContext.broadcast(fitted)  # a sample of bounded size, and a cut for each block, at most as many as the sample
    queries = rows.filter(F.col("vec_id") % every == 0)
    classes = materialize(queries.groupBy("v").agg(F.min("vec_id").alias("query"), F.count(F.lit(1)).alias("n")), "vectors-asked")
    asked = classes.select(F.col("query").alias("vec_id"), "v", F.size("v").alias("dim"))
    block = ["dim", "tree", "block", "part"]
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-sum(f.rows * len(f.bits) for f in fitted.values()) // (16 * block_rows)))
    by = W.partitionBy("query").orderBy(F.col("score").desc(), "vec_id")
    most = F.create_map(*[F.lit(x) for dim, f in fitted.items() for x in (dim, min(k + 1, f.rows))]) if fitted else F.lit(0)
    answered, wider = [], 1.0
    while True:
        placed = few.mapInArrow(lean(_deal(forests, element, False, k)), PLACED % kind).unionByName(asked.mapInArrow(lean(_deal(forests, element, True, k, wider)), PLACED % kind))
        dealt = placed.repartition(n, *block).sortWithinPartitions(*block, "kind", "code", "vec_id")
        found = dealt.mapInArrow(lean(_search(k + 1)), FOUND).groupBy("query", "vec_id").agg(F.max("score").alias("score"))
        found = found.withColumn("i", F.row_number().over(by)).filter(F.col("i") <= k + 1)
        best = materialize(found.groupBy("query").agg(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("s"), "vec_id"))).alias("best")), "vectors-found")  # k + 1 at most
        asked = asked.join(best.select(F.col("query").alias("vec_id"), F.size("best").alias("n")), "vec_id", "left")
        asked = materialize(asked.filter(F.coalesce("n", F.lit(0)) < (F.element_at(most, F.col("dim")) if fitted else 0)).select("vec_id", "v", "dim"), "vectors-short")
        answered.append(best.join(asked.select(F.col("vec_id").alias("query")), "query", "left_anti"))
        if not asked.count():
            break
        wider *= 16  # where the sample is too thin: prefixes that held fewer than k rows
    best = reduce(DataFrame.unionByName, answered)
    own = join_unique(queries.select(F.col("vec_id").alias("query_id"), "v"), classes.select("v", "query"), "v", hottest(classes, "v"))
    met = join_unique(own.select("query_id", "query"), best, "query", hottest(classes, "query"))
    # each query's own row is left out; a set in which it does not stand loses its last
    others = F.slice(F.filter("best", lambda x: x["vec_id"] != F.col("query_id")), 1, k)
    return met.select("query_id", F.posexplode(others).alias("rank", "x")).select("query_id", (F.col("rank") + 1).alias("rank"), F.col("x.vec_id").alias("vec_id"), (-F.col("x.s")).alias("score"))
