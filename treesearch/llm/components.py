"""Connected components of a table of links, by alternating star contractions; each round is written to the shared folder. A bounded number of links is settled by one task."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treesearch.llm.common import discard, hottest, join_unique, lean, materialize

#: Links, repeated ones included, that one task settles in memory (16 MB); more of them are contracted in rounds.
FEW_LINKS = 1 << 20


def roots(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(ids, smallest id that links reach) of all ids of the links."""
    ids, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    u, v = at[: len(u)], at[len(u) :]
    root = np.arange(len(ids))
    while len(u):
        np.minimum.at(root, np.maximum(u, v), np.minimum(u, v))  # u and v are roots here
        while (root[root] != root).any():
            root = root[root]
        u, v = root[u], root[v]
        apart = u != v
        u, v = u[apart], v[apart]
    return ids, ids[root]


def _settled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    got = [(b.column("u").to_numpy(), b.column("v").to_numpy()) for b in batches if b.num_rows]
    if got:
        ids, least = roots(*map(np.concatenate, zip(*got, strict=True)))
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(least, pa.int64())], names=["id", "component"])


def _least(e: DataFrame, by: str) -> tuple[DataFrame, list]:
    low = e.groupBy("u").agg(F.min(by).alias("m"), F.count(F.lit(1)).alias("n"))
    return low.select("u", "m"), hottest(low, "u")


def _large(e: DataFrame) -> DataFrame:
    both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low, hot = _least(both, "v")
    met = join_unique(both.filter("v > u"), low.select("u", F.least("u", "m").alias("m")), "u", hot)
    return met.select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()


def _small(e: DataFrame) -> DataFrame:
    down = e.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u <> v").distinct()
    low, hot = _least(down, "v")
    own = low.select("u", F.col("m").alias("v"))
    rest = join_unique(down, low, "u", hot).filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return own.unionByName(rest).distinct()


def components(links: DataFrame, most_rounds: int = 60) -> DataFrame:
    """``u long, v long`` -> ``id, component`` for every id of a link; component = its smallest id. Written to the shared folder.

    Repeated and reversed links count once; links of an id to itself and nulls are left out. Ends when a
    round changes nothing: rows and the sum of their hashes are compared, two numbers to the driver.
    """
    measure = lambda x: tuple(x.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
    settled = lambda x: materialize(x.coalesce(1).mapInArrow(lean(_settled), "id long, component long"), "components")
    given = materialize(links.select(F.col("u").cast("long").alias("u"), F.col("v").cast("long").alias("v")).filter("u is not null and v is not null and u <> v"), "links")
    if given.count() <= FEW_LINKS:
        out = settled(given)
        discard(given)
        return out
    e = materialize(given.distinct(), "links")
    discard(given)
    before = measure(e)
    for _ in range(most_rounds):
        if before[0] <= FEW_LINKS:
            out = settled(e)
            discard(e)
            return out
        larger = materialize(_large(e), "links")
        new = materialize(_small(larger), "links")
        discard(e)
        discard(larger)
        e, mark = new, measure(new)
        if mark == before:
            break
        before = mark
    else:
        raise RuntimeError("components did not settle")
    out = materialize(e.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(e.select(F.col("v").alias("id"), F.col("v").alias("component"))).distinct(), "components")
    discard(e)
    return out
