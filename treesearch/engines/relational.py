"""Level-synchronous branch and bound in DataFrame expressions, for problems whose bound is an expression.

Knapsack: items in order of value density; level i decides item i. A node is (weight, value); its bound
is the fractional fill of the remaining items, from prefix sums that the plan holds as literals. Every
level is one narrow projection: children by ``explode``, bound by a search in the arrays, and a filter
against the incumbent, which is the best value plus greedy fill seen so far. Levels are written to the
shared folder every ``checkpoint_every`` levels so that plans stay short.
"""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from treesearch.store import shared_dir


def _numbers(values: list[int]) -> Column:
    """One literal array of any length: a constant that is folded when the plan is made."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>")


def knapsack_levels(spark: SparkSession, items: list[tuple[int, int, int]], capacity: int, checkpoint_every: int = 6) -> tuple[int, list[int]]:
    """``items``: (key, weight, value), positive integers. (optimum, nodes that stay open at each level)."""
    items = sorted(items, key=lambda x: (-x[2] / x[1], x[0]))
    n = len(items)
    weights, values = [0], [0]
    for _, w, v in items:
        weights.append(weights[-1] + w)
        values.append(values[-1] + v)
    pw, pv = _numbers(weights), _numbers(values)
    nodes = spark.range(1).select(F.lit(0).cast("long").alias("w"), F.lit(0).cast("long").alias("v"))
    best, sizes = 0, []
    for i, (_, w, v) in enumerate(items):
        children = nodes.select(F.explode(F.array(F.struct((F.col("w") + w).alias("w"), (F.col("v") + v).alias("v")), F.struct("w", "v"))).alias("c")).select("c.*").filter(F.col("w") <= capacity)
        # how many of the items i+1.. fit in full: the last prefix sum within what is left
        room = F.lit(capacity) - F.col("w") + F.lit(weights[i + 1])
        full = F.size(F.filter(pw, lambda x: x <= room)) - 1
        children = children.withColumn("full", F.greatest(full, F.lit(i + 1)))
        gained = F.col("v") + F.element_at(pv, F.col("full") + 1) - values[i + 1]
        left = room - F.element_at(pw, F.col("full") + 1)
        more = F.when(F.col("full") < n, F.floor(left * (F.get(pv, F.col("full") + 1) - F.get(pv, F.col("full"))) / F.greatest(F.lit(1), F.get(pw, F.col("full") + 1) - F.get(pw, F.col("full"))))).otherwise(0)
        children = children.withColumn("low", gained).withColumn("high", gained + more)
        if (i + 1) % checkpoint_every == 0 or i + 1 == n:
            path = shared_dir(spark, "levels")
            children.write.parquet(path)
            children = spark.read.parquet(path)
        found = children.agg(F.max("low").alias("low")).first()["low"]
        best = max(best, found or 0)
        nodes = children.filter(F.col("high") > best).groupBy("w").agg(F.max("v").alias("v"))  # of equal weights only the best can win
        sizes.append(0 if best == 0 else nodes.count())
        if not sizes[-1]:
            break
    return best, sizes
