"""Dealing open nodes to k bundles, at random and evenly."""

from __future__ import annotations

import random
from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def assign_routes(n: int, k: int, seed: int, mode: str = "random", units: Sequence | None = None) -> list[int]:
    """A bundle for each of n nodes: sizes differ by one at most, and a random offset keeps the larger ones from piling up on the low bundles.

    ``units``: nodes of one unit (siblings) stay together, sizes then differ by a unit. ``contiguous`` deals in blocks (ablation).
    """
    rng = random.Random(seed)
    if mode == "contiguous":
        return [i * k // n for i in range(n)]
    offset = rng.randrange(k)
    if units is not None:
        groups: dict = {}
        for i, u in enumerate(units):
            groups.setdefault(u, []).append(i)
        keys = sorted(groups)
        rng.shuffle(keys)
        out, load = [0] * n, [0] * k
        for key in keys:
            r = min(range(k), key=lambda j: (load[j], (j - offset) % k))
            load[r] += len(groups[key])
            for i in groups[key]:
                out[i] = r
        return out
    order = list(range(n))
    rng.shuffle(order)
    out = [0] * n
    for place, i in enumerate(order):
        out[i] = (offset + place) % k
    return out


def split_frame(df: DataFrame, key: str, k: int, seed: int) -> DataFrame:
    """Relational form: rank by a seeded hash within md5 buckets first, so that no task ranks all rows; sizes within each bucket differ by one."""
    h = F.md5(F.concat(F.lit(f"{seed}:"), F.col(key).cast("string")))
    bucket = F.substring(h, 1, 2)
    place = F.row_number().over(W.partitionBy(bucket).orderBy(h, key)) - 1
    return df.withColumn("route", ((place + F.conv(bucket, 16, 10).cast("int")) % k).cast("int"))


def adapt_beta(open_count: int, slots: int, low: int, high: int, factor: int = 8) -> int:
    """More children at once while open nodes are few."""
    return high if open_count < slots * factor else low
