"""Fathoming: a node whose bound cannot beat the incumbent is dropped, exactly or within a tolerance."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fathom(lower: float, incumbent: float, epsilon: float = 0.0, integral: bool = True) -> bool:
    """True to drop. Integral costs round the bound up; ``epsilon`` drops what is within that share of the incumbent."""
    if math.isinf(incumbent):
        return lower == math.inf
    if integral and math.isfinite(lower):
        lower = math.ceil(lower - 1e-9)
    return lower >= (1.0 - epsilon) * incumbent - (1e-9 if epsilon else 0.0)


def fathom_column(lb: Column, ub: Column, epsilon: float = 0.0, integral: bool = False) -> Column:
    """The same as a predicate on a frontier; with a literal incumbent it is pushed to the scan."""
    return (F.ceil(lb) if integral else lb) >= (ub if not epsilon else F.lit(1.0 - epsilon) * ub)


def live(frontier: DataFrame, incumbent: float, epsilon: float = 0.0) -> DataFrame:
    return frontier.filter(F.col("lb") < (1.0 - epsilon) * incumbent)


def certified(incumbent: float, epsilon: float) -> float:
    """The least value an optimum can have after a closed search with tolerance ``epsilon``."""
    return (1.0 - epsilon) * incumbent


def global_gap(frontier: DataFrame, incumbent: float) -> float:
    """1 - (least bound of an open node) / incumbent; 0 for an empty frontier. One number to the driver."""
    low = frontier.agg(F.min("lb").alias("lb")).first()["lb"]
    return 0.0 if low is None or low >= incumbent else 1.0 - low / incumbent
