"""Column functions on positions and chains, and user-defined functions that reach a solver from SQL."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def path_prefixes(path: Column) -> Column:
    """All ancestors of a position, the root first."""
    return F.transform(F.sequence(F.lit(0), F.length(path) - 1), lambda i: F.substring(path, 1, i))


def parent(path: Column) -> Column:
    return F.when(F.length(path) > 0, F.substring(path, 1, F.length(path) - 1))


def is_ancestor(a: Column, b: Column) -> Column:
    return (F.length(a) < F.length(b)) & F.startswith(b, a)


def count_steps(steps: Column, op: int) -> Column:
    return F.size(F.filter(steps, lambda s: s["op"] == op))


def merge_counters(a: Column, b: Column) -> Column:
    return F.map_zip_with(a, b, lambda k, x, y: F.coalesce(x, F.lit(0.0)) + F.coalesce(y, F.lit(0.0)))
