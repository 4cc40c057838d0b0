"""Looking at physical plans: what was pushed, how many exchanges, where Python runs."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def text(df: DataFrame) -> str:
    return df._jdf.queryExecution().toString()


def physical(df: DataFrame) -> str:
    return text(df).split("== Physical Plan ==")[-1]


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"\bExchange\b", physical(df)))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", physical(df))


def read_schemas(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: (struct<[^\n]*>)", physical(df))


def python_nodes(df: DataFrame) -> list[str]:
    return re.findall(r"\b(\w*(?:Python|Pandas|Arrow)\w*)\b", physical(df))


def nested_loops(df: DataFrame) -> int:
    return len(re.findall(r"CartesianProduct|BroadcastNestedLoopJoin", physical(df)))
