"""Positions in the full tree of three children in SQL; nodes are numbered from 0, level by level."""

from __future__ import annotations

#: The first node of each level.
FIRSTS = "[" + ", ".join(f"{(3**d - 1) // 2}::BIGINT" for d in range(41)) + "]"


def paths(table: str, key: str) -> str:
    """``path_hex, depth`` of the node that each row's key numbers."""
    digit = "printf('%02X', (k - a) // CAST(pow(3, d - 1 - j) AS BIGINT) % 3)"
    return f"""SELECT array_to_string(list_transform(range(d), lambda j: {digit}), '') AS path_hex, d AS depth
        FROM (SELECT k, d, {FIRSTS}[d + 1] AS a FROM (SELECT {key} AS k, CAST(len(list_filter({FIRSTS}, lambda x: x <= {key})) - 1 AS INTEGER) AS d FROM {table}))"""
