"""Statistics that any problem has, merged by sum (or by maximum, for peaks)."""

from __future__ import annotations

from collections.abc import Iterable

PEAKS = frozenset({"peak_open", "height"})


def merge(into: dict[str, float], other: dict[str, float]) -> dict[str, float]:
    for k, v in other.items():
        into[k] = max(into.get(k, 0.0), v) if k in PEAKS else into.get(k, 0.0) + v
    return into


def total(many: Iterable[dict[str, float]]) -> dict[str, float]:
    out: dict[str, float] = {}
    for x in many:
        merge(out, x)
    return out
