"""Bundles as rows: reading sorted rows back into linked nodes, and writing nodes with the ancestors each route needs."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa

from treesearch import codec
from treesearch.contract import Delta
from treesearch.tree import Node

ROWS = pa.schema(
    [
        ("kind", pa.string()), ("instance_id", pa.int64()), ("path", pa.binary()), ("depth", pa.int32()),
        ("steps", pa.list_(pa.struct([("op", pa.int8()), ("a", pa.int64()), ("b", pa.int64())]))), ("payload", pa.binary()),
        ("lb", pa.float64()), ("route", pa.int32()), ("born", pa.int32()), ("ub", pa.float64()), ("state", pa.binary()), ("counters", pa.map_(pa.string(), pa.float64())),
        ("above", pa.list_(pa.struct([("steps", pa.list_(pa.struct([("op", pa.int8()), ("a", pa.int64()), ("b", pa.int64())]))), ("payload", pa.binary()), ("lb", pa.float64())]))),
    ]
)
BATCH = 4096


def _row(**x) -> dict:
    return {name: x.get(name) for name in ROWS.names}


def batch(rows: list[dict]) -> pa.RecordBatch:
    return pa.RecordBatch.from_pylist(rows, schema=ROWS)


def node_row(kind: str, node: Node, route: int, instance: int = 0, whole: bool = False) -> dict:
    """``whole``: the full layout, in which the row holds the deltas of all its ancestors too."""
    steps = lambda d: [{"op": o, "a": a, "b": b} for o, a, b in d.steps]
    above = [{"steps": steps(d), "payload": d.payload, "lb": d.lb} for d in node.chain()[:-1]] if whole else None
    return _row(kind=kind, instance_id=instance, path=node.path, depth=node.depth, steps=steps(node.delta), payload=node.delta.payload, lb=node.lb, route=route, born=node.born, above=above)


def state_row(state, instance: int = 0) -> dict:
    return _row(kind="state", instance_id=instance, ub=float(getattr(state, "value", float("nan"))), state=state.dump())


def stat_row(counters: dict[str, float], instance: int = 0) -> dict:
    return _row(kind="stat", instance_id=instance, counters=sorted((k, float(v)) for k, v in counters.items()))


def _delta(row: dict) -> Delta:
    return Delta(tuple((s["op"], s["a"], s["b"]) for s in row["steps"] or ()), row["lb"], row["payload"])


def merge_stream(batches: Iterator[pa.RecordBatch]) -> Iterator[Node]:
    """Open nodes from rows sorted by path (ancestors come before what is below them; repeated ancestors are next to each other and are dropped)."""
    stack: list[Node] = []
    for b in batches:
        for r in b.to_pylist():
            path = r["path"]
            if stack and r["kind"] == "anc" and stack[-1].path == path:
                continue
            while stack and not path.startswith(stack[-1].path):
                stack.pop()
            parent = stack[-1] if stack else None
            for at, x in zip([0, *codec.levels(path)], r["above"] or (), strict=False):
                parent = Node(path[:at], parent, _delta(x), r["born"])
            node = Node(path, parent, _delta(r), r["born"])
            node.depth = r["depth"]
            if r["kind"] == "anc":
                stack.append(node)
            else:
                yield node


def emit(leaves: list[Node], routes: list[int], layout: str = "shared", instance: int = 0) -> Iterator[pa.RecordBatch]:
    """Rows of the leaves by route, one route after the other, with each ancestor once for each route that needs it."""
    by: dict[int, list[Node]] = {}
    for x, r in zip(leaves, routes, strict=True):
        by.setdefault(r, []).append(x)
    rows: list[dict] = []
    for route in sorted(by):
        seen: set[bytes] = set()
        for leaf in by.pop(route):
            if layout == "shared":
                for a in leaf.ancestors():
                    if a.path not in seen:
                        seen.add(a.path)
                        rows.append(node_row("anc", a, route, instance))
            rows.append(node_row("open", leaf, route, instance, whole=layout == "full"))
            if len(rows) >= BATCH:
                yield batch(rows)
                rows = []
    if rows:
        yield batch(rows)
