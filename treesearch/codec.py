"""Tree positions: the numbers of the children from the root down, in bytes; the root is empty.

A number below 255 is one byte, a larger one is byte 255 and four more. So byte order is preorder, a prefix
at a level's end is an ancestor, and nodes may have any number of children.
"""

from __future__ import annotations

ROOT = b""
WIDE, MORE = 255, 4


def child(path: bytes, i: int) -> bytes:
    return path + (bytes([i]) if i < WIDE else b"\xff" + (i - WIDE).to_bytes(MORE, "big"))


def levels(path: bytes) -> list[int]:
    """Where each level of the position ends."""
    out, at = [], 0
    while at < len(path):
        at += 1 if path[at] < WIDE else 1 + MORE
        out.append(at)
    return out


def prefixes(path: bytes) -> list[bytes]:
    """All ancestors, the root first, without the node itself."""
    return [path[:i] for i in [0, *levels(path)[:-1]]] if path else []


def depth(path: bytes) -> int:
    return len(levels(path))


def is_ancestor(a: bytes, b: bytes) -> bool:
    """For positions of one tree: levels are prefix-free, so a byte prefix of a position is an ancestor's."""
    return len(a) < len(b) and b.startswith(a)
