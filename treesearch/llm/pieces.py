"""Sampled SentencePiece segmentations: forward filtering and backward sampling over the piece lattice.

The vocabulary of a SentencePiece model gives the pieces; a piece weighs rank ** -alpha, so that alpha
smooths the choice (the model's own scores are only ranks). Blanks are the model's blank marks and one
stands before each text; a character without a piece goes to byte pieces. No piece has a blank behind
another character, so the lattice falls apart into units (blanks and the run that follows); longer runs fall
apart wherever no piece of their lattice crosses, so units are exact factors of the whole lattice. Each distinct
unit is filtered once for a task, and every occurrence draws its own segmentation backwards. A draw
depends on the row's key, the unit's number in its text and the step, on nothing else; decoding
concatenates bytes and is lossless for every text.
"""

from __future__ import annotations

import hashlib
import os
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from treesearch.llm.common import lean, passes, payload
from treesearch.llm.minhash import _mix

#: Where the vocabulary stands if no path is given: the environment may name another file.
MODEL = os.environ.get("PIECE_MODEL", "/opt/tokenizers/piece_bpe_32k.model")
ALPHA, SEED = 1.5, 23
#: Bytes of a unit; in a longer one the places that no piece crosses are looked for.
UNIT = 64
#: Nodes of the lattices that a task remembers; beyond it the memory starts anew, draws are the same.
MEMORY_NODES = 1_000_000
#: Bytes of text that one pass takes, and bytes of units that are filtered at once: their edges take some hundred bytes for each.
PASS, SLICE = 1 << 18, 1 << 15
_BLANK = "▁"


@dataclass
class Vocabulary:
    """``pieces``: bytes by id (None for control pieces). Prefixes with the id of a whole piece or -1: of one and two bytes in direct tables (-2: none), longer ones sorted by hash."""

    pieces: list[bytes | None]
    byte_ids: np.ndarray
    hashes: np.ndarray
    ids: np.ndarray
    weights: np.ndarray
    longest: int
    alone: np.ndarray
    one: np.ndarray
    two: np.ndarray

    @classmethod
    def load(cls, path: str = MODEL, alpha: float = ALPHA) -> Vocabulary:
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        pieces: list[bytes | None] = []
        byte_ids = np.full(256, -1, np.int64)
        weights = np.zeros(n)
        table: dict[bytes, int] = {}
        rank = 0
        for i in range(n):
            name = sp.id_to_piece(i)
            if sp.is_byte(i):
                byte_ids[int(name[3:5], 16)] = i
                pieces.append(bytes([int(name[3:5], 16)]))
            elif sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i):
                pieces.append(None)
            else:
                if _BLANK in name.lstrip(_BLANK):
                    raise ValueError("a piece holds a blank behind another character")
                rank += 1
                raw = name.replace(_BLANK, " ").encode()
                pieces.append(raw)
                weights[i] = (rank + 50.0) ** -alpha
                for k in range(1, len(raw)):
                    table.setdefault(raw[:k], -1)
                table[raw] = i
        if (byte_ids < 0).any():
            raise ValueError("the model has no byte pieces")
        weights[byte_ids] = (n + 50.0) ** -alpha
        inner = {b for p, i in table.items() if i >= 0 and len(p) > 1 for b in p}
        one, two = np.full(256, -2, np.int64), np.full(65536, -2, np.int64)
        for p, i in table.items():
            if len(p) == 1:
                one[p[0]] = i
            elif len(p) == 2:
                two[p[0] << 8 | p[1]] = i
        keys = [p for p in table if len(p) > 2]
        hashes = np.array([_hash(k) for k in keys], np.uint64)
        order = np.argsort(hashes)
        if len(np.unique(hashes)) != len(hashes):
            raise ValueError("prefix hashes clash")
        alone = np.ones(256, bool)
        alone[list(inner)] = False
        return cls(pieces, byte_ids, hashes[order], np.array([table[k] for k in keys], np.int64)[order], weights, max(map(len, keys)), alone, one, two)

    def decode(self, ids) -> str:
        raw = b"".join(self.pieces[i] or b"" for i in ids)
        return raw[1:].decode("utf-8") if raw else ""


def _hash(x: bytes) -> int:
    h = np.zeros(1, np.uint64)
    for b in x:
        h = _step(h, np.array([b], np.uint8))
    return int(h[0])


def _step(h: np.ndarray, b: np.ndarray) -> np.ndarray:
    h = (h + b.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    return h ^ (h >> np.uint64(29))


class _Lattices:
    """Filtered lattices of distinct units. A node is a byte position; its incoming edges stand together with their cumulative odds."""

    def __init__(self, v: Vocabulary):
        self.v = v
        self.clear()

    def clear(self) -> None:
        self.key, self.end = np.zeros(0, np.uint64), np.zeros(0, np.int64)  # hash of a unit and its last node
        self.first = np.zeros(1 << 16, np.int64)  # of a node's edges
        kinds = np.float64, np.min_scalar_type(len(self.v.pieces)), np.min_scalar_type(self.v.longest)
        self.cum, self.piece, self.back = (np.zeros(1 << 18, k) for k in kinds)
        self.nodes, self.n_edges = 0, 0

    def _room(self, nodes: int, edges: int) -> None:
        """Arrays grow by half, one after the other, so that what is there is seldom copied and never all of it twice."""
        for name, size in (("first", self.nodes + nodes + 1), ("cum", self.n_edges + edges), ("piece", self.n_edges + edges), ("back", self.n_edges + edges)):
            held = getattr(self, name)
            if size > len(held):
                grown = np.zeros(max(size, len(held) * 3 // 2), held.dtype)
                grown[: len(held)] = held
                setattr(self, name, grown)

    def edges(self, raw: np.ndarray, start: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(from byte, length, piece) over the concatenated units, positions counted in the concatenation."""
        v = self.v
        heads = np.cumsum(length) - length
        at = np.repeat(start - heads, length) + np.arange(int(length.sum()))
        text = raw[at]
        left = np.repeat(heads + length, length) - np.arange(len(text))
        alive, h = np.arange(len(text)), np.zeros(len(text), np.uint64)
        out_from, out_len, out_piece = [], [], []
        single = np.zeros(len(text), bool)  # a character here has a piece of its own
        n_char = np.where(text < 0x80, 1, np.where(text >= 0xF0, 4, np.where(text >= 0xE0, 3, 2)))
        for k in range(1, v.longest + 1):
            fits = left[alive] >= k
            alive, h = alive[fits], h[fits]
            last = text[alive + k - 1]
            h = _step(h, last)
            if k <= 2:
                ids = v.one[last] if k == 1 else v.two[text[alive].astype(np.int64) << 8 | last]
                known = ids > -2
                ids = ids[known]
            else:
                slot = np.minimum(np.searchsorted(v.hashes, h), len(v.hashes) - 1)
                known = v.hashes[slot] == h
                ids = v.ids[slot[known]]
            alive, h = alive[known], h[known]
            whole = np.flatnonzero(ids >= 0)
            if len(whole):
                who = alive[whole]
                out_from.append(who)
                out_len.append(np.full(len(whole), k))
                out_piece.append(ids[whole])
                single[who[n_char[who] == k]] = True
            if not len(alive):
                break
        covered = np.zeros(len(text), bool)
        for k in range(4):  # the bytes of characters that have a piece
            own = np.flatnonzero(single & (n_char > k))
            covered[own + k] = True
        lone = np.flatnonzero(~covered)
        out_from.append(lone)
        out_len.append(np.ones(len(lone), np.int64))
        out_piece.append(v.byte_ids[text[lone]])
        return np.concatenate(out_from), np.concatenate(out_len), np.concatenate(out_piece)

    def add(self, keys: np.ndarray, raw: np.ndarray, start: np.ndarray, length: np.ndarray) -> None:
        """Filters the units of new, rising ``keys``, about ``SLICE`` bytes of them at a time; no unit is cut."""
        cuts = np.flatnonzero(np.diff((np.cumsum(length) - length) // SLICE, prepend=-1))
        last = [self._filtered(raw, start[x:y], length[x:y]) for x, y in zip(cuts, [*cuts[1:], len(keys)], strict=True)]
        at = np.searchsorted(self.key, keys)
        self.key, self.end = np.insert(self.key, at, keys), np.insert(self.end, at, np.concatenate(last))

    def _filtered(self, raw: np.ndarray, start: np.ndarray, length: np.ndarray) -> np.ndarray:
        """The last nodes of the units, whose lattices are put behind those that are there."""
        a, n, piece = self.edges(raw, start, length)
        heads = np.cumsum(length) - length
        owner_head = np.repeat(heads, length)
        to = a + n - 1  # nodes are numbered by the byte before them; the start of a unit has no number
        order = np.lexsort((piece, to))
        a, n, piece, to = a[order], n[order], piece[order], to[order]
        count = np.bincount(to, minlength=len(owner_head))
        first = np.concatenate([[0], np.cumsum(count)])
        place = (to - owner_head[to]).astype(np.int64)
        weight = self.v.weights[piece]
        mass = np.zeros(len(owner_head))  # of all segmentations up to a node, over a scale carried in ``level``
        level = np.zeros(len(owner_head))
        odds = np.empty(len(a))
        by_place = np.argsort(place, kind="stable")
        cuts = np.searchsorted(place[by_place], np.arange(int(length.max()) + 1))
        for p in range(int(length.max())):
            own = by_place[cuts[p] : cuts[p + 1]]
            if not len(own):
                continue
            node = to[own]
            seg = np.flatnonzero(np.append(True, node[1:] != node[:-1]))
            source = a[own] - 1
            inside = a[own] > owner_head[node]
            src_level = np.where(inside, level[source], 0.0)
            src_mass = np.where(inside, mass[source], 1.0)
            with np.errstate(divide="ignore"):
                logs = np.log(src_mass * weight[own]) + src_level
            top = np.maximum.reduceat(logs, seg)
            reps = np.diff(np.append(seg, len(own)))
            part = np.exp(logs - np.repeat(np.where(np.isfinite(top), top, 0.0), reps))
            total = np.add.reduceat(part, seg)
            odds[own] = part / np.repeat(np.where(total > 0, total, 1.0), reps)
            mass[node[seg]] = total
            level[node[seg]] = np.where(np.isfinite(top), top, 0.0)
        running = np.cumsum(odds)
        before = np.concatenate([[0.0], running])[first[:-1]]
        cum = running - np.repeat(before, count)
        last = first[1:][count > 0] - 1
        cum[last] = 2.0  # rounding must not lead past the last edge
        self._room(len(count), len(cum))
        nodes, base = self.nodes, self.n_edges
        self.first[nodes + 1 : nodes + 1 + len(count)] = first[1:] + base
        for held, new in ((self.cum, cum), (self.piece, piece), (self.back, n)):
            held[base : base + len(cum)] = new
        self.nodes, self.n_edges = nodes + len(count), base + len(cum)
        return nodes + heads + length - 1

    def last_nodes(self, keys: np.ndarray, raw: np.ndarray, start: np.ndarray, length: np.ndarray) -> np.ndarray:
        """The last node of each unit given by distinct ``keys``; unknown ones are filtered now."""
        slot = np.minimum(np.searchsorted(self.key, keys), max(0, len(self.key) - 1))
        new = np.flatnonzero(self.key[slot] != keys) if len(self.key) else np.arange(len(keys))
        if len(new):
            if self.nodes + int(length[new].sum()) > MEMORY_NODES:
                self.clear()
                new = np.arange(len(keys))
            self.add(keys[new], raw, start[new], length[new])
        return self.end[np.searchsorted(self.key, keys)]


def _powers(n: int) -> np.ndarray:
    out = np.full(n, 0x9E3779B97F4A7C15, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


def units(raw: np.ndarray, offsets: np.ndarray, lattices: _Lattices) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first byte, length, document): cut before each run of blanks, around bytes that no longer piece holds, and, if still longer than UNIT, wherever no piece crosses."""
    if not len(raw):
        return (np.zeros(0, np.int64),) * 3
    blank, lone = raw == 0x20, lattices.v.alone[raw]
    new = np.zeros(len(raw), bool)
    new[offsets[:-1][np.diff(offsets) > 0]] = True
    new[1:] |= (blank[1:] & ~blank[:-1]) | lone[1:] | lone[:-1]
    start = np.flatnonzero(new)
    length = np.diff(np.append(start, len(raw)))
    long = np.flatnonzero(length > UNIT)
    if len(long):
        a, n, _ = lattices.edges(raw, start[long], length[long])
        size = length[long]
        heads = np.cumsum(size) - size
        total = int(size.sum())
        crossed = np.cumsum(np.bincount(a + 1, minlength=total + 1) - np.bincount(a + n, minlength=total + 1))  # how many pieces cross the place before each byte
        free = np.flatnonzero(crossed[:total] == 0)
        who = np.searchsorted(heads, free, side="right") - 1
        start = np.union1d(start, start[long][who] + free - heads[who])
        length = np.diff(np.append(start, len(raw)))
    return start, length, np.searchsorted(offsets, start, side="right") - 1


def row_keys(ids: pa.Array) -> np.ndarray:
    """A number for each row key of any type; null has one too."""
    return np.array([int.from_bytes(hashlib.blake2b(repr(x).encode(), digest_size=8).digest(), "little") for x in ids.to_pylist()], np.uint64)


def sample(lattices: _Lattices, raw: np.ndarray, offsets: np.ndarray, keys: np.ndarray, seed: int = SEED) -> tuple[np.ndarray, np.ndarray]:
    """(piece ids of all texts, offsets of the texts). ``raw``: texts with their leading blank."""
    start, length, doc = units(raw, offsets, lattices)
    n = len(offsets) - 1
    if not len(start):
        return np.zeros(0, np.int32), np.zeros(n + 1, np.int64)
    heads = np.cumsum(length) - length  # units cover the bytes without gaps
    values = (raw.astype(np.uint64) + np.uint64(1)) * _powers(int(length.max()))[np.arange(len(raw)) - np.repeat(heads, length)]
    key = _mix(np.add.reduceat(values, heads) + length.astype(np.uint64))
    distinct, one, which = np.unique(key, return_index=True, return_inverse=True)
    node = lattices.last_nodes(distinct, raw, start[one], length[one])[which]
    number = np.arange(len(start)) - np.searchsorted(doc, np.arange(n))[doc]
    stream = _mix(keys[doc] + np.uint64(seed)) + number.astype(np.uint64) * np.uint64(0xD1B54A32D192ED03)
    left = length.copy()
    active = np.arange(len(start))
    who, what, steps = [], [], np.zeros(len(start), np.int64)
    step = 0
    while len(active):
        u = (_mix(stream[active] + np.uint64((step + 1) * 0x8CB92BA72F3D8DD7 % (1 << 64))) >> np.uint64(11)).astype(np.float64) * 2.0**-53
        edge = lattices.first[node[active]]
        go = np.flatnonzero(u >= lattices.cum[edge])
        while len(go):
            edge[go] += 1
            go = go[u[go] >= lattices.cum[edge[go]]]
        back = lattices.back[edge].astype(np.int64)
        who.append(active)
        what.append(lattices.piece[edge])
        steps[active] += 1
        node[active] -= back
        left[active] -= back
        active = active[left[active] > 0]
        step += 1
    ends = np.cumsum(steps)
    out = np.empty(int(ends[-1]), np.int32)
    for s, (w, p) in enumerate(zip(who, what, strict=True)):
        out[ends[w] - 1 - s] = p
    counts = np.bincount(doc, steps, n).astype(np.int64)
    return out, np.concatenate([[0], np.cumsum(counts)])


def _with_blanks(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    some = np.flatnonzero(np.diff(offsets) > 0)
    return np.insert(raw, offsets[some], 0x20), offsets + np.concatenate([[0], np.cumsum(np.diff(offsets) > 0)])


class _Bytes:
    """The bytes of all pieces, for decoding many texts at once."""

    def __init__(self, pieces: list[bytes | None]):
        table = [p or b"" for p in pieces]
        self.size = np.array([len(p) for p in table])
        self.flat, self.begin = np.frombuffer(b"".join(table), np.uint8), np.cumsum(self.size) - self.size

    def texts(self, ids: np.ndarray, at: np.ndarray) -> list[bytes]:
        """The texts of the id runs ``at[i]..at[i+1]``, without their leading blank."""
        n = self.size[ids]
        ends = np.cumsum(n)
        raw = self.flat[np.repeat(self.begin[ids] - (ends - n), n) + np.arange(int(n.sum()))].tobytes()
        cut = np.concatenate([[0], ends])[at].tolist()
        return [raw[a + 1 : b] for a, b in zip(cut, cut[1:], strict=False)]


ENCODED = "doc_id long, n_bytes long, ids array<int>"
_ENCODED = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("ids", pa.list_(pa.int32()))])


def encode(docs: DataFrame, path: str = MODEL, alpha: float = ALPHA, seed: int = SEED) -> DataFrame:
    """``doc_id, n_bytes, ids`` of each row of ``docs`` (``doc_id, text``; other columns are ignored).

    A null or empty text has no pieces; equal rows get equal segmentations, equal texts under other keys
    get others; an empty table gives no rows. Whole texts are encoded, whatever their length.
    """
    vocabulary = docs.sparkSession.sparkContext.broadcast(Vocabulary.load(path, alpha))  # the model's pieces, fixed

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lattices = _Lattices(vocabulary.value)
        for batch in batches:
            for part in passes(batch, most=PASS):
                raw, offsets = payload(part)
                ids, at = sample(lattices, *_with_blanks(raw, offsets), row_keys(part.column("doc_id")), seed)
                yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(np.diff(offsets), pa.int64()), pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(ids))], schema=_ENCODED)

    return docs.select("doc_id", "text").mapInArrow(lean(run), ENCODED)


def decode(encoded: DataFrame, path: str = MODEL) -> DataFrame:
    """Adds ``text`` to ``doc_id, n_bytes, ids``: the bytes of all pieces without the leading blank."""
    pieces = encoded.sparkSession.sparkContext.broadcast(Vocabulary.load(path).pieces)
    schema = pa.schema([*_ENCODED, ("text", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _Bytes(pieces.value)
        for batch in batches:
            for first in range(0, batch.num_rows, 500):
                part = batch.slice(first, 500)
                lists = part.column("ids")
                at = np.concatenate([[0], np.cumsum(lists.value_lengths().to_numpy(zero_copy_only=False))])
                texts = [x.decode("utf-8") for x in table.texts(lists.flatten().to_numpy(zero_copy_only=False), at)]
                yield pa.RecordBatch.from_arrays([*(part.column(c).cast(schema.field(c).type) for c in ("doc_id", "n_bytes", "ids")), pa.array(texts, pa.string())], schema=schema)

    return encoded.select("doc_id", "n_bytes", "ids").mapInArrow(lean(run), ENCODED + ", text string")


TRIP = "doc_id long, n_bytes long, n_pieces long, ids array<int>, decoded_sha256 string"
_TRIP = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_pieces", pa.int64()), ("ids", pa.list_(pa.int32())), ("decoded_sha256", pa.string())])


def round_trip(docs: DataFrame, path: str = MODEL, alpha: float = ALPHA, seed: int = SEED) -> DataFrame:
    """:func:`encode` and :func:`decode` in one pass: ids and the digest of what they decode to."""
    vocabulary = docs.sparkSession.sparkContext.broadcast(Vocabulary.load(path, alpha))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lattices, table = _Lattices(vocabulary.value), _Bytes(vocabulary.value.pieces)
        for batch in batches:
            for part in passes(batch, most=PASS):
                raw, offsets = payload(part)
                ids, at = sample(lattices, *_with_blanks(raw, offsets), row_keys(part.column("doc_id")), seed)
                digests = [hashlib.sha256(x).hexdigest() for x in table.texts(ids, at)]
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").cast(pa.int64()), pa.array(np.diff(offsets), pa.int64()), pa.array(np.diff(at), pa.int64()), pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(ids)), pa.array(digests, pa.string())], schema=_TRIP
                )

    return docs.select("doc_id", "text").mapInArrow(lean(run), TRIP)
