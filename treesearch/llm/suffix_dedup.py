"""Repeated byte strings across documents, by sorted suffixes of the candidate passages.

1. Runs. The hash of each 16-byte string is taken; a window of ``least`` bytes is known by the
   smallest hash in it, its mark. Equal windows have equal marks, so a window can only repeat where
   its mark does. Consecutive windows of one mark form a run.
2. Marks met twice. Units of some MB of text send each of their distinct marks once to the task
   that owns it (32 of its bits; a clash only adds a candidate) and learn which occur elsewhere: a bit
   for each mark, in the order that they were sent in.
3. Passages. Runs of such marks, with the bytes that their windows cover, go once for each distinct
   content and unit to the shard of the mark. As passages of different marks share no window, a shard
   takes them in turns of bounded size, whole marks each. There the suffixes of the passages are sorted by external
   induction (``suffix_sort``) with common-prefix values: suffixes that share ``least`` bytes are one
   string, and its smallest document is found over the whole group. Shorter suffixes hold no window and
   take part only as far as those that do are induced from them.
4. Decisions go back to the unit, which drops the bytes.

The text of a unit waits in a file in the shared folder, named anew by each attempt, and rows carry
its place; so texts are never shuffled, and a lost executor costs only its own tasks. No task gets
more than one copy of a content from a unit, so a passage that stands in a third of all documents
is spread like any other.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from treesearch.llm.common import fresh_dir, lean, materialize, passes, payload
from treesearch.llm.suffix_sort import falling_suffixes

LEAST = 50
GRAM = 16
#: Bytes of a unit; more of them where there are many owners, so that its rows to each are not too small.
UNIT_BYTES, UNIT_BYTES_AN_OWNER, MOST_UNIT_BYTES = 4 << 20, 4 << 10, 64 << 20
#: Bytes of text for which a further owner of marks, and partition of shards, is taken.
OWNER_BYTES = 32 << 20
STRIP = 1 << 19
#: Shards that each partition sorts one after the other.
SHARDS_A_PARTITION = 2
#: Parts of a shard, by mark, and bytes of passages that a turn over some of them sorts together (some 50 bytes of memory for each); one part may be more.
PARTS, TURN_BYTES = 256, 2 << 20
NEVER = np.iinfo(np.int64).max

_codec = pa.Codec("zstd", compression_level=1)


def _pack(x: bytes) -> bytes:
    return len(x).to_bytes(8, "little") + _codec.compress(x, asbytes=True)


def _unpack(x: bytes) -> bytes:
    return _codec.decompress(x[8:], int.from_bytes(x[:8], "little"), asbytes=True)


def marks(raw: np.ndarray, least: int) -> np.ndarray:
    """The mark of each window of ``least`` bytes."""
    n, w = len(raw) - GRAM + 1, least - GRAM + 1
    buf = np.ascontiguousarray(raw)
    h = np.zeros(n, np.uint64)
    for at in range(0, GRAM, 8):
        h ^= np.ndarray((n,), "<u8", buf, offset=at, strides=(1,))
        h *= np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
    span = 1
    while span * 2 <= w:
        h = np.minimum(h[:-span], h[span:])
        span *= 2
    return np.minimum(h[: len(h) - (w - span)], h[w - span :]) if span < w else h


def runs(raw: np.ndarray, offsets: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(mark, document, first window, windows) of all runs; windows never cross documents."""
    out = []
    n_docs = len(offsets) - 1
    doc = 0
    while doc < n_docs:
        last = max(doc + 1, int(np.searchsorted(offsets, offsets[doc] + STRIP, side="right")) - 1)
        begin, end = int(offsets[doc]), int(offsets[last])
        for at in range(begin, max(begin + 1, end), STRIP):  # more than one strip only within one long document
            part = raw[at : min(end, at + STRIP + least - 1)]
            if len(part) < least:
                continue
            m = marks(part, least)
            edges = offsets[doc : last + 1] - at
            new = np.append(True, m[1:] != m[:-1])
            inner = edges[1:-1]
            new[inner[inner < len(m)]] = True
            cut = edges[1:] - least + 1  # the first window that would leave the document
            cut = cut[(cut > 0) & (cut < len(m))]
            new[cut] = True
            first = np.flatnonzero(new)
            owner = np.searchsorted(edges, first, side="right") - 1
            keep = first + least <= edges[owner + 1]
            out.append((m[first][keep], owner[keep] + doc, first[keep] + at, np.diff(np.append(first, len(m)))[keep]))
        doc = last
    if not out:
        return (np.zeros(0, np.uint64), *[np.zeros(0, np.int64)] * 3)
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


_LOW = np.uint64((1 << 32) - 1)


def _four(x: np.ndarray) -> bytes:
    return (x & _LOW).astype("<u4").tobytes()


def _by_owner(mark: np.ndarray, owners: int) -> list[tuple[int, np.ndarray]]:
    """(owner, places in ``mark`` of what it owns) of sorted distinct marks, in a fixed order. Marks are minima, so that their upper bits are mixed first."""
    if not len(mark):
        return []
    to = ((mark * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)) % np.uint64(owners)).astype(np.int64)
    by = np.argsort(to, kind="stable")
    return [(int(to[x[0]]), x) for x in np.split(by, np.flatnonzero(np.diff(to[by]) != 0) + 1)]


ROW = "to int, unit long, kind int, a binary, b binary"
_ROW = pa.schema([("to", pa.int32()), ("unit", pa.int64()), ("kind", pa.int32()), ("a", pa.binary()), ("b", pa.binary())])
PLACE, ASK, TOLD = 0, 1, 2


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(list(zip(*rows, strict=True)) or [[]] * 5, _ROW, strict=True)], schema=_ROW)


def _binaries(length: np.ndarray, data: bytes) -> pa.LargeBinaryArray:
    return pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(length), [None, pa.py_buffer(np.append(0, np.cumsum(length)).astype("<i8")), pa.py_buffer(data)])


def _taken(x: pa.LargeBinaryArray, at: np.ndarray) -> tuple[np.ndarray, memoryview]:
    """(length of each, bytes of all) of what stands in ``x`` at these places."""
    got = x.take(pa.array(at))
    return pc.binary_length(got).to_numpy(zero_copy_only=False), memoryview(got.buffers()[2] or b"")


def _stretches(x: np.ndarray) -> Iterator[tuple[int, int]]:
    """From where to where ``x``, numbers from 0, keeps each of its values."""
    cuts = np.flatnonzero(np.diff(x, prepend=-1, append=-1)).tolist()
    return zip(cuts[:-1], cuts[1:], strict=True)


class _Unit:
    """Some documents; ``ids`` with ``none`` (nulls) as the largest number, ``rest``: other columns of these rows, serialised."""

    def __init__(self, ids: np.ndarray, none: np.ndarray, raw: np.ndarray, offsets: np.ndarray, rest: bytes = b""):
        self.ids, self.none, self.raw, self.offsets, self.rest = ids, none, raw, offsets, rest

    def dump(self) -> bytes:
        head = np.array([len(self.ids), len(self.rest)], "<i8").tobytes() + self.ids.astype("<i8").tobytes() + self.offsets.astype("<i8").tobytes()
        return _pack(head + self.none.astype(np.uint8).tobytes() + self.rest + self.raw.tobytes())

    @classmethod
    def load(cls, data: bytes) -> _Unit:
        x = _unpack(data)
        n, r = np.frombuffer(x, "<i8", 2).tolist()
        at = 8 * (2 * n + 3)
        none = np.frombuffer(x, np.uint8, n, at) > 0
        at += n
        return cls(np.frombuffer(x, "<i8", n, 16), none, np.frombuffer(x, np.uint8, offset=at + r), np.frombuffer(x, "<i8", n + 1, 8 * (n + 2)), x[at : at + r])


def _ids_of(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    ids = batch.column("doc_id").cast(pa.int64())
    out, none = np.array(ids.fill_null(0).to_numpy(zero_copy_only=False), np.int64), ids.is_null().to_numpy(zero_copy_only=False)
    out[none] = NEVER
    return out, none


def _ask(root: str, least: int, owners: int, unit_bytes: int, carry: bool = False):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = fs.FileSystem.from_uri(root)
        store.create_dir(base, recursive=True)
        name, task, count, at = f"unit-{uuid.uuid4().hex}", TaskContext.get().partitionId(), 0, 0
        with store.open_output_stream(f"{base}/{name}", compression=None) as out:
            for batch in batches:
                for part in passes(batch, most=unit_bytes):
                    raw, offsets = payload(part)
                    rest = pa.RecordBatch.from_arrays(part.columns[2:], names=part.schema.names[2:]).serialize().to_pybytes() if carry else b""
                    unit = _Unit(*_ids_of(part), raw, offsets, rest)
                    number = (task << 32) | count
                    count += 1
                    data = unit.dump()
                    out.write(data)
                    rows = [(hash(number) % owners, number, PLACE, name.encode(), np.array([at, len(data)], "<i8").tobytes())]
                    at += len(data)
                    mark, doc, _, _ = runs(raw, offsets, least)
                    order = np.argsort(mark, kind="stable")
                    mark, ids = mark[order], unit.ids[doc[order]]
                    heads = np.flatnonzero(np.append(True, mark[1:] != mark[:-1])) if len(mark) else np.zeros(0, np.int64)
                    if len(heads):
                        known = np.minimum.reduceat(ids, heads) != np.maximum.reduceat(ids, heads)
                        mark = mark[heads]
                        for to, x in _by_owner(mark, owners):
                            rows.append((to, number, ASK, _four(mark[x]), np.packbits(known[x]).tobytes()))
                    yield _rows(rows)

    return run


def _tell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Which of the marks that came here occur in two units or were known to repeat within one."""
    asked: dict[int, list] = {}
    for batch in batches:
        for r in batch.to_pylist():
            if r["kind"] == PLACE:
                yield _rows([(r["to"], r["unit"], PLACE, r["a"], r["b"])])
            else:
                asked.setdefault(r["to"], []).append((r["unit"], np.frombuffer(r["a"], "<u4"), r["b"]))
    for to, got in asked.items():
        mark = np.concatenate([m for _, m, _ in got])
        known = np.concatenate([np.unpackbits(np.frombuffer(b, np.uint8), count=len(m)).astype(bool) for _, m, b in got])
        order = np.argsort(mark, kind="stable")
        sorted_marks = mark[order]
        heads = np.flatnonzero(np.append(True, sorted_marks[1:] != sorted_marks[:-1]))
        sizes = np.diff(np.append(heads, len(mark)))
        met = (sizes > 1) | np.logical_or.reduceat(known[order], heads)
        hit = np.zeros(len(mark), bool)
        hit[order] = np.repeat(met, sizes)
        at = 0
        for unit, m, _ in got:
            own = hit[at : at + len(m)]
            at += len(m)
            if own.any():
                yield _rows([(to, unit, TOLD, np.packbits(own).tobytes(), None)])


def _by_unit(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[dict]]]:
    """Rows that arrive sorted by unit, a unit at a time."""
    unit, held = None, []
    for batch in batches:
        for r in batch.to_pylist():
            if r["unit"] != unit and held:
                yield unit, held
                held = []
            unit = r["unit"]
            held.append(r)
    if held:
        yield unit, held


def _load(store, base: str, rows: list[dict]) -> _Unit | None:
    place = next((r for r in rows if r["kind"] == PLACE), None)
    if place is None:
        return None
    start, length = np.frombuffer(place["b"], "<i8").tolist()
    with store.open_input_file(f"{base}/{place['a'].decode()}") as f:
        return _Unit.load(f.read_at(length, start))


class _Passages:
    """The distinct contents of a unit's repeated runs, in a fixed order."""

    def __init__(self, unit: _Unit, rows: list[dict], least: int, owners: int):
        mark, doc, first, count = runs(unit.raw, unit.offsets, least)
        own, of = np.unique(mark, return_inverse=True)
        met, told = np.zeros(len(own), bool), {r["to"]: r["a"] for r in rows if r["kind"] == TOLD}
        for to, x in _by_owner(own, owners) if told else []:
            if to in told:
                met[x] = np.unpackbits(np.frombuffer(told[to], np.uint8), count=len(x)).astype(bool)
        keep = np.flatnonzero(met[of])
        self.mark, self.doc, self.first, self.count = mark[keep], doc[keep], first[keep], count[keep]
        raw, last = unit.raw.tobytes(), self.first + self.count + least - 1
        coded = pa.array([raw[a:b] for a, b in zip(self.first.tolist(), last.tolist(), strict=True)], pa.large_binary()).dictionary_encode()
        self.which, self.contents = coded.indices.to_numpy().astype(np.int64), coded.dictionary
        k = len(self.contents)
        ids = unit.ids[self.doc]
        self.least_id, self.most_id = np.full(k, NEVER), np.full(k, np.iinfo(np.int64).min)
        np.minimum.at(self.least_id, self.which, ids)
        np.maximum.at(self.most_id, self.which, ids)
        self.owner = np.zeros(k, np.uint64)
        self.owner[self.which] = self.mark
        self.part = (self.owner >> np.uint64(32)).astype(np.int64) % PARTS


def _send(root: str, least: int, owners: int, shards: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = fs.FileSystem.from_uri(root)
        for number, rows in _by_unit(batches):
            unit = _load(store, base, rows)
            place = next(r for r in rows if r["kind"] == PLACE)
            out = [(hash(number) % shards, number, PLACE, place["a"], place["b"])]
            for r in rows:
                if r["kind"] == TOLD:
                    out.append((r["to"], number, TOLD, r["a"], None))
            p = _Passages(unit, rows, least, owners)
            to = (p.owner % np.uint64(shards)).astype(np.int64)
            by = np.argsort(to, kind="stable")
            length, data = _taken(p.contents, by)
            head, ends = np.stack([by, length, p.least_id[by], p.most_id[by], p.part[by]]).astype("<i8"), np.append(0, np.cumsum(length))
            for i, j in _stretches(to[by]):
                out.append((int(to[by[i]]), number, ASK, _pack(head[:, i:j].tobytes()), _pack(data[int(ends[i]) : int(ends[j])])))
            yield _rows(out)

    return run


def _letters(raw: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """``raw`` as letters above 0, another letter at ``ends``, and 0 behind. One byte a letter if bytes that UTF-8 never uses leave room, else two."""
    used = np.bincount(np.delete(raw, ends), minlength=256)
    if not used[[0xC0, 0xC1, 0xFF]].any():
        text = np.append(raw, np.uint8(0))
        text[:-1] += raw < 0xC0
        text[ends] = 0xFF
        return text
    text = np.append(raw.astype(np.uint16) + 2, np.uint16(0))
    text[ends] = 1
    return text


def _group_minima(contents: list[bytes], ids: np.ndarray, least: int, in_memory: int, budget: int) -> list[np.ndarray]:
    """For each content the smallest document of each of its windows, over all contents."""
    lengths = np.fromiter((len(c) for c in contents), np.int64, len(contents))
    starts = np.cumsum(lengths + 1) - lengths - 1
    text, ends = _letters(np.frombuffer(b"\xff".join(contents) + b"\xff", np.uint8), starts + lengths), starts + lengths
    n = len(text) - 1
    own_id = np.repeat(ids, lengths + 1)  # of each window; none where less than a window is left of the content
    left = np.repeat(ends, lengths + 1)
    left -= np.arange(n)
    window = np.append(left >= least, False)
    own_id[left < least] = NEVER
    del left
    found = np.full(len(text), NEVER)
    held_pos: list[np.ndarray] = []
    held_n = 0

    def close(pos: np.ndarray, heads: np.ndarray) -> None:
        low = np.minimum.reduceat(own_id[pos], heads)
        found[pos] = np.repeat(low, np.diff(np.append(heads, len(pos))))

    carry_pos, carry_low = [], NEVER
    for pos, shared in falling_suffixes(text, least, in_memory, budget, window):
        pos, shared = (pos[pos < n], shared[pos < n]) if pos.max() >= n else (pos, shared)
        if not len(pos):
            continue
        heads = np.flatnonzero(shared < least)
        if not len(heads) or heads[0]:  # the block goes on with the group before it
            stop = int(heads[0]) if len(heads) else len(pos)
            go = pos[:stop]
            carry_pos.append(go)
            carry_low = min(carry_low, int(own_id[go].min()))
            if not len(heads):
                continue
            pos, heads = pos[stop:], heads - stop
        for go in carry_pos:
            found[go] = carry_low
        last = pos[heads[-1] :]  # may go on in the next block
        carry_pos, carry_low = [last], int(own_id[last].min())
        if heads[-1]:
            close(pos[: heads[-1]], heads[:-1])
    for go in carry_pos:
        found[go] = carry_low
    return [found[s : s + n - least + 1] for s, n in zip(starts.tolist(), lengths.tolist(), strict=True)]


def _turns(size: np.ndarray) -> np.ndarray:
    """The turn that each part is taken in: parts that follow each other, up to TURN_BYTES together."""
    out, turn, held = np.zeros(len(size), np.int64), 0, 0
    for i, n in enumerate(size.tolist()):
        if held and held + n > TURN_BYTES:
            turn, held = turn + 1, 0
        out[i], held = turn, held + n
    return out


def _by_turn(got: list[tuple[int, bytes, bytes]]) -> list[list[tuple[int, bytes, bytes]]]:
    """The passages of a shard, which leave ``got``, by the turn that takes them: packed anew, so that each is unpacked twice, however many turns there are."""
    size = np.zeros(PARTS)
    for _, head, _ in got:
        _, length, _, _, part = np.frombuffer(_unpack(head), "<i8").reshape(5, -1)
        size += np.bincount(part, length, PARTS)
    turn = _turns(size)
    out: list[list] = [[] for _ in range(int(turn[-1]) + 1)]
    while got:
        unit, head, body = got.pop()
        rows = np.frombuffer(_unpack(head), "<i8").reshape(5, -1)
        by = np.argsort(turn[rows[4]], kind="stable")
        length, data = _taken(_binaries(rows[1], _unpack(body)), by)
        rows, ends = rows[:, by], np.append(0, np.cumsum(length))
        for i, j in _stretches(turn[rows[4]]):
            out[int(turn[rows[4, i]])].append((unit, _pack(rows[:, i:j].tobytes()), _pack(data[int(ends[i]) : int(ends[j])])))
    return out


def _judged(got: list[tuple[int, bytes, bytes]], least: int, in_memory: int, budget: int) -> Iterator[tuple[int, np.ndarray]]:
    """(unit, content, offset, smallest document, windows) of the passages of a turn."""
    heads = [np.frombuffer(_unpack(head), "<i8").reshape(5, -1) for _, head, _ in got]
    which, length, low, high, _ = np.concatenate(heads, axis=1)
    coded = _binaries(length, b"".join(_unpack(body) for _, _, body in got)).dictionary_encode()
    index, contents, count = coded.indices.to_numpy(), coded.dictionary.to_pylist(), pc.binary_length(coded.dictionary).to_numpy() - least + 1
    ids = np.full(len(contents), NEVER)
    np.minimum.at(ids, index, low)
    del coded
    minima = _group_minima(contents, ids, least, in_memory, budget)
    del contents
    # runs of equal minima of all contents, in one array
    flat, begin = np.concatenate(minima), np.cumsum(count) - count
    del minima
    new = np.append(True, flat[1:] != flat[:-1])
    new[begin] = True
    edges = np.flatnonzero(new)
    of = np.searchsorted(begin, edges, side="right") - 1
    from_, till = np.searchsorted(edges, begin, side="left"), np.searchsorted(edges, begin + count, side="left")
    n = till[index] - from_[index]
    rows = np.repeat(from_[index] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
    low = flat[edges[rows]]
    keep = low < np.repeat(high, n)
    rows = rows[keep]
    width = np.append(edges[1:], len(flat))[rows] - edges[rows]
    found = np.stack([np.repeat(which, n)[keep], edges[rows] - begin[of[rows]], low[keep], width]).astype("<i8")
    owner = np.repeat(np.repeat(np.arange(len(got)), [h.shape[1] for h in heads]), n)[keep]
    for (unit, _, _), part in zip(got, np.split(found, np.searchsorted(owner, np.arange(1, len(got))), axis=1), strict=True):
        if part.shape[1]:
            yield unit, part


def _judge(least: int, in_memory: int, budget: int):
    """A shard: passages of all units in, for each unit the windows whose smallest document is below its own largest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard: dict[int, list] = {}
        for batch in batches:
            for r in batch.to_pylist():
                if r["kind"] == ASK:
                    shard.setdefault(r["to"], []).append((r["unit"], r["a"], r["b"]))
                else:
                    yield _rows([(r["to"], r["unit"], r["kind"], r["a"], r["b"])])
        for to in list(shard):
            turns, answers = _by_turn(shard.pop(to)), {}
            while turns:
                for unit, found in _judged(turns.pop(), least, in_memory, budget):
                    answers.setdefault(unit, []).append(_pack(found.tobytes()))
            for unit, found in answers.items():
                yield _rows([(to, unit, ASK, _pack(np.hstack([np.frombuffer(_unpack(x), "<i8").reshape(4, -1) for x in found]).tobytes()), None)])

    return run


KEPT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary, spans array<struct<start:long,stop:long>>"
_KEPT = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string()), ("kept", pa.binary()), ("spans", pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])))])


def _whole_letters(text: bytes, start: int, stop: int) -> tuple[int, int]:
    """The span shrunk to whole UTF-8 characters."""
    while start < stop and text[start] & 0xC0 == 0x80:
        start += 1
    while stop > start and stop < len(text) and text[stop] & 0xC0 == 0x80:
        stop -= 1
    return start, stop


def _cover(unit: _Unit, rows: list[dict], least: int, owners: int) -> np.ndarray:
    """For each byte of the unit: does a string of a smaller document cover it?"""
    p = _Passages(unit, rows, least, owners)
    gone = np.zeros(len(unit.raw) + 1, np.int32)
    answers = [np.frombuffer(_unpack(r["a"]), "<i8").reshape(4, -1) for r in rows if r["kind"] == ASK]
    if answers:
        content, offset, low, width = np.concatenate(answers, axis=1)
        order = np.argsort(content, kind="stable")
        content, offset, low, width = content[order], offset[order], low[order], width[order]
        a, b = np.searchsorted(content, p.which, side="left"), np.searchsorted(content, p.which, side="right")
        n = b - a
        pick = np.repeat(a - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        who = np.repeat(np.arange(len(n)), n)
        keep = low[pick] < unit.ids[p.doc[who]]
        start = p.first[who[keep]] + offset[pick[keep]]
        np.add.at(gone, start, 1)
        np.add.at(gone, start + width[pick[keep]] + least - 1, -1)
    return np.cumsum(gone[:-1]) > 0


def _spans(unit: _Unit, cover: np.ndarray, letters: bool) -> Iterator[tuple[int | None, bytes, bytes, list[tuple[int, int]]]]:
    """(id, text, what stays, removed spans) of each document."""
    for i, doc in enumerate(None if none else d for d, none in zip(unit.ids.tolist(), unit.none.tolist(), strict=True)):
        s, e = int(unit.offsets[i]), int(unit.offsets[i + 1])
        text, c = unit.raw[s:e].tobytes(), cover[s:e]
        edges = np.flatnonzero(np.diff(np.concatenate([[False], c, [False]]).astype(np.int8)))
        spans = list(zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True))
        if letters:
            spans = [x for x in (_whole_letters(text, *x) for x in spans) if x[0] < x[1]]
        kept, at = [], 0
        for a, b in spans:
            kept.append(text[at:a])
            at = b
        yield doc, text, b"".join([*kept, text[at:]]), spans


def _rewrite(root: str, least: int, owners: int, schema: pa.Schema, text_at: int, chars_at: int | None, names: list[str]):
    """The carried columns with what stays of the texts at their place; a text that goes as a whole takes its row along."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = fs.FileSystem.from_uri(root)
        for _, rows in _by_unit(batches):
            unit = _load(store, base, rows)
            rest = pa.ipc.read_record_batch(unit.rest, schema)
            found = list(_spans(unit, _cover(unit, rows, least, owners), True))
            stays = pa.array([i for i, (_, text, kept, _) in enumerate(found) if kept or not text], pa.int64())
            columns = [c.take(stays) for c in rest.columns]
            texts = pa.array([found[i][2].decode("utf-8") for i in stays.to_pylist()], pa.string())
            columns[text_at] = pc.if_else(columns[text_at], pa.scalar(None, pa.string()), texts)
            if chars_at is not None:
                cut = pa.array([bool(found[i][3]) for i in stays.to_pylist()], pa.bool_())
                columns[chars_at] = pc.if_else(cut, pc.utf8_length(texts).cast(columns[chars_at].type), columns[chars_at])
            yield pa.RecordBatch.from_arrays(columns, names=names)

    return run


def _drop(root: str, least: int, owners: int, digest_only: bool, letters: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = fs.FileSystem.from_uri(root)
        for _, rows in _by_unit(batches):
            unit = _load(store, base, rows)
            out, size = [], 0
            for doc, text, kept, spans in _spans(unit, _cover(unit, rows, least, owners), letters):
                out.append((doc, len(text), len(text) - len(kept), len(spans), hashlib.sha256(kept).hexdigest(), None if digest_only else kept, None if digest_only else [{"start": a, "stop": b} for a, b in spans]))
                size += len(kept)
                if len(out) >= 1000 or size > 4 << 20:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*out, strict=True), _KEPT, strict=True)], schema=_KEPT)
                    out, size = [], 0
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*out, strict=True), _KEPT, strict=True)], schema=_KEPT)

    return run


def remove_repeats(docs: DataFrame, least: int = LEAST, digest_only: bool = False, letters: bool = False, shards: int | None = None, in_memory: int = 1 << 22, budget: int = 64 << 20) -> DataFrame:
    """Drops each byte covered by a string of ``least`` (24 to 254) bytes that also starts in a document of smaller ``doc_id``.

    Reads ``doc_id, text`` (other columns are ignored) and returns ``doc_id, n_bytes, n_removed, n_spans,
    kept_sha256, kept binary, spans``; ``digest_only`` leaves the last two null. Strings are judged on the
    input and never cross documents. ``letters`` shrinks each span to whole UTF-8 characters. A null text
    is empty; texts under ``least`` bytes stay whole; a null doc_id counts as 2^63 - 1; rows that
    repeat a doc_id are one document to each other, so neither removes from the other; an empty table
    gives no rows. ``in_memory`` and ``budget`` bound what a shard's sort keeps in memory.
    """
    told, by_unit, root, owners = _told(docs.select("doc_id", "text"), least, shards, in_memory, budget)
    return by_unit(told).mapInArrow(lean(_drop(root, least, owners, digest_only, letters)), KEPT)


def _told(docs: DataFrame, least: int, shards: int | None, in_memory: int, budget: int, carry: bool = False):
    """``docs``: doc_id, text and, to be carried along, other columns. Owners and shards follow from the bytes of all texts."""
    if not 24 <= least <= 254:
        raise ValueError("least must be 24 to 254")
    spark = docs.sparkSession
    n = shards
    if n is None:
        size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
        n = max(4, int(spark.conf.get("spark.sql.shuffle.partitions")), -(-size // OWNER_BYTES))
    unit_bytes = min(MOST_UNIT_BYTES, max(UNIT_BYTES, n * UNIT_BYTES_AN_OWNER))
    root = fresh_dir(spark, "suffix-units")
    by_unit = lambda df: df.repartition(n, "unit").sortWithinPartitions("unit", "kind")
    by_owner = lambda df: df.repartitionById(n, F.col("to") % n)
    told = by_owner(docs.mapInArrow(lean(_ask(root, least, n, unit_bytes, carry)), ROW)).mapInArrow(lean(_tell), ROW)
    told = by_unit(told).mapInArrow(lean(_send(root, least, n, n * SHARDS_A_PARTITION)), ROW)
    return materialize(by_owner(told).mapInArrow(lean(_judge(least, in_memory, budget)), ROW), "suffix-told"), by_unit, root, n


def without_repeats(docs: DataFrame, least: int = LEAST, shards: int | None = None, in_memory: int = 1 << 22, budget: int = 64 << 20) -> DataFrame:
    """The rows of ``docs`` with all their columns and what :func:`remove_repeats` leaves of ``text``, in whole characters.

    ``n_chars``, if there is one, follows the text. A row whose text goes as a whole is left out; a null
    or empty text stays as it is. Columns may have any names: they are carried by their place.
    """
    given = docs.toDF(*[f"c{i}" for i in range(len(docs.columns))])
    text_at, id_at = docs.columns.index("text"), docs.columns.index("doc_id")
    chars_at = docs.columns.index("n_chars") if "n_chars" in docs.columns else None
    carried = [F.col(f"c{text_at}").isNull().alias(f"c{i}") if i == text_at else F.col(f"c{i}") for i in range(len(docs.columns))]
    given = given.select(F.col(f"c{id_at}").alias("doc_id"), F.col(f"c{text_at}").alias("text"), *carried)
    schema = pa.schema([pa.field(f.name, f.type, True) for f in list(to_arrow_schema(given.schema))[2:]])
    told, by_unit, root, owners = _told(given, least, shards, in_memory, budget, True)
    return by_unit(told).mapInArrow(lean(_rewrite(root, least, owners, schema, text_at, chars_at, docs.columns)), docs.schema)
