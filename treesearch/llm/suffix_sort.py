"""External induced suffix sorting with carried common-prefix values.

A text (integers, the last one unique and smallest) is sorted by induction: suffixes are L (larger
than their successor) or S; the S suffixes that follow an L are the seeds. Seeds are sorted first,
by inducing their substrings, naming these and sorting the string of names by recursion; then all L
suffixes are induced from the seeds in rising order, and all S suffixes from the L ones in falling
order. What is induced waits in a priority queue that is ordered by first letter and, within it, by
arrival; arrivals come in sorted order, so each letter's part is a first-in-first-out run of blocks,
which goes to disk beyond the memory budget. Each queued tuple holds a position and the length of the
prefix it shares with the tuple queued before it, capped at ``cap``: 1 + the least shared length among
the sources in between. All steps work on blocks with numpy.

A suffix is induced from the one that follows it, and each chain of these begins at a seed. So where only
some suffixes are asked for, the last induction leaves out whatever lies behind the first seed after
each of them; the order of the others and what they share does not depend on it.
"""

from __future__ import annotations

import tempfile
from collections import defaultdict, deque
from collections.abc import Iterator

import numpy as np

BLOCK = 1 << 15


class BlockQueue:
    """Priority queue of (letter, arrival) -> (positions, shared lengths), in blocks, on disk beyond ``budget`` bytes."""

    def __init__(self, budget: int):
        self.budget, self.held, self.at = budget, 0, 0
        self.parts: dict[int, deque] = defaultdict(deque)
        self.file = None
        self.spilled = 0

    def push(self, letter: int, pos: np.ndarray, shared: np.ndarray) -> None:
        size = pos.nbytes + shared.nbytes
        if self.held + size > self.budget:
            if self.file is None:
                self.file = tempfile.TemporaryFile(buffering=1 << 18)  # unlinked at once; this task's own spill
            self.file.seek(0, 2)
            start = self.file.tell()
            self.file.write(pos.tobytes())
            self.file.write(shared.tobytes())
            self.spilled += size
            self.parts[letter].append((start, len(pos), pos.dtype, shared.dtype))
        else:
            self.held += size
            self.parts[letter].append((pos, shared))

    def _load(self, item):
        if len(item) == 2:
            return item
        start, n, pos_type, shared_type = item
        self.file.seek(start)
        return np.frombuffer(self.file.read(n * pos_type.itemsize), pos_type), np.frombuffer(self.file.read(n * shared_type.itemsize), shared_type)

    def _gathered(self, waiting: deque, take) -> tuple[np.ndarray, np.ndarray]:
        """The next blocks, joined up to about BLOCK tuples."""
        got, n = [], 0
        while waiting and (not n or n + self._count(waiting[0 if take == "popleft" else -1]) <= BLOCK):
            item = getattr(waiting, take)()
            pos, shared = self._load(item)
            if len(item) == 2:
                self.held -= pos.nbytes + shared.nbytes
            got.append((pos, shared))
            n += len(pos)
        if len(got) == 1:
            return got[0]
        if take == "pop":
            got.reverse()
        return np.concatenate([p for p, _ in got]), np.concatenate([s for _, s in got])

    @staticmethod
    def _count(item) -> int:
        return len(item[0]) if len(item) == 2 else item[1]

    def pop(self, letter: int):
        """The blocks of a letter in order of arrival, gone after reading; blocks pushed meanwhile come too."""
        waiting = self.parts.get(letter)
        while waiting:
            yield self._gathered(waiting, "popleft")

    def pop_last(self, letter: int):
        """The blocks of a letter from the last to the first; each still rises."""
        waiting = self.parts.get(letter)
        while waiting:
            yield self._gathered(waiting, "pop")

    def close(self) -> None:
        if self.file is not None:
            self.file.close()


def _least_between(values: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """min(values[low..high]) for each pair, low <= high, from a table of power-of-two ranges."""
    levels, n = [values], len(values)
    width = int((high - low).max(initial=0)) + 1
    span = 1
    while span * 2 <= width:
        last = levels[-1]
        levels.append(np.minimum(last[: n - 2 * span + 1], last[span : n - span + 1]))
        span *= 2
    if len(levels) == 1:
        return values[low]
    k = np.frexp((high - low + 1).astype(np.float64))[1] - 1
    out = np.empty(len(low), values.dtype)
    for level, table in enumerate(levels):
        at = np.flatnonzero(k == level)
        if len(at):
            out[at] = np.minimum(table[low[at]], table[high[at] - (1 << level) + 1])
    return out


class _Text:
    def __init__(self, text: np.ndarray):
        self.t = text
        n = len(text)
        starts = np.flatnonzero(np.append(True, text[1:] != text[:-1]))
        rises = np.append(text[starts[1:]] > text[starts[:-1]], True)
        self.run_ends = np.append(starts[1:], n)
        self.is_s = np.repeat(rises, np.diff(np.append(starts, n)))
        seeds = np.flatnonzero(self.is_s[1:] & ~self.is_s[:-1]) + 1
        self.seeds = seeds if n > 1 else np.array([0])
        self.seed_no = np.full(n, -1, np.int32 if n < 2**31 else np.int64)
        self.seed_no[self.seeds] = np.arange(len(self.seeds))
        self.letters = np.flatnonzero(np.bincount(text)).astype(text.dtype) if text.dtype.itemsize <= 2 else np.unique(text)

    def run(self, pos: int) -> int:
        return int(self.run_ends[np.searchsorted(self.run_ends, pos, side="right")]) - pos


def _kinds(x: _Text, wanted: np.ndarray | None = None) -> np.ndarray:
    """Of each position 0 (L), 1 (S) or 2 (not induced): the end, which the start has before it, and what no wanted suffix is induced from."""
    kind = x.is_s.astype(np.uint8)
    kind[-1] = 2
    if wanted is not None:
        met = np.cumsum(wanted, dtype=x.seed_no.dtype)
        met -= np.repeat(np.append(0, met[x.seeds - 1]).astype(met.dtype), np.diff(np.concatenate([[0], x.seeds, [len(kind)]])))
        kind[met == 0] = 2  # none is wanted from the seed before, or the start, up to here
    return kind


def _scan(x: _Text, kind: np.ndarray, source: np.ndarray, shared, since, cap: int, want_s: bool, queue: BlockQueue) -> None:
    """Induce from one block of sources, in their order, into the queue."""
    pre = source - 1
    kept = np.flatnonzero(kind[pre] == want_s)
    if not len(kept):
        if since is not None and len(shared):
            np.minimum(since, shared.min(), out=since)
        return
    pos = pre[kept]
    into = x.t[pos]
    order = np.argsort(into, kind="stable")
    pos, into = pos[order], into[order]
    new = np.empty(len(into), bool)
    new[0] = True
    np.not_equal(into[1:], into[:-1], out=new[1:])
    heads = np.flatnonzero(new)
    tails = np.append(heads[1:], len(into))
    if since is None:
        lens = np.zeros(len(pos), np.uint8)
    else:
        kept = kept[order]
        first = np.minimum.accumulate(shared)
        last = np.minimum.accumulate(shared[::-1])[::-1]
        lens = np.empty(len(kept), shared.dtype)
        at = np.flatnonzero(~new)
        if len(at):
            lens[at] = _least_between(shared, kept[at - 1] + 1, kept[at])
        slots = np.searchsorted(x.letters, into[heads])
        lens[heads] = np.minimum(since[slots], first[kept[heads]])
        lens = np.minimum(lens, cap - 1) + 1
        np.minimum(since, shared.min(), out=since)
        ends = kept[tails - 1]
        since[slots] = np.where(ends + 1 < len(shared), last[np.minimum(ends + 1, len(shared) - 1)], cap)
    lens = lens.astype(np.uint8, copy=False)
    for letter, a, b in zip(into[heads].tolist(), heads.tolist(), tails.tolist(), strict=True):
        queue.push(letter, pos[a:b], lens[a:b])


def _blocks(pos: np.ndarray, shared: np.ndarray):
    for i in range(0, len(pos), BLOCK):
        yield pos[i : i + BLOCK], shared[i : i + BLOCK]


def _induce(x: _Text, kind: np.ndarray, seeds: np.ndarray, shared: np.ndarray | None, cap: int, budget: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Blocks of all suffixes that have a kind, bucket by bucket from the LARGEST letter down, each block falling; the shared length is with the one before it in this order.

    ``seeds``: in sorted order (or in text order, to sort their substrings); ``shared``: with the seed before, None to carry nothing.
    """
    carry = shared is not None
    queue, sorted_l = BlockQueue(budget), BlockQueue(budget)
    first = x.t[seeds]
    by = np.argsort(first, kind="stable") if not carry else np.arange(len(seeds))
    seeds, first = seeds[by], first[by]
    seed_shared = shared if carry else np.zeros(len(seeds), np.uint8)
    cuts_low, cuts_high = np.searchsorted(first, x.letters, side="left"), np.searchsorted(first, x.letters, side="right")
    since = np.full(len(x.letters), 0, np.uint8) if carry else None
    last_l: dict[int, int] = {}
    for slot, letter in enumerate(x.letters.tolist()):
        begun = False
        for pos, lens in queue.pop(letter):
            for p, s in _blocks(pos, lens):
                if not begun:
                    s = s.copy()
                    s[0], begun = 0, True
                last_l[letter] = int(p[-1])
                sorted_l.push(letter, p, s)
                _scan(x, kind, p, s, since, cap, False, queue)
        a, b = int(cuts_low[slot]), int(cuts_high[slot])
        for p, s in _blocks(seeds[a:b], seed_shared[a:b]):
            if carry and p[0] == seeds[a]:
                s = s.copy()
                s[0] = min(cap, x.run(last_l[letter]), x.run(int(p[0]))) if begun else 0
            _scan(x, kind, p, s, since, cap, False, queue)
    if carry:
        since[:] = 0
    falling = BlockQueue(budget)
    end = len(x.t) - 1
    for letter in x.letters[::-1].tolist():
        begun, last = False, -1
        if x.t[end] == letter:
            falling.push(letter, np.array([end], seeds.dtype), np.zeros(1, np.uint8))
        for pos, lens in falling.pop(letter):
            for p, s in _blocks(pos, lens):
                if not begun:
                    s = s.copy()
                    s[0], begun = 0, True
                last = int(p[-1])
                yield p, s
                _scan(x, kind, p, s, since, cap, True, falling)
        carried = min(cap, x.run(last), x.run(last_l[letter])) if carry and begun and letter in last_l else 0
        for pos, lens in sorted_l.pop_last(letter):
            p = pos[::-1]
            s = np.empty_like(lens)
            s[0], s[1:] = carried, lens[:0:-1]
            carried = int(lens[0])
            yield p, s
            _scan(x, kind, p, s, since, cap, True, falling)
    for q in (queue, sorted_l, falling):
        q.close()


def _many(t: np.ndarray) -> tuple[np.ndarray, int]:
    """(at each position as many letters as 64 bits hold in one number, first letter lowest; how many), zeros behind the end."""
    size = t.dtype.itemsize
    if size <= 2:
        return np.ndarray((len(t),), "<u8", np.append(t, np.zeros(8 // size, t.dtype)), strides=(size,)), 8 // size
    return t, 1


def _same_as_before(x: _Text, seeds: np.ndarray) -> np.ndarray:
    """For seeds in sorted order: is the substring up to the next seed equal to that of the one before?"""
    nxt = np.append(x.seeds[1:], len(x.t) - 1)
    length = nxt[x.seed_no[seeds]] - seeds + 1
    same = np.zeros(len(seeds), bool)
    at = np.flatnonzero(length[1:] == length[:-1]) + 1
    many, step = _many(x.t)
    k = 0
    while len(at):
        a, b = many[seeds[at] + k], many[seeds[at - 1] + k]
        left = length[at] - k
        if step > 1:
            out = np.maximum(0, step - left).astype(np.uint64) * np.uint64(64 // step)
            equal = ((a ^ b) << out) == 0
        else:
            equal = a == b
        at, left = at[equal], left[equal]
        done = left <= step
        same[at[done]] = True
        at = at[~done]
        k += step
    return same


def _by_doubling(names: np.ndarray, order: np.ndarray) -> np.ndarray:
    """Base case within memory: order of the suffixes of ``names``, from their ``order`` by first name; only suffixes that still tie are sorted again."""
    m = len(names)
    rank = names.astype(np.int64)
    sorted_rank = rank[order]
    heads = np.append(True, sorted_rank[1:] != sorted_rank[:-1])
    place = np.maximum.accumulate(np.where(heads, np.arange(m), 0))
    rank[order] = place
    k = 1
    open_at = np.flatnonzero(~(heads & np.append(heads[1:], True)))
    while len(open_at):
        who = order[open_at]
        behind = np.where(who + k < m, rank[np.minimum(who + k, m - 1)] + 1, 0)
        key = place[open_at] * (m + 1) + behind
        by = np.argsort(key)
        who, key = who[by], key[by]
        order[open_at] = who
        new = np.append(True, key[1:] != key[:-1])
        place[open_at] = np.maximum.accumulate(np.where(new, open_at, 0))
        rank[who] = place[open_at]
        alone = new & np.append(new[1:], True)
        open_at = open_at[~alone]
        k *= 2
    return order


def _shared_with_before(t: np.ndarray, seeds: np.ndarray, cap: int) -> np.ndarray:
    out = np.zeros(len(seeds), np.uint8)
    many, step = _many(t)
    if step == 1:
        n, at = len(t), np.arange(1, len(seeds))
        for k in range(cap):
            at = at[(seeds[at] + k < n) & (seeds[at - 1] + k < n)]
            at = at[t[seeds[at] + k] == t[seeds[at - 1] + k]]
            if not len(at):
                break
            out[at] = k + 1
        return out
    here, before, at = seeds[1:], seeds[:-1], np.arange(1, len(seeds))
    for k in range(0, cap, step):  # the last letter is unique, so no two positions agree up to the end
        x = many[here + k] ^ many[before + k]
        equal = x == 0
        below = np.bitwise_count(~x & (x - np.uint64(1))) // (64 // step)  # letters below the lowest bit that differs
        out[at] = np.minimum(cap, k + np.where(equal, step, below))
        at, here, before = at[equal], here[equal], before[equal]
        if not len(at):
            break
    return out


def sorted_seeds(x: _Text, in_memory: int, budget: int) -> np.ndarray:
    met = [p[x.is_s[p] & (p > 0)] for p, _ in _induce(x, _kinds(x), x.seeds, None, 0, budget)]
    order = np.concatenate(met)[::-1]
    order = order[x.seed_no[order] >= 0]
    names = np.cumsum(~_same_as_before(x, order)) - 1
    if names[-1] + 1 == len(order):
        return order
    string = np.empty(len(order), np.int64)
    string[x.seed_no[order]] = names
    sub = _by_doubling(string, x.seed_no[order].astype(np.int64)) if len(string) <= in_memory else suffix_array(string, in_memory, budget)
    return x.seeds[sub]


def falling_suffixes(text: np.ndarray, cap: int = 1, in_memory: int = 1 << 23, budget: int = 256 << 20, wanted: np.ndarray | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Blocks (positions, shared lengths) of all suffixes in FALLING order.

    ``text``: integers, the last unique and smallest. A shared length is that of the prefix common with
    the suffix before it in this order, at most ``cap`` (<= 254). ``in_memory``: names of a recursion that
    are sorted without a further one; ``budget``: bytes that each queue keeps in memory. ``wanted``, a
    boolean for each position: suffixes that have to come, None for all; of the others some may come too,
    and shared lengths are with the suffix that came before.
    """
    if len(text) == 1:
        yield np.array([0]), np.zeros(1, np.uint8)
        return
    x = _Text(text)
    seeds, kind = sorted_seeds(x, in_memory, budget), _kinds(x, wanted)
    seeds = seeds[kind[seeds - 1] != 2]
    yield from _induce(x, kind, seeds, _shared_with_before(text, seeds, cap), cap, budget)


def suffix_array(text: np.ndarray, in_memory: int = 1 << 23, budget: int = 256 << 20) -> np.ndarray:
    return np.concatenate([p for p, _ in falling_suffixes(text, 1, in_memory, budget)])[::-1]
