"""Language-model scoring by masked pseudo-likelihood.

A small network sees the two words on either side of a masked place and predicts the word there: its
class first, then the word within the class. A document's score is the sum of the log-probabilities of
all its words, each given its neighbours. The frequent words of all documents are entries of the network;
the others share hashed entries, and such a word has the probability of its entry times its own share in
what the entry has met in all documents, of which a part is left for words that were never met. The network
learns from all documents in each round, from another part of their places; the rounds together take every place. Documents are dealt to cells of about a
million words by the hash of their key and text; every cell trains from the same start, and the weights
are averaged by words seen, in the order of the cells, over a tree of tasks, so that no more than a fixed number of
partial sums reach the driver. So the weights depend on the documents alone, not on how the table is partitioned.

Texts are hashed once, in passes that list their distinct words. The counts of these words over all
documents come from parts of the hash space, packed, and go back to the pass: neither the driver nor a task
holds all words.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treesearch.llm.common import discard, lean, materialize, passes, payload
from treesearch.llm.minhash import _mix, word_hashes

CLASSES, WIDTH = 32, 64
VOCABULARY = CLASSES * WIDTH
#: Of the vocabulary: the place outside of a document, and entries shared by words that have none of their own.
OUTSIDE, SHARED = 0, 63
SIDE, HIDDEN, BATCH, RATE, ROUNDS, SEED = 2, 16, 2048, 0.2, 2, 29
#: Words of a cell, of what is prepared at once, and sums that are added up by one task or by the driver.
CELL_WORDS, CHUNK, ADDED = 1 << 20, 1 << 18, 16
#: Distinct words of passes that one part of the hash space counts, passes that one task scores, and tasks at most.
PART_WORDS, TASK_PASSES, TASKS = 1 << 18, 4, 20_000


def shared(words: np.ndarray) -> np.ndarray:
    """The shared entry that each word falls to if it has none of its own."""
    return 1 + (_mix(words.copy()) % np.uint64(SHARED)).astype(np.int64)


class Vocabulary:
    """Word hashes of the frequent words, dealt over the classes by rank; ``share`` of each entry in all words.

    ``met`` and ``kinds``: words, and distinct ones, that fall to each shared entry, frequent ones included.
    """

    def __init__(self, frequent: list[int], counts: list[int], met: np.ndarray, kinds: np.ndarray):
        hashes = np.array(frequent, np.int64).view(np.uint64)
        met, kinds = np.array(met, np.float64), np.array(kinds, np.float64)
        np.subtract.at(met, shared(hashes), counts)
        np.subtract.at(kinds, shared(hashes), 1)
        order = np.argsort(hashes)
        n = np.full(VOCABULARY, 0.5)
        n[SHARED + 1 : SHARED + 1 + len(hashes)] += counts
        n[: SHARED + 1] += met
        self.share = n / n.sum()
        #: Each distinct word counts once more, for words that were never met.
        self.log_mass = np.log(np.maximum(met + kinds, 1))
        self.hashes = hashes[order]
        self.ids = (np.arange(len(hashes)) + SHARED + 1)[order].astype(np.int64)

    def within(self, tokens: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """Log-probability of each word given its entry, from its count in all documents; 0 for a word that has its own."""
        return np.where(tokens <= SHARED, np.log(counts) - self.log_mass[np.minimum(tokens, SHARED)], 0.0)

    def tokens(self, words: np.ndarray) -> np.ndarray:
        rare = shared(words)
        if not len(self.hashes):
            return rare
        slot = np.minimum(np.searchsorted(self.hashes, words), len(self.hashes) - 1)
        return np.where(self.hashes[slot] == words, self.ids[slot], rare)


def contexts(tokens: np.ndarray, before: np.ndarray) -> np.ndarray:
    """The words around each word, 2 x SIDE rows; OUTSIDE beyond the ends of its document."""
    n = len(tokens)
    doc = np.repeat(np.arange(len(before) - 1), np.diff(before))
    out = np.full((2 * SIDE, n), OUTSIDE, np.int16)
    for i, shift in enumerate([*range(-SIDE, 0), *range(1, SIDE + 1)]):
        a, b = (slice(-shift, n), slice(0, n + shift)) if shift < 0 else (slice(0, n - shift), slice(shift, n))
        same = doc[a] == doc[b]
        out[i, a] = np.where(same, tokens[b], OUTSIDE)
    return out


#: Exponentials of numbers up to this, and sums of them, neither overflow nor vanish in single precision.
SAFE = 60


class Network:
    def __init__(self, seed: int = SEED):
        rng = np.random.default_rng(seed)
        draw = lambda *s: (rng.standard_normal(s) * 0.1).astype(np.float32)
        self.p = {
            "near": draw(2 * SIDE, VOCABULARY, HIDDEN), "bias": np.zeros(HIDDEN, np.float32), "cls": draw(HIDDEN, CLASSES), "cls0": np.zeros(CLASSES, np.float32),
            "word": draw(CLASSES, HIDDEN, WIDTH), "word0": np.zeros((CLASSES, WIDTH), np.float32),
        }

    def start_at(self, share: np.ndarray) -> None:
        """Biases that predict each entry by its share in the corpus, whatever stands around."""
        by = np.stack([share[c::CLASSES] for c in range(CLASSES)])
        self.p["cls0"] = np.log(by.sum(axis=1)).astype(np.float32)
        self.p["word0"] = np.log(by / by.sum(axis=1, keepdims=True)).astype(np.float32)

    def flat(self) -> np.ndarray:
        return np.concatenate([v.ravel() for v in self.p.values()])

    def set(self, flat: np.ndarray) -> None:
        at = 0
        for k, v in self.p.items():
            self.p[k] = flat[at : at + v.size].reshape(v.shape).astype(np.float32)
            at += v.size

    def hidden(self, around: np.ndarray) -> np.ndarray:
        around = around.astype(np.intp)
        h = self.p["near"][0].take(around[0], axis=0)
        for i in range(1, len(around)):
            h += self.p["near"][i].take(around[i], axis=0)
        h += self.p["bias"]
        return np.tanh(h, out=h)

    def log_probabilities(self, tokens: np.ndarray, around: np.ndarray) -> np.ndarray:
        out = np.empty(len(tokens), np.float64)
        w_cls, w_word = self.p["cls"].astype(np.float64), self.p["word"].astype(np.float64)
        # no hidden unit is beyond 1, so the weights tell how far any product can go
        far = max(float((np.abs(w).sum(axis=-2) + np.abs(self.p[k])).max()) for w, k in ((w_cls, "cls0"), (w_word, "word0"))) > SAFE
        for a in range(0, len(tokens), 16384):
            t = tokens[a : a + 16384]
            h = self.hidden(around[:, a : a + 16384]).astype(np.float64)
            cls, word = t % CLASSES, t // CLASSES
            own = _log_shares(h, w_cls, self.p["cls0"], cls, far).astype(np.float64)
            order = np.argsort(cls.astype(np.uint8), kind="stable")
            hs, ws = h[order], word[order]
            cuts = np.searchsorted(cls[order], np.arange(CLASSES + 1))
            within = np.empty(len(t), np.float32)
            for c in range(CLASSES):
                x, z = cuts[c], cuts[c + 1]
                if x < z:
                    within[x:z] = _log_shares(hs[x:z], w_word[c], self.p["word0"][c], ws[x:z], far)
            own[order] += within
            out[a : a + 16384] = own
        return out

    def learn(self, tokens: np.ndarray, around: np.ndarray, rate: float, state: dict) -> float:
        """One step on a batch, with per-weight step sizes; the mean loss."""
        n = len(tokens)
        cls = tokens % CLASSES
        order = np.argsort(cls.astype(np.uint8), kind="stable")
        cls, word, around = cls[order], tokens[order] // CLASSES, around[:, order]
        heads = np.flatnonzero(np.append(True, cls[1:] != cls[:-1]))
        own = cls[heads]
        cuts = list(zip(own.tolist(), heads.tolist(), [*heads[1:].tolist(), n], strict=True))
        h = self.hidden(around)
        y = _shares(h @ self.p["cls"] + self.p["cls0"])
        h1 = np.concatenate([h, np.ones((n, 1), np.float32)], axis=1)  # the biases as one more hidden unit
        w1 = np.concatenate([self.p["word"], self.p["word0"][:, None]], axis=1)
        z = np.empty((n, WIDTH), np.float32)
        for c, a, b in cuts:
            np.matmul(h1[a:b], w1[c], out=z[a:b])
        _shares(z)
        rows = np.arange(n)
        loss = -np.log(y[rows, cls] + 1e-9).sum() - np.log(z[rows, word] + 1e-9).sum()
        y[rows, cls] -= 1
        z[rows, word] -= 1
        ones = np.ones(n, np.float32)
        g1 = np.zeros_like(w1)
        g = {"cls": h.T @ y, "cls0": ones @ y, "word": g1[:, :HIDDEN], "word0": g1[:, HIDDEN]}
        dh = y @ self.p["cls"].T
        for c, a, b in cuts:
            np.matmul(h1[a:b].T, z[a:b], out=g1[c])
            dh[a:b] += z[a:b] @ self.p["word"][c].T
        dh *= 1 - h * h
        g["bias"] = ones @ dh
        for k, x in g.items():
            self._step(self.p[k], x / n, state.setdefault(k, np.zeros_like(self.p[k])), rate)
        # the tables of all neighbours as one
        near = (around + np.arange(0, len(around) * VOCABULARY, VOCABULARY)[:, None]).ravel()
        by = np.argsort(near.astype(np.uint16), kind="stable")
        near = near[by]
        heads = np.flatnonzero(np.append(True, near[1:] != near[:-1]))
        who = near[heads]
        x = np.add.reduceat(dh.take(by % n, axis=0), heads, axis=0) / n
        table, seen = self.p["near"].reshape(-1, HIDDEN), state.setdefault("near", np.zeros((self.p["near"].size // HIDDEN, HIDDEN), np.float32))
        met = seen.take(who, axis=0) + x * x
        seen[who] = met
        table[who] -= rate * x / (np.sqrt(met) + 1e-5)
        return float(loss / n)

    @staticmethod
    def _step(weights: np.ndarray, g: np.ndarray, seen: np.ndarray, rate: float) -> None:
        seen += g * g
        weights -= rate * g / (np.sqrt(seen) + 1e-5)


def _shares(y: np.ndarray) -> np.ndarray:
    """Each row of ``y``, in place, as shares of the exponentials; it is shifted only where these could overflow or vanish."""
    if y.max() > SAFE or y.min() < -SAFE:
        y -= y.max(axis=1, keepdims=True)
    np.exp(y, out=y)
    y *= np.reciprocal(y @ np.ones(y.shape[1], y.dtype))[:, None]
    return y


def _log_shares(h: np.ndarray, w: np.ndarray, bias: np.ndarray, own: np.ndarray, far: bool) -> np.ndarray:
    """The logarithm of the share of entry ``own`` in each row of ``h @ w + bias``; ``far``: rows are shifted by their largest number.

    ``h`` and ``w`` are in double precision: how a product is rounded depends on where a row stands, and equal rows shall give equal results.
    """
    y = (h @ w).astype(np.float32)
    y += bias
    if far:
        y -= y.max(axis=1, keepdims=True)
    mine = y[np.arange(len(own)), own]
    return mine - np.log(np.exp(y, out=y).sum(axis=1))


PASSES = "pass long, keys array<long>, ids array<long>, n array<long>, words binary, at binary"
COUNTS = "pass long, part long, n binary, top array<struct<word:long,n:long>>, entries array<struct<met:long,kinds:long>>"


def lay_out(docs: DataFrame) -> DataFrame:
    """Passes over the documents: a hash of key and text, id and words of each document, the sorted distinct words and where each stands among them; words are lowered A-Z."""
    out = pa.schema([("pass", pa.int64()), ("keys", pa.list_(pa.int64())), ("ids", pa.list_(pa.int64())), ("n", pa.list_(pa.int64())), ("words", pa.binary()), ("at", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = TaskContext.get().partitionId() << 32
        for batch in batches:
            for part in passes(batch, most=2 << 20):
                words, before = word_hashes(*payload(part))
                words, at = np.unique(words, return_inverse=True)
                row = {"pass": number, "keys": part.column("key").to_pylist(), "ids": part.column("doc_id").cast(pa.int64()).to_pylist(), "n": np.diff(before).tolist(), "words": words.astype("<u8").tobytes()}
                yield pa.RecordBatch.from_pylist([row | {"at": at.astype(_index(len(words))).tobytes()}], schema=out)
                number += 1

    return materialize(docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("key")).mapInArrow(lean(run), PASSES), "word-passes")


def _cells(laid: DataFrame, vocabulary: Vocabulary) -> DataFrame:
    """``cell, key, tokens``: the documents of each cell, as entries of two bytes, in an order that follows from them alone."""
    words = laid.select(F.aggregate("n", F.lit(0).cast("long"), lambda s, x: s + x).alias("n")).agg(F.sum("n")).first()[0] or 0
    cells = max(1, -(-words // CELL_WORDS))
    given = laid.sparkSession.sparkContext.broadcast(vocabulary)
    out = pa.schema([("cell", pa.int64()), ("key", pa.int64()), ("tokens", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = given.value
        for row in _each(batches):
            words, at = _laid(row)
            tokens = vocabulary.tokens(words).astype("<u2")[at]
            ends = np.cumsum([0, *row["n"]]).tolist()
            keys = np.array(row["keys"], np.int64)
            some = [i for i, n in enumerate(row["n"]) if n]
            yield pa.RecordBatch.from_arrays([pa.array((keys.view(np.uint64) % np.uint64(cells)).astype(np.int64)[some]), pa.array(keys[some]), pa.array([tokens[ends[i] : ends[i + 1]].tobytes() for i in some], pa.binary())], schema=out)

    dealt = laid.select("keys", "n", "words", "at").mapInArrow(lean(run), "cell long, key long, tokens binary")
    return materialize(dealt.repartition(min(cells, TASKS), "cell").sortWithinPartitions("cell", "key", "tokens"), "word-cells")


def _index(n: int) -> str:
    return "<u2" if n <= 1 << 16 else "<u4"


def _counts(n: np.ndarray) -> bytes:
    """Whole numbers, in four bytes each if they fit, behind a byte that tells."""
    wide = len(n) and int(n.max()) >= 1 << 32
    return (b"8" if wide else b"4") + n.astype("<u8" if wide else "<u4").tobytes()


def _from_counts(x: bytes) -> np.ndarray:
    return np.frombuffer(x, "<u8" if x[:1] == b"8" else "<u4", offset=1).astype(np.int64)


def _laid(row: dict) -> tuple[np.ndarray, np.ndarray]:
    words = np.frombuffer(row["words"], "<u8")
    return words, np.frombuffer(row["at"], _index(len(words))).astype(np.int64)


def _each(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    for batch in batches:
        for i in range(batch.num_rows):
            yield batch.slice(i, 1).to_pylist()[0]


def count_words(laid: DataFrame) -> DataFrame:
    """For each pass and part of the hash space, how often its words of that part stand in all documents.

    With one more row for each part (``pass`` null): its most frequent words, and what falls to the shared entries.
    """
    size = laid.agg(F.sum(F.length("words"))).first()[0] or 0
    parts = max(1, size // 8 // PART_WORDS)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _each(batches):
            words, at = _laid(row)
            n = np.bincount(at, minlength=len(words))
            part = ((words >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int64)
            heads = np.flatnonzero(np.diff(part, prepend=-1))
            cuts = [*heads.tolist(), len(words)]
            ws, ns = ([pack(x[a:b]) for a, b in zip(cuts, cuts[1:], strict=False)] for x, pack in ((words, np.ndarray.tobytes), (n, _counts)))
            yield pa.RecordBatch.from_arrays([pa.array(part[heads]), pa.array([row["pass"]] * len(heads), pa.int64()), pa.array(ws, pa.binary()), pa.array(ns, pa.binary())], names=["part", "pass", "words", "n"])

    out = pa.schema([
        ("pass", pa.int64()), ("part", pa.int64()), ("n", pa.binary()),
        ("top", pa.list_(pa.struct([("word", pa.int64()), ("n", pa.int64())]))), ("entries", pa.list_(pa.struct([("met", pa.int64()), ("kinds", pa.int64())]))),
    ])

    def add(part: int, rows: list[dict]) -> Iterator[pa.RecordBatch]:
        given = [np.frombuffer(r["words"], "<u8") for r in rows]
        words, at = np.unique(np.concatenate(given), return_inverse=True)
        n = np.zeros(len(words), np.int64)
        np.add.at(n, at, np.concatenate([_from_counts(r["n"]) for r in rows]))
        ends = np.cumsum([0, *map(len, given)])
        for r, a, b in zip(rows, ends, ends[1:], strict=False):
            yield pa.RecordBatch.from_pylist([{"pass": r["pass"], "part": part, "n": _counts(n[at[a:b]])}], schema=out)
        keys, entry = words.view(np.int64), shared(words)
        best = np.lexsort((keys, -n))[: VOCABULARY - SHARED - 1]
        met, kinds = np.zeros(SHARED + 1, np.int64), np.bincount(entry, minlength=SHARED + 1)
        np.add.at(met, entry, n)
        top = [{"word": w, "n": k} for w, k in zip(keys[best].tolist(), n[best].tolist(), strict=True)]
        entries = [{"met": m, "kinds": k} for m, k in zip(met.tolist(), kinds.tolist(), strict=True)]
        yield pa.RecordBatch.from_pylist([{"part": part, "top": top, "entries": entries}], schema=out)

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, rows in groupby(_each(batches), lambda r: r["part"]):
            yield from add(part, list(rows))

    dealt = laid.select("pass", "words", "at").mapInArrow(lean(cut), "part long, pass long, words binary, n binary").repartition(min(parts, TASKS), "part")
    return materialize(dealt.sortWithinPartitions("part", "pass").mapInArrow(lean(total), COUNTS), "word-counts")


def _masked(order: np.ndarray, turn: int, rounds: int) -> np.ndarray:
    """The places that round ``turn`` masks: over all rounds each place once; a single one in each round."""
    n = len(order)
    return order[turn * n // rounds : max(1, (turn + 1) * n // rounds)]


def _average(cells: DataFrame, start: np.ndarray, rate: float, turn: int, rounds: int) -> np.ndarray | None:
    """The mean of the weights that the cells reach from ``start``, by words seen; added in the order of the cells, so that it is the same whatever task does it."""
    given = cells.sparkSession.sparkContext.broadcast(start)
    kept = "cell long, seen long, w binary"

    def row(cell: int, seen: int, total: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([cell], pa.int64()), pa.array([seen], pa.int64()), pa.array([total.astype("<f8").tobytes()], pa.binary())], names=["cell", "seen", "w"])

    def train(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = (r for batch in batches for r in zip(batch.column("cell").to_pylist(), batch.column("tokens").to_pylist(), strict=True))
        for cell, docs in groupby(rows, lambda r: r[0]):
            net, state, seen = Network(), {}, 0
            net.set(given.value)
            rng = np.random.default_rng([SEED, cell])  # each round takes its own part of the same order
            for tokens, around in _chunks(np.frombuffer(x, "<u2") for _, x in docs):
                order = _masked(rng.permutation(len(tokens)), turn, rounds)
                for a in range(0, len(order), BATCH):
                    own = order[a : a + BATCH]
                    net.learn(tokens[own], around[:, own], rate * min(1.0, len(own) / BATCH), state)
                seen += len(order)
            yield row(cell, seen, np.float64(net.flat()) * seen)

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group, rows in groupby(_each(batches), lambda r: r["cell"] // ADDED):
            total, seen = 0.0, 0
            for r in rows:
                total, seen = total + np.frombuffer(r["w"], "<f8"), seen + r["seen"]
            yield row(group, seen, total)

    sums = materialize(cells.select("cell", "tokens").mapInArrow(lean(train), kept), "word-weights")
    n = sums.count()
    while n > ADDED:
        n = -(-n // ADDED)
        dealt = sums.repartition(n, F.floor(F.col("cell") / ADDED)).sortWithinPartitions("cell")
        more = materialize(dealt.mapInArrow(lean(add), kept), "word-weights")
        discard(sums)
        sums, n = more, more.count()
    got = sorted((r["cell"], r["seen"], bytes(r["w"])) for r in sums.collect())
    discard(sums)
    if not got:
        return None
    total = np.zeros(len(start))
    for _, _, w in got:
        total += np.frombuffer(w, "<f8")
    return (total / sum(n for _, n, _ in got)).astype(np.float32)


def _chunks(docs: Iterator[np.ndarray]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(entries, what stands around each) of the documents that follow, about ``CHUNK`` words at a time; a longer document comes in parts, which see across their seams."""
    held, size = [], 0

    def close() -> tuple[np.ndarray, np.ndarray]:
        tokens = np.concatenate(held).astype(np.int64)
        return tokens, contexts(tokens, np.cumsum([0, *map(len, held)]))

    for doc in docs:
        if size and size + len(doc) > CHUNK:
            yield close()
            held, size = [], 0
        if len(doc) <= CHUNK:
            held.append(doc)
            size += len(doc)
            continue
        for a in range(0, len(doc), CHUNK):
            low = max(0, a - SIDE)
            part = doc[low : a + CHUNK + SIDE].astype(np.int64)
            own = slice(a - low, min(a + CHUNK, len(doc)) - low)
            yield part[own], contexts(part, np.array([0, len(part)]))[:, own]
    if held:
        yield close()


def fit(laid: DataFrame, counts: DataFrame, rounds: int = ROUNDS) -> tuple[Vocabulary, Network]:
    """Trains in ``rounds`` rounds over all documents; none leaves the network at the words' shares in the corpus."""
    parts = counts.filter("pass is null")
    top = parts.select(F.inline("top")).orderBy(F.col("n").desc(), "word").limit(VOCABULARY - SHARED - 1).collect()  # a fixed number
    falls = parts.select(F.posexplode("entries").alias("i", "e")).groupBy("i").agg(F.sum("e.met").alias("met"), F.sum("e.kinds").alias("kinds")).collect()  # one for each shared entry
    met, kinds = np.zeros((2, SHARED + 1))
    for r in falls:
        met[r["i"]], kinds[r["i"]] = r["met"], r["kinds"]
    vocabulary, net = Vocabulary([r["word"] for r in top], [r["n"] for r in top], met, kinds), Network()
    net.start_at(vocabulary.share)
    cells = _cells(laid, vocabulary) if rounds else None
    for turn in range(rounds):
        found = _average(cells, net.flat(), RATE / (1 + turn), turn, rounds)
        if found is not None:
            net.set(found)
    discard(cells)
    return vocabulary, net


SCORED = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("log_likelihood", pa.float64()), ("mean_log_likelihood", pa.float64())])


def score(laid: DataFrame, counts: DataFrame, vocabulary: Vocabulary, net: Network) -> DataFrame:
    """``doc_id, n_words, log_likelihood, mean_log_likelihood`` of each row; null if there are no words (sum 0)."""
    given = laid.sparkSession.sparkContext.broadcast((vocabulary, net))  # fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary, net = given.value
        for _, rows in groupby(_each(batches), lambda r: r["pass"]):
            row = next(rows)  # the pass itself; then the counts of its words, in their order
            words, at = _laid(row)
            n_all = np.concatenate([np.zeros(0, np.int64), *(_from_counts(r["counts"]) for r in rows)])
            tokens = vocabulary.tokens(words)
            within = vocabulary.within(tokens, n_all)
            n, tokens = np.array(row["n"], np.int64), tokens[at]
            logs = net.log_probabilities(tokens, contexts(tokens, np.cumsum([0, *row["n"]]))) + within[at]
            sums = np.bincount(np.repeat(np.arange(len(n)), n), logs, len(n)) if len(logs) else np.zeros(len(n))
            mean = pa.array([s / k if k else None for s, k in zip(sums.tolist(), n.tolist(), strict=True)], pa.float64())
            yield pa.RecordBatch.from_arrays([pa.array(row["ids"], pa.int64()), pa.array(n, pa.int64()), pa.array(sums, pa.float64()), mean], schema=SCORED)

    own = laid.select("pass", F.lit(-1).cast("long").alias("part"), "ids", "n", "words", "at", F.lit(None).cast("binary").alias("counts"))
    back = counts.filter("pass is not null").select("pass", "part", F.col("n").alias("counts"))
    met = own.unionByName(back, allowMissingColumns=True).repartition(min(TASKS, 1 + laid.count() // TASK_PASSES), "pass").sortWithinPartitions("pass", "part")
    return met.mapInArrow(lean(run), "doc_id long, n_words long, log_likelihood double, mean_log_likelihood double")


def score_documents(docs: DataFrame) -> DataFrame:
    """Learns from all of ``docs`` (``doc_id, text``; other columns are ignored) and scores each row.

    A null or blank text has no words: sum 0, mean null. Whole texts count; equal texts get equal scores, up to
    rounding, and so do other partitions or another order of the same rows; an empty table gives no rows.
    """
    laid = lay_out(docs)
    counts = count_words(laid)
    return score(laid, counts, *fit(laid, counts))
