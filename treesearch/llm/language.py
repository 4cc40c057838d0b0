"""Language identification by a bidirectional gated recurrent network over bytes.

The network reads a segment (some words with the white space between them, cut behind one word in three, by
what the word is; longer ones in pieces of 64 bytes) in both directions, from a zero state at either end, and
gives each byte position a probability for each language. A document's probabilities are the mean over all
its positions. As segments do not see each other, each distinct one is computed once for a task and
counted as often as it stands in a text. Training is back-propagation through time in numpy on a bounded
sample.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from treesearch.llm.common import lean, passes, payload
from treesearch.llm.minhash import _SPACE, _mix

#: Bounds of the training sample: documents and segments for each language, and languages (those with the most labelled rows).
SAMPLE_DOCS, SAMPLE_SEGMENTS, MOST_LANGUAGES = 300, 12_000, 400
HIDDEN, PIECE, STEPS, BATCH, RATE, SEED = 12, 64, 300, 128, 0.02, 11
UNDECIDED = "und"
#: Parts of a language in which the documents of least hash are looked for.
SPREAD = 8
#: Distinct segments that a task remembers; beyond it the memory starts anew, results are the same.
MEMORY = 1_500_000


def _sigmoid(x: np.ndarray) -> np.ndarray:
    np.negative(x, out=x)
    np.exp(x, out=x)
    x += 1
    return np.reciprocal(x, out=x)


class Network:
    """Two gated recurrent layers and a shared output layer; ``p`` holds all weights by name."""

    def __init__(self, languages: list[str], hidden: int = HIDDEN, seed: int = SEED):
        rng = np.random.default_rng(seed)
        c, h = len(languages), hidden
        self.languages, self.hidden = languages, hidden
        draw = lambda *s: (rng.standard_normal(s) / np.sqrt(h)).astype(np.float32)
        self.p = {f"{k}{d}": v for d in "fb" for k, v in (("x", draw(256, 3 * h) * 0.7), ("u", draw(h, 3 * h)))}
        self.p |= {"o": draw(2 * h, c), "c": np.zeros(c, np.float32)}

    def _run(self, codes: np.ndarray, d: str, keep: list | None = None) -> np.ndarray:
        """codes: time x batch, in reading order -> states, time x batch x hidden."""
        x, u, h = self.p["x" + d], self.p["u" + d], self.hidden
        state = np.zeros((codes.shape[1], h), np.float32)
        out = np.empty((*codes.shape, h), np.float32)
        for t in range(len(codes)):
            into, back = x[codes[t]], state @ u
            gates = _sigmoid(into[:, : 2 * h] + back[:, : 2 * h])
            z, r = gates[:, :h], gates[:, h:]
            new = np.tanh(into[:, 2 * h :] + r * back[:, 2 * h :])
            if keep is not None:
                keep.append((state, z, r, new, back[:, 2 * h :]))
            state = new + z * (state - new)
            out[t] = state
        return out

    def probabilities(self, codes: np.ndarray) -> np.ndarray:
        """time x batch -> time x batch x languages."""
        f, b = self._run(codes, "f"), self._run(codes[::-1], "b")[::-1]
        h = self.hidden
        y = f @ self.p["o"][:h] + b @ self.p["o"][h:] + self.p["c"]
        y -= y.max(axis=2, keepdims=True)
        np.exp(y, out=y)
        y /= y.sum(axis=2, keepdims=True)
        return y

    def _back(self, codes: np.ndarray, d: str, keep: list, out: np.ndarray, g: dict) -> None:
        u, h = self.p["u" + d], self.hidden
        carry = np.zeros_like(out[0])
        gx, gu = g["x" + d], g["u" + d]
        for t in range(len(codes) - 1, -1, -1):
            state, z, r, new, back = keep[t]
            dh = out[t] + carry
            d_new = dh * (1 - z) * (1 - new * new)
            d_z = dh * (state - new) * z * (1 - z)
            d_r = d_new * back * r * (1 - r)
            d_in = np.concatenate([d_z, d_r, d_new], axis=1)
            d_back = np.concatenate([d_z, d_r, d_new * r], axis=1)
            np.add.at(gx, codes[t], d_in)
            gu += state.T @ d_back
            carry = dh * z + d_back @ u.T

    def gradients(self, codes: np.ndarray, labels: np.ndarray) -> tuple[float, dict]:
        """Mean loss over all positions; the label of a segment is that of each position."""
        h, kf, kb = self.hidden, [], []
        f = self._run(codes, "f", kf)
        b = self._run(codes[::-1], "b", kb)[::-1]
        y = f @ self.p["o"][:h] + b @ self.p["o"][h:] + self.p["c"]
        y -= y.max(axis=2, keepdims=True)
        y = np.exp(y)
        y /= y.sum(axis=2, keepdims=True)
        rows = np.arange(codes.shape[1])
        loss = float(-np.log(y[:, rows, labels] + 1e-9).mean())
        y[:, rows, labels] -= 1
        y /= y.shape[0] * y.shape[1]
        g = {k: np.zeros_like(v) for k, v in self.p.items()}
        flat = y.reshape(-1, y.shape[2])
        g["o"][:h], g["o"][h:], g["c"] = f.reshape(-1, h).T @ flat, b.reshape(-1, h).T @ flat, flat.sum(axis=0)
        self._back(codes, "f", kf, y @ self.p["o"][:h].T, g)
        self._back(codes[::-1], "b", kb, (y @ self.p["o"][h:].T)[::-1], g)
        return loss, g


def train(samples: list[tuple[bytes, int]], languages: list[str], steps: int = STEPS, seed: int = SEED) -> Network:
    """``samples``: segments and language numbers. Batches hold segments of one length; all languages weigh the same."""
    net, rng = Network(languages, seed=seed), np.random.default_rng(seed)
    by: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for n in sorted({len(s) for s, _ in samples}):
        own = [(s, k) for s, k in samples if len(s) == n]
        by[n] = np.frombuffer(b"".join(s for s, _ in own), np.uint8).reshape(-1, n), np.array([k for _, k in own])
    if not by or len(languages) < 2:
        return net
    lengths = np.array(list(by))
    odds = np.array([len(by[n][1]) * n for n in lengths], float)
    m, v = ({k: np.zeros_like(x) for k, x in net.p.items()} for _ in range(2))
    for step in range(1, steps + 1):
        codes, labels = by[int(rng.choice(lengths, p=odds / odds.sum()))]
        pick = rng.integers(0, len(labels), BATCH)
        _, g = net.gradients(np.ascontiguousarray(codes[pick].T), labels[pick])
        rate = RATE * min(1.0, 2 * (1 - step / (steps + 1))) * np.sqrt(1 - 0.99**step) / (1 - 0.9**step)
        for k in g:
            m[k] = 0.9 * m[k] + 0.1 * g[k]
            v[k] = 0.99 * v[k] + 0.01 * g[k] ** 2
            net.p[k] -= (rate * m[k] / (np.sqrt(v[k]) + 1e-6)).astype(np.float32)
    return net


def segments(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first byte, length, document) of each segment; none crosses documents, none begins or ends in white space but where a long one is cut."""
    solid = ~_SPACE[raw]
    first = solid.copy()
    first[1:] &= ~solid[:-1]
    inner = offsets[:-1][offsets[:-1] < len(raw)]
    first[inner] = solid[inner]
    at = np.flatnonzero(solid)
    heads = np.flatnonzero(first[at])
    if not len(heads):
        return (np.zeros(0, np.int64),) * 3
    size = np.diff(np.append(heads, len(at)))
    word = at[heads]
    doc = np.searchsorted(offsets, word, side="right") - 1
    ends = word + size
    cut = (raw[word].astype(np.int64) * 31 + raw[ends - 1].astype(np.int64) * 17 + size) % 3 == 0
    begins = np.flatnonzero(np.append(True, cut[:-1] | (doc[1:] != doc[:-1])))
    start, stop = word[begins], ends[np.append(begins[1:], len(word)) - 1]
    pieces = -(-(stop - start) // PIECE)
    if pieces.max() > 1:
        begin = np.repeat(start, pieces) + PIECE * (np.arange(int(pieces.sum())) - np.repeat(np.cumsum(pieces) - pieces, pieces))
        return begin, np.minimum(PIECE, np.repeat(stop, pieces) - begin), np.repeat(doc[begins], pieces)
    return start, stop - start, doc[begins]


_ALPHA = np.zeros(256, np.int64)
_ALPHA[[*range(65, 91), *range(97, 123)]] = 1
_POWERS = np.full(PIECE, 0x9E3779B97F4A7C15, np.uint64)
_POWERS[0] = 1
_POWERS = np.multiply.accumulate(_POWERS)


class _Reader:
    """Sums of position probabilities of segments, remembered by hash."""

    def __init__(self, net: Network):
        self.net, self.c = net, len(net.languages)
        self.hash, self.sums = np.zeros(0, np.uint64), np.zeros((0, self.c), np.float32)

    def _compute(self, raw: np.ndarray, start: np.ndarray, length: np.ndarray) -> np.ndarray:
        out = np.empty((len(start), self.c), np.float32)
        order = np.argsort(length, kind="stable")
        for group in np.split(order, np.flatnonzero(np.diff(length[order])) + 1):
            n = int(length[group[0]])
            for i in range(0, len(group), 2048):
                own = group[i : i + 2048]
                out[own] = self.net.probabilities(raw[start[own] + np.arange(n)[:, None]]).sum(axis=0)
        return out

    def documents(self, raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(sums of probabilities, positions) of each document."""
        start, length, doc = segments(raw, offsets)
        n = len(offsets) - 1
        if not len(start):
            return np.zeros((n, self.c)), np.zeros(n)
        heads = np.cumsum(length) - length
        at = np.repeat(start - heads, length) + np.arange(int(length.sum()))
        values = (raw[at].astype(np.uint64) + np.uint64(1)) * _POWERS[np.arange(len(at)) - np.repeat(heads, length)]
        key = _mix(np.add.reduceat(values, heads) + length.astype(np.uint64))
        keys, one, which = np.unique(key, return_index=True, return_inverse=True)
        slot = np.minimum(np.searchsorted(self.hash, keys), max(0, len(self.hash) - 1))
        new = np.flatnonzero(self.hash[slot] != keys) if len(self.hash) else np.arange(len(keys))
        if len(new):
            made = self._compute(raw, start[one[new]], length[one[new]])
            if len(self.hash) + len(new) > MEMORY:
                known = np.setdiff1d(np.arange(len(keys)), new, assume_unique=True)
                old_hash, old_sums = keys[known], self.sums[slot[known]]
            else:
                old_hash, old_sums = self.hash, self.sums
            both = np.concatenate([old_hash, keys[new]])
            order = np.argsort(both, kind="stable")
            self.hash, self.sums = both[order], np.concatenate([old_sums, made])[order]
            slot = np.searchsorted(self.hash, keys)
        rows = self.sums[slot[which]].astype(np.float64)
        sums = np.stack([np.bincount(doc, rows[:, i], n) for i in range(self.c)], axis=1)
        return sums, np.bincount(doc, length, n)


def _segments_of(caps: dict[str, int]):
    """``lang, doc_id, text`` -> ``lang, segment``: of each whole text at most ``caps[lang]`` segments, drawn by the document's number."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                part = batch.slice(i, 1)
                lang, doc = part.column("lang")[0].as_py(), part.column("doc_id")[0].as_py()
                raw, offsets = payload(part)
                start, length, _ = segments(raw, offsets)
                pick = np.random.default_rng([SEED, doc % (1 << 63)]).permutation(len(start))[: caps[lang]]
                text = raw.tobytes()
                own = [text[a : a + n] for a, n in zip(start[pick].tolist(), length[pick].tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(own), pa.string()), pa.array([doc] * len(own), pa.int64()), pa.array(own, pa.binary())], names=["lang", "doc_id", "segment"])

    return run


def fit(labelled: DataFrame, sample_docs: int = SAMPLE_DOCS, sample_segments: int = SAMPLE_SEGMENTS, most_languages: int = MOST_LANGUAGES) -> Network:
    """Trains on ``doc_id, text, lang`` of at most ``sample_docs`` documents and ``sample_segments`` segments, from anywhere in them, for each language.

    The sample is the documents of least hash for each language. Every language that occurs is learned, up to
    the ``most_languages`` with the most rows; rows without ``lang`` or ``doc_id`` teach nothing; a repeated
    doc_id counts once. Without any labelled row the network knows no language.
    """
    own = labelled.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.col("lang").cast("string").alias("lang")).filter("lang is not null and doc_id is not null")
    counted = own.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), "lang").limit(most_languages).collect()
    languages = sorted(r["lang"] for r in counted)
    if not languages:
        return train([], [])
    spark = labelled.sparkSession
    known = F.broadcast(spark.createDataFrame([(x,) for x in languages], "lang string"))
    hashed = own.select("doc_id", "lang", F.xxhash64("doc_id").alias("h")).join(known, "lang", "left_semi").distinct()
    by = W.partitionBy("lang", F.pmod("h", F.lit(SPREAD))).orderBy("h", "doc_id")  # a language may hold most rows
    ranked = hashed.withColumn("r", F.row_number().over(by)).filter(F.col("r") <= sample_docs)
    found: dict[str, set] = {x: set() for x in languages}
    for r in ranked.select("lang", "h", "doc_id").collect():  # SPREAD x sample_docs rows for each language at most
        found[r["lang"]].add((r["h"], r["doc_id"]))
    picked = [(d, x) for x in languages for _, d in sorted(found[x])[:sample_docs]]
    caps = {x: -(-4 * sample_segments // sum(lang == x for _, lang in picked)) for x in languages}
    few = F.broadcast(spark.createDataFrame(picked, "doc_id long, lang string"))
    texts = own.join(few, ["doc_id", "lang"], "left_semi").groupBy("lang", "doc_id").agg(F.min("text").alias("text"))
    got: dict[str, list] = {x: [] for x in languages}
    for r in texts.select("lang", "doc_id", "text").mapInArrow(lean(_segments_of(caps)), "lang string, doc_id long, segment binary").collect():
        got[r["lang"]].append((r["doc_id"], bytes(r["segment"])))
    rng, samples = np.random.default_rng(SEED), []
    for k, lang in enumerate(languages):
        drawn = sorted(got[lang])
        samples += [(drawn[i][1], k) for i in rng.permutation(len(drawn))[:sample_segments].tolist()]
    return train(samples, languages)


PREDICTED = pa.schema([("doc_id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64())])


def _answers(reader: _Reader, part: pa.RecordBatch) -> tuple[list, list]:
    names = reader.net.languages
    if not names:
        return [UNDECIDED] * part.num_rows, [0.0] * part.num_rows
    raw, offsets = payload(part)
    sums, n = reader.documents(raw, offsets)
    ascii_letters = np.concatenate([[0], np.cumsum(_ALPHA[raw])])[offsets]
    has = np.diff(ascii_letters) > 0
    for i in np.flatnonzero(~has & (np.diff(offsets) > 0)).tolist():
        has[i] = any(map(str.isalpha, raw[offsets[i] : offsets[i + 1]].tobytes().decode("utf-8", "replace")))
    mean = sums / np.maximum(n, 1)[:, None]
    best = mean.argmax(axis=1)
    return [names[b] if ok else UNDECIDED for b, ok in zip(best.tolist(), has.tolist(), strict=True)], [min(1.0, float(m)) if ok else 0.0 for m, ok in zip(mean.max(axis=1).tolist(), has.tolist(), strict=True)]


def predict(docs: DataFrame, net: Network) -> DataFrame:
    """``doc_id, lang_pred, score`` of each row; only ``text`` is used. ``und`` with score 0 for a null or letterless text, and for all if no language is known.

    Whole texts are read; an empty table gives no rows; repeated rows get equal answers; other columns are ignored.
    """
    model = docs.sparkSession.sparkContext.broadcast(net)  # some 100 KB; grows with the number of languages only

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = _Reader(model.value)
        for batch in batches:
            for part in passes(batch, most=2 << 20):
                names, scores = _answers(reader, part)
                yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(names, pa.string()), pa.array(scores, pa.float64())], schema=PREDICTED)

    return docs.select("doc_id", "text").mapInArrow(lean(run), "doc_id long, lang_pred string, score double")


def held_out() -> object:
    return (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4) == 2


def identify(docs: DataFrame) -> DataFrame:
    """Learns from the rows with ``lang`` that are not held out and predicts all: ``doc_id, held_out, lang_pred, score``."""
    net = fit(docs.filter(F.coalesce(~held_out(), F.lit(True))))
    return predict(docs, net).withColumn("held_out", F.coalesce(held_out(), F.lit(False)))


def keep_identified(docs: DataFrame, least_score: float = 0.0) -> DataFrame:
    """The rows whose language is decided (and has ``least_score``), with all their columns."""
    net = fit(docs.filter(F.coalesce(~held_out(), F.lit(True))))
    model = docs.sparkSession.sparkContext.broadcast(net)
    where = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = _Reader(model.value)
        for batch in batches:
            for part in passes(pa.RecordBatch.from_arrays(batch.columns, names=[f"c{i}" for i in range(batch.num_columns)]), f"c{where}", 2 << 20):
                texts = pa.RecordBatch.from_arrays([part.column(where)], names=["text"])
                names, scores = _answers(reader, texts)
                kept = [i for i, (a, s) in enumerate(zip(names, scores, strict=True)) if a != UNDECIDED and s >= least_score]
                yield pa.RecordBatch.from_arrays(part.take(pa.array(kept, pa.int64())).columns, names=batch.schema.names)

    return docs.mapInArrow(lean(run), docs.schema)
