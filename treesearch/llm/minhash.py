"""Near-duplicate documents by b-bit MinHash, exact links and their components.

Each document's shingle set is hashed once; bands of full minima give candidates, of the minima only
the low bits are kept, packed into a short signature. Rows with equal sets are one class, which has a
number of its own; classes that share a doc_id are linked. A pair
of classes of one bucket is estimated from its signatures, corrected for chance agreement; pairs that
are not clearly below the threshold are confirmed on the full sets.

A bucket may hold a third of all documents, so its pairs are never listed: every member is first
compared with the bucket's pivot, and what is linked is contracted. Buckets that still mix components
take further pivots while that helps much; in the end the members outside of the pivot's component
meet all others in blocks, where only estimated pairs of different components come out, each in
the first band that shows it. Joins by bucket, pivot, class or component spread the rows of hot keys. Pairs to be confirmed stand in tiles, and a tile gets the text of
each of its documents once. Links lost can only be those that no band shows: (1 - 0.8^5)^36 = 6e-7
at the threshold, or that the estimate misses by five and a half standard deviations.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treesearch.llm.common import discard, hottest, join_unique, lean, materialize, passes, payload
from treesearch.llm.components import components

ROWS, BANDS = 5, 36
#: Minima of the signature; the first ROWS x BANDS make the bands too.
HASHES = 416
LOW_BITS = 2
WORDS = HASHES // 32
THRESHOLD = 80
#: How far an estimate may be below the threshold: 5.5 standard deviations at a similarity of 0.8.
SLACK = 0.128
#: Members of a block, and documents that a tile compares with one pivot.
BLOCK, TILE = 128, 128
#: Pairs of signatures that are compared at once.
PAIRS = 1 << 17

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)


def _mix(h: np.ndarray) -> np.ndarray:
    h ^= h >> np.uint64(31)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(29)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(32)
    return h


def word_hashes(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, words before each document): words are runs of bytes that are no white space, A-Z lowered."""
    solid = ~_SPACE[raw]
    first = solid.copy()
    first[1:] &= ~solid[:-1]
    inner = offsets[:-1][offsets[:-1] < len(raw)]
    first[inner] = solid[inner]
    at = np.flatnonzero(solid)
    heads = np.flatnonzero(first[at])
    if not len(heads):
        return np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64)
    length = np.diff(np.append(heads, len(at)))
    power = np.full(int(length.max()), _BASE, np.uint64)
    power[0] = 1
    np.multiply.accumulate(power, out=power)
    values = (_LOWER[raw[at]].astype(np.uint64) + np.uint64(1)) * power[np.arange(len(at)) - np.repeat(heads, length)]
    words = _mix(np.add.reduceat(values, heads) + length.astype(np.uint64))
    return words, np.searchsorted(at[heads], offsets, side="left")


def shingle_sets(raw: np.ndarray, offsets: np.ndarray, k: int) -> list[np.ndarray]:
    """The sorted distinct shingle hashes (64 bits) of each document; fewer than k words are one shingle, no words none."""
    words, before = word_hashes(raw, offsets)
    full = np.zeros(max(0, len(words) - k + 1), np.uint64)
    for i in range(k):
        full = _mix(full * np.uint64(3) + words[i : i + len(full)])
    out = []
    for a, b in zip(before[:-1].tolist(), before[1:].tolist(), strict=True):
        if b - a >= k:
            out.append(np.unique(full[a : b - k + 1]))
        elif b > a:
            h = np.array([b - a], np.uint64)
            for w in words[a:b]:
                h = _mix(h * np.uint64(5) + w)
            out.append(h)
        else:
            out.append(words[:0])
    return out


_RNG = np.random.default_rng(7)
_ADD = _RNG.integers(0, 1 << 64, HASHES, dtype=np.uint64)
_TIMES = _RNG.integers(0, 1 << 64, HASHES, dtype=np.uint64) | np.uint64(1)


def minima(sets: list[np.ndarray]) -> np.ndarray:
    """hashes x documents; the sets must not be empty."""
    flat = np.concatenate(sets)
    heads = np.cumsum([0, *[len(s) for s in sets[:-1]]])
    out = np.empty((HASHES, len(sets)), np.uint64)
    for i in range(HASHES):
        out[i] = np.minimum.reduceat((flat ^ _ADD[i]) * _TIMES[i], heads)
    return out


def pack(low: np.ndarray) -> np.ndarray:
    """Low bits of the minima (after mixing), documents x words."""
    two = (_mix(low.copy()) & np.uint64(3)).T
    out = np.zeros((low.shape[1], WORDS), np.uint64)
    for i in range(HASHES):
        out[:, i // 32] |= two[:, i] << np.uint64(2 * (i % 32))
    return out.view(np.int64)


SKETCH = "row string, doc_id long, n_shingles long, digest binary, sig binary, bands array<long>"
_SKETCH = pa.schema([("row", pa.string()), ("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("digest", pa.binary()), ("sig", pa.binary()), ("bands", pa.list_(pa.int64()))])


def sketches(docs: DataFrame, k: int) -> DataFrame:
    """``docs``: row, doc_id, text. ``row, doc_id, n_shingles, digest`` of the set, its signature (packed low bits, and half of each bucket) and a bucket for each band (null if the set is empty)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in passes(batch):
                raw, offsets = payload(part)
                sets = shingle_sets(raw, offsets, k)
                some = [i for i, s in enumerate(sets) if len(s)]
                sig, bands = [None] * len(sets), [None] * len(sets)
                if some:
                    low = minima([sets[i] for i in some])
                    packed = pack(low)
                    key = np.zeros((BANDS, len(some)), np.uint64)
                    for r in range(ROWS):
                        key = _mix(key * np.uint64(3) + low[r : ROWS * BANDS : ROWS])
                    key = _mix(key + np.arange(BANDS, dtype=np.uint64)[:, None]).view(np.int64)
                    for j, i in enumerate(some):
                        sig[i], bands[i] = packed[j].tobytes() + (key[:, j] >> 32).astype(np.int32).tobytes(), key[:, j]
                digest = [hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in sets]
                yield pa.RecordBatch.from_arrays(
                    [part.column("row").cast(pa.string()), part.column("doc_id").cast(pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array(digest, pa.binary()), pa.array(sig, _SKETCH.field("sig").type), pa.array(bands, _SKETCH.field("bands").type)], schema=_SKETCH
                )

    return docs.select("row", "doc_id", "text").mapInArrow(lean(run), SKETCH)


_ODD = np.uint64(0x5555555555555555)


def estimate(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Similarity of pairs of packed signatures: the share of equal pairs of bits, corrected for agreement by chance."""
    x = a ^ b
    apart = np.bitwise_count((x | (x >> np.uint64(1))) & _ODD).sum(axis=1, dtype=np.int64)
    chance = 1 / 2**LOW_BITS
    return (1 - apart / HASHES - chance) / (1 - chance)


def _signatures(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(packed words, halves of the buckets)."""
    raw = np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(len(column), 8 * WORDS + 4 * BANDS)
    return np.ascontiguousarray(raw[:, : 8 * WORDS]).view(np.uint64), np.ascontiguousarray(raw[:, 8 * WORDS :]).view(np.int32)


def _near_pairs(least: float):
    """Pairs ``pivot, u, v, su, sv`` -> those with an estimate of at least ``least``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                near = estimate(_signatures(batch.column("su"))[0], _signatures(batch.column("sv"))[0]) >= least
                yield batch.select(["pivot", "u", "v"]).filter(pa.array(near))

    return run


#: A tile is a row with all its pairs, and a row for each of their documents.
TILES = "tile long, doc long, us array<long>, vs array<long>"
_TILES = pa.schema([("tile", pa.int64()), ("doc", pa.int64()), ("us", pa.list_(pa.int64())), ("vs", pa.list_(pa.int64()))])


def _near_in_blocks(least: float):
    """Rows of blocks, sorted by block -> tiles of pairs of left and right members of different components that may be linked."""

    def pairs(table: pa.Table) -> pa.RecordBatch:
        tile, side, doc, comp, band = (table.column(c).to_numpy() for c in ("tile", "side", "doc", "component", "band"))
        out = table.column("out").to_numpy(zero_copy_only=False)
        sig, bands = _signatures(table.column("sig").combine_chunks())
        starts = np.flatnonzero(np.append(True, tile[1:] != tile[:-1]))
        ends = np.append(starts[1:], len(tile))
        middle = starts + np.add.reduceat((side == 0).astype(np.int64), starts)
        n_right = ends - middle
        left = np.flatnonzero(side == 0)
        group = np.searchsorted(starts, left, side="right") - 1
        n = n_right[group]
        x = np.repeat(left, n)
        y = np.repeat(middle[group] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        keep = (comp[x] != comp[y]) & (~out[y] | (doc[x] < doc[y]))
        x, y = x[keep], y[keep]
        near = np.concatenate([np.zeros(0, bool), *(estimate(sig[x[a : a + PAIRS]], sig[y[a : a + PAIRS]]) >= least for a in range(0, len(x), PAIRS))])
        x, y = x[near], y[near]
        first = (bands[x] == bands[y]).argmax(axis=1) == band[x]
        x, y = x[first], y[first]
        u, v, rows = np.minimum(doc[x], doc[y]), np.maximum(doc[x], doc[y]), []
        cuts = [0, *(np.flatnonzero(np.diff(tile[x]) != 0) + 1).tolist(), len(x)] if len(x) else []
        for a, b in zip(cuts, cuts[1:], strict=False):
            t = int(tile[x[a]])
            rows.append((t, None, u[a:b], v[a:b]))
            rows += [(t, d, None, None) for d in np.union1d(u[a:b], v[a:b]).tolist()]
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(list(zip(*rows, strict=True)) or [[]] * 4, _TILES, strict=True)], schema=_TILES)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            for at in range(0, batch.num_rows, 4096):
                held.append(batch.slice(at, 4096))
                table = pa.Table.from_batches(held)
                tile = table.column("tile").to_numpy()
                cut = int(np.searchsorted(tile == tile[-1], True)) if len(tile) else 0  # the last block may go on
                if cut:
                    yield pairs(table.slice(0, cut))
                    held = table.slice(cut).to_batches()
        if held:
            yield pairs(pa.Table.from_batches(held))

    return run


def _linked(k: int, threshold: int):
    """Rows of tiles, sorted by tile, with the documents' packed texts -> ``u, v`` of the links."""
    def linked(x: np.ndarray, y: np.ndarray) -> bool:
        if len(x) > len(y):
            x, y = y, x
        if 100 * len(x) < threshold * len(y):
            return False
        both = int((y[np.minimum(np.searchsorted(y, x), len(y) - 1)] == x).sum())
        return 100 * both >= threshold * (len(x) + len(y) - both)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec, tile, texts, docs, pairs = pa.Codec("zstd"), None, [], {}, []

        def settle() -> None:
            if texts:
                raw = [codec.decompress(z, n, asbytes=True) for _, z, n in texts]
                sets = shingle_sets(np.frombuffer(b"".join(raw), np.uint8), np.cumsum([0, *map(len, raw)]), k)
                docs.update((doc, s) for (doc, _, _), s in zip(texts, sets, strict=True))
                texts.clear()

        def close() -> pa.RecordBatch:
            settle()
            found = [(u, v) for us, vs in pairs for u, v in zip(us, vs, strict=True) if linked(docs[u], docs[v])]
            return pa.RecordBatch.from_arrays([pa.array([u for u, _ in found], pa.int64()), pa.array([v for _, v in found], pa.int64())], names=["u", "v"])

        for batch in batches:
            for t, doc, us, vs, z, n in zip(*(batch.column(c).to_pylist() for c in ("tile", "doc", "us", "vs", "z", "n")), strict=True):
                if t != tile:
                    if pairs:
                        yield close()
                    tile, docs, pairs = t, {}, []
                    texts.clear()
                if doc is None:
                    pairs.append((us, vs))
                else:
                    texts.append((doc, z, n))
                    if n > 1 << 20 or len(texts) >= 256:
                        settle()
        if pairs:
            yield close()

    return run


def _packed_texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    codec = pa.Codec("zstd", compression_level=3)
    for batch in batches:
        raw = [(x or "").encode() for x in batch.column("text").to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column("doc"), pa.array([codec.compress(x, asbytes=True) for x in raw], pa.binary()), pa.array([len(x) for x in raw], pa.int64())], names=["doc", "z", "n"])


def _confirm(tiles: DataFrame, texts: DataFrame, k: int, threshold: int) -> DataFrame:
    """The links among the pairs of the tiles; every tile gets the text of each of its documents once."""
    wanted = tiles.filter("doc is not null").select("tile", "doc")
    shipped = join_unique(wanted, texts, "doc", hottest(wanted.groupBy("doc").agg(F.count(F.lit(1)).alias("n")), "doc")).select("tile", "doc", F.lit(None).cast("array<long>").alias("us"), F.lit(None).cast("array<long>").alias("vs"), "z", "n")
    asked = tiles.filter("doc is null").select("tile", "doc", "us", "vs", F.lit(None).cast("binary").alias("z"), F.lit(None).cast("long").alias("n"))
    n = max(1, int(tiles.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = shipped.unionByName(asked).repartition(n, "tile").sortWithinPartitions("tile", F.col("doc").asc_nulls_last())
    return dealt.mapInArrow(lean(_linked(k, threshold)), "u long, v long")


def _star_tiles(pairs: DataFrame, counts: DataFrame) -> DataFrame:
    """Tiles of pairs ``u, v`` that share the pivot ``u`` or ``v``, about ``TILE`` at a time; ``counts``: pairs of each pivot."""
    parts = counts.select("pivot", F.ceil(F.col("n") / TILE).alias("parts"))
    dealt = join_unique(pairs, parts, "pivot", hottest(counts, "pivot")).withColumn("tile", F.xxhash64("pivot", F.pmod(F.xxhash64("u", "v"), F.col("parts"))))
    packed = dealt.groupBy("tile").agg(F.collect_list("u").alias("us"), F.collect_list("v").alias("vs"), F.array_distinct(F.flatten(F.collect_list(F.array("u", "v")))).alias("docs"))
    empty = F.lit(None).cast("array<long>")
    return packed.select("tile", F.lit(None).cast("long").alias("doc"), "us", "vs").unionByName(packed.select("tile", F.explode("docs").alias("doc"), empty.alias("us"), empty.alias("vs")))


def classes(sk: DataFrame) -> DataFrame:
    """``digest, rep, n, class``: each distinct set, its smallest document, its rows, and a number that no other class has."""
    found = sk.filter("n_shingles > 0").groupBy("digest").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("n"))
    return materialize(found.withColumn("class", F.monotonically_increasing_id()), "minhash-classes")


def links(docs: DataFrame, sk: DataFrame, cl: DataFrame, hot: list, k: int, threshold: int) -> DataFrame:
    """Links between classes ``u, v`` that give the same components as all links of the table, and those of repeated doc_ids.

    ``docs`` and ``sk`` have the same rows, known by ``row``; ``cl``: :func:`classes`, ``hot``: digests of many rows.
    """
    least = threshold / 100 - SLACK
    of = join_unique(sk.filter("n_shingles > 0").select("doc_id", "row", "digest"), cl.select("digest", "class"), "digest", hot)
    one = of.groupBy("class").agg(F.min("row").alias("row"))
    members = sk.dropDuplicates(["row"]).join(one, "row").select(F.col("class").alias("doc_id"), "row", "sig", "bands")
    members = materialize(members, "minhash-reps")
    again = of.filter("doc_id is not null").groupBy("doc_id").agg(F.min("class").alias("u"), F.max("class").alias("high")).filter("u <> high").select("doc_id", "u")
    found = materialize(of.join(again, "doc_id").filter("class <> u").select("u", F.col("class").alias("v")).distinct(), "minhash-links")
    buckets = members.select(F.posexplode("bands").alias("band", "bucket"), "doc_id")
    shared = buckets.groupBy("bucket").agg(F.min("doc_id").alias("pivot"), F.count(F.lit(1)).alias("n")).filter("n > 1")
    shared = materialize(shared, "minhash-shared")
    hot_buckets = hottest(shared, "bucket")
    placed = materialize(join_unique(buckets, shared.select("bucket", "pivot"), "bucket", hot_buckets), "minhash-buckets")
    involved = placed.select("doc_id").distinct()
    sigs = materialize(members.join(involved, "doc_id", "left_semi").select("doc_id", "sig"), "minhash-signatures")
    rows = members.join(involved, "doc_id", "left_semi").select("row", F.col("doc_id").alias("doc"))
    texts = materialize(docs.select("row", "text").join(rows, "row").mapInArrow(lean(_packed_texts), "doc long, z binary, n long").dropDuplicates(["doc"]), "minhash-texts")
    discard(members)
    tried = placed.filter("doc_id <> pivot").select("pivot", F.col("pivot").alias("u"), F.col("doc_id").alias("v")).distinct()
    outside_before, comps, now = None, None, None
    for turn in range(8):
        tried = materialize(tried, "minhash-tried")
        own = lambda c, s: sigs.select(F.col("doc_id").alias(c), F.col("sig").alias(s))
        counts = tried.groupBy("pivot").agg(F.count(F.lit(1)).alias("n"))
        centres = hottest(counts, "pivot")
        signed = join_unique(join_unique(tried, own("u", "su"), "u", centres), own("v", "sv"), "v", centres)
        near = materialize(signed.select("pivot", "u", "v", "su", "sv").mapInArrow(lean(_near_pairs(least)), "pivot long, u long, v long"), "minhash-near")
        new = _confirm(_star_tiles(near, near.groupBy("pivot").agg(F.count(F.lit(1)).alias("n"))), texts, k, threshold)
        more = materialize(found.unionByName(new), "minhash-links")
        for done in (found, near, tried, comps, now):
            discard(done)
        found = more
        comps = components(found)
        whole = placed.join(comps.withColumnRenamed("id", "doc_id"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
        whole = materialize(whole.select("bucket", "band", "doc_id", "component"), "minhash-whole")
        mixed = whole.groupBy("bucket").agg(F.min("component").alias("low"), F.max("component").alias("high"), F.min_by("component", "doc_id").alias("main"), F.min_by("doc_id", F.xxhash64("doc_id", F.lit(turn))).alias("next")).filter("low <> high")
        now = materialize(join_unique(whole, mixed.select("bucket", "main", "next"), "bucket", hot_buckets), "minhash-mixed")
        discard(whole)
        counted = now.groupBy("bucket").agg(F.count_if(F.col("component") != F.col("main")).alias("outside"), F.count(F.lit(1)).alias("all"))
        large = counted.filter(f"outside > {BLOCK}")
        outside = large.agg(F.sum("outside")).first()[0] or 0
        if not outside or (outside_before is not None and outside > 0.7 * outside_before):
            break
        outside_before = outside
        tried = join_unique(now, large.select("bucket"), "bucket", hot_buckets).filter("doc_id <> next").select(F.col("next").alias("pivot"), F.least("next", "doc_id").alias("u"), F.greatest("next", "doc_id").alias("v")).distinct()
    parts = join_unique(now, counted, "bucket", hot_buckets).join(sigs, "doc_id").withColumn("h", F.xxhash64("doc_id")).withColumn("out", F.col("component") != F.col("main"))
    parts = parts.withColumn("na", F.ceil(F.col("all") / BLOCK).cast("int")).withColumn("no", F.ceil(F.col("outside") / BLOCK).cast("int"))
    upto = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    fields = [F.col("doc_id").alias("doc"), "component", "band", "out", "sig"]
    left = parts.filter("out").select("bucket", F.pmod("h", F.col("no")).cast("int").alias("i"), upto("na").alias("j"), F.lit(0).alias("side"), *fields)
    right = parts.select("bucket", upto("no").alias("i"), F.pmod("h", F.col("na")).cast("int").alias("j"), F.lit(1).alias("side"), *fields)
    rows = left.unionByName(right).withColumn("tile", F.xxhash64("bucket", "i", "j")).drop("bucket", "i", "j")
    n = max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    met = rows.repartition(n, "tile").sortWithinPartitions("tile", "side", "doc").mapInArrow(lean(_near_in_blocks(least)), TILES)
    met = materialize(met, "minhash-near")
    out = materialize(found.unionByName(_confirm(met, texts, k, threshold)), "minhash-links")
    for done in (found, met, now, comps, texts, sigs, placed, shared):
        discard(done)
    return out


def near_duplicates(docs: DataFrame, k: int = 5, threshold: int = THRESHOLD) -> DataFrame:
    """``doc_id, n_shingles, component_id, kept`` for each row of ``docs`` (``doc_id, text``; other columns are ignored).

    Two documents are linked if 100 x shared shingles >= threshold x all shingles, on sets of ``k``-word
    shingles; component_id is the smallest doc_id that links reach. Null, empty and blank texts have no
    shingles and stay alone; under ``k`` words are one shingle; rows that repeat a doc_id are one document:
    what any of their texts is linked with, all are; a null doc_id is never a component and is kept; an empty
    table gives none.
    """
    return joined(docs, k, threshold)[0].select("doc_id", "n_shingles", "component_id", "kept")


def keep_first(docs: DataFrame, k: int = 5, threshold: int = THRESHOLD) -> DataFrame:
    """The rows of ``docs``, with all their columns, that :func:`near_duplicates` keeps. Of rows that repeat a kept doc_id all stay."""
    found, numbered = joined(docs, k, threshold)
    gone = found.filter(~F.col("kept")).select("row").distinct()
    return numbered.join(gone, "row", "left_anti").select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(docs.columns)])


def joined(docs: DataFrame, k: int, threshold: int) -> tuple[DataFrame, DataFrame]:
    """(``row, doc_id, n_shingles, component_id, kept`` for each row; the rows of ``docs`` as ``row, c0, c1, ...``). A row is known by the digest of its doc_id and text: rows equal in both share all results."""
    given = docs.toDF(*[f"c{i}" for i in range(len(docs.columns))])
    doc, text = F.col(f"c{docs.columns.index('doc_id')}").cast("long"), F.col(f"c{docs.columns.index('text')}")
    numbered = given.withColumn("row", F.md5(F.concat(F.coalesce(doc.cast("string"), F.lit("")), F.lit(" "), F.coalesce(text, F.lit(""))).cast("binary")))
    own = numbered.select(doc.alias("doc_id"), text.alias("text"), "row")
    sk = materialize(sketches(own, k), "minhash-sketches")
    cl = classes(sk)
    hot = hottest(cl, "digest")
    comps = components(links(own, sk, cl, hot, k, threshold))
    named = cl.select("digest", "class", "rep").join(comps.withColumnRenamed("id", "class"), "class", "left").select("digest", "rep", F.coalesce("component", "class").alias("group"))
    sizes = named.groupBy("group").agg(F.min("rep").alias("component_id"), F.count(F.lit(1)).alias("n"))
    named = join_unique(named.select("digest", "group"), sizes.select("group", "component_id"), "group", hottest(sizes, "group")).select("digest", "component_id")
    out = join_unique(sk.filter("n_shingles > 0").select("row", "doc_id", "n_shingles", "digest"), named, "digest", hot).drop("digest")
    out = out.unionByName(sk.filter("n_shingles = 0").select("row", "doc_id", "n_shingles", F.lit(None).cast("long").alias("component_id")))
    # a row without shingles follows the other rows of its doc_id, if they have some
    alone = out.filter("component_id is null and doc_id is not null").select("doc_id").distinct()
    other = out.join(alone, "doc_id", "left_semi").groupBy("doc_id").agg(F.min("component_id").alias("of_id"))
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "of_id", "doc_id"))
    out = out.join(other, "doc_id", "left").withColumn("component_id", component)
    return out.select("row", "doc_id", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept")), numbered
