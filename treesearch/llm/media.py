"""Media columns: lossless 8-bit grey PNG in binary columns, read back with checksum tests, and perceptual hashes."""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from treesearch.llm.common import lean, passes

WIDTH = 576
FILL = 255
SIGNATURE = b"\x89PNG\r\n\x1a\n"
GRID, LOW = 32, 8


def _chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(data, zlib.crc32(kind)))


def encode_png(image: np.ndarray, level: int = 1) -> bytes:
    """``image``: rows x width, uint8. Each row takes the filter (none, left, above) of least absolute sum."""
    h, w = image.shape
    left = image.copy()
    left[:, 1:] -= image[:, :-1]
    above = image.copy()
    above[1:] -= image[:-1]
    ways = np.stack([image, left, above])
    cost = np.abs(ways.view(np.int8).astype(np.int16)).sum(axis=2, dtype=np.int64)
    kind = cost.argmin(axis=0).astype(np.uint8)
    rows = np.empty((h, w + 1), np.uint8)
    rows[:, 0] = kind
    rows[:, 1:] = ways[kind, np.arange(h)]
    head = struct.pack(">IIBBBBB", w, h, 8, 0, 0, 0, 0)
    return SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(rows.tobytes(), level)) + _chunk(b"IEND", b"")


def _unfilter(rows: np.ndarray) -> np.ndarray:
    """All five filter kinds; none, left and above run whole rows at a time."""
    h, w = rows.shape[0], rows.shape[1] - 1
    out = np.empty((h, w), np.uint8)
    prev = np.zeros(w, np.uint8)
    for y in range(h):
        kind, line = rows[y, 0], rows[y, 1:]
        if kind == 0:
            out[y] = line
        elif kind == 1:
            np.cumsum(line, dtype=np.uint8, out=out[y])
        elif kind == 2:
            np.add(line, prev, out=out[y])
        elif kind in (3, 4):
            got, a, c = bytearray(w), 0, 0
            for x, (value, b) in enumerate(zip(line.tolist(), prev.tolist(), strict=True)):
                if kind == 3:
                    guess = (a + b) >> 1
                else:
                    p = a + b - c
                    guess = min((abs(p - a), 0, a), (abs(p - b), 1, b), (abs(p - c), 2, c))[2]
                a = got[x] = (value + guess) & 255
                c = b
            out[y] = np.frombuffer(got, np.uint8)
        else:
            raise ValueError(f"unknown filter {kind}")
        prev = out[y]
    return out


def decode_png(data: bytes) -> np.ndarray:
    """8-bit grey, not interlaced. Raises ValueError for a bad signature, checksum, length or form."""
    if data[:8] != SIGNATURE:
        raise ValueError("not a PNG")
    at, head, packed, ended = 8, None, [], False
    while at < len(data) and not ended:
        if at + 12 > len(data):
            raise ValueError("cut off in a chunk")
        (n,), kind = struct.unpack_from(">I", data, at), data[at + 4 : at + 8]
        body = data[at + 8 : at + 8 + n]
        if len(body) != n or len(data) < at + 12 + n:
            raise ValueError("cut off in a chunk")
        if zlib.crc32(body, zlib.crc32(kind)) != struct.unpack_from(">I", data, at + 8 + n)[0]:
            raise ValueError(f"checksum of {kind!r}")
        if kind == b"IHDR":
            head = struct.unpack(">IIBBBBB", body)
        elif kind == b"IDAT":
            packed.append(body)
        ended = kind == b"IEND"
        at += 12 + n
    if head is None or not ended or head[2:] != (8, 0, 0, 0, 0):
        raise ValueError("form not supported")
    w, h = head[:2]
    raw = zlib.decompress(b"".join(packed))
    if len(raw) != h * (w + 1):
        raise ValueError("length of the samples")
    return _unfilter(np.frombuffer(raw, np.uint8).reshape(h, w + 1))


def _cosines(low: int, n: int) -> np.ndarray:
    k, x = np.arange(low)[:, None], np.arange(n)[None, :]
    return np.cos(np.pi * k * (2 * x + 1) / (2 * n))


_BASIS = _cosines(LOW, GRID)


def cosine_hash(image: np.ndarray) -> str:
    """64 bits as hex: low-frequency cosine coefficients of the 32 x 32 area means, above their median or not."""
    h, w = image.shape
    cuts_y, cuts_x = (np.arange(GRID) * h) // GRID, (np.arange(GRID) * w) // GRID
    means = np.add.reduceat(np.add.reduceat(image.astype(np.int64), cuts_y, axis=0), cuts_x, axis=1).astype(np.float64)
    high = np.maximum(np.diff(np.append(cuts_y, h)), 1)[:, None] * np.maximum(np.diff(np.append(cuts_x, w)), 1)[None, :]
    freq = np.rint((_BASIS @ (means / high) @ _BASIS.T) * 1024).ravel()
    bits = freq > np.median(freq[1:])
    return np.packbits(bits).tobytes().hex()


def to_payload(text: bytes, width: int = WIDTH) -> bytes:
    """``text`` and fill bytes up to a positive multiple of ``width``."""
    return text + bytes([FILL]) * ((-len(text)) % width or (width if not text else 0))


MEDIA = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("media", pa.binary()), ("phash", pa.binary())])


def store(docs: DataFrame, level: int = 1) -> DataFrame:
    """PNG and hash columns of each text: ``doc_id, n_bytes long, media binary, phash binary``.

    A null text is empty and gives one row of fill bytes. Each row is handled alone and in full, so
    order, repeats and an empty table need nothing; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in passes(batch, most=8 << 20):
                ids, sizes, media, marks = part.column("doc_id"), [], [], []
                for text in part.column("text").cast(pa.binary()).to_pylist():
                    raw = to_payload(text or b"")
                    image = np.frombuffer(raw, np.uint8).reshape(-1, WIDTH)
                    sizes.append(len(text or b""))
                    media.append(encode_png(image, level))
                    marks.append(bytes.fromhex(cosine_hash(image)))
                yield pa.RecordBatch.from_arrays([ids.cast(pa.int64()), pa.array(sizes, pa.int64()), pa.array(media, pa.binary()), pa.array(marks, pa.binary())], schema=MEDIA)

    return docs.select("doc_id", "text").mapInArrow(lean(run), "doc_id long, n_bytes long, media binary, phash binary")


READ = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())])


def features(media: DataFrame) -> DataFrame:
    """Reads the ``media`` column of :func:`store` back, tests all checksums and returns the digests and features."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in passes(batch, "media", 8 << 20):
                rows = []
                for data in part.column("media").to_pylist():
                    image = decode_png(data)
                    raw = image.tobytes()
                    rows.append((len(raw), hashlib.sha256(raw).hexdigest(), zlib.crc32(raw[-32:]), len(data), hashlib.sha256(data).hexdigest(), cosine_hash(image)))
                cols = list(zip(*rows, strict=True)) or [[]] * 6
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("n_bytes"), *[pa.array(c, t.type) for c, t in zip(cols, list(READ)[2:], strict=True)]], schema=READ)

    return media.select("doc_id", "n_bytes", "media").mapInArrow(lean(run), "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
