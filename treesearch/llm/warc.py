"""WARC archives with revisit records and a two-level capture index, all in the shared folder.

Archives: one file for each writing task, each record a gzip member of its own. Index: lines of
reversed-host keys, sorted over all files, in compressed blocks; the sparse directory of a file, the
first key of each block, stands behind its blocks, and the frame of the files names the first key of each.
A lookup bisects the files, a file's directory and the block's lines, and then reads byte ranges; many
lookups are dealt by file and by block, so that each directory and block is read once. Files get a
name of their own for each attempt of a task and only those named in the committed rows count, so a
lost executor or a second attempt leaves nothing wrong behind.
"""

from __future__ import annotations

import bisect
import hashlib
import json
import uuid
import zlib
from collections.abc import Iterator
from urllib.parse import urlsplit

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treesearch.llm.common import fresh_dir, lean, materialize

LEAST_BYTES = 100
BLOCK_LINES = 2000
FILE_BYTES = 512 << 20


def reversed_host_key(url: str | None) -> str:
    """``https://m.a.org:80/p?x`` -> ``org,a,m:80)/p?x``; scheme, fragment and a leading ``www.`` do not count."""
    if not url:
        return ")/"
    try:
        parts = urlsplit(url.strip() if "://" in url else f"http://{url.strip()}")
        host, port = (parts.hostname or "").removeprefix("www."), parts.port
    except ValueError:  # not a URL: the whole text is the key
        return ")" + " ".join(url.split())
    key = ",".join(reversed(host.split("."))) + (f":{port}" if port not in (None, 80, 443) else "") + ")" + (parts.path or "/")
    return " ".join((key + (f"?{parts.query}" if parts.query else "")).split()) or ")/"


def _header_safe(text: str | None) -> str:
    return "" if text is None else "".join(c if c.isprintable() else "%%%02X" % ord(c) for c in text)


def record_bytes(page_id, url, payload: bytes, digest: str, kind: str, refers_to) -> bytes:
    body = b"" if kind == "revisit" else payload
    lines = [
        "WARC/1.1",
        f"WARC-Type: {kind}",
        f"WARC-Record-ID: <urn:capture:{'' if page_id is None else page_id}>",
        f"WARC-Target-URI: {_header_safe(url)}",
        f"WARC-Payload-Digest: sha256:{digest}",
        f"X-Payload-Length: {len(payload)}",
        "Content-Type: text/html; charset=utf-8",
        f"Content-Length: {len(body)}",
    ]
    if kind == "revisit":
        lines += [f"WARC-Refers-To: <urn:capture:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    return "\r\n".join(lines).encode("utf-8", "surrogatepass") + b"\r\n\r\n" + body + b"\r\n\r\n"


def parse_record(raw: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = raw.partition(b"\r\n\r\n")
    first, *lines = head.decode("utf-8", "surrogatepass").split("\r\n")
    if not first.startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = dict(x.split(": ", 1) if ": " in x else (x.rstrip(":"), "") for x in lines)
    n = int(fields["Content-Length"])
    if rest[n:] != b"\r\n\r\n":
        raise ValueError("length of a WARC record")
    return fields, rest[:n]


def _pack(data: bytes, level: int) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


def _unpack(data: bytes) -> bytes:
    z = zlib.decompressobj(31)
    out = z.decompress(data) + z.flush()
    if not z.eof:
        raise ValueError("a gzip member is cut off")
    return out


def plan_records(pages: DataFrame) -> DataFrame:
    """``page_id, url, html, digest, kind, refers_to`` by payload digest.

    The first page of a digest comes from a grouped minimum, which is combined before the shuffle; the
    join's large partitions (one payload may be a third of all rows) can be split by Spark. Payloads
    under 100 bytes never meet: each gets a key of its own.
    """
    p = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.coalesce("html", F.lit("")).alias("html"))
    p = p.withColumn("digest", F.sha2(F.col("html").cast("binary"), 256))
    large = F.octet_length("html") >= LEAST_BYTES
    firsts = p.filter(large).groupBy("digest").agg(F.min("page_id").alias("first_id")).withColumnRenamed("digest", "_key")
    p = p.withColumn("_key", F.when(large, F.col("digest")).otherwise(F.concat(F.lit("-"), F.xxhash64("page_id", "url").cast("string"))))
    joined = p.join(firsts, "_key", "left")
    again = F.col("first_id").isNotNull() & ~F.col("first_id").eqNullSafe(F.col("page_id"))
    return joined.select("page_id", "url", "html", "digest", F.when(again, "revisit").otherwise("response").alias("kind"), F.when(again, F.col("first_id")).alias("refers_to"))


ENTRY = "key string, page_id long, url string, digest string, kind string, file string, start long, length long"
_ENTRY = pa.schema([("key", pa.string()), ("page_id", pa.int64()), ("url", pa.string()), ("digest", pa.string()), ("kind", pa.string()), ("file", pa.string()), ("start", pa.int64()), ("length", pa.int64())])


def write_archives(records: DataFrame, root: str, level: int = 3) -> DataFrame:
    """Writes the archives under ``root``; returns a committed frame with an index entry for each record."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = fs.FileSystem.from_uri(root)
        out, name, at = None, "", 0
        try:
            for batch in batches:
                for first in range(0, batch.num_rows, 256):
                    rows = []
                    for r in batch.slice(first, 256).to_pylist():
                        if out is None or at >= FILE_BYTES:
                            if out is not None:
                                out.close()
                            store.create_dir(base, recursive=True)
                            name, at = f"part-{uuid.uuid4().hex}.warc.gz", 0
                            out = store.open_output_stream(f"{base}/{name}", compression=None)
                        packed = _pack(record_bytes(r["page_id"], r["url"], r["html"].encode("utf-8", "surrogatepass"), r["digest"], r["kind"], r["refers_to"]), level)
                        out.write(packed)
                        rows.append((reversed_host_key(r["url"]), r["page_id"], r["url"], r["digest"], r["kind"], name, at, len(packed)))
                        at += len(packed)
                    yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*rows, strict=True), _ENTRY, strict=True)], schema=_ENTRY)
        finally:
            if out is not None:
                out.close()

    return materialize(records.mapInArrow(lean(run), ENTRY), "warc-entries")


FILES = "first_key string, file string, start long, length long, blocks long"
_FILES = pa.schema([("first_key", pa.string()), ("file", pa.string()), ("start", pa.int64()), ("length", pa.int64()), ("blocks", pa.int64())])


def write_index(entries: DataFrame, root: str, block_lines: int = BLOCK_LINES) -> DataFrame:
    """Sorts the entries by key into files of compressed blocks under ``root``; returns a row for each file: its first key and where its directory stands."""
    order = ["key", "page_id", "file", "start"]
    n = max(1, int(entries.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ranged = entries.repartitionByRange(n, *order).sortWithinPartitions(*order)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = fs.FileSystem.from_uri(root)
        out, name, at, held, directory = None, f"index-{uuid.uuid4().hex}.gz", 0, [], []

        def put(lines: list[str]) -> int:
            nonlocal out, at
            if out is None:
                store.create_dir(base, recursive=True)
                out = store.open_output_stream(f"{base}/{name}", compression=None)
            packed = _pack("\n".join(lines).encode(), 6)
            out.write(packed)
            at += len(packed)
            return len(packed)

        def flush() -> None:
            start = at
            directory.append(json.dumps([held[0][0], start, put([line for _, line in held])]))
            held.clear()

        try:
            for batch in batches:
                for r in batch.to_pylist():
                    held.append((r["key"], json.dumps([r["key"], {k: r[k] for k in ("page_id", "url", "digest", "kind", "file", "start", "length")}])))
                    if len(held) >= block_lines:
                        flush()
            if held:
                flush()
            if directory:
                start = at
                row = (json.loads(directory[0])[0], name, start, put(directory), len(directory))
        finally:
            if out is not None:
                out.close()
        if directory:
            yield pa.RecordBatch.from_arrays([pa.array([v], t.type) for v, t in zip(row, _FILES, strict=True)], schema=_FILES)

    return materialize(ranged.mapInArrow(lean(run), FILES), "warc-files")


class _Reader:
    """Byte ranges of the files under ``root``; a few stay open."""

    def __init__(self, root: str):
        self.store, self.base = fs.FileSystem.from_uri(root)
        self.handles: dict = {}

    def range(self, file: str, start: int, length: int) -> bytes:
        if file not in self.handles:
            if len(self.handles) >= 64:
                self.handles.pop(next(iter(self.handles))).close()
            self.handles[file] = self.store.open_input_file(f"{self.base}/{file}")
        return self.handles[file].read_at(length, start)

    def lines(self, file: str, start: int, length: int) -> list:
        """A block's or a directory's lines, which begin with their key."""
        return [json.loads(line) for line in _unpack(self.range(file, start, length)).decode().split("\n")]

    def capture(self, entry: dict) -> tuple:
        return _capture(self.range(entry["file"], entry["start"], entry["length"]), entry)

    def close(self) -> None:
        for h in self.handles.values():
            h.close()
        self.handles.clear()


def _holding(first: list[str], key: str) -> range:
    """Which of the sorted runs that begin with the keys ``first`` may hold ``key``: equal keys may fill several, and begin at the end of one."""
    return range(max(0, bisect.bisect_left(first, key) - 1), bisect.bisect_right(first, key))


def _of_key(lines: list, key: str) -> list[dict]:
    low, high = bisect.bisect_left(lines, key, key=lambda x: x[0]), bisect.bisect_right(lines, key, key=lambda x: x[0])
    return [e for _, e in lines[low:high]]


READ = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary"
_READ = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())])


def _capture(raw: bytes, entry: dict) -> tuple:
    fields, body = parse_record(_unpack(raw))
    kind, said = fields["WARC-Type"], fields["WARC-Payload-Digest"].removeprefix("sha256:")
    number = lambda f: int(x) if (x := f[len("<urn:capture:") : -1]) else None
    if kind == "response" and (hashlib.sha256(body).hexdigest() != said or len(body) != int(fields["X-Payload-Length"])):
        raise ValueError(f"payload of {fields['WARC-Record-ID']} differs from its digest")
    refers = number(fields["WARC-Refers-To"]) if kind == "revisit" else None
    return number(fields["WARC-Record-ID"]), entry["url"], int(fields["X-Payload-Length"]), said, kind, refers, body if kind == "response" else None


def read_captures(urls: DataFrame, files: DataFrame, root: str, payloads: bool = False) -> DataFrame:
    """Every capture of the URLs in the first column of ``urls``, once each; digests of payloads are computed anew and tested.

    The first keys of the index files (a row for each task that wrote one) go to all tasks. URLs become
    distinct keys, dealt by index file, whose directory gives the blocks; these are dealt in turn.
    A URL without captures gives no row; URLs of one key (scheme, ``www.`` and fragment do not count) give its captures once.
    """
    spark = urls.sparkSession
    n = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    listed = sorted(((r["first_key"], r["file"], r["start"], r["length"]) for r in files.collect()), key=lambda r: r[:2])
    given = spark.sparkContext.broadcast(listed)

    def to_files(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = [r[0] for r in given.value]
        for batch in batches:
            keys = sorted({reversed_host_key(u) for u in batch.column(0).to_pylist()})
            rows = [(given.value[i][1], k) for k in keys for i in _holding(first, k)]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.string()) for c in zip(*rows, strict=True)] if rows else [pa.array([], pa.string())] * 2, names=["index", "key"])

    def to_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader, places = _Reader(root), {r[1]: r[2:] for r in given.value}
        at, first, directory = None, [], []
        for batch in batches:
            rows = []
            for index, key in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if index != at:
                    at, directory = index, reader.lines(index, *places[index])
                    first = [d[0] for d in directory]
                rows += [(index, *directory[i][1:], key) for i in _holding(first, key)]
            yield pa.RecordBatch.from_pydict({c: pa.array([r[j] for r in rows], t) for j, (c, t) in enumerate((("index", pa.string()), ("start", pa.int64()), ("length", pa.int64()), ("key", pa.string())))})
        reader.close()

    def to_records(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader, at, lines, rows, size = _Reader(root), None, [], [], 0

        def out() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*rows, strict=True), _READ, strict=True)], schema=_READ)

        for batch in batches:
            for block in zip(*(batch.column(c).to_pylist() for c in ("index", "start", "length", "key")), strict=True):
                if block[:3] != at:
                    at, lines = block[:3], reader.lines(*block[:3])
                for e in _of_key(lines, block[3]):
                    r = reader.capture(e)
                    rows.append(r if payloads else (*r[:-1], None))
                    size += len(r[-1] or b"") if payloads else 64
                    if size > 1 << 20:
                        yield out()
                        rows, size = [], 0
        if rows:
            yield out()
        reader.close()

    wanted = urls.select(F.col(urls.columns[0]).cast("string").alias("url")).mapInArrow(lean(to_files), "index string, key string").distinct()
    blocks = wanted.repartition(n, "index").sortWithinPartitions("index", "key").mapInArrow(lean(to_blocks), "index string, start long, length long, key string")
    return blocks.repartition(n, "index", "start").sortWithinPartitions("index", "start", "key").mapInArrow(lean(to_records), READ)


class CaptureIndex:
    """Lookup of one URL. The first keys of the index files are held; directories are read as they are met."""

    def __init__(self, files: DataFrame, root: str):
        self.files = sorted((r["first_key"], r["file"], r["start"], r["length"]) for r in files.collect())  # a row for each task that wrote one
        self.reader = _Reader(root)

    def find(self, url: str) -> list[dict]:
        """All captures of the URL, by page_id; a revisit carries no payload."""
        key, found = reversed_host_key(url), []
        for f in _holding([x[0] for x in self.files], key):
            _, file, start, length = self.files[f]
            directory = self.reader.lines(file, start, length)
            for b in _holding([d[0] for d in directory], key):
                found += [self.reader.capture(e) for e in _of_key(self.reader.lines(file, *directory[b][1:]), key)]
        return [dict(zip(_READ.names, x, strict=True)) for x in found]


def archive(pages: DataFrame) -> tuple[DataFrame, str]:
    """Writes archives and index of ``pages`` (``page_id, url, html``; other columns are ignored): (index files, root).

    A null html is an empty payload, a null url an empty key; URLs may hold any characters; rows with the
    smallest page_id of a payload are all responses if that id repeats; an empty table gives no index files.
    """
    root = fresh_dir(pages.sparkSession, "warc")
    return write_index(write_archives(plan_records(pages), root), root), root
