"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import gc
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_trim = getattr(ctypes.CDLL(None), "malloc_trim", None)

#: Bytes of text that one vectorised pass takes at once; a longer text is a pass of its own.
PASS_BYTES = 1 << 20


def release() -> None:
    """Give memory that is free back to the system: a Python worker outlives its task."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``run`` for ``mapInArrow``, with free memory given back after each batch that it takes and at its end."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch
            del batch
            release()

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(each(batches))
        finally:
            release()

    return whole


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, from ``spark.checkpoint.dir``; one process alone may do without it."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        found = "file:///tmp/checkpoints"
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def _files(spark: SparkSession, path: str):
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    return place.getFileSystem(spark._jsc.hadoopConfiguration()), place


def fresh_dir(spark: SparkSession, kind: str) -> str:
    """A new folder in the shared folder, which goes when the session's process ends."""
    path = f"{shared_dir(spark)}/{kind}-{uuid.uuid4().hex}"
    files, place = _files(spark, path)
    files.mkdirs(place)
    files.deleteOnExit(place)
    return path


def materialize(df: DataFrame, kind: str = "step") -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: later stages never recompute it."""
    spark = df.sparkSession
    path = fresh_dir(spark, kind)
    df.write.mode("overwrite").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._folder = path
    return out


def discard(df: DataFrame | None) -> None:
    """Delete what :func:`materialize` wrote, once no plan reads it any more."""
    path = getattr(df, "_folder", None)
    if path:
        files, place = _files(df.sparkSession, path)
        files.delete(place, True)


def broadcast_if(df: DataFrame, rows: int, most: int) -> DataFrame:
    """Broadcast only a frame whose counted rows stay under ``most``; otherwise Spark chooses."""
    return F.broadcast(df) if rows <= most else df


#: A key with more rows than this counts as hot; so many of the hottest are spread, over so many tasks each.
HOT_ROWS, MOST_HOT, SPREAD = 1024, 20_000, 64


def hottest(counts: DataFrame, key: str, n: str = "n") -> list:
    """The keys with the most rows, of those above ``HOT_ROWS``: a fixed number at most. Any other key then holds less than one in ``MOST_HOT`` of all rows."""
    return [r[key] for r in counts.filter(F.col(n) > HOT_ROWS).orderBy(F.col(n).desc()).select(key).limit(MOST_HOT).collect()]


def join_unique(many: DataFrame, one: DataFrame, key: str, hot: list, how: str = "inner") -> DataFrame:
    """``many`` joined by ``key`` with ``one``, which has a row for each key. Rows of ``hot`` keys are spread over ``SPREAD`` parts, which each meet a copy of the key's row."""
    if not hot:
        return many.join(one, key, how)
    kind = many.schema[key].dataType
    keys = F.broadcast(many.sparkSession.createDataFrame([(k, True) for k in hot], f"{key} {kind.simpleString()}, _hot boolean"))
    spread = F.pmod(F.xxhash64(*[F.col(c) for c in many.columns if c != key], F.lit(0)), F.lit(SPREAD)).cast("int")
    parts = F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(SPREAD - 1))).otherwise(F.array(F.lit(0)))
    left = many.join(keys, key, "left").withColumn("_part", F.when(F.col("_hot"), spread).otherwise(0)).drop("_hot")
    right = one.join(keys, key, "left").withColumn("_part", F.explode(parts)).drop("_hot")
    return left.join(right, [key, "_part"], how).drop("_part")


def passes(batch: pa.RecordBatch, column: str = "text", most: int = PASS_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of ``batch`` whose texts hold about ``most`` bytes together."""
    n = batch.num_rows
    if not n:
        return
    import numpy as np
    import pyarrow.compute as pc

    size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends = np.cumsum(size)
    start = 0
    while start < n:
        before = ends[start - 1] if start else 0
        stop = max(start + 1, int(np.searchsorted(ends, before + most, side="right")))
        yield batch.slice(start, stop - start)
        start = stop


def payload(batch: pa.RecordBatch, column: str = "text"):
    """The texts of ``batch`` as one uint8 array and n+1 offsets; a null is empty."""
    import numpy as np
    import pyarrow.compute as pc

    col = batch.column(column)
    if col.null_count:
        col = pc.fill_null(col, "" if pa.types.is_string(col.type) or pa.types.is_large_string(col.type) else b"")
    wide = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    _, off, data = col.buffers()
    offsets = np.frombuffer(off, np.int64 if wide else np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]
