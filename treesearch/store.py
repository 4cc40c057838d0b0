"""Rounds on shared storage: one committed dataset for each round and a manifest that is written last.

The output of a round is made once and then only read. No shuffle follows the transform in its job,
so a retried task replaces its own uncommitted files and nothing of two attempts is ever mixed. The
manifest is renamed into place after the job; a round without one does not exist, so a search resumes
from the last round that has one.
"""

from __future__ import annotations

import json
import uuid
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

STEP = T.StructType([T.StructField("op", T.ByteType()), T.StructField("a", T.LongType()), T.StructField("b", T.LongType())])
#: The fixed schema of a round: open nodes, inner nodes they need, a state and a stat row for each task.
FRONTIER = T.StructType(
    [
        T.StructField("kind", T.StringType()),
        T.StructField("instance_id", T.LongType()),
        T.StructField("path", T.BinaryType()),
        T.StructField("depth", T.IntegerType()),
        T.StructField("steps", T.ArrayType(STEP)),
        T.StructField("payload", T.BinaryType()),
        T.StructField("lb", T.DoubleType()),
        T.StructField("route", T.IntegerType()),
        T.StructField("born", T.IntegerType()),
        T.StructField("ub", T.DoubleType()),
        T.StructField("state", T.BinaryType()),
        T.StructField("counters", T.MapType(T.StringType(), T.DoubleType())),
        T.StructField("above", T.ArrayType(T.StructType([T.StructField("steps", T.ArrayType(STEP)), T.StructField("payload", T.BinaryType()), T.StructField("lb", T.DoubleType())]))),
    ]
)


def shared_dir(spark: SparkSession, kind: str = "search") -> str:
    """A new folder below ``spark.checkpoint.dir``, which driver and executors share; one process alone may do without that setting."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = "file:///tmp/checkpoints"
    return f"{base.rstrip('/')}/{kind}-{uuid.uuid4().hex}"


def temporary_dir(spark: SparkSession, kind: str) -> str:
    """A :func:`shared_dir` that goes when the session's process ends."""
    path = shared_dir(spark, kind)
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    files = place.getFileSystem(spark._jsc.hadoopConfiguration())
    files.mkdirs(place)
    files.deleteOnExit(place)
    return path


class RoundStore:
    def __init__(self, spark: SparkSession, root: str | None = None, keep: int = 2):
        self.spark, self.root, self.keep = spark, root or shared_dir(spark), keep
        self._path = spark._jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(spark._jsc.hadoopConfiguration())

    def data(self, n: int) -> str:
        return f"{self.root}/round={n}"

    def _manifest(self, n: int) -> str:
        return f"{self.root}/_manifest/{n:06d}.json"

    def write(self, df: DataFrame, n: int) -> None:
        """Without a manifest so far, what a failed run left of this round is replaced."""
        df.write.mode("overwrite").partitionBy("kind").parquet(self.data(n))

    def commit(self, n: int, summary: dict[str, Any]) -> None:
        temporary = self._path(f"{self.root}/_manifest/.{uuid.uuid4().hex}")
        out = self._fs.create(temporary, True)
        out.write(bytearray(json.dumps(summary).encode()))
        out.close()
        if not self._fs.rename(temporary, self._path(self._manifest(n))):
            raise OSError(f"round {n} is committed already")
        for old in range(n - self.keep, max(-1, n - self.keep - 2), -1):
            if old >= 0:
                self._fs.delete(self._path(self.data(old)), True)

    def summary(self, n: int) -> dict[str, Any] | None:
        path = self._path(self._manifest(n))
        if not self._fs.exists(path):
            return None
        stream = self._fs.open(path)
        try:
            return json.loads(self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8"))
        finally:
            stream.close()

    def latest(self) -> int | None:
        """The newest round with a manifest."""
        folder = self._path(f"{self.root}/_manifest")
        if not self._fs.exists(folder):
            return None
        found = [f.getPath().getName() for f in self._fs.listStatus(folder)]
        return max((int(x[:6]) for x in found if x.endswith(".json") and x[0] != "."), default=None)

    def read(self, n: int, kinds: list[str] | None = None) -> DataFrame:
        """Rows of a round; ``kinds`` prunes directories, further filters reach the scan."""
        df = self.spark.read.schema(FRONTIER).parquet(self.data(n))
        return df if kinds is None else df.filter(df.kind.isin(kinds))

    def bytes(self, n: int, kind: str | None = None) -> int:
        """Bytes of a round on disk, or of its rows of one kind; no job."""
        path = self._path(self.data(n) + (f"/kind={kind}" if kind else ""))
        return self._fs.getContentSummary(path).getLength() if self._fs.exists(path) else 0

    def drop(self) -> None:
        self._fs.delete(self._path(self.root), True)
