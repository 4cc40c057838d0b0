"""Reading and writing instances and frontiers: text edge lists, generated trees, round folders, reports."""

from __future__ import annotations

import json
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from treesearch.store import FRONTIER


def write_edge_list(edges: DataFrame, path: str) -> None:
    """Lines ``E u v w`` of ``u, v, w``."""
    edges.select(F.concat_ws(" ", F.lit("E"), "u", "v", "w").alias("value")).write.text(path)


def read_edge_list(spark: SparkSession, path: str) -> dict[str, DataFrame]:
    """``edges(u, v, w)`` and ``terminals(v)`` from lines ``E u v w`` and ``T v``, as public benchmark files have them; other lines are passed over."""
    lines = spark.read.text(path)
    e = r"^\s*E\s+(\d+)\s+(\d+)\s+(\d+)\s*$"
    edges = lines.filter(F.col("value").rlike(e)).select(*[F.regexp_extract("value", e, i).cast("long").alias(c) for i, c in ((1, "u"), (2, "v"), (3, "w"))])
    t = r"^\s*T\s+(\d+)\s*$"
    return {"edges": edges, "terminals": lines.filter(F.col("value").rlike(t)).select(F.regexp_extract("value", t, 1).cast("long").alias("v"))}


def complete_tree(spark: SparkSession, beta: int, depth: int) -> DataFrame:
    """``path, depth`` of all nodes of a full tree, by ranges: one for each level, digits of the number are the child numbers."""
    levels = []
    for d in range(depth + 1):
        number = F.col("id")
        digits = [F.lpad(F.hex(F.floor(number / beta ** (d - 1 - i)).cast("long") % beta), 2, "0") for i in range(d)]
        path = F.unhex(F.concat(*digits)) if digits else F.lit(b"")
        levels.append(spark.range(beta**d).select(path.alias("path"), F.lit(d).alias("depth")))
    out = levels[0]
    for x in levels[1:]:
        out = out.unionByName(x)
    return out


#: Levels of a tree that a 64-bit number can point into, if nodes have three children.
MOST_LEVELS = 40


def position(number: Column, beta: int = 3) -> tuple[Column, Column]:
    """(path, depth) of a node of the full tree, numbered from 0 level by level; digits of its place in the level are the child numbers (``beta`` is 10 at most)."""
    firsts = F.array(*[F.lit((beta**d - 1) // (beta - 1)).cast("long") for d in range(MOST_LEVELS + 1)])
    depth = reduce(Column.__add__, [(number >= (beta**d - 1) // (beta - 1)).cast("int") for d in range(1, MOST_LEVELS + 1)])
    place = number - F.element_at(firsts, depth + 1)
    digits = F.lpad(F.conv(place.cast("string"), 10, beta), depth, "0")
    path = F.unhex(F.regexp_replace(digits, "(.)", "0$1"))
    return path, depth


class _Slice(InputPartition):
    def __init__(self, first: int, stop: int):
        self.first, self.stop = first, stop


class TreeSource(DataSource):
    """``spark.read.format('search_tree').option('beta', 3).option('depth', 4)``: the leaves of a full tree, in slices."""

    @classmethod
    def name(cls) -> str:
        return "search_tree"

    def schema(self) -> str:
        return "path binary, depth int"

    def reader(self, schema) -> DataSourceReader:
        return _TreeReader(int(self.options.get("beta", 2)), int(self.options.get("depth", 3)), int(self.options.get("slices", 4)))


class _TreeReader(DataSourceReader):
    def __init__(self, beta: int, depth: int, slices: int):
        self.beta, self.depth, self.slices = beta, depth, slices

    def partitions(self):
        n = self.beta**self.depth
        cuts = [i * n // self.slices for i in range(self.slices + 1)]
        return [_Slice(a, b) for a, b in zip(cuts, cuts[1:], strict=False) if a < b]

    def read(self, partition):
        for i in range(partition.first, partition.stop):
            digits = bytearray(self.depth)
            for d in range(self.depth - 1, -1, -1):
                i, digits[d] = divmod(i, self.beta)
            yield bytes(digits), self.depth


def as_frontier(nodes: DataFrame, kind: str = "open", route_of: int = 4) -> DataFrame:
    """``path, depth`` (and ``lb``) as rows of a round."""
    given = nodes.columns
    have = {"kind": F.lit(kind), "instance_id": F.lit(0).cast("long"), "route": F.pmod(F.crc32("path"), F.lit(route_of)).cast("int"), "born": F.lit(0)}
    return nodes.select(*[(F.col(f.name) if f.name in given else have.get(f.name, F.lit(None))).cast(f.dataType).alias(f.name) for f in FRONTIER])


def write_report(df: DataFrame, path: str, form: str) -> None:
    getattr(df.write, form)(path, **({"header": True} if form == "csv" else {}))


def read_report(spark: SparkSession, path: str, form: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).option("header", form == "csv").format(form).load(path)


def manifest_rows(spark: SparkSession, rounds: list[dict]) -> DataFrame:
    """Round summaries as rows: ``round, k, open, counters``."""
    rows = pa.Table.from_pylist([{"round": r["round"], "k": r["k"], "open": r["open"], "counters": json.dumps(r["counters"])} for r in rounds])
    return spark.createDataFrame(rows).withColumn("counters", F.from_json("counters", "map<string,double>"))
