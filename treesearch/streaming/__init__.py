"""Streams around searches: instances and incumbents from event streams, and a monitor of a running search."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from treesearch.contract import Incumbent
from treesearch.store import shared_dir


def stage(frames: list[DataFrame], files: int | None = None) -> tuple[str, str]:
    """Writes each frame as files of its own, in order, into a folder that a stream can read: (folder, schema)."""
    folder = shared_dir(frames[0].sparkSession, "stream-in")
    for f in frames:
        (f.coalesce(files) if files else f).write.mode("append").parquet(folder)
    return folder, frames[0].schema.simpleString()[len("struct<") : -1].replace(":", " ")


def follow(spark: SparkSession, folder: str, schema: str, a_trigger: int | None = 1) -> DataFrame:
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", a_trigger) if a_trigger else reader).parquet(folder)


def drain(stream: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over all that is there and returns what it put out, with ``_batch``; in complete mode only the last result."""
    spark = stream.sparkSession
    out, marks = shared_dir(spark, "stream-out"), shared_dir(spark, "stream-marks")

    def put(batch: DataFrame, number: int) -> None:
        # named by the batch, so that a batch that is run again replaces its own output
        batch.withColumn("_batch", F.lit(number)).write.mode("overwrite").parquet(out if mode == "complete" else f"{out}/b={number}")

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", marks).trigger(availableNow=True).foreachBatch(put).start()
    q.awaitTermination()
    got = spark.read.parquet(out)
    return got.drop("b")


def bounded_lowest(events: DataFrame, key: str, most: int) -> DataFrame:
    """For each key the ``most`` items of lowest ``id`` so far (``id, w, v`` long), put out anew when they change; the state of a key never grows beyond that."""
    kind = dict(events.dtypes)[key]

    def update(k: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = dict(zip(state.get[0], zip(*state.get[1:], strict=True), strict=True)) if state.exists else {}
        now = dict(held)
        for f in frames:
            now.update(zip(f["id"].tolist(), zip(f["w"].tolist(), f["v"].tolist(), strict=True), strict=True))
        now = {i: now[i] for i in sorted(now)[:most]}
        columns = list(now), [w for w, _ in now.values()], [v for _, v in now.values()]
        state.update(columns)
        if now != held:
            yield pd.DataFrame(dict(zip(("id", "w", "v"), columns, strict=True))).assign(**{key: k[0]})[[key, "id", "w", "v"]]

    return events.groupBy(key).applyInPandasWithState(update, f"{key} {kind}, id long, w long, v long", "ids array<long>, ws array<long>, vs array<long>", "update", GroupStateTimeout.NoTimeout)


def incumbents(events: DataFrame, key: str, value: str) -> DataFrame:
    """The best value of each key so far; absorbing is idempotent, so replayed events change nothing."""
    kind = dict(events.dtypes)[key]

    def update(k: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        best = Incumbent(state.get[0]) if state.exists else Incumbent()
        before = best.value
        for f in frames:
            best.absorb(Incumbent(float(f[value].min())))
        state.update((best.value,))
        if best.value != before:
            yield pd.DataFrame({key: [k[0]], "best": [best.value]})

    return events.groupBy(key).applyInPandasWithState(update, f"{key} {kind}, best double", "best double", "update", GroupStateTimeout.NoTimeout)


def monitor(spark: SparkSession, root: str) -> DataFrame:
    """The stat rows of a running search as a stream: ``round, counters``."""
    rounds = spark.readStream.schema("counters map<string,double>").parquet(f"{root}/round=*/kind=stat")
    return rounds.select(F.regexp_extract(F.input_file_name(), r"round=(\d+)", 1).cast("int").alias("round"), "counters")
