"""Streams over the events, run to the end of what is there, with batch twins in SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from treesearch import instances, streaming
from treesearch.instances import table
from treesearch.registry import query
from treesearch.workloads import _fleet_opt, _mask_sql, cluster, rows


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def _stream(spark: SparkSession, sf_dir: str, files: int = 4) -> DataFrame:
    """The events in ``files`` files by time, one a trigger."""
    folder, schema = streaming.stage([_events(spark, sf_dir).repartitionByRange(files, "ts")])
    return streaming.follow(spark, folder, schema)


def _ntz(c: str):
    return F.col(c).cast("timestamp_ntz")


@query("""SELECT w AS w_start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS w FROM events) GROUP BY 1, 2""")
def stream_sliding_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = _stream(spark, sf_dir).groupBy(F.window("ts", "2 hours", "1 hour").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return streaming.drain(counts.select(_ntz("w.start").alias("w_start"), "event_type", "n"), "complete").drop("_batch")


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events),
    s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g)
    SELECT user_id, min(ts) AS s_start, count(*) AS n FROM s GROUP BY user_id, s""")
def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = _stream(spark, sf_dir).groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return streaming.drain(counts.select("user_id", _ntz("w.start").alias("s_start"), "n"), "complete").drop("_batch")


@query("""WITH d AS (SELECT date_trunc('day', ts) AS d, count(*) AS n FROM events GROUP BY 1)
    SELECT CAST(d AS TIMESTAMP) AS d, n FROM d WHERE d > (SELECT min(d) FROM d) AND d + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 2 DAY""")
def stream_late_dropped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first day's events come last, days behind the watermark, and are dropped; windows that the watermark has not passed stay open."""
    e = _events(spark, sf_dir)
    first = F.date_trunc("day", "ts") == F.lit(e.agg(F.date_trunc("day", F.min("ts"))).first()[0])
    half = F.dayofmonth("ts") <= 15
    folder, schema = streaming.stage([e.filter(~first & half), e.filter(~first & ~half), e.filter(first)], 1)
    daily = streaming.follow(spark, folder, schema).withWatermark("ts", "2 days").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return streaming.drain(daily.select(_ntz("w.start").alias("d"), "n"), "append").drop("_batch")


@query("SELECT user_id, min(value) AS best FROM events GROUP BY 1")
def stream_incumbent(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best value per instance as state; the same events come twice."""
    e = _events(spark, sf_dir)
    folder, schema = streaming.stage([e.repartitionByRange(3, "ts"), e.repartition(2, "user_id")])
    best = streaming.incumbents(streaming.follow(spark, folder, schema).select("user_id", "value"), "user_id", "value")
    return streaming.drain(best, "update").groupBy("user_id").agg(F.min("best").alias("best"))


@query("SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = instances.small(table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment"))
    met = _stream(spark, sf_dir).join(c, F.col("user_id") == F.col("c_custkey"))
    return streaming.drain(met.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "complete").drop("_batch")


@query("""SELECT p.event_id AS p_id, s.event_id AS s_id FROM events AS p JOIN events AS s ON p.user_id = s.user_id AND s.ts <= p.ts AND s.ts >= p.ts - INTERVAL 6 HOUR
    WHERE p.event_type = 'purchase' AND s.event_type = 'signup'""")
def stream_stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases within six hours of a signup of the same user, both sides streams with watermarks."""
    folder, schema = streaming.stage([_events(spark, sf_dir).repartitionByRange(4, "ts")])
    side = lambda kind, a: streaming.follow(spark, folder, schema, None).filter(F.col("event_type") == kind).select(F.col("event_id").alias(f"{a}_id"), F.col("user_id").alias(f"{a}_user"), F.col("ts").alias(f"{a}_ts")).withWatermark(f"{a}_ts", "40 days")
    met = side("purchase", "p").join(side("signup", "s"), F.expr("p_user = s_user AND s_ts <= p_ts AND s_ts >= p_ts - INTERVAL 6 HOURS"))
    return streaming.drain(met.select("p_id", "s_id"), "append").drop("_batch")


@query("SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1")
def stream_dedupe(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _events(spark, sf_dir)
    folder, schema = streaming.stage([e.repartitionByRange(2, "ts"), e.repartitionByRange(2, "ts")])
    once = streaming.follow(spark, folder, schema, None).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])
    return streaming.drain(once.select("event_id", "event_type"), "append").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query(
    _mask_sql(
        """SELECT * FROM (SELECT CAST(ts AS DATE) AS d, row_number() OVER (PARTITION BY CAST(ts AS DATE) ORDER BY event_id) - 1 AS i, CAST(floor(value) AS BIGINT) + 1 AS w,
           CAST(json_extract_string(props, '$.k') AS BIGINT) + 1 AS v FROM events) WHERE i < 10""", "d", 10
    )
)
def stream_daily_knapsack(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A knapsack for each day: its ten lowest events, kept as bounded state; the last state of each day is solved by the many-instance engine."""
    e = _stream(spark, sf_dir).select(F.to_date("ts").alias("d"), F.col("event_id").alias("id"), (F.floor("value") + 1).cast("long").alias("w"), (F.get_json_object("props", "$.k").cast("long") + 1).alias("v"))
    got = streaming.drain(streaming.bounded_lowest(e, "d", 10), "update")
    last = got.withColumn("m", F.max("_batch").over(W.partitionBy("d"))).filter(F.col("_batch") == F.col("m"))
    return _fleet_opt(last.select("d", F.col("id").alias("k"), "w", "v"), "d")


@query("SELECT TRUE AS conserved")
def stream_monitor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A stream over the stat rows of a search adds up to its counters."""
    from treesearch.budget import RoundBudget
    from treesearch.contract import Delta, Hints, Incumbent
    from treesearch.problems.small import Knapsack
    from treesearch.store import shared_dir
    from treesearch.workloads import _first_parts

    root = shared_dir(spark)
    r = cluster(spark, root_dir=root, keep_rounds=1000, budget=RoundBudget(count=20), warm_up_count=4, order="bfs").run(Delta(), Incumbent(), Knapsack(*_first_parts(spark, sf_dir)), Hints())
    seen = streaming.drain(streaming.monitor(spark, root), "append").agg(F.sum(F.col("counters")["solved"]).alias("s")).first()["s"]
    return rows(spark, [(seen == r.counters["solved"],)], "conserved boolean")
