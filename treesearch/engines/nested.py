"""Cluster rounds whose tasks each run the multi-core loop on the cores that Spark sets aside for them."""

from __future__ import annotations

from pyspark.resource import ResourceProfileBuilder, TaskResourceRequests
from pyspark.sql import SparkSession

from treesearch.engines.cluster import ClusterEngine, slots


def task_profile(spark: SparkSession, cores: int):
    """A profile of ``cores`` for each task; None where the session gives that already, or runs in one process, which knows no profiles."""
    own = int(spark.sparkContext.getConf().get("spark.task.cpus", "1"))
    if own >= cores or (spark.sparkContext.master.startswith("local") and not spark.sparkContext.master.startswith("local-cluster")):
        return None
    return ResourceProfileBuilder().require(TaskResourceRequests().cpus(cores)).build


def NestedEngine(spark: SparkSession, cores: int = 2, bundles: int | None = None, **options) -> ClusterEngine:  # noqa: N802  reads as a constructor
    """``bundles`` None: as many tasks as the live slots hold with ``cores`` each, judged anew in each round."""
    return ClusterEngine(spark, bundles=bundles, cores=cores, profile=task_profile(spark, cores), **options)


__all__ = ["NestedEngine", "slots", "task_profile"]
