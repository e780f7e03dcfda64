"""CPU, disk and network of each stage, from Spark's own event log."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

METRICS = {
    "run_s": ("$.Task Metrics.Executor Run Time", 1e-3), "cpu_s": ("$.Task Metrics.Executor CPU Time", 1e-9), "gc_s": ("$.Task Metrics.JVM GC Time", 1e-3),
    "read_mb": ("$.Task Metrics.Input Metrics.Bytes Read", 1e-6), "written_mb": ("$.Task Metrics.Output Metrics.Bytes Written", 1e-6), "spilled_mb": ("$.Task Metrics.Disk Bytes Spilled", 1e-6),
    "shuffle_out_mb": ("$.Task Metrics.Shuffle Write Metrics.Shuffle Bytes Written", 1e-6), "shuffle_in_mb": ("$.Task Metrics.Shuffle Read Metrics.Remote Bytes Read", 1e-6),
}


def stage_resources(spark: SparkSession, path: str) -> DataFrame:
    """(stage, tasks, run_s, cpu_s, cpu_pct, ...) of the finished tasks of a log: one line of the log is one event."""
    ends = spark.read.text(path).where(F.get_json_object("value", "$.Event") == "SparkListenerTaskEnd")
    cols = [F.get_json_object("value", "$.Stage ID").cast("long").alias("stage")]
    cols += [(F.coalesce(F.get_json_object("value", p).cast("double"), F.lit(0.0)) * k).alias(n) for n, (p, k) in METRICS.items()]
    g = ends.select(*cols).groupBy("stage").agg(F.count(F.lit(1)).alias("tasks"), *[F.sum(n).alias(n) for n in METRICS])
    return g.withColumn("cpu_pct", F.when(F.col("run_s") > 0, 100 * F.col("cpu_s") / F.col("run_s")))
