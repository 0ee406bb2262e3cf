"""Measures of schedules, comparisons, labels and effort."""

from __future__ import annotations

from time import perf_counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def on_road(schedule: DataFrame) -> DataFrame:
    return schedule.groupBy("query_id").agg(F.sum("drive_to_next").alias("on_road"))


def total_time(schedule: DataFrame) -> DataFrame:
    return schedule.groupBy("query_id").agg((F.max("arrive") - F.min("depart")).alias("total"))


def waiting_time(schedule: DataFrame) -> DataFrame:
    return schedule.where("step > 0").groupBy("query_id").agg(F.sum("wait").alias("wait"))


def mean_on_road(comparison: DataFrame) -> DataFrame:
    """workload, cell and a column per method: the table behind a figure."""
    known = ["lds", "lds_banded", "iterated", "fastest", "earliest", "latest", "shortest"]
    return comparison.where("feasible").groupBy("workload", "cell").pivot("method", known).agg(F.round(F.avg("on_road"), 6))


def saving(comparison: DataFrame, base: str = "fastest") -> DataFrame:
    """Per cell, the mean over queries of 1 - least driving / the baseline's."""
    lds = comparison.where("method = 'lds' AND feasible").select("workload", "cell", "query_id", F.col("on_road").alias("lds"))
    other = comparison.where(F.col("feasible") & (F.col("method") == base) & (F.col("on_road") > 0))
    return lds.join(other, ["workload", "cell", "query_id"]).groupBy("workload", "cell").agg(F.avg(1 - F.col("lds") / F.col("on_road")).alias("saving"))


def saving_cube(comparison: DataFrame) -> DataFrame:
    """workload, method, level, queries, on_road over all groupings of workload and method."""
    return comparison.where("feasible").cube("workload", "method").agg(
        F.grouping_id().alias("level"), F.count("*").alias("queries"), F.round(F.avg("on_road"), 6).alias("on_road")
    )


def feasible_share(comparison: DataFrame) -> DataFrame:
    return comparison.groupBy("workload", "cell", "method").agg(F.avg(F.col("feasible").cast("int")).alias("share"))


def ranking(comparison: DataFrame, eps: float = 1e-6) -> DataFrame:
    """Per workload, the share of queries on which least driving <= iterated fastest <= fastest <= each other method that arrives in time.

    Queries on which the first three have been run and have a route count; of the others, a method that misses the deadline,
    or leaves outside the window, says nothing.
    """
    wide = comparison.where("feasible").groupBy("workload", "cell", "query_id").pivot("method", ["lds", "iterated", "fastest", "earliest", "latest", "shortest"]).agg(F.first("on_road"))
    held = (F.col("lds") <= F.col("iterated") + eps) & (F.col("iterated") <= F.col("fastest") + eps)
    for other in ("earliest", "latest", "shortest"):
        held = held & F.coalesce(F.col("fastest") <= F.col(other) + eps, F.lit(True))
    return wide.where("lds IS NOT NULL AND iterated IS NOT NULL AND fastest IS NOT NULL").groupBy("workload").agg(
        F.count("*").alias("queries"), F.avg(held.cast("int")).alias("share")
    )


def gap(answers: DataFrame, oracle: DataFrame) -> DataFrame:
    """query_id, gap: both have query_id and on_road; nulls on both sides are no gap."""
    o = oracle.select("query_id", F.col("on_road").alias("true"))
    return answers.join(o, "query_id").select("query_id", F.when(F.col("on_road").isNull() & F.col("true").isNull(), 0.0).otherwise(F.abs(F.col("on_road") - F.col("true"))).alias("gap"))


def percentiles(comparison: DataFrame) -> DataFrame:
    return comparison.where("feasible").groupBy("method").agg(F.percentile_approx("on_road", [0.25, 0.5, 0.75]).alias("quartiles"))


def effort(comparison: DataFrame) -> DataFrame:
    """Per cell and method: mean seconds, visited vertices, scanned edges, updates, bands and turning points per label."""
    return comparison.groupBy("workload", "cell", "method").agg(
        F.avg("seconds").alias("seconds"), F.avg("visited").alias("visited"), F.avg("scanned_edges").alias("scanned_edges"), F.avg("updates").alias("updates"),
        F.avg("sub_intervals").alias("sub_intervals"), F.avg(F.col("turning_points") / F.col("labels")).alias("turning_points"),
    )


def sizes(spark, path: str) -> tuple[int, int]:
    """(bytes, files) below a path of any file system that Spark reads."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    found = p.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(p)
    return found.getLength(), found.getFileCount()


def timed(run) -> float:
    began = perf_counter()
    run()
    return perf_counter() - began
