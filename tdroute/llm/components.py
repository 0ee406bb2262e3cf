"""Connected components by alternating star contractions, as DataFrame rounds over written tables.

Each round hooks a vertex's larger neighbours, then its smaller ones, to the least vertex in its neighbourhood; the edges
of a component end as a star around its least vertex after a logarithmic number of rounds. Per-vertex minima are
aggregated before they are shuffled, and no neighbourhood is gathered anywhere.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch


def _least(edges: DataFrame) -> DataFrame:
    return edges.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))


def components(edges: DataFrame, scratch: Scratch, name: str = "cc") -> DataFrame:
    """edges (a, b), in any direction, loops and repeats allowed -> (id, component) of every vertex that has an edge to another."""
    pairs = edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    pairs = scratch.keep(pairs, f"{name}-0")
    mark, k = None, 0
    while True:
        both = pairs.unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = both.join(_least(both), "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        # every edge now points to a smaller vertex
        large = scratch.keep(large, f"{name}-{k}-large")
        small = large.join(_least(large), "u")
        small = small.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(small.select("u", F.col("m").alias("v")))
        after = scratch.keep(small.where("u <> v").distinct(), f"{name}-{k + 1}")
        seen = after.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        scratch.drop(f"{name}-{k}-large")
        scratch.drop(f"{name}-{k}")
        pairs, k = after, k + 1
        if seen == mark:
            break
        mark = seen
    return pairs.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(
        pairs.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
    )
