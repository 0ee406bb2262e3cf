"""The comparison methods as relational rounds over whole-number costs: a path tree per query, then one replay join per level."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import Rounds, broadcast_if_small
from . import ticks

METRICS = {"hops": "1", "length": "length", "free_flow": "least", "mean": "mean"}


def static_costs(edges: DataFrame, points: DataFrame, metric: str = "hops") -> DataFrame:
    """src, dst, profile_id, cost: one whole number per edge; of parallel edges the cheapest."""
    per = points.groupBy("profile_id").agg(F.min("c").cast("long").alias("least"), F.expr("sum(c) div count(*)").cast("long").alias("mean"))
    costed = edges.join(per, "profile_id").select("src", "dst", "profile_id", F.expr(METRICS[metric]).cast("long").alias("cost"))
    return costed.groupBy("src", "dst").agg(F.min("cost").alias("cost"), F.min_by("profile_id", F.struct("cost", "profile_id")).alias("profile_id"))


def static_distances(costs: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, v, dist of the least summed cost; a round drives what became less, until nothing does."""
    rounds = Rounds(costs.sparkSession, "static")
    costs = rounds.keep(costs.select(F.col("src").alias("v"), "dst", "cost"), "costs")
    known = rounds.keep(queries.select("query_id", F.col("src").alias("v"), F.lit(0).cast("long").alias("dist")), "known-0")
    frontier, k = known, 0
    while True:
        k += 1
        met = frontier.join(costs, "v").groupBy("query_id", F.col("dst").alias("v")).agg(F.min(F.col("dist") + F.col("cost")).alias("dist"))
        old = known.select("query_id", "v", F.col("dist").alias("was"))
        frontier = rounds.keep(met.join(old, ["query_id", "v"], "left").where("was IS NULL OR dist < was").drop("was"), f"new-{k}")
        if frontier.isEmpty():
            return known
        known = rounds.keep(known.join(frontier, ["query_id", "v"], "left_anti").unionByName(frontier), f"known-{k}")
        rounds.drop(f"known-{k - 1}")


def path_tree(costs: DataFrame, distances: DataFrame) -> DataFrame:
    """query_id, v, pred, profile_id: the least predecessor on a cheapest path. Costs are positive, so the tree has no circle."""
    tail = distances.select("query_id", F.col("v").alias("src"), F.col("dist").alias("before"))
    met = tail.join(costs, "src").join(distances.withColumnRenamed("v", "dst"), ["query_id", "dst"]).where("before + cost = dist")
    return met.groupBy("query_id", F.col("dst").alias("v")).agg(F.min("src").alias("pred"), F.min_by("profile_id", "src").alias("profile_id"))


def replay(tree: DataFrame, moves: DataFrame, starts: DataFrame) -> DataFrame:
    """query_id, v, depart, arrive, on_road: everything on the tree, left at the root at ``leave`` and never waiting.

    starts: query_id, v, leave. moves: profile_id, t, w. One join per level of the tree; what outlasts the known costs is left out.
    """
    rounds = Rounds(tree.sparkSession, "replay")
    legs = rounds.keep(tree.join(moves, "profile_id").select("query_id", F.col("pred").alias("v"), F.col("v").alias("n"), F.col("t").alias("arrive"), "w"), "legs")
    level = starts.select("query_id", "v", F.col("leave").alias("depart"), F.col("leave").alias("arrive"))
    out, k = None, 0
    while True:
        k += 1
        level = rounds.keep(level.join(legs, ["query_id", "v", "arrive"]).select("query_id", F.col("n").alias("v"), "depart", (F.col("arrive") + F.col("w")).alias("arrive")), f"level-{k}")
        if level.isEmpty():
            break
        out = level if out is None else out.unionByName(level)
    out = level if out is None else out
    return out.withColumn("on_road", F.col("arrive") - F.col("depart"))


def shortest_path(edges: DataFrame, points: DataFrame, moves: DataFrame, queries: DataFrame, metric: str = "hops", seed: int = 42) -> DataFrame:
    """Cheapest static path to every vertex, left at a seeded instant of the departure window."""
    costs = static_costs(edges, points, metric)
    tree = path_tree(costs, static_distances(costs, queries))
    leave = F.col("t_s1") + F.pmod(F.col("query_id") * 7919 + seed, F.col("t_s2") - F.col("t_s1") + 1)
    starts = queries.select("query_id", F.col("src").alias("v"), leave.cast("long").alias("leave"))
    out = replay(tree, moves, starts).join(broadcast_if_small(queries.select("query_id", "t_d")), "query_id").where("arrive <= t_d")
    return out.drop("t_d")


def earliest_path(edges: DataFrame, moves: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, v, arrive, on_road: leaving at t_s1 and there as early as can be."""
    ea = ticks.earliest_ticks(edges, moves, queries).join(broadcast_if_small(queries.select("query_id", "t_s1")), "query_id")
    return ea.select("query_id", "v", F.col("ea").alias("arrive"), (F.col("ea") - F.col("t_s1")).alias("on_road"))


def latest_path(edges: DataFrame, moves: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, dst, depart, arrive, on_road: leaving as late as the deadline and the window allow. queries: also dst."""
    ld = ticks.latest_ticks(edges, moves, queries).join(queries.select("query_id", F.col("src").alias("v"), "dst", "t_s2", "t_d"), ["query_id", "v"])
    late = ld.where("v <> dst").select("query_id", F.col("v").alias("src"), "dst", F.least("ld", "t_s2").alias("t_s1"), F.least("ld", "t_s2").alias("t_s2"), "t_d")
    late = Rounds(edges.sparkSession, "late").keep(late, "queries")
    there = ticks.earliest_ticks(edges, moves, late).withColumnRenamed("v", "dst")
    return there.join(late, ["query_id", "dst"]).select("query_id", "dst", F.col("t_s1").alias("depart"), F.col("ea").alias("arrive"), (F.col("ea") - F.col("t_s1")).alias("on_road"))
