"""The exact whole-number solver: instants and costs are integers, labels are relations over (query, vertex, instant).

A label row says how little one can have driven when at a vertex at an instant, waiting there included where that is allowed.
Rounds drive every changed row along all edges and keep what became less; a parking vertex then fills forward.
"""

from __future__ import annotations

from itertools import count

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.storage import Rounds, broadcast_if_small


def solve_ticks(edges: DataFrame, ticks: DataFrame, parking: DataFrame, queries: DataFrame, max_rounds: int = 10_000) -> DataFrame:
    """query_id, v, t, cost. queries: query_id, src, t_s1, t_s2, t_d as integers; ticks: profile_id, t, w; parking: v, t_min."""
    rounds = Rounds(edges.sparkSession, "ticks")
    deadline = broadcast_if_small(queries.select("query_id", "t_d"))
    stays = broadcast_if_small(parking.select(F.col("v").alias("v"), "t_min"))
    moves = edges.select("src", "dst", "profile_id").join(ticks, "profile_id").select(F.col("src").alias("v"), "dst", F.col("t").alias("leave"), "w")
    moves = rounds.keep(moves.repartition("v", "leave"), "moves")
    start = queries.select("query_id", F.col("src").alias("v"), F.explode(F.sequence("t_s1", "t_s2")).alias("leave"), F.lit(0).cast("long").alias("cost"))
    labels, frontier, k = None, start, 0
    while k < max_rounds:
        k += 1
        driven = frontier.join(moves, ["v", "leave"]).select("query_id", F.col("dst").alias("v"), (F.col("leave") + F.col("w")).alias("t"), (F.col("cost") + F.col("w")).alias("cost"))
        driven = driven.join(deadline, "query_id").where("t <= t_d").select("query_id", "v", "t", "cost")
        both = driven.withColumn("was", F.lit(None).cast("long"))
        if labels is not None:
            both = both.unionByName(labels.select("query_id", "v", "t", "cost", F.col("cost").alias("was")))
        least = both.groupBy("query_id", "v", "t").agg(F.min("cost").alias("cost"), F.min("was").alias("was")).join(stays, "v", "left")
        upto = Window.partitionBy("query_id", "v").orderBy("t")
        parked = least.where("t_min is not null").join(deadline, "query_id")
        parked = parked.withColumn("cost", F.min("cost").over(upto.rowsBetween(Window.unboundedPreceding, 0))).withColumn(
            "until", F.coalesce(F.lead("t").over(upto) - 1, F.col("t_d"))
        )
        filled = parked.withColumn("at", F.explode(F.sequence("t", "until"))).select(
            "query_id", "v", F.col("at").alias("t"), "cost", F.when(F.col("at") == F.col("t"), F.col("was")).alias("was"), "t_min"
        )
        after = least.where("t_min is null").select("query_id", "v", "t", "cost", "was", "t_min").unionByName(filled)
        after = rounds.keep(after, f"labels-{k}")
        if k > 1:
            rounds.drop(f"labels-{k - 1}")
        labels = after.select("query_id", "v", "t", "cost")
        changed = after.where("was is null OR cost < was")
        if changed.isEmpty():
            break
        frontier = changed.select("query_id", "v", (F.col("t") + F.coalesce("t_min", F.lit(0))).alias("leave"), "cost")
    return labels


def answers(labels: DataFrame, destinations: DataFrame) -> DataFrame:
    """query_id, dst, on_road, arrive (earliest of the least); unreached destinations keep a row of nulls."""
    best = labels.groupBy("query_id", "v").agg(F.min("cost").alias("on_road"), F.min_by("t", F.struct("cost", "t")).alias("arrive"))
    return destinations.join(best.withColumnRenamed("v", "dst"), ["query_id", "dst"], "left").select("query_id", "dst", "on_road", "arrive")


def earliest_ticks(edges: DataFrame, ticks: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, v, ea: leaving at t_s1 and never waiting; every reachable instant is followed, so overtaking is no matter."""
    fixed = queries.withColumn("t_s2", F.col("t_s1"))
    none = edges.sparkSession.createDataFrame([], "v long, t_min long")
    labels = solve_ticks(edges, ticks, none, fixed)
    first = labels.groupBy("query_id", "v").agg(F.min("t").alias("ea"))
    start = queries.select("query_id", F.col("src").alias("v"), F.col("t_s1").alias("ea"))
    return first.unionByName(start).groupBy("query_id", "v").agg(F.min("ea").alias("ea"))


def latest_ticks(edges: DataFrame, ticks: DataFrame, queries: DataFrame, max_rounds: int = 10_000, states: bool = False) -> DataFrame:
    """query_id, v, ld: the latest instant from which dst can be reached by t_d without waiting. queries: also dst.

    states: query_id, v, t instead, of all such instants.
    """
    rounds = Rounds(edges.sparkSession, "latest")
    moves = edges.select(F.col("src").alias("u"), F.col("dst").alias("v"), "profile_id").join(ticks, "profile_id")
    moves = rounds.keep(moves.select("u", "v", F.col("t").alias("leave"), (F.col("t") + F.col("w")).alias("t")).repartition("v", "t"), "moves")
    known = queries.select("query_id", F.col("dst").alias("v"), F.explode(F.sequence("t_s1", "t_d")).alias("t"))
    known, k = rounds.keep(known, "states-0"), 0
    frontier = known
    while k < max_rounds:
        k += 1
        back = frontier.join(moves, ["v", "t"]).select("query_id", F.col("u").alias("v"), F.col("leave").alias("t")).distinct()
        frontier = rounds.keep(back.join(known, ["query_id", "v", "t"], "left_anti"), f"frontier-{k}")
        if frontier.isEmpty():
            break
        known = rounds.keep(known.unionByName(frontier), f"states-{k}")
        rounds.drop(f"states-{k - 1}")
    return known if states else known.groupBy("query_id", "v").agg(F.max("t").alias("ld"))


#: edges that one task of hops searches at once
HOP_BLOCK = 500_000


def _levels(labels: pa.Table, edges: pa.Table, most: int | None) -> pa.Table:
    """query_id, v, hops, fresh: what a block's fresh labels bring, to its own vertices and, fresh, to those of other blocks."""
    src, dst = (edges.column(c).to_numpy() for c in ("v", "dst"))
    query, at, was, fresh = (labels.column(c).to_numpy() for c in ("query_id", "v", "hops", "fresh"))
    ids = np.unique(np.concatenate((src, dst, at)))
    by = np.argsort(src, kind="stable")
    heads = np.searchsorted(ids, dst[by])
    first = np.searchsorted(src[by], ids)
    degree = np.searchsorted(src[by], ids, side="right") - first
    own = np.zeros(len(ids), bool)
    own[np.searchsorted(ids, src)] = own[np.searchsorted(ids, at)] = True
    far, out = np.iinfo(np.int32).max, []
    for q in np.unique(query):
        mine = query == q
        hops, new = np.full(len(ids), far, np.int64), np.zeros(len(ids), bool)
        np.minimum.at(hops, np.searchsorted(ids, at[mine]), was[mine])
        k = np.searchsorted(ids, at[mine & fresh])
        new[k[hops[k] == was[mine & fresh]]] = True
        open_ = np.flatnonzero(new)
        open_ = open_[np.argsort(hops[open_], kind="stable")]
        begins, done, front = hops[open_].copy(), 0, open_[:0]
        level = begins[0] if len(begins) else far
        while len(front) or done < len(open_):
            if not len(front):
                level = begins[done]
            upto = np.searchsorted(begins, level, side="right")
            joined = open_[done:upto]
            front, done = np.unique(np.concatenate((front, joined[hops[joined] == level]))), upto
            n = degree[front]
            ways = np.repeat(first[front] - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum())
            front = np.unique(heads[ways])
            level += 1
            front = front[hops[front] > level] if most is None or level <= most else front[:0]
            hops[front] = level
        met = np.flatnonzero(hops < far)
        out.append((np.full(len(met), q), ids[met], hops[met].astype(np.int32), ~own[met]))
    cols = [np.concatenate(c) for c in zip(*out)] if out else [[]] * 4
    return pa.table([pa.array(c, k) for c, k in zip(cols, (pa.int64(), pa.int64(), pa.int32(), pa.bool_()))], ["query_id", "v", "hops", "fresh"])


def hops(edges: DataFrame, sources: DataFrame, max_hops: int | None = None, block_edges: int = HOP_BLOCK) -> DataFrame:
    """query_id, v, hops of the fewest edges. sources: query_id, v.

    Vertices are dealt into ranges that have about block_edges edges out. A round searches each range that something new has
    reached to its end, breadth first, and hands on what leaves it, so there are as many rounds as a way changes ranges.
    """
    rounds = Rounds(edges.sparkSession, "hops")
    out = rounds.keep(edges.select(F.col("src").cast("long").alias("v"), F.col("dst").cast("long").alias("dst")).distinct(), "edges")
    n = -(-out.count() // block_edges)
    cuts = out.agg(F.percentile_approx("v", [k / n for k in range(1, n)], 10_000)).first()[0] if n > 1 else []
    block = F.size(F.filter(F.array(*map(F.lit, cuts)), lambda x: x <= F.col("v"))) if cuts else F.lit(0)
    out = rounds.keep(out.withColumn("block", block), "blocks")
    seen = rounds.keep(sources.select(F.col("query_id").cast("long").alias("query_id"), F.col("v").cast("long").alias("v"), F.lit(0).alias("hops")).limit(0).withColumn("block", block), "seen-0")
    new = sources.select(F.col("query_id").cast("long").alias("query_id"), F.col("v").cast("long").alias("v"), F.lit(0).alias("hops")).distinct().withColumn("block", block)
    new = rounds.keep(new, "new-0")
    for k in count(1):
        if new.isEmpty():
            return seen.select("query_id", "v", "hops")
        live = F.broadcast(new.select("block").distinct())  # as many rows as blocks at most
        rows = seen.join(live, "block", "left_semi").withColumn("fresh", F.lit(False)).unionByName(new.withColumn("fresh", F.lit(True)))
        told = rows.groupBy("block").cogroup(out.join(live, "block", "left_semi").groupBy("block")).applyInArrow(
            lambda labels, ways: _levels(labels, ways, max_hops), "query_id long, v long, hops int, fresh boolean"
        )
        told = rounds.keep(told.withColumn("block", block), f"told-{k}")
        now = seen.join(live, "block", "left_anti").unionByName(told.where("NOT fresh").drop("fresh"))
        now = rounds.keep(now, f"seen-{k}")
        sent = told.where("fresh").groupBy("query_id", "v", "block").agg(F.min("hops").alias("hops"))
        known = now.select("query_id", "v", F.col("hops").alias("was"))
        sent = sent.join(known, ["query_id", "v"], "left").where("was IS NULL OR hops < was").select("query_id", "v", "hops", "block")
        new, seen = rounds.keep(sent, f"new-{k}"), now
        for name in ("seen", "new", "told"):
            rounds.drop(f"{name}-{k - 1}")


def retrieve_ticks(labels: DataFrame, edges: DataFrame, ticks: DataFrame, parking: DataFrame, queries: DataFrame, ends: DataFrame) -> DataFrame:
    """query_id, dst, step (0 at the destination), v, arrive, depart, w: routes decoded backwards, all queries and ends at once.

    ends: query_id, dst, t, cost to explain. A round takes one leg back: at a parking vertex the arrival is the first instant
    with the cost, elsewhere the instant itself; then comes the edge whose tail has the cost that remains, of several the one
    that starts a trip, then the least vertex, then the latest departure.
    """
    rounds = Rounds(edges.sparkSession, "routes")
    stays = broadcast_if_small(parking.select("v", "t_min"))
    moves = edges.select("src", F.col("dst").alias("v"), "profile_id").join(ticks, "profile_id")
    moves = rounds.keep(moves.select("src", "v", F.col("t").alias("leave"), "w", (F.col("t") + F.col("w")).alias("arrive")), "moves")
    labels = labels.select("query_id", "v", "t", "cost")
    at = labels.join(stays, "v", "left").groupBy("query_id", "v", "cost").agg(F.min("t").alias("first"), F.max("t_min").alias("t_min"))
    first = rounds.keep(at, "first")
    tails = labels.select("query_id", F.col("v").alias("src"), F.col("t").alias("was"), F.col("cost").alias("before"))
    origin = broadcast_if_small(queries.select("query_id", F.col("src").alias("root"), "t_s1", "t_s2"))
    cursor = ends.select("query_id", "dst", F.lit(0).alias("step"), F.col("dst").alias("v"), "t", "cost", F.lit(None).cast("long").alias("depart"))
    out, k = None, 0
    while True:
        k += 1
        here = cursor.join(first, ["query_id", "v", "cost"]).withColumn("arrive", F.when(F.col("t_min").isNull(), F.col("t")).otherwise(F.col("first")))
        here = rounds.keep(here.select("query_id", "dst", "step", "v", "arrive", "depart", "cost"), f"here-{k}")
        if here.isEmpty():
            break
        met = here.drop("depart").join(moves, ["v", "arrive"]).join(origin, "query_id").join(stays.select(F.col("v").alias("src"), "t_min"), "src", "left")
        met = met.withColumn("rest", F.col("cost") - F.col("w")).withColumn("starts", (F.col("rest") == 0) & (F.col("src") == F.col("root")) & F.col("leave").between(F.col("t_s1"), F.col("t_s2")))
        met = met.withColumn("was", F.col("leave") - F.coalesce("t_min", F.lit(0)))
        held = tails.withColumnRenamed("before", "rest")
        met = met.join(held.withColumn("held", F.lit(True)), ["query_id", "src", "was", "rest"], "left").where("starts OR held")
        best = met.groupBy("query_id", "dst", "step", "v", "arrive").agg(F.min(F.struct((~F.col("starts")).alias("on"), "src", (-F.col("leave")).alias("left"), "rest", "was", "w")).alias("b"))
        best = rounds.keep(best.select("query_id", "dst", "step", "v", "arrive", "b.*"), f"legs-{k}")
        leg = here.join(best.select("query_id", "dst", "w"), ["query_id", "dst"]).select("query_id", "dst", "step", "v", "arrive", "depart", "w")
        out = leg if out is None else out.unionByName(leg)
        start = best.where("NOT on").select("query_id", "dst", (F.col("step") + 1).alias("step"), F.col("src").alias("v"), (-F.col("left")).alias("arrive"), (-F.col("left")).alias("depart"), F.lit(0).cast("long").alias("w"))
        out = out.unionByName(start)
        cursor = best.where("on").select("query_id", "dst", (F.col("step") + 1).alias("step"), F.col("src").alias("v"), F.col("was").alias("t"), F.col("rest").alias("cost"), (-F.col("left")).alias("depart"))
    return out if out is not None else here.withColumn("w", F.lit(0).cast("long")).drop("cost")
