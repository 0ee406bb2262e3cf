"""Graphs from the given tables, by integer arithmetic throughout, so that any engine rebuilds them exactly.

grid: customers on a square grid, in place of a city map. ring: users on a rewired ring, in place of a small world.
lane: nations with a supplier, joined by where most goods go. Profiles of grid and lane come from shipments, those of the
ring from events.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .tables import load

BUCKET = 900


def present_nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """v, k: nations that have a supplier, numbered."""
    s = load(spark, sf_dir, "supplier").select(F.col("s_nationkey").cast("long").alias("v")).distinct()
    return s.withColumn("k", F.row_number().over(Window.orderBy("v")).cast("long") - 1)  # 25 rows


def shipments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """a, b (nations of supplier and customer), t (day x 34), quantity of each line."""
    line = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_shipdate", F.col("l_quantity").cast("long").alias("quantity"))
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    supplier = load(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("a"))
    customer = load(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("b"))
    day = F.datediff(F.to_date("l_shipdate"), F.lit("1995-01-01").cast("date")).cast("long")
    return (
        # compressed and cut to two columns, orders look small enough to broadcast long after they are not
        line.join(orders.hint("merge"), line.l_orderkey == orders.o_orderkey)
        .join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
        .join(customer, F.col("o_custkey") == F.col("c_custkey"))
        .select("a", "b", (day * 34).alias("t"), "quantity")
    )


def lane_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """profile_id (25 a + b), t, c: cost 5 to 100 by the mean quantity of the day."""
    per = shipments(spark, sf_dir).groupBy("a", "b", "t").agg(F.sum("quantity").alias("s"), F.count("*").alias("n"))
    return per.select((F.col("a") * 25 + F.col("b")).alias("profile_id"), "t", F.expr("5 + (s * 95) DIV (50 * n)").alias("c"))


def lane_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two most served other nations of each, ties by the smaller key, and the next in cyclic order."""
    nations = present_nations(spark, sf_dir)
    present = F.broadcast(nations.select("v"))  # 25 rows
    counts = shipments(spark, sf_dir).where("a <> b").groupBy("a", "b").agg(F.count("*").alias("n"))
    counts = counts.join(present.withColumnRenamed("v", "a"), "a", "left_semi").join(present.withColumnRenamed("v", "b"), "b", "left_semi")
    top = counts.withColumn("r", F.row_number().over(Window.partitionBy("a").orderBy(F.desc("n"), "b"))).where("r <= 2").select("a", "b")
    everything = Window.orderBy("v")
    follower = nations.select(F.col("v").alias("a"), F.coalesce(F.lead("v").over(everything), F.first("v").over(everything)).alias("b"))
    pairs = top.unionByName(follower.where("a <> b")).distinct()
    return pairs.select(F.lit("lane").alias("graph"), F.col("a").alias("src"), F.col("b").alias("dst"), (F.col("a") * 25 + F.col("b")).alias("profile_id"), F.lit(1).alias("length"))


def grid_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Neighbours in a row; neighbours in a column for the first column and by a hash rule; both directions."""
    c = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("v"), F.col("c_nationkey").cast("long").alias("nation"))
    n = c.count()
    width = math.isqrt(max(n - 1, 0)) + 1 if n else 1
    nations = present_nations(spark, sf_dir)
    total = nations.count()
    mapped = c.withColumn("k", F.col("nation") % max(total, 1)).join(F.broadcast(nations.select("k", F.col("v").alias("tail_nation"))), "k")
    if total == 25:
        mapped = mapped.withColumn("tail_nation", F.col("nation"))
    ways = mapped.select(
        F.col("v").alias("u"),
        F.explode(
            F.array_compact(
                F.array(
                    F.when((F.col("v") % width < width - 1) & (F.col("v") + 1 < n), F.col("v") + 1),
                    F.when(
                        (F.col("v") + width < n)
                        & ((F.col("v") % width == 0) | ((F.col("v") * 7919 + (F.col("v") + width) * 104729) % 1009 < 310)),
                        F.col("v") + width,
                    ),
                )
            )
        ).alias("w"),
    )
    both = ways.select(F.col("u").alias("src"), F.col("w").alias("dst")).unionByName(ways.select(F.col("w").alias("src"), F.col("u").alias("dst")))
    tails = mapped.select(F.col("v").alias("src"), "tail_nation")
    heads = c.select(F.col("v").alias("dst"), F.col("nation").alias("head_nation"))
    return both.join(tails, "src").join(heads, "dst").select(
        F.lit("grid").alias("graph"), "src", "dst", (F.col("tail_nation") * 25 + F.col("head_nation")).alias("profile_id"), F.lit(1).alias("length")
    )


def ring_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four neighbours on the ring, one in ten ways rewired by a hash rule; no loops, no repeats. The tail's profile."""
    n = load(spark, sf_dir, "events").agg(F.max("user_id")).first()[0] + 1
    shifts = F.array(*[F.struct(F.lit(k).cast("long").alias("k"), F.lit(s).cast("long").alias("s")) for k, s in enumerate((1, -1, 2, -2))])
    ways = spark.range(n).select(F.col("id").alias("src"), F.explode(shifts).alias("x"))
    far = (F.col("src") * 31 + F.col("x.k") * 17) % 100 < 10
    head = F.when(far, (F.col("src") * 7919 + F.col("x.k") * 104729 + 1) % n).otherwise(F.pmod(F.col("src") + F.col("x.s"), F.lit(n)))
    pairs = ways.select("src", head.alias("dst")).where("src <> dst").distinct()
    return pairs.select(F.lit("ring").alias("graph"), "src", "dst", F.col("src").alias("profile_id"), F.lit(1).alias("length"))


def ring_points(spark: SparkSession, sf_dir: str, pool: int = 2) -> DataFrame:
    """A user's profile from the events of ``pool`` users: second of the day, 5 + value up to 100, the most of a second."""
    e = load(spark, sf_dir, "events").select("user_id", "ts", "value")
    n = e.agg(F.max("user_id")).first()[0] + 1
    c = F.least(F.lit(95).cast("long"), F.floor("value")) + 5
    t = F.hour("ts") * 3600 + F.minute("ts") * 60 + F.second("ts")
    rows = e.select(F.explode(F.array(*[F.pmod(F.col("user_id") - k, F.lit(n)) for k in range(pool)])).alias("profile_id"), t.cast("long").alias("t"), c.alias("c"))
    return rows.groupBy("profile_id", "t").agg(F.max("c").alias("c"))


def thin(points: DataFrame, n: int) -> DataFrame:
    """n points of each profile at most, by a hash order; the same points for every reader."""
    w = Window.partitionBy("profile_id").orderBy((F.col("t") * 7919 + F.col("profile_id")) % 86413, "t")
    return points.withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= n).drop("_r")


def pieces(points: DataFrame, bucket: int = BUCKET) -> DataFrame:
    """profile_id, t1, t2, c1, c2, bucket: the linear pieces between neighbouring points."""
    w = Window.partitionBy("profile_id").orderBy("t")
    rows = points.select("profile_id", F.col("t").alias("t1"), F.lead("t").over(w).alias("t2"), F.col("c").alias("c1"), F.lead("c").over(w).alias("c2"))
    return rows.where("t2 is not null").withColumn("bucket", F.floor(F.col("t1") / bucket).cast("int"))


def flat_ends(points: DataFrame, far: int = 10_000_000) -> DataFrame:
    """points and one far point on each side of every profile, with the cost of its first and last."""
    w = Window.partitionBy("profile_id").orderBy("t")
    ends = points.withColumn("_a", F.lag("t").over(w)).withColumn("_b", F.lead("t").over(w))
    return points.unionByName(ends.where("_a is null").select("profile_id", F.lit(-far).cast("long").alias("t"), "c")).unionByName(
        ends.where("_b is null").select("profile_id", F.lit(far).cast("long").alias("t"), "c")
    )


def by_bucket(pieces_: DataFrame, lo: int, hi: int, bucket: int = BUCKET) -> DataFrame:
    """The pieces that meet [lo, hi], once for each time bucket of it that they meet: the equi-key of overlap joins."""
    live = pieces_.where((F.col("t2") >= lo) & (F.col("t1") <= hi)).drop("bucket")
    first, last = F.greatest(F.col("t1"), F.lit(lo)), F.least(F.col("t2"), F.lit(hi))
    buckets = F.sequence(F.floor(first / bucket).cast("int"), F.floor(last / bucket).cast("int"))
    return live.withColumn("bucket", F.explode(buckets))


def cost_at(probes: DataFrame, pieces_: DataFrame, lo: int, hi: int, bucket: int = BUCKET) -> DataFrame:
    """probes (profile_id, t, ...) and c: the whole-number cost at integer instants of [lo, hi], by an overlap join on buckets.

    Rounded down, 1 at least. Outside a profile's points there is no piece; add flat_ends for those.
    """
    p = probes.withColumn("bucket", F.floor(F.col("t") / bucket).cast("int"))
    joined = p.join(by_bucket(pieces_, lo, hi, bucket), ["profile_id", "bucket"]).where("t >= t1 AND t < t2")
    return joined.withColumn("c", F.expr("greatest(1, (c1 * (t2 - t) + c2 * (t - t1)) DIV (t2 - t1))")).drop("bucket", "t1", "t2", "c1", "c2")


def cost_as_of(probes: DataFrame, points: DataFrame) -> DataFrame:
    """probes (profile_id, t) and c of the latest point at or before t, null before the first: union and a running last."""
    rows = points.select("profile_id", "t", F.col("c").alias("known"), F.lit(0).alias("probe")).unionByName(
        probes.select("profile_id", "t", F.lit(None).cast("long").alias("known"), F.lit(1).alias("probe"))
    )
    w = Window.partitionBy("profile_id").orderBy("t", "probe").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("c", F.last("known", ignorenulls=True).over(w)).where("probe = 1").select("profile_id", "t", "c")


def ticks(points: DataFrame, lo: int, hi: int, bucket: int = BUCKET) -> DataFrame:
    """profile_id, t, w: the whole-number cost at every instant of [lo, hi], flat outside the points."""
    live = by_bucket(pieces(flat_ends(points), bucket), lo, hi, 10**9).drop("bucket")
    first, last = F.greatest(F.col("t1"), F.lit(lo)), F.least(F.col("t2") - 1, F.lit(hi))
    rows = live.where(first <= last).withColumn("t", F.explode(F.sequence(first.cast("long"), last.cast("long"))))
    return rows.select("profile_id", "t", F.expr("greatest(1, (c1 * (t2 - t) + c2 * (t - t1)) DIV (t2 - t1))").cast("long").alias("w"))


def fifo_violations(pieces_: DataFrame) -> DataFrame:
    """The pieces on which leaving later arrives earlier."""
    return pieces_.where("c2 - c1 < -(t2 - t1)")


def fifo_repair(points: DataFrame) -> DataFrame:
    """Costs at the turning points if one may idle before entering: the least arrival of later points, minus the instant."""
    later = Window.partitionBy("profile_id").orderBy(F.desc("t")).rowsBetween(Window.unboundedPreceding, 0)
    return points.select("profile_id", "t", (F.min(F.col("t") + F.col("c")).over(later) - F.col("t")).alias("c"))


def least_arrivals(pieces_: DataFrame) -> DataFrame:
    """pieces and after: the least arrival of any departure at t2 or later among the profile's points."""
    later = Window.partitionBy("profile_id").orderBy(F.desc("t1")).rowsBetween(Window.unboundedPreceding, 0)
    return pieces_.withColumn("after", F.min(F.col("t2") + F.col("c2")).over(later))


def parking_share(vertices: DataFrame, percent: int, t_min: int = 0) -> DataFrame:
    """v, t_min of the vertices chosen at ``percent``; larger shares contain smaller ones."""
    return vertices.where((F.col("v") * 7919 + 17) % 100 < percent).select("v", F.lit(t_min).cast("long").alias("t_min"))


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("v")).unionByName(edges.select(F.col("dst").alias("v"))).distinct()


# scenarios


def commuter(vertices_: DataFrame, queries: DataFrame) -> DataFrame:
    """Parking at the start only: waiting there is choosing the departure, so no vertex parks on the way."""
    return vertices_.join(queries.select(F.col("src").alias("v")), "v", "left_semi").select("v", F.lit(0).cast("long").alias("t_min"))


def truck(stations: DataFrame, rest: int) -> DataFrame:
    """A forced rest at every station passed."""
    return stations.select("v", F.lit(rest).cast("long").alias("t_min"))


def layered_graph(stops: DataFrame, layer: str, profile: str = "profile_id") -> DataFrame:
    """Edges from every stop of a layer to every stop of the next; stops: v, layer, profile."""
    a = stops.select(F.col("v").alias("src"), F.col(layer).alias("_a"), F.col(profile).alias("profile_id"))
    b = stops.select(F.col("v").alias("dst"), (F.col(layer) - 1).alias("_a"))
    return a.join(b, "_a").select(F.lit("layers").alias("graph"), "src", "dst", "profile_id", F.lit(1).alias("length"))


def chain_graph(stops: DataFrame, order: str, profile: str = "profile_id") -> DataFrame:
    """Edges between consecutive stops only: every stop is visited."""
    w = Window.orderBy(order)
    rows = stops.select(F.lit("chain").alias("graph"), F.col("v").alias("src"), F.lead("v").over(w).alias("dst"), F.col(profile).alias("profile_id"), F.lit(1).alias("length"))
    return rows.where("dst is not null")


def penalise(points: DataFrame, start: int, end: int, factor: int) -> DataFrame:
    """Costs times factor from start to end (seconds; start < end), with points at both borders so that the rest keeps its costs."""
    edge = points.select("profile_id").distinct().select("profile_id", F.explode(F.array(*[F.lit(x).cast("long") for x in (start - 1, start, end, end + 1)])).alias("t"))
    edge = edge.join(points.select("profile_id", "t"), ["profile_id", "t"], "left_anti")
    known = cost_at(edge, pieces(flat_ends(points)), start - 1, end + 1)
    both = points.select("profile_id", "t", "c").unionByName(known.select("profile_id", "t", F.col("c").cast("long").alias("c")))
    return both.withColumn("c", F.when(F.col("t").between(start, end), F.col("c") * factor).otherwise(F.col("c")))


def static_profile(edges: DataFrame, metric: str = "length") -> DataFrame:
    """One flat point per profile."""
    return edges.groupBy("profile_id").agg(F.max(metric).cast("long").alias("c")).select("profile_id", F.lit(0).cast("long").alias("t"), "c")
