"""The SQL surface: views of a graph, a scalar function for packed profiles, table functions, and queries that need SQL's own forms."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def pack_profile(points: DataFrame) -> DataFrame:
    """profile_id, pts: a profile's turning points in one array, by time. A profile has at most one point a second."""
    return points.groupBy("profile_id").agg(F.array_sort(F.collect_list(F.struct("t", "c"))).alias("pts"))


def unpack_profile(packed: DataFrame) -> DataFrame:
    return packed.select("profile_id", F.inline("pts"))


def _td_cost(pts: pa.Array, t: pa.Array) -> pa.Array:
    """Whole-number costs at t, flat outside the points; null where there is no point or no t."""
    lists = pts.combine_chunks() if isinstance(pts, pa.ChunkedArray) else pts
    starts = np.concatenate([[0], np.cumsum(lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))])
    flat = lists.flatten()
    ts, cs = (flat.field(k).to_numpy(zero_copy_only=False) for k in range(2))
    out: list[int | None] = []
    for k, x in enumerate(t.to_pylist()):
        lo, hi = int(starts[k]), int(starts[k + 1])
        if lo == hi or x is None:
            out.append(None)
            continue
        at = lo + int(np.searchsorted(ts[lo:hi], x, "right"))
        if at in (lo, hi):
            out.append(max(1, int(cs[min(at, hi - 1)])))
        else:
            t1, t2, c1, c2 = int(ts[at - 1]), int(ts[at]), int(cs[at - 1]), int(cs[at])
            out.append(max(1, (c1 * (t2 - x) + c2 * (x - t1)) // (t2 - t1)))
    return pa.array(out, pa.int64())


class TimeBuckets:
    """Table function: the buckets of ``width`` seconds that [lo, hi) meets."""

    def eval(self, lo: int, hi: int, width: int):
        if lo is not None and hi is not None:
            for b in range(lo // width, max(lo, hi - 1) // width + 1):
                yield (b,)


class DecodeRoute:
    """Table function: the stops of a route text ``v: arrive-depart, ...``."""

    def eval(self, route: str):
        for k, stop in enumerate(x for x in (route or "").split(", ") if x):
            v, span = stop.split(": ")
            arrive, depart = span.split("-")
            yield k, int(v), int(arrive), int(depart)


def register(spark: SparkSession) -> None:
    """td_cost(pts, t), time_buckets(lo, hi, width) and decode_route(route) for SQL of this session."""
    spark.udf.register("td_cost", F.arrow_udf(_td_cost, "long"))
    spark.udtf.register("time_buckets", F.udtf(TimeBuckets, returnType="bucket: long"))
    spark.udtf.register("decode_route", F.udtf(DecodeRoute, returnType="step: int, v: long, arrive: long, depart: long"))


def create_views(edges: DataFrame, points: DataFrame, parking: DataFrame, prefix: str = "td") -> None:
    """<prefix>_edges, <prefix>_points, <prefix>_parking and <prefix>_profiles, for SQL over a graph."""
    register(edges.sparkSession)
    for name, df in (("edges", edges), ("points", points), ("parking", parking), ("profiles", pack_profile(points))):
        df.createOrReplaceTempView(f"{prefix}_{name}")


def walks(spark: SparkSession, src: int, hops: int, prefix: str = "td") -> DataFrame:
    """v, hops, n: the number of walks from src by end and length, as recursive SQL; the length is bounded, circles included."""
    return spark.sql(
        f"""WITH RECURSIVE walk(v, hops) AS (
          SELECT CAST({src} AS BIGINT), 0 UNION ALL SELECT e.dst, walk.hops + 1 FROM walk JOIN {prefix}_edges e ON e.src = walk.v WHERE walk.hops < {hops})
        SELECT v, hops, count(*) AS n FROM walk GROUP BY v, hops"""
    )


def cheapest_points(spark: SparkSession, k: int = 3, prefix: str = "td") -> DataFrame:
    """src, dst, t, c: per edge the k cheapest turning points of its profile, through a lateral join."""
    return spark.sql(
        f"""SELECT e.src, e.dst, x.t, x.c FROM {prefix}_edges e,
          LATERAL (SELECT t, c FROM {prefix}_points p WHERE p.profile_id = e.profile_id ORDER BY c, t LIMIT {k}) x"""
    )


def dominated(points: DataFrame) -> DataFrame:
    """Turning points that a later departure beats: who leaves later is there no later."""
    later = points.select(F.col("profile_id").alias("_p"), F.col("t").alias("_t"), F.col("c").alias("_c"))
    # a departure can only be beaten within its own cost, so the equal key and the range bound the join
    on = (F.col("profile_id") == F.col("_p")) & (F.col("_t") > F.col("t")) & (F.col("_t") < F.col("t") + F.col("c")) & (F.col("_t") + F.col("_c") <= F.col("t") + F.col("c"))
    return points.join(later, on, "left_semi")


def cost_bands(points: DataFrame, bands: list[tuple[str, int, int]]) -> DataFrame:
    """band, n, least, most: a theta join with a handful of bands, which may overlap."""
    if len(bands) > 1000:
        raise ValueError(f"{len(bands)} bands are no small side for a nested loop")
    b = points.sparkSession.createDataFrame(bands, "band string, lo long, hi long")
    return points.join(F.broadcast(b), F.col("c").between(F.col("lo"), F.col("hi"))).groupBy("band").agg(F.count("*").alias("n"), F.min("c").alias("least"), F.max("c").alias("most"))


__all__ = ["DecodeRoute", "TimeBuckets", "cheapest_points", "cost_bands", "create_views", "dominated", "pack_profile", "register", "unpack_profile", "walks"]
