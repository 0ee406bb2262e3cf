"""The solvers as rounds of relational work: labels are rows (query, vertex, segment), a round drives changed segments along edges.

A round joins the picked segments with the linear pieces of the out-edges (equal vertex and time bucket), computes what
arrives by column arithmetic, and merges it into the labels of the touched vertices, one group per query and vertex. Which
changed segments are picked is the only difference between the solvers:

* whole: all of them, or those within ``delta`` of the least open cost; nothing at or above the best answer;
* banded: those up to an arrival instant. Driving takes time, so what lies before the band is final. The band is a number of
  seconds, or each vertex's own bound: the earliest arrival that an unfinished in-neighbour can still cause.

Merging again does no harm, so a search may restart from any written round.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import pwl
from ..plans.storage import Rounds, broadcast_if_small
from ..schema import LABELS, SCHEDULE, ddl
from ..sources.graphs import BUCKET, by_bucket, flat_ends

EPS = 1e-9
SEGMENT = ["lo", "hi", "c_lo", "c_hi", "kind", "anchor", "pred", "dep_lo", "dep_hi", "changed"]


def live_pieces(edges: DataFrame, points: DataFrame, lo: float, hi: float, bucket: int = BUCKET) -> DataFrame:
    """src, dst, bucket, t1, t2, c1, c2: the pieces of every edge that meet [lo, hi], once per time bucket."""
    from ..sources.graphs import pieces

    p = by_bucket(pieces(flat_ends(points.select("profile_id", F.col("t").cast("double").alias("t"), F.col("c").cast("double").alias("c")), pwl.FAR), bucket), lo, hi, bucket)
    return edges.select("src", "dst", "profile_id").join(p, "profile_id").select("src", "dst", "bucket", "t1", "t2", "c1", "c2")


def _span(df: DataFrame) -> tuple[float, float]:
    row = df.agg(F.min("t_s1"), F.max("t_d")).first()
    return (float(row[0]), float(row[1])) if row[0] is not None else (0.0, 0.0)


def _line(at: str, lo: str, hi: str, a: str, b: str) -> str:
    return f"CASE WHEN {hi} > {lo} THEN {a} + ({b} - {a}) * ({at} - {lo}) / ({hi} - {lo}) ELSE {a} END"


def among(pieces: DataFrame, vertices: DataFrame) -> DataFrame:
    """The pieces of edges between the given vertices (v)."""
    v = broadcast_if_small(vertices.select("v").distinct())
    return pieces.join(v.withColumnRenamed("v", "src"), "src", "left_semi").join(v.withColumnRenamed("v", "dst"), "dst", "left_semi")


class Windows:
    """Active windows by rounds over the whole batch."""

    def __init__(self, edges: DataFrame, points: DataFrame, queries: DataFrame, parking: DataFrame | None = None, bucket: int = BUCKET):
        self.rounds, self.queries, self.bucket, self.known = Rounds(edges.sparkSession, "windows"), queries, bucket, {}
        self.lo, self.hi = _span(queries)
        live = live_pieces(edges, points, self.lo, self.hi, bucket)
        self.pieces = self.rounds.keep(live.repartition("src"), "pieces")
        # over the pieces from t on, the least arrival; the piece that holds t counts from t
        self.once = self.rounds.keep(self.pieces.select("src", "dst", "t1", "t2", "c1", "c2").distinct(), "once")
        self.stay = broadcast_if_small(parking.select(F.col("v"), F.col("t_min").cast("double"))) if parking is not None else None

    def earliest(self, relaxed: bool = True) -> DataFrame:
        """query_id, v, ea, pred."""
        start = self.queries.select("query_id", F.col("src").alias("v"), F.col("t_s1").alias("ea"), F.lit(pwl.START).cast("long").alias("pred"), "t_d")
        best = self.rounds.keep(start, "ea-0")
        frontier, k = best, 0
        after = self.once
        while True:
            k += 1
            at = frontier
            if self.stay is not None:
                at = at.join(self.stay, "v", "left").withColumn("ea", F.col("ea") + F.when(F.col("pred") == pwl.START, 0.0).otherwise(F.coalesce("t_min", F.lit(0.0))))
            met = at.join(after.withColumnRenamed("src", "v"), "v").where("t2 >= ea" if relaxed else "t1 <= ea AND ea < t2")
            here = _line("greatest(ea, t1)", "t1", "t2", "c1", "c2")
            arrive = f"greatest(ea, t1) + {here}"
            met = met.select("query_id", F.col("dst").alias("n"), F.expr(f"least({arrive}, t2 + c2)" if relaxed else arrive).alias("a"), F.col("v").alias("p"), "t_d")
            new = met.where("a <= t_d").groupBy("query_id", "n", "t_d").agg(F.min("a").alias("ea"), F.min_by("p", F.struct("a", "p")).alias("pred")).withColumnRenamed("n", "v")
            old = best.select("query_id", "v", F.col("ea").alias("was"))
            frontier = self.rounds.keep(new.join(old, ["query_id", "v"], "left").where(f"was IS NULL OR ea < was - {EPS}").select("query_id", "v", "ea", "pred", "t_d"), f"ea-new-{k}")
            if frontier.isEmpty():
                return best.select("query_id", "v", "ea", "pred")
            rest = best.join(frontier.select("query_id", "v"), ["query_id", "v"], "left_anti")
            best = self.rounds.keep(rest.unionByName(frontier), f"ea-{k}")

    def latest(self, within: DataFrame | None = None) -> DataFrame:
        """query_id, v, ld, succ. within: the only vertices (v) whose edges count."""
        start = self.queries.select("query_id", F.col("dst").alias("v"), F.col("t_d").alias("ld"), F.lit(pwl.START).cast("long").alias("succ"), "t_s1")
        best = self.rounds.keep(start, "ld-0")
        frontier, k = best, 0
        whole = self.once if within is None else self.rounds.keep(among(self.once, within), "once-within")
        while True:
            k += 1
            at = frontier
            if self.stay is not None:
                at = at.join(self.stay, "v", "left").withColumn("ld", F.col("ld") - F.when(F.col("succ") == pwl.START, 0.0).otherwise(F.coalesce("t_min", F.lit(0.0))))
            met = at.join(whole.withColumnRenamed("dst", "v"), "v").where("t1 + c1 <= ld OR t2 + c2 <= ld")
            leave = "CASE WHEN t2 + c2 <= ld THEN t2 ELSE t1 + (t2 - t1) * (ld - t1 - c1) / (t2 + c2 - t1 - c1) END"
            met = met.select("query_id", F.col("src").alias("n"), F.expr(leave).alias("d"), F.col("v").alias("s"), "t_s1")
            new = met.where("d >= t_s1").groupBy("query_id", "n", "t_s1").agg(F.max("d").alias("ld"), F.min_by("s", F.struct(-F.col("d"), "s")).alias("succ")).withColumnRenamed("n", "v")
            old = best.select("query_id", "v", F.col("ld").alias("was"))
            frontier = self.rounds.keep(new.join(old, ["query_id", "v"], "left").where(f"was IS NULL OR ld > was + {EPS}").select("query_id", "v", "ld", "succ", "t_s1"), f"ld-new-{k}")
            if frontier.isEmpty():
                return best.select("query_id", "v", "ld", "succ")
            rest = best.join(frontier.select("query_id", "v"), ["query_id", "v"], "left_anti")
            best = self.rounds.keep(rest.unionByName(frontier), f"ld-{k}")

    def active(self, mode: str = "relaxed") -> DataFrame:
        """query_id, v, ea, ld. loose: every vertex for the whole query; tight: where nobody overtakes; relaxed: always sound."""
        if mode not in self.known:
            self.known[mode] = self._active(mode)
        return self.known[mode]

    def _active(self, mode: str) -> DataFrame:
        if mode == "loose":
            v = self.pieces.select(F.col("src").alias("v")).unionByName(self.pieces.select(F.col("dst").alias("v"))).distinct()
            return v.crossJoin(broadcast_if_small(self.queries.select("query_id", F.col("t_s1").alias("ea"), F.col("t_d").alias("ld"))))
        ea = self.earliest(mode == "relaxed").select("query_id", "v", "ea")
        # a way that leaves an active vertex in its window meets only vertices that the earliest arrivals reach
        reached = ea if mode == "relaxed" else None
        return self.rounds.keep(ea.join(self.latest(reached).select("query_id", "v", "ld"), ["query_id", "v"]).where("ea <= ld"), "active")


def _merge_group(table: pa.Table) -> pa.Table:
    rows = table.to_pylist()
    end = rows[0]["end"]
    segs = [pwl.Segment(r["lo"], r["hi"], r["c_lo"], r["c_hi"], r["kind"], r["anchor"], r["pred"], r["dep_lo"], r["dep_hi"], r["changed"]) for r in rows]
    low = pwl.envelope(segs, EPS)
    if end is not None:
        low = pwl.falling(low, end, EPS)
    cols = list(zip(*low)) if low else [[]] * len(SEGMENT)
    n = len(low)
    kinds = [pa.float64(), pa.float64(), pa.float64(), pa.float64(), pa.int32(), pa.float64(), pa.int64(), pa.float64(), pa.float64(), pa.bool_()]
    return pa.table(
        [pa.array([rows[0]["query_id"]] * n, pa.int64()), pa.array([rows[0]["v"]] * n, pa.int64()), *(pa.array(c, k) for c, k in zip(cols, kinds))],
        names=["query_id", "v", *SEGMENT],
    )


def merge_groups(labels: DataFrame, ends: DataFrame) -> DataFrame:
    """The envelope of every (query, vertex), closed for waiting where ends (query_id, v, end) names how long one may wait."""
    tagged = labels.join(ends, ["query_id", "v"], "left")
    return tagged.groupBy("query_id", "v").applyInArrow(_merge_group, ddl(LABELS))


def extend(picked: DataFrame, pieces: DataFrame, stays: DataFrame, windows: DataFrame, bucket: int = BUCKET) -> DataFrame:
    """What picked segments (LABELS columns; pred START and v the source for the virtual departure) bring to the heads."""
    lo, hi = windows
    s = picked.join(stays, "v", "left").withColumn("stay", F.when(F.col("virtual"), 0.0).otherwise(F.coalesce("t_min", F.lit(0.0))))
    s = s.join(lo, ["query_id", "v"])  # the tail's window
    s = s.select("query_id", "v", "virtual", "lo", "hi", "c_lo", "c_hi", "stay", F.expr("greatest(lo + stay, ea)").alias("d1"), F.expr("least(hi + stay, ld)").alias("d2")).where("d1 <= d2")
    first, last = F.floor(F.col("d1") / bucket).cast("int"), F.floor(F.col("d2") / bucket).cast("int")
    s = s.withColumn("b1", first).withColumn("bucket", F.explode(F.sequence(first, last)))
    met = s.join(pieces.withColumnRenamed("src", "v"), ["v", "bucket"]).where("t1 <= d2 AND t2 >= d1")
    # a segment and a piece may meet in several buckets; the first of them speaks for the pair
    met = met.where(f"bucket = greatest(b1, cast(floor(t1 / {bucket}) AS int))")
    met = met.withColumn("l", F.expr("greatest(d1, t1)")).withColumn("r", F.expr("least(d2, t2)"))
    met = met.withColumn("wl", F.expr(_line("l", "t1", "t2", "c1", "c2"))).withColumn("wr", F.expr(_line("r", "t1", "t2", "c1", "c2")))
    met = met.withColumn("cl", F.expr(_line("l - stay", "lo", "hi", "c_lo", "c_hi") + " + wl")).withColumn("cr", F.expr(_line("r - stay", "lo", "hi", "c_lo", "c_hi") + " + wr"))
    met = met.withColumn("al", F.expr("l + wl")).withColumn("ar", F.expr("r + wr"))
    point = "al = ar AND cl <= cr"
    pick = lambda straight, back: F.expr(f"CASE WHEN al < ar THEN {straight} WHEN al > ar THEN {back} WHEN {point} THEN {'l' if straight in ('l', 'r') else 'cl' if straight in ('cl', 'cr') else 'al'} ELSE {'r' if straight in ('l', 'r') else 'cr' if straight in ('cl', 'cr') else 'ar'} END")
    out = met.select(
        "query_id", F.col("dst").alias("n"), F.expr("least(al, ar)").alias("lo"), F.expr("greatest(al, ar)").alias("hi"),
        pick("cl", "cr").alias("c_lo"), pick("cr", "cl").alias("c_hi"),
        F.when(F.col("virtual"), F.lit(pwl.START)).otherwise(F.col("v")).cast("long").alias("pred"),
        pick("l", "r").alias("dep_lo"), pick("r", "l").alias("dep_hi"),
    ).withColumnRenamed("n", "v")
    out = out.join(hi, ["query_id", "v"]).where("lo <= until AND hi >= ea")
    a, b = "greatest(lo, ea)", "least(hi, until)"
    return out.select(
        "query_id", "v", F.expr(a).alias("lo"), F.expr(b).alias("hi"),
        F.expr(_line(a, "lo", "hi", "c_lo", "c_hi")).alias("c_lo"), F.expr(_line(b, "lo", "hi", "c_lo", "c_hi")).alias("c_hi"),
        F.lit(pwl.DRIVE).alias("kind"), F.lit(None).cast("double").alias("anchor"), "pred",
        F.expr(_line(a, "lo", "hi", "dep_lo", "dep_hi")).alias("dep_lo"), F.expr(_line(b, "lo", "hi", "dep_lo", "dep_hi")).alias("dep_hi"),
        F.lit(True).alias("changed"),
    )


class Solver:
    """State of one batch: pieces, windows, labels; step() is a round. windows: a mode, or Windows that solvers of one batch share."""

    def __init__(self, edges, points, parking, queries, windows="relaxed", bucket=BUCKET):
        spark = edges.sparkSession
        self.rounds, self.queries, self.bucket, self.k, self.effort = Rounds(spark, "labels"), queries, bucket, 0, []
        w = windows if isinstance(windows, Windows) else Windows(edges, points, queries, bucket=bucket)
        self.windows = w.active("relaxed" if windows is w else windows)
        stays = parking.select("v", F.col("t_min").cast("double").alias("t_min"))
        self.stays = broadcast_if_small(stays)
        active = self.windows.join(queries.select("query_id", F.col("dst").alias("_dst")), "query_id").join(stays, "v", "left")
        active = self.rounds.keep(active.select("query_id", "v", "ea", "ld", F.expr("CASE WHEN v = _dst THEN ld ELSE ld - coalesce(t_min, 0) END").alias("until"), F.col("t_min").isNotNull().alias("parks")), "active")
        self.tail = active.select("query_id", "v", "ea", "ld")
        self.head = active.select("query_id", "v", "ea", "until")
        self.ends = active.where("parks").select("query_id", "v", F.col("until").alias("end"))
        self.pieces = self.rounds.keep(among(w.pieces, active).select(*w.pieces.columns), "pieces")
        self.labels = spark.createDataFrame([], LABELS)
        start = queries.join(active.select("query_id", F.col("v").alias("src"), "ld"), ["query_id", "src"])
        free = start.select(
            "query_id", F.col("src").alias("v"), F.col("t_s1").alias("lo"), F.expr("least(t_s2, ld)").alias("hi"),
            F.lit(0.0).alias("c_lo"), F.lit(0.0).alias("c_hi"), F.lit(True).alias("virtual"),
        ).where("lo <= hi")
        # the virtual departure may be earlier than any arrival at the source, so the query's own window bounds it
        tail = queries.select("query_id", F.col("src").alias("v"), F.col("t_s1").alias("ea"), F.col("t_d").alias("ld"))
        self.merge(extend(free, self.pieces, self.stays, (tail, self.head), bucket))

    def merge(self, candidates: DataFrame) -> None:
        self.k += 1
        candidates = self.rounds.keep(candidates, f"candidates-{self.k}")
        touched = candidates.select("query_id", "v").distinct()
        same = self.labels.join(touched, ["query_id", "v"], "left_anti")
        hit = self.labels.join(touched, ["query_id", "v"], "left_semi").unionByName(candidates)
        self.labels = self.rounds.keep(same.unionByName(merge_groups(hit, self.ends)), f"labels-{self.k}")
        if self.k > 1:
            self.rounds.drop(f"labels-{self.k - 1}")
            self.rounds.drop(f"candidates-{self.k - 1}")

    def best(self) -> DataFrame:
        """query_id, best: the least cost at the destination so far."""
        at = self.labels.join(self.queries.select("query_id", F.col("dst").alias("v")), ["query_id", "v"])
        return at.groupBy("query_id").agg(F.min(F.least("c_lo", "c_hi")).alias("best"))

    def open_rows(self, until: str) -> DataFrame:
        rows = self.labels.where("changed").join(self.queries.select("query_id", "dst"), "query_id")
        if until == "min":
            rows = rows.where("v <> dst").join(self.best(), "query_id", "left").where("best IS NULL OR least(c_lo, c_hi) < best").drop("best")
        return rows.drop("dst")

    def relax(self, picked: DataFrame, kept_open: DataFrame) -> None:
        """Drives picked along all edges; kept_open rows stay changed, all other rows are settled."""
        settled = self.labels.where("NOT changed").unionByName(self.labels.where("changed").withColumn("changed", F.lit(False)))
        if kept_open is not None:
            settled = self.labels.where("NOT changed").unionByName(kept_open)
        self.labels = settled
        self.merge(extend(picked.withColumn("virtual", F.lit(False)), self.pieces, self.stays, (self.tail, self.head), self.bucket))

    def finish(self) -> DataFrame:
        return self.labels


def solve_whole(edges, points, parking, queries, *, until="min", order="all", delta=None, windows="relaxed", max_rounds=10_000):
    """Labels of the batch (LABELS). order: all changed segments, or those within delta of the least open cost (bucket)."""
    s = Solver(edges, points, parking, queries, windows)
    delta = float(delta if delta is not None else 8 * 52)
    for _ in range(max_rounds):
        rows = s.open_rows(until)
        if order == "bucket":
            low = rows.groupBy("query_id").agg(F.min(F.least("c_lo", "c_hi")).alias("low"))
            rows = rows.join(low, "query_id")
            now, later = rows.where(f"least(c_lo, c_hi) <= low + {delta}").drop("low"), rows.where(f"least(c_lo, c_hi) > low + {delta}").drop("low")
        else:
            now, later = rows, None
        if now.isEmpty():
            break
        if later is not None:
            dropped = s.labels.where("changed").join(rows.select("query_id", "v", "lo", "hi", "pred", "c_lo"), ["query_id", "v", "lo", "hi", "pred", "c_lo"], "left_anti")
            done = now.unionByName(dropped.select(*now.columns)).withColumn("changed", F.lit(False))
            s.relax(now, later.unionByName(done))
        else:
            s.relax(now, None)
    return s.finish()


def solve_banded(edges, points, parking, queries, *, band=None, windows="relaxed", max_rounds=100_000):
    """Labels of the batch, final band by band. band: seconds; None: each vertex's own lookahead."""
    s = Solver(edges, points, parking, queries, windows)
    lo, hi = _span(queries)
    progress = s.head.select("query_id", "v", F.col("ea").alias("tau"), "until")
    edge = lo
    for _ in range(max_rounds):
        if band is not None:
            edge = min(edge + band, hi)
            bound = s.head.select("query_id", "v", F.lit(edge).alias("upto"))
        else:
            progress = s.rounds.keep(advance(progress, s.pieces, s.stays), f"progress-{s.k}")
            bound = progress.select("query_id", "v", F.col("tau").alias("upto"))
        while True:
            rows = s.labels.where("changed").join(bound, ["query_id", "v"])
            # a part that starts at the bound belongs to the next band, which starts there
            now = rows.where("lo < upto OR hi <= upto")
            if now.isEmpty():
                break
            cut = _line("upto", "lo", "hi", "c_lo", "c_hi")
            dep = _line("upto", "lo", "hi", "dep_lo", "dep_hi")
            inside = now.withColumn("c_hi", F.expr(f"CASE WHEN hi > upto THEN {cut} ELSE c_hi END")).withColumn("dep_hi", F.expr(f"CASE WHEN hi > upto THEN {dep} ELSE dep_hi END")).withColumn("hi", F.expr("least(hi, upto)"))
            beyond = now.where("hi > upto").withColumn("c_lo", F.expr(cut)).withColumn("dep_lo", F.expr(dep)).withColumn("lo", F.col("upto"))
            later = rows.where("NOT (lo < upto OR hi <= upto)").unionByName(beyond).drop("upto")
            inside = inside.drop("upto")
            s.relax(inside.select(*s.labels.columns), later.select(*s.labels.columns).unionByName(inside.withColumn("changed", F.lit(False)).select(*s.labels.columns)))
        if s.labels.where("changed").isEmpty() or (band is not None and edge >= hi):
            break
    return s.finish()


def advance(progress: DataFrame, pieces: DataFrame, stays: DataFrame) -> DataFrame:
    """query_id, v, tau, until: every vertex final up to the least arrival that an unfinished in-neighbour can still cause."""
    unfinished = progress.where("tau < until").join(stays, "v", "left").withColumn("leave", F.col("tau") + F.coalesce("t_min", F.lit(0.0)))
    met = unfinished.select("query_id", F.col("v").alias("src"), "leave").join(pieces, "src").where("t2 >= leave")
    here = "greatest(leave, t1) + " + _line("greatest(leave, t1)", "t1", "t2", "c1", "c2")
    least = met.groupBy("query_id", F.col("dst").alias("v")).agg(F.min(F.expr(f"least({here}, t2 + c2)")).alias("a"))
    moved = progress.join(least, ["query_id", "v"], "left")
    return moved.select("query_id", "v", F.expr("greatest(tau, least(until, coalesce(a, until)))").alias("tau"), "until")


def answer(labels: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, on_road, arrive, feasible; nulls where there is no way."""
    at = labels.join(queries.select("query_id", F.col("dst").alias("v")), ["query_id", "v"])
    ends = at.select("query_id", F.explode(F.array(F.struct(F.col("c_lo").alias("c"), F.col("lo").alias("t")), F.struct(F.col("c_hi").alias("c"), F.col("hi").alias("t")))).alias("x"))
    best = ends.groupBy("query_id").agg(F.min("x.c").alias("on_road"), F.min_by("x.t", F.struct(F.round("x.c", 6), "x.t")).alias("arrive"))
    trivial = (F.col("src") == F.col("dst")) & (F.col("t_s1") <= F.least("t_s2", "t_d"))
    return queries.join(best, "query_id", "left").select(
        "query_id", F.when(trivial, 0.0).otherwise(F.col("on_road")).alias("on_road"), F.when(trivial, F.col("t_s1")).otherwise(F.col("arrive")).alias("arrive"),
        (trivial | F.col("on_road").isNotNull()).alias("feasible"),
    )


def arrival_profile(labels: DataFrame, v: int) -> DataFrame:
    """query_id, t, cost: the turning points of a vertex's label."""
    ends = labels.where(F.col("v") == v).select("query_id", F.explode(F.array(F.struct(F.col("lo").alias("t"), F.col("c_lo").alias("cost")), F.struct(F.col("hi").alias("t"), F.col("c_hi").alias("cost")))).alias("x"))
    return ends.select("query_id", "x.t", "x.cost").distinct()


def label_at(labels: DataFrame, probes: DataFrame) -> DataFrame:
    """probes (query_id, v, t) and cost: the least segment that holds t."""
    met = labels.join(probes, ["query_id", "v"]).where("lo <= t AND t <= hi")
    return met.groupBy("query_id", "v", "t").agg(F.min(F.expr(_line("t", "lo", "hi", "c_lo", "c_hi"))).alias("cost"))


def label_size(labels: DataFrame) -> DataFrame:
    """query_id, turning_points (mean per vertex), most, vertices."""
    per = labels.groupBy("query_id", "v").agg((F.count("*") + 1).alias("n"))
    return per.groupBy("query_id").agg(F.avg("n").alias("turning_points"), F.max("n").alias("most"), F.count("*").alias("vertices"))


def retrieve(labels: DataFrame, parking: DataFrame, queries: DataFrame, arrive: DataFrame | None = None, limit: int = 1_000_000) -> DataFrame:
    """SCHEDULE rows: each query's labels are decoded backwards in one task. arrive: query_id, at, for chosen arrivals.

    Labels of one query fit a task; all of a batch need not.
    """
    stays = labels.select("v").distinct().join(parking.select("v", F.col("t_min").cast("double").alias("t_min")), "v")
    rows = labels.join(broadcast_if_small(stays), "v", "left").join(queries, "query_id")
    rows = rows.join(arrive, "query_id", "left") if arrive is not None else rows.withColumn("at", F.lit(None).cast("double"))

    def decode(table: pa.Table) -> pa.Table:
        from collections import defaultdict

        from .local import Network, Query, Search
        from .local import retrieve as back

        found = table.to_pylist()
        r0 = found[0]
        s = object.__new__(Search)
        s.q = Query(*(r0[c] for c in ("query_id", "src", "dst", "t_s1", "t_s2", "t_d")))
        s.net = Network([], {}, {r["v"]: r["t_min"] for r in found if r["t_min"] is not None})
        s.labels, s.rule = defaultdict(list), "strict"
        for r in found:
            s.labels[r["v"]].append(pwl.Segment(r["lo"], r["hi"], r["c_lo"], r["c_hi"], r["kind"], r["anchor"], r["pred"], r["dep_lo"], r["dep_hi"]))
        stops = back(s, r0["at"])
        cols = [[float(x[k]) if k > 1 else x[k] for x in stops] for k in range(6)]
        kinds = [pa.int32(), pa.int64(), *[pa.float64()] * 4]
        return pa.table([pa.array([r0["query_id"]] * len(stops), pa.int64()), *(pa.array(c, k) for c, k in zip(cols, kinds))], names=SCHEDULE.fieldNames())

    return rows.groupBy("query_id").applyInArrow(decode, ddl(SCHEDULE))


def audit(schedule: DataFrame, edges: DataFrame, points: DataFrame, parking: DataFrame, queries: DataFrame, eps: float = 1e-5, bucket: int = BUCKET) -> DataFrame:
    """query_id, hops, on_road, violations: every hop priced anew, stays, deadline, departure window and continuity checked."""
    from pyspark.sql.window import Window

    lo, hi = _span(queries)
    w = Window.partitionBy("query_id").orderBy("step")
    hop = schedule.withColumn("next_v", F.lead("v").over(w)).withColumn("next_arrive", F.lead("arrive").over(w)).withColumn("steps", F.max("step").over(Window.partitionBy("query_id")))
    priced = hop.where("next_v IS NOT NULL").withColumn("bucket", F.floor(F.col("depart") / bucket).cast("int")).withColumnRenamed("v", "src")
    live = live_pieces(edges, points, lo, hi, bucket).withColumnRenamed("dst", "next_v")
    priced = priced.join(live, ["src", "next_v", "bucket"]).where(f"t1 <= depart + {eps} AND depart <= t2 + {eps}")
    cost = priced.groupBy("query_id", "step").agg(F.min(F.expr(f"abs({_line('depart', 't1', 't2', 'c1', 'c2')} - drive_to_next)")).alias("off"))
    told = hop.join(cost, ["query_id", "step"], "left").join(parking.select("v", F.col("t_min").cast("double").alias("t_min")), "v", "left").join(queries, "query_id")
    inner = "step > 0 AND step < steps"
    bad = (
        f"CASE WHEN next_v IS NOT NULL AND coalesce(off, 1e9) > {eps} THEN 1 ELSE 0 END"
        f" + CASE WHEN next_v IS NOT NULL AND abs(depart + drive_to_next - next_arrive) > {eps} THEN 1 ELSE 0 END"
        f" + CASE WHEN {inner} AND t_min IS NULL AND abs(wait) > {eps} THEN 1 ELSE 0 END"
        f" + CASE WHEN {inner} AND wait < t_min - {eps} THEN 1 ELSE 0 END"
        f" + CASE WHEN step = 0 AND (v <> src OR depart < t_s1 - {eps} OR depart > t_s2 + {eps}) THEN 1 ELSE 0 END"
        f" + CASE WHEN step = steps AND (v <> dst OR arrive > t_d + {eps}) THEN 1 ELSE 0 END"
    )
    return told.groupBy("query_id").agg(F.max("step").alias("hops"), F.sum("drive_to_next").alias("on_road"), F.sum(F.expr(bad)).cast("long").alias("violations"))
