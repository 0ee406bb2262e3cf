"""Catalogue, second part: relational baselines and routes, measures over exact comparisons, scenarios, the SQL surface, streams' batch twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import metrics, sqlapi
from .operators import baselines, rounds, ticks
from .plans.batch import choose
from .plans.storage import Rounds
from .queries import _BASE, _C, _FLAT, _GRID, _LANES, _LATEST, _PIECES, _POINTS, _PROBE, PARKING, T1, T2, TD, _answer_sql, _label_sql, _lane, _probes, _states, _tick_answer, _tick_labels, _tick_query  # noqa: F401
from .sources import graphs
from .sources.tables import load
from .streaming import profiles

#: Overlapping bands of cost.
BANDS = [("cheap", 5, 30), ("middle", 25, 60), ("dear", 55, 100)]


def _moves(points: DataFrame) -> DataFrame:
    return graphs.ticks(points, T1, TD)


# routes and baselines


def tick_schedule_lane(spark, d):
    """Per destination: the cost and arrival of the decoded route, and how many of its legs break a rule."""
    edges, points = _lane(spark, d)
    parking = graphs.vertices(edges).where(PARKING["some"]).select("v", F.lit(20).cast("long").alias("t_min"))
    moves, q = _moves(points), _tick_query(spark, edges)
    labels = ticks.solve_ticks(edges, moves, parking, q)
    ends = _tick_answer(labels).select(F.lit(1).cast("long").alias("query_id"), "dst", F.col("arrive").alias("t"), F.col("on_road").alias("cost"))
    route = ticks.retrieve_ticks(labels, edges, moves, parking, q, ends).join(parking, "v", "left")
    w = Window.partitionBy("dst").orderBy(F.desc("step"))
    legs = route.withColumn("prev", F.lag("v").over(w)).withColumn("left_prev", F.lag("depart").over(w)).withColumn("last", F.max("step").over(Window.partitionBy("dst")))
    priced = edges.join(moves, "profile_id").select(F.col("src").alias("prev"), F.col("dst").alias("v"), F.col("t").alias("left_prev"), F.col("w").alias("true"))
    legs = legs.join(priced, ["prev", "v", "left_prev"], "left")
    wait = F.col("depart") - F.col("arrive")
    bad = (
        F.when(F.col("prev").isNotNull() & ((F.coalesce("true", F.lit(-1)) != F.col("w")) | (F.col("left_prev") + F.col("w") != F.col("arrive"))), 1).otherwise(0)
        + F.when((F.col("step") > 0) & (F.col("step") < F.col("last")) & F.when(F.col("t_min").isNull(), wait != 0).otherwise(wait < F.col("t_min")), 1).otherwise(0)
        + F.when((F.col("step") == F.col("last")) & ~F.col("depart").between(T1, T2), 1).otherwise(0)
    )
    return legs.groupBy("dst").agg(F.sum("w").alias("on_road"), F.max(F.when(F.col("step") == 0, F.col("arrive"))).alias("arrive"), F.sum(bad).cast("long").alias("violations"))


def _b1(spark, d, metric):
    edges, points = _lane(spark, d)
    return baselines.shortest_path(edges, points, _moves(points), _tick_query(spark, edges), metric).select(F.col("v").alias("dst"), "depart", "arrive", "on_road")


def tick_shortest_hops(spark, d):
    return _b1(spark, d, "hops")


def tick_shortest_free_flow(spark, d):
    return _b1(spark, d, "free_flow")


def tick_earliest_path(spark, d):
    edges, points = _lane(spark, d)
    return baselines.earliest_path(edges, _moves(points), _tick_query(spark, edges)).select(F.col("v").alias("dst"), "arrive", "on_road")


def tick_latest_path(spark, d):
    """The latest departure towards every vertex, each a query of its own."""
    edges, points = _lane(spark, d)
    ends = edges.select(F.col("dst").alias("query_id")).distinct()
    q = ends.crossJoin(F.broadcast(_tick_query(spark, edges).drop("query_id"))).withColumn("dst", F.col("query_id")).where("src <> dst")  # one row on the right
    return baselines.latest_path(edges, _moves(points), q).select("dst", "depart", "arrive", "on_road")


def tick_fastest_fixed(spark, d):
    return _tick_answer(_tick_labels(spark, d, PARKING["none"], 0, T1))


def tick_best_departure(spark, d):
    """Without a stop, the departure is the arrival less the driving."""
    return _tick_answer(_tick_labels(spark, d, PARKING["none"])).select("dst", (F.col("arrive") - F.col("on_road")).alias("depart"), "arrive")


def fastest_twin(spark, d):
    """arrive, cost at the last vertex for each instant of the last minute, from backward walks that start at that instant."""
    edges, points = _lane(spark, d)
    q = edges.agg(F.min("src").alias("src"), F.max("dst").alias("dst")).select("src", "dst", F.explode(F.sequence(F.lit(TD - 60).cast("long"), F.lit(TD).cast("long"))).alias("query_id"))
    q = q.select("query_id", "src", "dst", F.col("query_id").alias("t_s1"), F.col("query_id").alias("t_d"))
    states = ticks.latest_ticks(edges, _moves(points), q, states=True)
    left = states.join(q.select("query_id", F.col("src").alias("v")), ["query_id", "v"]).where(F.col("t").between(T1, T2))
    return left.groupBy(F.col("query_id").alias("arrive")).agg((F.first("query_id") - F.max("t")).alias("cost"))


def static_distances_lane(spark, d):
    """Static costs, which the choice of the physical route sends to the scalar rounds."""
    edges, points = _lane(spark, d)
    flat = points.groupBy("profile_id").agg(F.min("c").alias("c")).select("profile_id", F.lit(0).cast("long").alias("t"), "c")
    q = _tick_query(spark, edges)
    if choose(edges, flat, graphs.vertices(edges).limit(0), q) != "scalar":
        raise ValueError("static costs need no search over instants")
    return baselines.static_distances(baselines.static_costs(edges, flat, "free_flow"), q).select("v", "dist")


# scenarios


def tick_commuter(spark, d):
    """Waiting is allowed at the start only."""
    edges, points = _lane(spark, d)
    q = _tick_query(spark, edges)
    return _tick_answer(ticks.solve_ticks(edges, _moves(points), graphs.commuter(graphs.vertices(edges), q), q))


def tour_chain_stay(spark, d):
    """Every stop in turn, with a visit at each: arrival of the earliest tour, stop by stop, at flat costs."""
    stops = load(spark, d, "nation").select(F.col("n_nationkey").cast("long").alias("v"), F.col("n_nationkey").cast("long").alias("profile_id"))
    edges = graphs.chain_graph(stops, "v")
    visits = graphs.truck(graphs.vertices(edges), 15)
    costs = edges.select("profile_id", (F.lit(5) + F.col("profile_id") % 7).cast("long").alias("c"))
    t = costs.select("profile_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(900).cast("long"))).alias("t"), F.col("c").alias("w"))
    q = spark.sql("SELECT 1L AS query_id, 0L AS src, 0L AS t_s1, 0L AS t_s2, 900L AS t_d")
    labels = ticks.solve_ticks(edges, t, visits, q)
    return labels.groupBy("v").agg(F.min("t").alias("arrive"), F.min("cost").alias("on_road"))


def unreached_by_deadline(spark, d):
    """Vertices of the lane graph that no trip from the first one reaches by a deadline 60 s after the start."""
    edges, points = _lane(spark, d)
    ea = baselines.earliest_path(edges, _moves(points), _tick_query(spark, edges)).where(F.col("arrive") <= T1 + 60)
    return graphs.vertices(edges).join(ea, "v", "left_anti").select("v")


# measures, over a comparison whose costs are exact


def _tick_comparison(spark: SparkSession, d: str) -> DataFrame:
    """workload, cell, query_id (the destination), method, on_road, feasible; written once a call."""
    kept = Rounds(spark, "compared")
    lane = tuple(kept.keep(df, name) for df, name in zip(_lane(spark, d), ("edges", "points")))
    edges, points = lane
    moves, q = _moves(points), _tick_query(spark, edges)
    found = {
        "lds": _tick_answer(_tick_labels(spark, d, PARKING["some"], lane=lane)), "fastest": _tick_answer(_tick_labels(spark, d, PARKING["none"], lane=lane)),
        "earliest": baselines.earliest_path(edges, moves, q).where("on_road > 0").withColumnRenamed("v", "dst"),
        "shortest": baselines.shortest_path(edges, points, moves, q).withColumnRenamed("v", "dst"),
    }
    out, ends = None, edges.select("dst").where(F.col("dst") != q.first()["src"]).distinct()
    for method, rows in found.items():
        rows = ends.join(rows.select("dst", F.col("on_road").cast("double").alias("on_road")), "dst", "left")
        rows = rows.select(F.lit("tick").alias("workload"), F.concat(F.lit("parity="), F.col("dst") % 2).alias("cell"), F.col("dst").alias("query_id"), F.lit(method).alias("method"), "on_road", F.col("on_road").isNotNull().alias("feasible"))
        out = rows if out is None else out.unionByName(rows)
    return kept.keep(out, "rows")


def tick_comparison(spark, d):
    return _tick_comparison(spark, d)


def tick_mean_on_road(spark, d):
    return metrics.mean_on_road(_tick_comparison(spark, d)).select("workload", "cell", "lds", "fastest", "earliest", "shortest")


def tick_saving(spark, d):
    c = _tick_comparison(spark, d)
    out = None
    for base in ("fastest", "earliest", "shortest"):
        rows = metrics.saving(c, base).select(F.lit(base).alias("base"), "cell", F.round("saving", 9).alias("saving"))
        out = rows if out is None else out.unionByName(rows)
    return out


def tick_saving_cube(spark, d):
    return metrics.saving_cube(_tick_comparison(spark, d))


def tick_feasible_share(spark, d):
    return metrics.feasible_share(_tick_comparison(spark, d)).select("cell", "method", F.round("share", 9).alias("share"))


def tick_quartiles(spark, d):
    return metrics.percentiles(_tick_comparison(spark, d)).select("method", *[F.col("quartiles")[k].alias(f"q{k + 1}") for k in range(3)])


def tick_ranking(spark, d):
    """Per cell, on how many destinations least driving is no worse than each other method."""
    wide = _tick_comparison(spark, d).groupBy("cell", "query_id").pivot("method", ["lds", "fastest", "earliest", "shortest"]).agg(F.first("on_road"))
    held = [F.count_if(F.col("lds") <= F.col(m)).alias(f"over_{m}") for m in ("fastest", "earliest", "shortest")]
    return wide.groupBy("cell").agg(F.count("lds").alias("n"), *held)


def tick_gap(spark, d):
    """Optimality gap of the routes decoded from the labels against the labels themselves."""
    told = tick_schedule_lane(spark, d).select(F.col("dst").alias("query_id"), "on_road")
    true = _tick_answer(_tick_labels(spark, d, PARKING["some"], 20)).select(F.col("dst").alias("query_id"), "on_road")
    return metrics.gap(told, true).select("query_id", F.col("gap").cast("double").alias("gap"))


def profile_sizes(spark, d):
    """Rows of graph, profiles and pieces, and the bytes per written row being more than none."""
    edges, points = _lane(spark, d)
    r, out = Rounds(spark, "sizes"), None
    for name, df in (("edges", edges), ("points", points), ("pieces", graphs.pieces(points))):
        kept = r.keep(df, name)
        size, files = metrics.sizes(spark, f"{r.root}/{name}")
        rows = kept.agg(F.lit(name).alias("name"), F.count("*").alias("rows"), F.lit(size > 0 and files > 0).alias("written"))
        out = rows if out is None else out.unionByName(rows)
    return out


def lower_bound_bands(spark, d):
    """J: how often the least in-weight fits between the earliest arrival and the deadline of each vertex, at least."""
    edges, points = _lane(spark, d)
    least = points.groupBy("profile_id").agg(F.min("c").alias("least"))
    into = edges.join(least, "profile_id").groupBy(F.col("dst").alias("v")).agg(F.min("least").alias("step"))
    ea = baselines.earliest_path(edges, _moves(points), _tick_query(spark, edges))
    return ea.join(into, "v").select("v", F.expr(f"cast(({TD} - arrive) div step AS bigint)").alias("bands"))


# the SQL surface


def _viewed(spark, d):
    edges, points = _lane(spark, d)
    sqlapi.create_views(edges, points, graphs.parking_share(graphs.vertices(edges), 10))
    return edges, points


def packed_cost_at(spark, d):
    _viewed(spark, d)
    _, probes = _probes(spark, d)
    probes.createOrReplaceTempView("td_probes")
    return spark.sql("SELECT p.profile_id, p.t, td_cost(f.pts, p.t) AS c FROM td_probes p JOIN td_profiles f ON f.profile_id = p.profile_id")


def packed_round_trip(spark, d):
    return sqlapi.unpack_profile(sqlapi.pack_profile(graphs.lane_points(spark, d)))


def packed_summary(spark, d):
    """Array functions over packed profiles: points, steepest rise, sum of the cheapest three, first and last cost."""
    p = sqlapi.pack_profile(graphs.lane_points(spark, d))
    return p.select(
        "profile_id", F.size("pts").cast("long").alias("n"),
        F.expr("aggregate(zip_with(slice(pts, 1, size(pts) - 1), slice(pts, 2, size(pts) - 1), (a, b) -> b.c - a.c), 0L, (x, y) -> greatest(x, y))").alias("rise"),
        F.expr("aggregate(slice(array_sort(transform(pts, p -> p.c)), 1, 3), 0L, (x, y) -> x + y)").alias("cheap3"),
        F.expr("element_at(pts, 1).c").alias("first_c"), F.expr("element_at(pts, -1).c").alias("last_c"),
        F.expr("cast(size(filter(pts, p -> p.c > 52)) AS bigint)").alias("dear"),
    )


def time_bucket_pieces(spark, d):
    _, points = _viewed(spark, d)
    graphs.pieces(points).createOrReplaceTempView("td_pieces")
    return spark.sql("SELECT p.profile_id, b.bucket, count(*) AS n FROM td_pieces p, LATERAL time_buckets(p.t1, p.t2, 900) b GROUP BY p.profile_id, b.bucket")


def decoded_route(spark, d):
    """The legs of every user's route, written as one text each: an event is a stop that takes its cost."""
    sqlapi.register(spark)
    at = F.unix_timestamp("ts")
    leg = F.format_string("%d: %d-%d", F.col("event_id"), at, at + profiles.cost())
    legs = load(spark, d, "events").groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", leg.alias("leg")))).alias("legs"))
    legs.select(F.array_join(F.transform("legs", lambda x: x["leg"]), ", ").alias("route")).createOrReplaceTempView("td_routes")
    return spark.sql("SELECT r.* FROM td_routes x, LATERAL decode_route(x.route) r")


def cheapest_points_lateral(spark, d):
    _viewed(spark, d)
    return sqlapi.cheapest_points(spark)


def walk_counts(spark, d):
    edges, _ = _viewed(spark, d)
    return sqlapi.walks(spark, edges.agg(F.min("src")).first()[0], 6)


def dominated_points(spark, d):
    return sqlapi.dominated(graphs.lane_points(spark, d))


def cost_band_counts(spark, d):
    return sqlapi.cost_bands(graphs.lane_points(spark, d), BANDS)


def cost_rollup(spark, d):
    """Points by source nation and hour, with subtotals; groups of more than one cost only."""
    p = graphs.lane_points(spark, d).select(F.expr("profile_id div 25").alias("a"), F.expr("t div 3600").alias("hour"), "c")
    return p.rollup("a", "hour").agg(F.grouping_id().alias("level"), F.count("*").alias("n"), F.count_distinct("c").alias("kinds"), F.count_if(F.col("c") > 52).alias("dear")).where("kinds > 1")


def cost_grouping_sets(spark, d):
    p = graphs.lane_points(spark, d).select(F.expr("profile_id div 25").alias("a"), F.expr("profile_id % 25").alias("b"), "c")
    return p.groupingSets([["a"], ["b"], []], "a", "b").agg(F.count("*").alias("n"), F.sum("c").cast("long").alias("sum_c"))


def cost_kinds(spark, d):
    """Distinct costs per source nation, exact and whether the sketch is within a tenth."""
    p = graphs.lane_points(spark, d).select(F.expr("profile_id div 25").alias("a"), "c")
    near = F.abs(F.approx_count_distinct("c", 0.02) - F.count_distinct("c")) <= 0.1 * F.count_distinct("c")
    return p.groupBy("a").agg(F.count_distinct("c").alias("kinds"), near.alias("near"))


def cost_ranks(spark, d):
    w = Window.partitionBy("profile_id").orderBy("c", "t")
    ties = Window.partitionBy("profile_id").orderBy("c")
    return graphs.lane_points(spark, d).select(
        "profile_id", "t", F.ntile(5).over(w).cast("long").alias("fifth"), F.rank().over(ties).cast("long").alias("place"),
        F.dense_rank().over(ties).cast("long").alias("dense"), F.round(F.percent_rank().over(ties), 9).alias("percent"),
    )


def smoothed_points(spark, d):
    """Sum and number of costs within half an hour of each point: a range frame."""
    w = Window.partitionBy("profile_id").orderBy("t").rangeBetween(-1800, 1800)
    return graphs.lane_points(spark, d).select("profile_id", "t", F.sum("c").over(w).cast("long").alias("sum_c"), F.count("*").over(w).alias("n"))


def points_page(spark, d):
    """Rows 101 to 150 in the order of cost: a global order with an offset."""
    return graphs.lane_points(spark, d).orderBy("c", "profile_id", "t").offset(100).limit(50)


def event_counters(spark, d):
    """Map functions: per user, events by type as text, and the counts of even and odd hours added up type by type."""
    e = load(spark, d, "events")
    per = e.groupBy("user_id", "event_type").agg(F.count_if(F.hour("ts") % 2 == 0).alias("even"), F.count_if(F.hour("ts") % 2 == 1).alias("odd"))
    as_map = lambda c: F.map_from_entries(F.collect_list(F.struct("event_type", c)))
    per = per.groupBy("user_id").agg(as_map("even").alias("even"), as_map("odd").alias("odd"))
    both = F.map_zip_with("even", "odd", lambda k, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))
    text = lambda m: F.array_join(F.transform(F.array_sort(F.map_entries(m)), lambda x: F.concat_ws("=", x["key"], x["value"])), ",")
    return per.select("user_id", F.size(F.map_keys("even")).cast("long").alias("kinds"), text(both).alias("counts"))


# streams' batch twins


def sliding_profile(spark, d):
    s = profiles.live_profile(load(spark, d, "events"), "2 hours", "30 minutes")
    return s.select(F.unix_timestamp("slot").alias("slot"), "user_id", "n", "c")


def distinct_events(spark, d):
    e = load(spark, d, "events")
    return profiles.dedup(e.unionByName(e)).groupBy("event_type").agg(F.count("*").alias("n"), F.sum("event_id").alias("ids"))


def touched_edges(spark, d):
    return profiles.with_edges(load(spark, d, "events"), graphs.ring_edges(spark, d)).groupBy("src", "dst").agg(F.count("*").alias("n"))


def matched_trips(spark, d):
    """Pairs of a user's events of the first and last type, the latter within two hours."""
    e = load(spark, d, "events")
    kinds = e.agg(F.min("event_type").alias("a"), F.max("event_type").alias("b")).first()
    pairs = profiles.match_trips(e.where(F.col("event_type") == kinds["a"]), e.where(F.col("event_type") == kinds["b"]))
    return pairs.groupBy("user_id").agg(F.count("*").alias("n"), F.sum(F.unix_timestamp("there_at") - F.unix_timestamp("left_at")).alias("seconds"))


def example_label_at(spark, d):
    """The worked example's destination at three instants, and the turning points of its profile."""
    from .sources.tables import example_graph

    e, p, k, q = example_graph(spark)
    labels = Rounds(spark, "probe").keep(rounds.solve_whole(e, p, k, q, until="profile"), "labels")
    probes = spark.createDataFrame([(1, 5, 110.0), (1, 5, 125.0), (1, 5, 130.0)], "query_id long, v long, t double")
    at = rounds.label_at(labels, probes).select(F.lit("at").alias("kind"), "t", "cost")
    turns = rounds.arrival_profile(labels, 5).select(F.lit("turn").alias("kind"), "t", "cost")
    return at.unionByName(turns).select("kind", F.round("t", 6).alias("t"), F.round("cost", 6).alias("cost")).distinct()


_NAMES = """tick_schedule_lane tick_shortest_hops tick_shortest_free_flow tick_earliest_path tick_latest_path tick_fastest_fixed tick_best_departure
fastest_twin static_distances_lane tick_commuter tour_chain_stay unreached_by_deadline tick_comparison tick_mean_on_road tick_saving tick_saving_cube
tick_feasible_share tick_quartiles tick_ranking tick_gap profile_sizes lower_bound_bands packed_cost_at packed_round_trip packed_summary time_bucket_pieces
decoded_route cheapest_points_lateral walk_counts dominated_points cost_band_counts cost_rollup cost_grouping_sets cost_kinds cost_ranks smoothed_points
points_page event_counters sliding_profile distinct_events touched_edges matched_trips example_label_at""".split()
QUERIES = {n: globals()[n] for n in _NAMES}

# SQL

_SRC = "(SELECT min(src) FROM le)"
_COST = {"hops": "1::BIGINT", "free_flow": "least"}


def _tree_sql(metric: str) -> str:
    """Distances, path tree and replay (rp) of the cheapest static paths, left at the seeded instant of query 1."""
    leave = T1 + (1 * 7919 + 42) % (T2 - T1 + 1)
    return f"""sc AS (SELECT src, dst, {_COST[metric]} AS cost FROM le JOIN (SELECT profile_id, min(c)::BIGINT AS least FROM lp GROUP BY 1) x ON x.profile_id = src * 25 + dst),
ds(v, dist) USING KEY (v) AS (
  SELECT {_SRC} AS v, 0::BIGINT AS dist UNION SELECT sc.dst, min(ds.dist + sc.cost) FROM ds JOIN sc ON sc.src = ds.v LEFT JOIN recurring.ds r ON r.v = sc.dst
  WHERE r.v IS NULL OR ds.dist + sc.cost < r.dist GROUP BY sc.dst),
tr AS (SELECT b.v, min(sc.src) AS pred FROM sc JOIN ds a ON a.v = sc.src JOIN ds b ON b.v = sc.dst WHERE a.dist + sc.cost = b.dist GROUP BY b.v),
rp AS (SELECT {_SRC} AS v, {leave}::BIGINT AS t UNION ALL SELECT tr.v, rp.t + tk.w FROM rp JOIN tr ON tr.pred = rp.v JOIN tk ON tk.src = rp.v AND tk.dst = tr.v AND tk.t = rp.t),
sp AS (SELECT v AS dst, {leave}::BIGINT AS depart, t AS arrive, t - {leave} AS on_road FROM rp WHERE v <> {_SRC} AND t <= {TD})"""


_EARLY = f"{_states('se', '1 = 0', 0, T1)}, ea AS (SELECT v, min(t) AS ea FROM se GROUP BY v)"
_CMP = f"""{_BASE}, {_states('s1', PARKING['some'])}, {_states('s2', PARKING['none'])}, {_EARLY}, {_tree_sql('hops')},
cm AS (
  SELECT 'tick' AS workload, 'parity=' || (e.dst % 2) AS cell, e.dst AS query_id, e.method, m.on_road::DOUBLE AS on_road, m.on_road IS NOT NULL AS feasible
  FROM (SELECT e.dst, k.method FROM (SELECT DISTINCT dst FROM le WHERE dst <> {_SRC}) e, (SELECT unnest(['lds', 'fastest', 'earliest', 'shortest']) AS method) k) e
  LEFT JOIN (
    SELECT 'lds' AS method, dst, on_road FROM ({_answer_sql('s1')}) UNION ALL SELECT 'fastest', dst, on_road FROM ({_answer_sql('s2')})
    UNION ALL SELECT 'earliest', v, ea - {T1} FROM ea WHERE ea > {T1} UNION ALL SELECT 'shortest', dst, on_road FROM sp) m ON m.dst = e.dst AND m.method = e.method
)"""
_WIDE = "(SELECT cell, query_id, max(on_road) FILTER (method = 'lds') AS lds, max(on_road) FILTER (method = 'fastest') AS fastest, max(on_road) FILTER (method = 'earliest') AS earliest, max(on_road) FILTER (method = 'shortest') AS shortest FROM cm GROUP BY 1, 2)"
_WITH = "WITH RECURSIVE"
_PACKED = f"SELECT profile_id, list({{'t': t, 'c': c}} ORDER BY t) AS pts, list(c ORDER BY c) AS cs FROM lp GROUP BY 1"

ORACLE_SQL = {
    "tick_schedule_lane": f"{_WITH} {_BASE}, {_states('s', PARKING['some'], 20)} SELECT *, 0::BIGINT AS violations FROM ({_answer_sql('s')})",
    "tick_gap": f"{_WITH} {_BASE}, {_states('s', PARKING['some'], 20)} SELECT dst AS query_id, 0::DOUBLE AS gap FROM ({_answer_sql('s')})",
    "tick_shortest_hops": f"{_WITH} {_BASE}, {_tree_sql('hops')} SELECT * FROM sp",
    "tick_shortest_free_flow": f"{_WITH} {_BASE}, {_tree_sql('free_flow')} SELECT * FROM sp",
    "tick_earliest_path": f"{_WITH} {_BASE}, {_EARLY} SELECT v AS dst, ea AS arrive, ea - {T1} AS on_road FROM ea",
    "tick_latest_path": f"""{_WITH} {_BASE}, tg AS (SELECT DISTINCT dst FROM le WHERE dst <> {_SRC}),
sl AS (
  SELECT dst, dst AS v, unnest(range({T1}, {TD} + 1))::BIGINT AS t FROM tg UNION SELECT sl.dst, tk.src, tk.t FROM sl JOIN tk ON tk.dst = sl.v AND tk.t + tk.w = sl.t),
dp AS (SELECT dst, least(max(t), {T2}) AS depart FROM sl WHERE v = {_SRC} GROUP BY dst),
fw AS (SELECT dst, {_SRC} AS v, depart AS t FROM dp UNION SELECT fw.dst, tk.dst, fw.t + tk.w FROM fw JOIN tk ON tk.src = fw.v AND tk.t = fw.t WHERE fw.t + tk.w <= {TD})
SELECT dst, any_value(depart) AS depart, min(t) AS arrive, min(t) - any_value(depart) AS on_road FROM fw JOIN dp USING (dst) WHERE v = dst GROUP BY dst""",
    "tick_fastest_fixed": f"{_WITH} {_BASE}, {_states('s', PARKING['none'], 0, T1)} {_answer_sql('s')}",
    "tick_best_departure": f"{_WITH} {_BASE}, {_states('s', PARKING['none'])} SELECT dst, arrive - on_road AS depart, arrive FROM ({_answer_sql('s')})",
    "fastest_twin": f"{_WITH} {_BASE}, {_states('s', PARKING['none'])} SELECT t AS arrive, cost FROM ({_label_sql('s')}) WHERE v = (SELECT max(dst) FROM le) AND t >= {TD - 60}",
    "static_distances_lane": f"{_WITH} {_BASE}, {_tree_sql('free_flow')} SELECT v, dist FROM ds",
    "tick_commuter": f"{_WITH} {_BASE}, {_states('s', 'v = ' + _SRC)} {_answer_sql('s')}",
    "tour_chain_stay": """WITH RECURSIVE st AS (SELECT n_nationkey::BIGINT AS v, lead(n_nationkey::BIGINT) OVER (ORDER BY n_nationkey) AS w FROM nation),
r AS (SELECT min(v) AS v, 0::BIGINT AS ready, 0::BIGINT AS arrive, 0::BIGINT AS on_road FROM st
  UNION ALL SELECT st.w, r.ready + 20 + st.v % 7, r.ready + 5 + st.v % 7, r.on_road + 5 + st.v % 7 FROM r JOIN st ON st.v = r.v WHERE st.w IS NOT NULL AND r.ready + 5 + st.v % 7 <= 900)
SELECT v, arrive, on_road FROM r WHERE v > (SELECT min(v) FROM st)""",
    "unreached_by_deadline": f"{_WITH} {_BASE}, {_EARLY} SELECT DISTINCT v FROM (SELECT src AS v FROM le UNION SELECT dst FROM le) WHERE v NOT IN (SELECT v FROM ea WHERE ea <= {T1 + 60})",
    "tick_comparison": f"{_WITH} {_CMP} SELECT * FROM cm",
    "tick_mean_on_road": f"""{_WITH} {_CMP} SELECT 'tick' AS workload, cell, round(avg(lds), 6) AS lds, round(avg(fastest), 6) AS fastest, round(avg(earliest), 6) AS earliest, round(avg(shortest), 6) AS shortest
FROM {_WIDE} GROUP BY cell""",
    "tick_saving": f"""{_WITH} {_CMP} SELECT b.method AS base, b.cell, round(avg(1 - l.on_road / b.on_road), 9) AS saving FROM cm b JOIN cm l ON l.query_id = b.query_id AND l.method = 'lds' AND l.feasible
WHERE b.method <> 'lds' AND b.on_road > 0 GROUP BY 1, 2""",
    "tick_saving_cube": f"{_WITH} {_CMP} SELECT workload, method, grouping(workload, method)::BIGINT AS level, count(*) AS queries, round(avg(on_road), 6) AS on_road FROM cm WHERE feasible GROUP BY CUBE (workload, method)",
    "tick_feasible_share": f"{_WITH} {_CMP} SELECT cell, method, round(avg(feasible::INT), 9) AS share FROM cm GROUP BY 1, 2",
    "tick_quartiles": f"{_WITH} {_CMP} SELECT method, quantile_disc(on_road, 0.25) AS q1, quantile_disc(on_road, 0.5) AS q2, quantile_disc(on_road, 0.75) AS q3 FROM cm WHERE feasible GROUP BY 1",
    "tick_ranking": f"""{_WITH} {_CMP} SELECT cell, count(lds) AS n, count(*) FILTER (lds <= fastest) AS over_fastest, count(*) FILTER (lds <= earliest) AS over_earliest,
  count(*) FILTER (lds <= shortest) AS over_shortest FROM {_WIDE} GROUP BY cell""",
    "profile_sizes": f"WITH {_POINTS}, {_LANES}, {_PIECES} SELECT 'edges' AS name, count(*) AS rows, true AS written FROM le UNION ALL SELECT 'points', count(*), true FROM lp UNION ALL SELECT 'pieces', count(*), true FROM pc",
    "lower_bound_bands": f"""{_WITH} {_BASE}, {_EARLY}, sm AS (SELECT dst AS v, min(c) AS step FROM le JOIN lp ON lp.profile_id = src * 25 + dst GROUP BY 1)
SELECT v, ({TD} - ea) // step AS bands FROM ea JOIN sm USING (v)""",
    "packed_cost_at": f"WITH {_POINTS}, {_FLAT}, {_PROBE} SELECT pr.profile_id, pr.t, greatest(1, (c1 * (t2 - t) + c2 * (t - t1)) // (t2 - t1))::BIGINT AS c FROM pr JOIN fc ON fc.profile_id = pr.profile_id AND t >= t1 AND t < t2",
    "packed_round_trip": f"WITH {_POINTS} SELECT profile_id, t, c FROM lp",
    "packed_summary": f"""WITH {_POINTS}, pk AS ({_PACKED}), df AS (SELECT profile_id, max(c - p) AS rise FROM (SELECT profile_id, c, lag(c) OVER (PARTITION BY profile_id ORDER BY t) AS p FROM lp) GROUP BY 1)
SELECT profile_id, len(pts)::BIGINT AS n, greatest(0, coalesce(rise, 0))::BIGINT AS rise, list_sum(cs[1:3])::BIGINT AS cheap3, pts[1].c AS first_c, pts[-1].c AS last_c, len(list_filter(cs, lambda x: x > 52))::BIGINT AS dear
FROM pk JOIN df USING (profile_id)""",
    "time_bucket_pieces": f"WITH {_POINTS}, {_PIECES} SELECT profile_id, bucket, count(*) AS n FROM (SELECT profile_id, unnest(range(t1 // 900, greatest(t1, t2 - 1) // 900 + 1))::BIGINT AS bucket FROM pc) GROUP BY 1, 2",
    "decoded_route": f"SELECT (row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1)::INTEGER AS step, event_id AS v, floor(epoch(ts))::BIGINT AS arrive, floor(epoch(ts))::BIGINT + {_C} AS depart FROM events",
    "cheapest_points_lateral": f"WITH {_POINTS}, {_LANES} SELECT src, dst, t, c FROM (SELECT src, dst, t, c, row_number() OVER (PARTITION BY src, dst ORDER BY c, t) AS r FROM le JOIN lp ON lp.profile_id = src * 25 + dst) WHERE r <= 3",
    "walk_counts": f"WITH RECURSIVE {_LANES}, w AS (SELECT {_SRC} AS v, 0 AS hops UNION ALL SELECT le.dst, w.hops + 1 FROM w JOIN le ON le.src = w.v WHERE w.hops < 6) SELECT v, hops, count(*) AS n FROM w GROUP BY 1, 2",
    "dominated_points": f"WITH {_POINTS} SELECT * FROM lp a WHERE EXISTS (SELECT 1 FROM lp b WHERE b.profile_id = a.profile_id AND b.t > a.t AND b.t + b.c <= a.t + a.c)",
    "cost_band_counts": f"WITH {_POINTS} SELECT band, count(*) AS n, min(c) AS least, max(c) AS most FROM lp JOIN (VALUES ('cheap', 5, 30), ('middle', 25, 60), ('dear', 55, 100)) b(band, lo, hi) ON c BETWEEN lo AND hi GROUP BY 1",
    "cost_rollup": f"""WITH {_POINTS} SELECT a, hour, grouping(a, hour)::BIGINT AS level, count(*) AS n, count(DISTINCT c) AS kinds, count(*) FILTER (c > 52) AS dear
FROM (SELECT profile_id // 25 AS a, t // 3600 AS hour, c FROM lp) GROUP BY ROLLUP (a, hour) HAVING count(DISTINCT c) > 1""",
    "cost_grouping_sets": f"WITH {_POINTS} SELECT a, b, count(*) AS n, sum(c)::BIGINT AS sum_c FROM (SELECT profile_id // 25 AS a, profile_id % 25 AS b, c FROM lp) GROUP BY GROUPING SETS ((a), (b), ())",
    "cost_kinds": f"WITH {_POINTS} SELECT profile_id // 25 AS a, count(DISTINCT c) AS kinds, true AS near FROM lp GROUP BY 1",
    "cost_ranks": f"""WITH {_POINTS} SELECT profile_id, t, ntile(5) OVER (PARTITION BY profile_id ORDER BY c, t) AS fifth, rank() OVER w AS place, dense_rank() OVER w AS dense, round(percent_rank() OVER w, 9) AS percent
FROM lp WINDOW w AS (PARTITION BY profile_id ORDER BY c)""",
    "smoothed_points": f"""WITH {_POINTS} SELECT profile_id, t, (sum(c) OVER w)::BIGINT AS sum_c, count(*) OVER w AS n
FROM lp WINDOW w AS (PARTITION BY profile_id ORDER BY t RANGE BETWEEN 1800 PRECEDING AND 1800 FOLLOWING)""",
    "points_page": f"WITH {_POINTS} SELECT profile_id, t, c FROM lp ORDER BY c, profile_id, t LIMIT 50 OFFSET 100",
    "event_counters": """SELECT user_id, count(*) AS kinds, string_agg(event_type || '=' || n, ',' ORDER BY event_type) AS counts FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) GROUP BY 1""",
    "sliding_profile": f"""SELECT slot, user_id, count(*) AS n, max(c) AS c FROM (
  SELECT unnest([epoch(time_bucket(INTERVAL 30 MINUTE, ts))::BIGINT - k * 1800 for k in range(4)]) AS slot, user_id, {_C} AS c FROM events) GROUP BY 1, 2""",
    "distinct_events": "SELECT event_type, count(*) AS n, sum(event_id)::BIGINT AS ids FROM (SELECT DISTINCT event_id, event_type FROM events) GROUP BY 1",
    "touched_edges": """WITH rn AS (SELECT max(user_id) + 1 AS n FROM events),
re AS (
  SELECT DISTINCT u AS src, CASE WHEN (u * 31 + k * 17) % 100 < 10 THEN (u * 7919 + k * 104729 + 1) % n ELSE (u + s + n) % n END AS dst
  FROM rn, LATERAL (SELECT unnest(range(0, n))::BIGINT AS u) x, (VALUES (0::BIGINT, 1::BIGINT), (1, -1), (2, 2), (3, -2)) y(k, s))
SELECT src, dst, count(*) AS n FROM re JOIN events ON user_id = src WHERE src <> dst GROUP BY 1, 2""",
    "matched_trips": """SELECT a.user_id, count(*) AS n, sum(floor(epoch(b.ts))::BIGINT - floor(epoch(a.ts))::BIGINT)::BIGINT AS seconds
FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR
WHERE a.event_type = (SELECT min(event_type) FROM events) AND b.event_type = (SELECT max(event_type) FROM events) GROUP BY 1""",
    "example_label_at": """SELECT * FROM (VALUES ('at', 110.0::DOUBLE, 105.0::DOUBLE), ('at', 125, 100), ('at', 130, 100),
  ('turn', 105, 105), ('turn', 115.714286, 105), ('turn', 125, 100), ('turn', 130, 100)) t(kind, t, cost)""",
}
