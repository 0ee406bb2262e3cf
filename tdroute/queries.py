"""The catalogue of queries on the given tables, with SQL that computes the same rows independently where SQL can."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import metrics, workloads
from .operators import rounds, ticks
from .plans.batch import local_batch, network
from .plans.storage import Rounds
from .sources import graphs
from .sources.tables import EXAMPLE_QUERY, RingSource, example_graph, load
from .streaming import profiles

#: the tick setting: instants of one batch on the lane graph
T1, T2, TD = 40_000, 40_060, 40_400
PARKING = {"none": "1 = 0", "some": "v % 5 = 1", "all": "1 = 1"}


def _lane(spark: SparkSession, sf_dir: str):
    return graphs.lane_edges(spark, sf_dir), graphs.lane_points(spark, sf_dir)


def _tick_query(spark: SparkSession, edges: DataFrame, t2: int = T2) -> DataFrame:
    src = edges.agg(F.min("src").alias("src"))
    return src.selectExpr("1L AS query_id", "src", f"{T1}L AS t_s1", f"{t2}L AS t_s2", f"{TD}L AS t_d")


def _tick_labels(spark, sf_dir, parks: str, t_min: int = 0, t2: int = T2, lane=None) -> DataFrame:
    edges, points = lane or _lane(spark, sf_dir)
    parking = graphs.vertices(edges).where(parks).select("v", F.lit(t_min).cast("long").alias("t_min"))
    return ticks.solve_ticks(edges, graphs.ticks(points, T1, TD), parking, _tick_query(spark, edges, t2))


def _tick_answer(labels: DataFrame) -> DataFrame:
    return labels.groupBy(F.col("v").alias("dst")).agg(F.min("cost").alias("on_road"), F.min_by("t", F.struct("cost", "t")).alias("arrive"))


def profile_points_lane(spark, d):
    return graphs.lane_points(spark, d)


def profile_pieces_lane(spark, d):
    return graphs.pieces(graphs.lane_points(spark, d))


def profile_points_ring(spark, d):
    return graphs.ring_points(spark, d)


def grid_edges(spark, d):
    return graphs.grid_edges(spark, d)


def ring_edges(spark, d):
    return graphs.ring_edges(spark, d)


def lane_edges(spark, d):
    return graphs.lane_edges(spark, d)


def ring_source(spark, d):
    spark.dataSource.register(RingSource)
    n = load(spark, d, "events").agg(F.max("user_id")).first()[0] + 1
    return spark.read.format("ring").option("n", n).option("k", 4).option("p", 10).load()


def parking_nested(spark, d):
    v = load(spark, d, "customer").select(F.col("c_custkey").alias("v"))
    out = None
    for p in (5, 10, 50, 100):
        rows = graphs.parking_share(v, p).select(F.lit(p).alias("percent"), "v")
        out = rows if out is None else out.unionByName(rows)
    return out


def _probes(spark, d):
    _, points = _lane(spark, d)
    hours = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(84_000).cast("long"), F.lit(3_000).cast("long")))
    return points, points.select("profile_id").distinct().select("profile_id", hours.alias("t"))


def edge_cost_at(spark, d):
    points, probes = _probes(spark, d)
    return graphs.cost_at(probes, graphs.pieces(graphs.flat_ends(points)), 0, 84_000)


def edge_cost_asof(spark, d):
    points, probes = _probes(spark, d)
    return graphs.cost_as_of(probes, points)


def fifo_violations(spark, d):
    return graphs.fifo_violations(graphs.pieces(graphs.lane_points(spark, d))).drop("bucket")


def fifo_repair_points(spark, d):
    return graphs.fifo_repair(graphs.lane_points(spark, d))


def least_arrivals(spark, d):
    return graphs.least_arrivals(graphs.pieces(graphs.lane_points(spark, d))).drop("bucket")


def profile_downsample(spark, d):
    return graphs.thin(graphs.lane_points(spark, d), 100)


def earliest_arrival_lane(spark, d):
    edges, points = _lane(spark, d)
    return ticks.earliest_ticks(edges, graphs.ticks(points, T1, TD), _tick_query(spark, edges)).select("v", "ea")


def _latest(spark, d):
    edges, points = _lane(spark, d)
    q = edges.agg(F.max("dst").alias("dst")).selectExpr("1L AS query_id", "dst", f"{T1}L AS t_s1", f"{TD}L AS t_d")
    return ticks.latest_ticks(edges, graphs.ticks(points, T1, TD), q).select("v", "ld")


def latest_departure_lane(spark, d):
    return _latest(spark, d)


def active_windows_lane(spark, d):
    return earliest_arrival_lane(spark, d).join(_latest(spark, d), "v").where("ea <= ld")


def static_shortest_grid(spark, d):
    start = spark.sql("SELECT 1L AS query_id, 0L AS v")
    return ticks.hops(graphs.grid_edges(spark, d), start).select("v", F.col("hops").cast("long").alias("hops"))


def tick_labels_lane(spark, d):
    return _tick_labels(spark, d, PARKING["some"]).select("v", "t", "cost")


def tick_answer_lane(spark, d):
    return _tick_answer(_tick_labels(spark, d, PARKING["some"]))


def tick_answer_min_stay(spark, d):
    return _tick_answer(_tick_labels(spark, d, PARKING["some"], 20))


def tick_parking_sweep(spark, d):
    out = None
    for p in (5, 10, 50, 100):
        rows = _tick_answer(_tick_labels(spark, d, f"(v * 7919 + 17) % 100 < {p}")).select(F.lit(p).alias("percent"), "dst", "on_road")
        out = rows if out is None else out.unionByName(rows)
    return out


def tick_window_sweep(spark, d):
    out = None
    for w in (15, 30, 45, 60):
        rows = _tick_answer(_tick_labels(spark, d, PARKING["some"], 0, T1 + w)).select(F.lit(w).alias("span"), "dst", "on_road")
        out = rows if out is None else out.unionByName(rows)
    return out


def tick_fastest_lane(spark, d):
    return _tick_answer(_tick_labels(spark, d, PARKING["none"]))


def running_min_labels(spark, d):
    from pyspark.sql.window import Window

    w = Window.partitionBy("v").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    return _tick_labels(spark, d, PARKING["none"]).select("v", "t", F.min("cost").over(w).alias("cost"))


def example_labels(spark, d):
    e, p, k, q = example_graph(spark)
    found = rounds.solve_whole(e, p, k, q, until="profile")
    return found.where("lo < hi").select("v", *[F.round(c, 6).alias(c) for c in ("lo", "hi", "c_lo", "c_hi")])


def example_answer(spark, d):
    e, p, k, q = example_graph(spark)
    out = None
    w = rounds.Windows(e, p, q)
    for name, labels in (("whole", rounds.solve_whole(e, p, k, q, windows=w)), ("banded", rounds.solve_banded(e, p, k, q, band=40.0, windows=w))):
        rows = rounds.answer(labels, q).select(F.lit(name).alias("solver"), "on_road", "arrive")
        out = rows if out is None else out.unionByName(rows)
    return out


def example_schedule(spark, d):
    e, p, k, q = example_graph(spark)
    s = rounds.retrieve(rounds.solve_whole(e, p, k, q), k, q)
    leg = F.format_string("%d: %d-%d", F.col("v"), F.col("arrive").cast("long"), F.col("depart").cast("long"))
    route = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("step", leg.alias("leg")))), lambda x: x["leg"]), ", ")
    return s.groupBy("query_id").agg(route.alias("route"), F.sum("drive_to_next").alias("on_road"), F.sum("wait").alias("wait"))


def _grid_batch(spark, d, n: int = 4, density: int | None = 50):
    """Edges, points (density of each profile, or all), parking and a batch with deadlines of its own on the grid."""
    edges, points = workloads.kept_tables(spark, d, "grid")
    if density is not None:
        points = graphs.thin(points, density)
    parking = graphs.parking_share(graphs.vertices(edges), 10)
    net = network(edges, points, parking)
    rows = [q for i in range(n) if (q := workloads.make_query(net.value, i, 3, 600.0, 600.0))]
    from .schema import QUERIES

    return edges, points, parking, spark.createDataFrame([tuple(r) for r in rows], QUERIES), net


def whole_answer_grid(spark, d):
    e, p, k, q, _ = _grid_batch(spark, d, 2, None)
    return rounds.answer(rounds.solve_whole(e, p, k, q), q)


def banded_answer_grid(spark, d):
    e, p, k, q, _ = _grid_batch(spark, d, 2, None)
    return rounds.answer(rounds.solve_banded(e, p, k, q, band=300.0), q)


def schedule_grid(spark, d):
    *_, q, net = _grid_batch(spark, d, 20)
    return local_batch(net, q)


def schedule_audit(spark, d):
    e, p, k, q, net = _grid_batch(spark, d, 20)
    told = rounds.audit(local_batch(net, q), e, p, k, q)
    return told.agg(F.sum("violations").alias("violations"))


def _sweep(spark, d, name, graph="grid", **how):
    """A whole sweep, 20 queries a cell, written once a call."""
    return Rounds(spark, "sweep").keep(workloads.sweep(spark, d, name, graph, **how), "rows")


def method_comparison(spark, d):
    return metrics.mean_on_road(_sweep(spark, d, "W1"))


def method_comparison_ring(spark, d):
    return metrics.mean_on_road(_sweep(spark, d, "W2", "ring"))


def window_sweep(spark, d):
    return metrics.mean_on_road(_sweep(spark, d, "W3"))


def window_sweep_ring(spark, d):
    return metrics.mean_on_road(_sweep(spark, d, "W3", "ring"))


def density_sweep(spark, d):
    return metrics.mean_on_road(_sweep(spark, d, "W4"))


def density_sweep_ring(spark, d):
    return metrics.mean_on_road(_sweep(spark, d, "W4", "ring"))


def parking_sweep(spark, d):
    return metrics.mean_on_road(_sweep(spark, d, "W5"))


def parking_sweep_ring(spark, d):
    return metrics.mean_on_road(_sweep(spark, d, "W5", "ring"))


def running_time(spark, d):
    """Seconds and effort per cell: least driving with the iterated baseline over distance, with the fastest over window and density."""
    asked = {"W1": ("lds", "iterated")} | dict.fromkeys(("W3", "W4", "W5"), ("lds", "fastest"))
    return metrics.effort(Rounds(spark, "sweep").keep(workloads.sweeps(spark, d, asked), "rows"))


def saving_cube(spark, d):
    return metrics.saving_cube(_sweep(spark, d, "W1").unionByName(_sweep(spark, d, "W2", "ring")))


def label_turning_points(spark, d):
    e, p, k, q, _ = _grid_batch(spark, d, 2)
    return rounds.label_size(rounds.solve_whole(e, p, k, q))


def search_effort(spark, d):
    """Both solvers and the fastest path over parking shares, at the least distance of the scale."""
    return metrics.effort(_sweep(spark, d, "W5", near=True, methods=("lds", "lds_banded", "fastest")))


def ranking(spark, d):
    return metrics.ranking(_sweep(spark, d, "W1").unionByName(_sweep(spark, d, "W2", "ring")))


def tour_layers(spark, d):
    stops = load(spark, d, "nation").select(F.col("n_nationkey").cast("long").alias("v"), F.col("n_regionkey").cast("long").alias("layer"), F.col("n_nationkey").cast("long").alias("profile_id"))
    return graphs.layered_graph(stops, "layer")


def tour_chain(spark, d):
    stops = load(spark, d, "nation").select(F.col("n_nationkey").cast("long").alias("v"), F.col("n_nationkey").cast("long").alias("profile_id"))
    return graphs.chain_graph(stops, "v")


def truck_rests(spark, d):
    edges, points = workloads.kept_tables(spark, d, "grid")
    points = graphs.thin(points, 50)
    stations = graphs.truck(graphs.parking_share(graphs.vertices(edges), 10), 900)
    net = network(edges, points, stations)
    from .schema import QUERIES

    rows = [tuple(q) for i in range(10) if (q := workloads.make_query(net.value, i, 4, 600.0, 5400.0))]
    s = local_batch(net, spark.createDataFrame(rows, QUERIES))
    return s.groupBy("query_id").agg(F.sum("drive_to_next").alias("on_road"), F.count_if(F.col("wait") >= 900).alias("rests"))


def night_penalty(spark, d):
    return graphs.penalise(graphs.lane_points(spark, d), 79_200, 84_966, 3)


def speed_by_hour(spark, d):
    return profiles.speed_by_hour(load(spark, d, "events"))


def session_trips(spark, d):
    s = profiles.sessions(load(spark, d, "events"))
    return s.select("user_id", F.unix_timestamp("started").alias("started"), F.unix_timestamp("ended").alias("ended"), "n")


def live_profile(spark, d):
    return profiles.live_profile(load(spark, d, "events")).select(F.unix_timestamp("slot").alias("slot"), "user_id", "n", "c")


def late_events(spark, d):
    # rows arrive in a scrambled order
    return profiles.late_rows(load(spark, d, "events").withColumn("arrival", F.expr("event_id * 7919 % 100003")), "arrival", 20 * 86_400)


def unreachable_queries(spark, d):
    edges, _ = _lane(spark, d)
    nations = load(spark, d, "nation").select(F.col("n_nationkey").cast("long").alias("v"))
    return nations.join(graphs.vertices(edges), "v", "left_anti").unionByName(nations.join(edges.select(F.col("dst").alias("v")).distinct(), "v", "left_anti")).distinct()


def common_parking(spark, d):
    v = load(spark, d, "customer").select(F.col("c_custkey").alias("v"))
    return graphs.parking_share(v, 10).select("v").intersect(v.where("v % 2 = 0"))


def edge_set_difference(spark, d):
    e = graphs.grid_edges(spark, d).select("src", "dst")
    return e.exceptAll(e.where("src < dst"))


_NAMES = """profile_points_lane profile_pieces_lane profile_points_ring grid_edges ring_edges lane_edges ring_source parking_nested
edge_cost_at edge_cost_asof fifo_violations fifo_repair_points least_arrivals profile_downsample earliest_arrival_lane latest_departure_lane
active_windows_lane static_shortest_grid tick_labels_lane tick_answer_lane tick_answer_min_stay tick_parking_sweep tick_window_sweep
tick_fastest_lane running_min_labels example_labels example_answer example_schedule whole_answer_grid banded_answer_grid schedule_grid
schedule_audit method_comparison method_comparison_ring window_sweep window_sweep_ring density_sweep density_sweep_ring parking_sweep parking_sweep_ring
running_time saving_cube label_turning_points
search_effort ranking tour_layers tour_chain truck_rests night_penalty speed_by_hour session_trips live_profile late_events
unreachable_queries common_parking edge_set_difference""".split()
QUERIES = {n: globals()[n] for n in _NAMES}

# SQL, assembled from the same definitions stated once more

_POINTS = """lp AS (
  SELECT s.s_nationkey::BIGINT * 25 + c.c_nationkey AS profile_id, date_diff('day', DATE '1995-01-01', l.l_shipdate::DATE)::BIGINT * 34 AS t,
    (5 + (sum(l.l_quantity)::BIGINT * 95) // (50 * count(*)))::BIGINT AS c
  FROM lineitem l JOIN orders o ON l.l_orderkey = o.o_orderkey JOIN supplier s ON l.l_suppkey = s.s_suppkey JOIN customer c ON o.o_custkey = c.c_custkey
  GROUP BY 1, 2)"""
_LANES = """pn AS (SELECT DISTINCT s_nationkey::BIGINT AS v FROM supplier),
lc AS (
  SELECT s.s_nationkey::BIGINT AS a, c.c_nationkey::BIGINT AS b, count(*) AS n
  FROM lineitem l JOIN orders o ON l.l_orderkey = o.o_orderkey JOIN supplier s ON l.l_suppkey = s.s_suppkey JOIN customer c ON o.o_custkey = c.c_custkey
  WHERE s.s_nationkey <> c.c_nationkey AND c.c_nationkey IN (SELECT v FROM pn) GROUP BY 1, 2),
le AS (
  SELECT a AS src, b AS dst FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY n DESC, b) AS r FROM lc) WHERE r <= 2
  UNION SELECT * FROM (SELECT v, coalesce(lead(v) OVER (ORDER BY v), min(v) OVER ()) AS w FROM pn) WHERE v <> w)"""
_PIECES = "pc AS (SELECT * FROM (SELECT profile_id, t AS t1, lead(t) OVER w AS t2, c AS c1, lead(c) OVER w AS c2 FROM lp WINDOW w AS (PARTITION BY profile_id ORDER BY t)) WHERE t2 IS NOT NULL)"
_FLAT = """fp AS (
  SELECT profile_id, t, c FROM lp UNION ALL SELECT profile_id, -10000000, arg_min(c, t) FROM lp GROUP BY 1 UNION ALL SELECT profile_id, 10000000, arg_max(c, t) FROM lp GROUP BY 1),
fc AS (SELECT * FROM (SELECT profile_id, t AS t1, lead(t) OVER w AS t2, c AS c1, lead(c) OVER w AS c2 FROM fp WINDOW w AS (PARTITION BY profile_id ORDER BY t)) WHERE t2 IS NOT NULL)"""
_TICKS = f"""tk AS (
  SELECT le.src, le.dst, x.t, greatest(1, (c1 * (t2 - x.t) + c2 * (x.t - t1)) // (t2 - t1))::BIGINT AS w
  FROM le JOIN fc ON fc.profile_id = le.src * 25 + le.dst JOIN (SELECT unnest(range({T1}, {TD} + 1))::BIGINT AS t) x ON x.t >= t1 AND x.t < t2)"""
_BASE = f"{_POINTS}, {_LANES}, {_FLAT}, {_TICKS}"


def _states(name: str, parks: str, t_min: int = 0, t2: int = T2) -> str:
    """States (v, t, cost, stayed): every way of driving and waiting; stayed counts up to t_min, -1 is the virtual start."""
    return f"""{name} AS (
  SELECT (SELECT min(src) FROM le) AS v, unnest(range({T1}, {t2} + 1))::BIGINT AS t, 0::BIGINT AS cost, -1::BIGINT AS stayed
  UNION
  SELECT n.v, n.t, n.cost, n.stayed FROM {name} s, LATERAL (
    SELECT tk.dst AS v, s.t + tk.w AS t, s.cost + tk.w AS cost, 0::BIGINT AS stayed FROM tk
      WHERE tk.src = s.v AND tk.t = s.t AND (s.stayed = -1 OR NOT ({parks.replace('v', 's.v')}) OR s.stayed >= {t_min})
    UNION ALL SELECT s.v, s.t + 1, s.cost, least(s.stayed + 1, {t_min})::BIGINT WHERE s.stayed >= 0 AND ({parks.replace('v', 's.v')})) n
  WHERE n.t <= {TD})"""


def _label_sql(name: str) -> str:
    return f"SELECT v, t, min(cost) AS cost FROM {name} WHERE stayed >= 0 GROUP BY v, t"


def _answer_sql(name: str) -> str:
    return f"SELECT v AS dst, min(cost) AS on_road, arg_min(t, cost * 1000000 + t) AS arrive FROM {name} WHERE stayed >= 0 GROUP BY v"


def _sweep_sql(key: str, settings: list[tuple[int, str]]) -> str:
    ctes = ", ".join(s for _, s in settings)
    parts = " UNION ALL ".join(f"SELECT {x}::INTEGER AS {key}, dst, on_road FROM ({_answer_sql(f's{x}')})" for x, _ in settings)
    return f"WITH RECURSIVE {_BASE}, {ctes} {parts}"


_PROBE = "pr AS (SELECT profile_id, unnest(range(0, 84001, 3000))::BIGINT AS t FROM (SELECT DISTINCT profile_id FROM lp))"
_GRID = """gn AS (SELECT count(*) AS n, ceil(sqrt(count(*)))::BIGINT AS w FROM customer),
pk AS (SELECT s AS v, row_number() OVER (ORDER BY s) - 1 AS k, count(*) OVER () AS m FROM (SELECT DISTINCT s_nationkey::BIGINT AS s FROM supplier)),
gv AS (SELECT c_custkey AS v, c_nationkey::BIGINT AS nation FROM customer),
gt AS (SELECT gv.v, CASE WHEN pk.m = 25 THEN gv.nation ELSE pk.v END AS tail FROM gv JOIN pk ON pk.k = gv.nation % pk.m),
gw AS (
  SELECT v AS u, v + 1 AS x FROM gv, gn WHERE v % w < w - 1 AND v + 1 < n
  UNION ALL SELECT v, v + w FROM gv, gn WHERE v + w < n AND (v % w = 0 OR (v * 7919 + (v + w) * 104729) % 1009 < 310)),
ge AS (SELECT u AS src, x AS dst FROM gw UNION ALL SELECT x, u FROM gw)"""
_RING = """rn AS (SELECT max(user_id) + 1 AS n FROM events),
re AS (
  SELECT DISTINCT u AS src, CASE WHEN (u * 31 + k * 17) % 100 < 10 THEN (u * 7919 + k * 104729 + 1) % n ELSE (u + s + n) % n END AS dst
  FROM rn, LATERAL (SELECT unnest(range(0, n))::BIGINT AS u) x, (VALUES (0::BIGINT, 1::BIGINT), (1, -1), (2, 2), (3, -2)) y(k, s))"""
_RING_ROWS = "SELECT 'ring' AS graph, src, dst, src AS profile_id, 1::INTEGER AS length FROM re WHERE src <> dst"
_C = "least(95, floor(value))::BIGINT + 5"
_EA = f"""ea AS (SELECT v, min(t) AS ea FROM se GROUP BY v)"""
_LATEST = f"""sl AS (
  SELECT (SELECT max(dst) FROM le) AS v, unnest(range({T1}, {TD} + 1))::BIGINT AS t
  UNION SELECT tk.src, tk.t FROM sl JOIN tk ON tk.dst = sl.v AND tk.t + tk.w = sl.t),
ld AS (SELECT v, max(t) AS ld FROM sl GROUP BY v)"""

ORACLE_SQL = {
    "profile_points_lane": f"WITH {_POINTS} SELECT * FROM lp",
    "profile_pieces_lane": f"WITH {_POINTS}, {_PIECES} SELECT *, (t1 // 900)::INTEGER AS bucket FROM pc",
    "profile_points_ring": f"""WITH e AS (
  SELECT user_id, hour(ts) * 3600 + minute(ts) * 60 + second(ts) AS t, {_C} AS c, (SELECT max(user_id) + 1 FROM events) AS n FROM events)
SELECT p AS profile_id, t::BIGINT AS t, max(c) AS c FROM (SELECT user_id AS p, t, c FROM e UNION ALL SELECT (user_id - 1 + n) % n, t, c FROM e) GROUP BY 1, 2""",
    "grid_edges": f"WITH {_GRID} SELECT 'grid' AS graph, src, dst, gt.tail * 25 + gv.nation AS profile_id, 1::INTEGER AS length FROM ge JOIN gt ON gt.v = src JOIN gv ON gv.v = dst",
    "ring_edges": f"WITH {_RING} {_RING_ROWS}",
    "ring_source": f"WITH {_RING} {_RING_ROWS}",
    "lane_edges": f"WITH {_LANES} SELECT 'lane' AS graph, src, dst, src * 25 + dst AS profile_id, 1::INTEGER AS length FROM le",
    "parking_nested": "SELECT p::INTEGER AS percent, c_custkey AS v FROM customer, (SELECT unnest([5, 10, 50, 100]) AS p) WHERE (c_custkey * 7919 + 17) % 100 < p",
    "edge_cost_at": f"WITH {_POINTS}, {_FLAT}, {_PROBE} SELECT pr.profile_id, pr.t, greatest(1, (c1 * (t2 - t) + c2 * (t - t1)) // (t2 - t1))::BIGINT AS c FROM pr JOIN fc ON fc.profile_id = pr.profile_id AND t >= t1 AND t < t2",
    "edge_cost_asof": f"WITH {_POINTS}, {_PROBE} SELECT pr.profile_id, pr.t, lp.c FROM pr ASOF LEFT JOIN lp ON pr.profile_id = lp.profile_id AND pr.t >= lp.t",
    "fifo_violations": f"WITH {_POINTS}, {_PIECES} SELECT * FROM pc WHERE c2 - c1 < -(t2 - t1)",
    "fifo_repair_points": f"WITH {_POINTS} SELECT profile_id, t, min(t + c) OVER (PARTITION BY profile_id ORDER BY t DESC ROWS UNBOUNDED PRECEDING) - t AS c FROM lp",
    "least_arrivals": f"WITH {_POINTS}, {_PIECES} SELECT *, min(t2 + c2) OVER (PARTITION BY profile_id ORDER BY t1 DESC ROWS UNBOUNDED PRECEDING) AS after FROM pc",
    "profile_downsample": f"WITH {_POINTS} SELECT profile_id, t, c FROM (SELECT *, row_number() OVER (PARTITION BY profile_id ORDER BY (t * 7919 + profile_id) % 86413, t) AS r FROM lp) WHERE r <= 100",
    "earliest_arrival_lane": f"WITH RECURSIVE {_BASE}, {_states('se', '1 = 0', 0, T1)}, {_EA} SELECT v, ea FROM ea",
    "latest_departure_lane": f"WITH RECURSIVE {_BASE}, {_LATEST} SELECT v, ld FROM ld",
    "active_windows_lane": f"WITH RECURSIVE {_BASE}, {_states('se', '1 = 0', 0, T1)}, {_EA}, {_LATEST} SELECT v, ea, ld FROM ea JOIN ld USING (v) WHERE ea <= ld",
    "static_shortest_grid": f"""WITH RECURSIVE {_GRID}, h(v, hops) USING KEY (v) AS (
  SELECT 0::BIGINT AS v, 0::BIGINT AS hops UNION SELECT ge.dst, min(h.hops) + 1 FROM h JOIN ge ON ge.src = h.v LEFT JOIN recurring.h r ON r.v = ge.dst WHERE r.v IS NULL GROUP BY ge.dst)
SELECT v, hops FROM h""",
    "tick_labels_lane": f"WITH RECURSIVE {_BASE}, {_states('s', PARKING['some'])} {_label_sql('s')}",
    "tick_answer_lane": f"WITH RECURSIVE {_BASE}, {_states('s', PARKING['some'])} {_answer_sql('s')}",
    "tick_answer_min_stay": f"WITH RECURSIVE {_BASE}, {_states('s', PARKING['some'], 20)} {_answer_sql('s')}",
    "tick_parking_sweep": _sweep_sql("percent", [(p, _states(f"s{p}", f"(v * 7919 + 17) % 100 < {p}")) for p in (5, 10, 50, 100)]),
    "tick_window_sweep": _sweep_sql("span", [(w, _states(f"s{w}", PARKING["some"], 0, T1 + w)) for w in (15, 30, 45, 60)]),
    "tick_fastest_lane": f"WITH RECURSIVE {_BASE}, {_states('s', PARKING['none'])} {_answer_sql('s')}",
    "running_min_labels": f"WITH RECURSIVE {_BASE}, {_states('s', PARKING['none'])} SELECT v, t, min(cost) OVER (PARTITION BY v ORDER BY t ROWS UNBOUNDED PRECEDING) AS cost FROM ({_label_sql('s')})",
    "example_labels": """SELECT * FROM (VALUES (2::BIGINT, 40.0::DOUBLE, 65.0::DOUBLE, 40.0::DOUBLE, 40.0::DOUBLE), (3, 70, 95, 70, 70), (4, 95, 125, 95, 95),
  (5, 105, 115.714286, 105, 105), (5, 115.714286, 125, 105, 100), (5, 125, 130, 100, 100)) t(v, lo, hi, c_lo, c_hi)""",
    "example_answer": "SELECT * FROM (VALUES ('whole', 100.0::DOUBLE, 125.0::DOUBLE), ('banded', 100, 125)) t(solver, on_road, arrive)",
    "example_schedule": "SELECT 1::BIGINT AS query_id, '1: 0-0, 2: 40-40, 4: 95-120, 5: 125-125' AS route, 100.0::DOUBLE AS on_road, 25.0::DOUBLE AS wait",
    "schedule_audit": "SELECT 0::BIGINT AS violations",
    "tour_layers": "SELECT 'layers' AS graph, a.n_nationkey::BIGINT AS src, b.n_nationkey::BIGINT AS dst, a.n_nationkey::BIGINT AS profile_id, 1::INTEGER AS length FROM nation a JOIN nation b ON b.n_regionkey = a.n_regionkey + 1",
    "tour_chain": "SELECT 'chain' AS graph, v AS src, w AS dst, v AS profile_id, 1::INTEGER AS length FROM (SELECT n_nationkey::BIGINT AS v, lead(n_nationkey::BIGINT) OVER (ORDER BY n_nationkey) AS w FROM nation) WHERE w IS NOT NULL",
    "night_penalty": f"""WITH {_POINTS}, {_FLAT}, bt AS (SELECT DISTINCT profile_id, b.t::BIGINT AS t FROM lp, (SELECT unnest([79199, 79200, 84966, 84967]) AS t) b),
nb AS (SELECT bt.profile_id, bt.t, greatest(1, (c1 * (t2 - t) + c2 * (t - t1)) // (t2 - t1))::BIGINT AS c FROM bt JOIN fc ON fc.profile_id = bt.profile_id AND t >= t1 AND t < t2
  WHERE NOT EXISTS (SELECT 1 FROM lp WHERE lp.profile_id = bt.profile_id AND lp.t = bt.t))
SELECT profile_id, t, CASE WHEN t BETWEEN 79200 AND 84966 THEN c * 3 ELSE c END AS c FROM (SELECT profile_id, t, c FROM lp UNION ALL SELECT * FROM nb)""",
    "speed_by_hour": f"SELECT hour(ts)::BIGINT AS hour, count(*) AS n, count(DISTINCT event_type) AS kinds, sum({_C})::BIGINT AS sum_c, quantile_cont({_C}, 0.5)::DOUBLE AS median_c, sum(json_extract(props, '$.k')::BIGINT)::BIGINT AS sum_k FROM events GROUP BY 1",
    "session_trips": """SELECT user_id, floor(epoch(min(ts)))::BIGINT AS started, floor(epoch(max(ts) + INTERVAL 6 HOUR))::BIGINT AS ended, count(*) AS n FROM (
  SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS trip FROM (
    SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, trip""",
    "live_profile": f"SELECT epoch(date_trunc('hour', ts))::BIGINT AS slot, user_id, count(*) AS n, max({_C}) AS c FROM events GROUP BY 1, 2",
    "late_events": """SELECT event_id, second, seen - second AS behind FROM (
  SELECT event_id, floor(epoch(ts))::BIGINT AS second, max(floor(epoch(ts))::BIGINT) OVER (ORDER BY event_id * 7919 % 100003 ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM events) WHERE second < seen - 1728000""",
    "unreachable_queries": f"WITH {_LANES} SELECT n_nationkey::BIGINT AS v FROM nation WHERE n_nationkey NOT IN (SELECT dst FROM le)",
    "common_parking": "SELECT c_custkey AS v FROM customer WHERE (c_custkey * 7919 + 17) % 100 < 10 AND c_custkey % 2 = 0",
    "edge_set_difference": f"WITH {_GRID} SELECT src, dst FROM ge WHERE src >= dst",
}
