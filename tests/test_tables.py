"""Relational solvers on the worked example, catalogue queries against SQL, formats, streams."""

import os

import duckdb
import pytest

from tdroute import queries, surface
from tdroute.operators import rounds
from tdroute.sources.tables import EXAMPLE_PARKING, example_graph, read_graph, save_labels

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events".split()
QUICK = """profile_points_lane profile_pieces_lane profile_points_ring grid_edges ring_edges lane_edges ring_source parking_nested edge_cost_at
edge_cost_asof fifo_violations fifo_repair_points least_arrivals profile_downsample tick_answer_lane tour_layers tour_chain night_penalty speed_by_hour
session_trips live_profile late_events unreachable_queries common_parking edge_set_difference schedule_audit example_schedule""".split()


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def _norm(rows):
    return sorted(tuple("null" if v is None or v != v else f"{v:.9g}" if isinstance(v, float) else str(v) for v in r) for r in rows)


@pytest.mark.parametrize("name", QUICK)
def test_query_matches_sql(spark, con, name):
    df = queries.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    cur = con.execute(queries.ORACLE_SQL[name])
    names = [c[0] for c in cur.description]
    assert sorted(names) == cols
    told = [tuple(r[names.index(c)] for c in cols) for r in cur.fetchall()]
    assert _norm(tuple(r[c] for c in cols) for r in df.collect()) == _norm(told)


SURFACE = """tick_shortest_hops tick_shortest_free_flow fastest_twin static_distances_lane tick_latest_path tick_saving tick_ranking tick_quartiles
tick_saving_cube tick_feasible_share tick_mean_on_road profile_sizes packed_cost_at packed_round_trip packed_summary time_bucket_pieces decoded_route
cheapest_points_lateral walk_counts dominated_points cost_band_counts cost_rollup cost_grouping_sets cost_kinds cost_ranks smoothed_points points_page
event_counters sliding_profile distinct_events touched_edges matched_trips tour_chain_stay tick_schedule_lane example_label_at""".split()


@pytest.mark.parametrize("name", SURFACE)
def test_surface_query_matches_sql(spark, con, name):
    df = surface.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    cur = con.execute(surface.ORACLE_SQL[name])
    names = [c[0] for c in cur.description]
    assert sorted(names) == cols
    told = [tuple(r[names.index(c)] for c in cols) for r in cur.fetchall()]
    assert told and _norm(tuple(r[c] for c in cols) for r in df.collect()) == _norm(told)


def test_every_query_of_the_surface_has_sql():
    assert set(surface.QUERIES) == set(surface.ORACLE_SQL)


def test_relational_solvers_on_the_example(spark, tmp_path):
    e, p, k, q = example_graph(spark)
    labels = rounds.solve_banded(e, p, k, q, band=40.0)
    [a] = rounds.answer(labels, q).collect()
    assert (a.on_road, a.arrive, a.feasible) == (100.0, 125.0, True)
    s = rounds.retrieve(labels, k, q)
    assert [r.v for r in s.orderBy("step").collect()] == [1, 2, 4, 5]
    [told] = rounds.audit(s, e, p, k, q).collect()
    assert told.violations == 0 and told.on_road == 100.0
    save_labels(labels, str(tmp_path / "labels"))
    assert spark.read.parquet(str(tmp_path / "labels")).count() == labels.count()
    for fmt in ("csv", "json", "orc"):
        e.write.format(fmt).option("header", True).save(str(tmp_path / fmt))
        assert read_graph(spark, str(tmp_path / fmt), fmt).count() == 5
    assert EXAMPLE_PARKING == [(4, 0)]


def test_streams_equal_their_batch_twins(spark, tmp_path):
    from tdroute.streaming import profiles

    events = spark.read.parquet(f"{SF}/events.parquet").orderBy("ts")
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = profiles.live_profile(profiles.read_events(spark, str(tmp_path / "in")))
    q = stream.writeStream.outputMode("complete").format("memory").queryName("live").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.table("live").exceptAll(profiles.live_profile(events)).isEmpty()
    job = profiles.publish(profiles.live_profile(profiles.read_events(spark, str(tmp_path / "in"))), str(tmp_path / "out"), str(tmp_path / "check"))
    job.awaitTermination(120)
    assert spark.read.parquet(str(tmp_path / "out")).count() > 0
    assert os.listdir(tmp_path / "out")


def test_sliding_distinct_and_matched_streams(spark, tmp_path):
    from tdroute.streaming import profiles

    events = spark.read.parquet(f"{SF}/events.parquet").orderBy("ts")
    events.union(events.limit(50)).coalesce(1).sortWithinPartitions("ts").write.parquet(str(tmp_path / "in"))
    events = spark.read.parquet(str(tmp_path / "in"))
    stream = lambda: profiles.read_events(spark, str(tmp_path / "in"))

    def run(df, name, mode):
        df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start().awaitTermination(120)
        return spark.table(name)

    slide = lambda e: profiles.live_profile(e, "2 hours", "30 minutes")
    assert run(slide(stream()), "sliding", "complete").exceptAll(slide(events)).isEmpty()
    assert run(profiles.dedup(stream(), "40 days"), "distinct", "append").count() == events.select("event_id").distinct().count()
    a, b = (events.agg({"event_type": f}).first()[0] for f in ("min", "max"))
    match = lambda e, f: profiles.match_trips(e.where(f"event_type = '{a}'"), f.where(f"event_type = '{b}'"))
    told, want = run(match(stream(), stream()), "matched", "append"), match(events, events)
    assert want.count() > 0 and told.exceptAll(want).isEmpty() and told.count() == want.count()


def test_static_shortest_grid_reaches_every_vertex(spark):
    edges = {}
    for r in queries.QUERIES["grid_edges"](spark, SF).collect():
        edges.setdefault(r.src, []).append(r.dst)
    true, front = {0: 0}, [0]
    while front:
        front = [w for v in front for w in edges.get(v, []) if w not in true and not true.update({w: true[v] + 1})]
    assert max(true.values()) > 20
    told = {r.v: r.hops for r in queries.QUERIES["static_shortest_grid"](spark, SF).collect()}
    assert told == true
