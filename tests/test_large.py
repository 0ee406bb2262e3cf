"""What only shows on tables beyond the small ones: the bound of a packed network, early ends, searches by ranges, ties, repeated reads."""

import random

import pytest
from pyspark.sql import functions as F

from tdroute import surface
from tdroute.operators import local, ticks
from tdroute.plans.batch import network
from tdroute.sources import graphs
from tdroute.streaming import profiles
from tdroute.workloads import make_query

SF = "/root/testdata/sf0.001"


def test_network_of_more_than_two_million_edges(spark):
    n = 1_100_000
    ways = spark.range(n - 1).select(F.col("id").alias("u"), (F.col("id") + 1).alias("w"))
    both = ways.select(F.col("u").alias("src"), F.col("w").alias("dst")).unionByName(ways.select(F.col("w").alias("src"), F.col("u").alias("dst")))
    edges = both.select("src", "dst", (F.col("src") % 3).alias("profile_id"), F.lit(1).alias("length"))
    points = spark.createDataFrame([(k, t, c) for k in range(3) for t, c in ((0, 30 + k), (40_000, 50 - k))], "profile_id long, t long, c long")
    net = network(edges, points, graphs.parking_share(graphs.vertices(edges), 10)).value
    q = make_query(net, 3, 4, 600.0, 600.0)
    assert q.dst == q.src + 4 and q.dst in net.into and local.retrieve(local.solve_whole(net, q))[-1].v == q.dst


def test_packed_network_equals_plain():
    rng = random.Random(5)
    edges = sorted({(rng.randrange(30), rng.randrange(30), rng.randrange(8), 1) for _ in range(90)})
    tables = {p: ([float(t) for t in sorted(rng.sample(range(900), 6))], [float(rng.randrange(5, 90)) for _ in range(6)]) for p in range(8)}
    import numpy as np

    flat = [np.array(x) for x in zip(*[(p, t, c) for p in tables for t, c in zip(*tables[p])])]
    parking = {v: 0.0 for v in range(0, 30, 4)}
    packed = local.PackedNetwork(local.PackedEdges(*map(np.array, zip(*edges))), local.PackedProfiles(*flat), local.PackedStays(np.array(list(parking)), np.zeros(len(parking), int)))
    plain = local.Network(edges, tables, parking)
    found = 0
    for k in range(60):
        q = local.Query(k, rng.randrange(30), rng.randrange(30), 100.0, 300.0, 800.0)
        for name, method in local.METHODS.items():
            told, want = method(packed, q), method(plain, q)
            assert told == want, name
            found += told[1]
        # the least cost is the same where nothing is left out of the search
        near, whole = local.solve_whole(plain, q).answer(), local.solve_whole(plain, q, prune=False).answer()
        assert (near is None) == (whole is None) and (near is None or near == pytest.approx(whole, abs=1e-6))
    assert found > 50


@pytest.mark.parametrize("most", [None, 7])
def test_hops_by_ranges(spark, most):
    rng = random.Random(1)
    pairs = {(rng.randrange(60), rng.randrange(60)) for _ in range(110)} | {(5, 200), (201, 5)}
    edges = spark.createDataFrame(sorted(pairs), "src long, dst long")
    want = {}
    for q, s in ((1, 3), (2, 201), (2, 40), (3, 999)):
        front, k = [s], 0
        while front and (most is None or k <= most):
            for v in front:
                want[q, v] = min(want.get((q, v), 10**9), k)
            front, k = sorted({w for u, w in pairs if u in front} - {v for (p, v), h in want.items() if p == q and h <= k + 1}), k + 1
    told = ticks.hops(edges, spark.createDataFrame([(1, 3), (2, 201), (2, 40), (3, 999)], "query_id long, v long"), most, block_edges=9)
    assert {(r.query_id, r.v): r.hops for r in told.collect()} == want


def test_late_rows_with_ties_do_not_depend_on_the_order_of_rows(spark):
    rows = [(k, (k * 37 % 50) * 1000, k // 10) for k in range(200)]
    told = []
    for r in (rows, rows[::-1]):
        e = spark.createDataFrame(r, "event_id long, s long, o long").select("event_id", F.timestamp_seconds("s").alias("ts"), "o").coalesce(1)
        told.append(sorted(profiles.late_rows(e, "o", 20_000).collect()))
    assert told[0] and told[0] == told[1]


class _Read(Exception):
    pass


@pytest.fixture(scope="module")
def compared(spark):
    return surface.QUERIES["tick_comparison"](spark, SF)


@pytest.mark.parametrize("name", ["tick_saving", "tick_saving_cube", "tick_ranking"])
def test_measures_read_the_tables_at_each_call(spark, compared, monkeypatch, name):
    def read(*_):
        raise _Read

    monkeypatch.setattr(surface, "_lane", read)
    with pytest.raises(_Read):
        surface.QUERIES[name](spark, SF)


def test_decoded_route_reads_events(spark):
    assert "events.parquet" in surface.QUERIES["decoded_route"](spark, SF)._jdf.queryExecution().toString()


def test_search_touches_only_what_lies_between_start_and_end():
    n, rng = 20_000, random.Random(3)
    edges = [(u, w, u, 1) for u in range(n) for w in {rng.randrange(n) if rng.random() < 0.1 else (u + s) % n for s in (1, -1, 2, -2)} - {u}]
    tables = {u: (ts := [float(t) for t in sorted(rng.sample(range(20_000, 60_000), 40))], [float(rng.randrange(5, 100)) for _ in ts]) for u in range(n)}
    net = local.Network(edges, tables, {v: 0.0 for v in range(0, n, 10)})
    for i in range(3):
        q = make_query(net, i, 5, 7200.0, 7200.0)
        s, everything = local.solve_whole(net, q), local.Search(net, q)
        assert len(s.least) < n / 4
        assert s.rest == pytest.approx({v: c for v, c in everything._spread(q.dst, net.into).items() if v in s.rest})
        assert s.answer()[0] <= s.most + 1e-6


def test_packed_profiles_keep_few_points_decoded():
    import numpy as np

    n, each = 4_000, 400
    t = np.tile(np.arange(each) * 200, n)
    packed = local.PackedProfiles(np.repeat(np.arange(n), each), t, 5 + t % 90)
    most = 0
    for k in range(n):
        assert packed[k] == packed[0]
        most = max(most, sum(len(ts) for ts, _ in packed.met.values()))
    assert 100_000 < most <= 200_000


@pytest.mark.parametrize("name", ["saving_cube", "ranking"])
def test_sweeps_are_run_at_each_call(spark, monkeypatch, name):
    from tdroute import queries, workloads
    from tdroute.schema import COMPARISON

    calls = []

    def sweep(spark, d, name, graph="grid", **how):
        calls.append(name)
        return spark.createDataFrame([], COMPARISON)

    monkeypatch.setattr(workloads, "sweep", sweep)
    for _ in range(2):
        queries.QUERIES[name](spark, SF).collect()
    assert calls == ["W1", "W2"] * 2


def test_banded_search_leaves_out_vertices_without_anything_to_pass_on():
    n, rng = 12, random.Random(4)
    at = lambda x, y: x * n + y
    ways = [(at(x, y), at(x + a, y + b)) for x in range(n) for y in range(n) for a, b in ((0, 1), (1, 0)) if x + a < n and y + b < n]
    edges = [(u, v, k, 1) for k, (u, v) in enumerate(ways + [(v, u) for u, v in ways])]
    tables = {k: (ts := [float(t) for t in sorted(rng.sample(range(28_000, 36_000), 30))], [float(rng.randrange(20, 90)) for _ in ts]) for k in range(len(edges))}
    net = local.Network(edges, tables, {v: 0.0 for v in range(0, n * n, 7)})
    for i in range(4):
        q = make_query(net, i, 4, 1200.0, 1200.0)
        told, want, plain = local.solve_banded(net, q, prune=True), local.solve_whole(net, q), local.solve_banded(net, q)
        assert told.answer() == pytest.approx(want.answer()) and plain.answer()[0] == pytest.approx(want.answer()[0])
        assert sum(x.drive_to_next for x in local.retrieve(told)) == pytest.approx(want.answer()[0])
        assert told.effort["pops"] < plain.effort["pops"] / 20


def test_search_effort_has_the_banded_solver_at_every_size():
    from tdroute.workloads import REACH, cells

    for n in (100, 1_500, 15_000, 900_000):
        assert all(c["distance"] <= REACH["grid"]["lds_banded"] for c in cells("W5", n, near=True))


def test_least_driving_reaches_the_second_distance_at_every_size():
    from tdroute.workloads import GRID_DISTANCES, REACH, distances

    for n in (100, 1_500, 15_000, 900_000):
        assert REACH["grid"]["lds"] >= distances(GRID_DISTANCES, n)[1]


def _random_network(rng, stays):
    n = rng.randrange(6, 30)
    edges = sorted({(rng.randrange(n), rng.randrange(n), rng.randrange(9), 1) for _ in range(n * 3)})
    tables = {p: ([float(t) for t in sorted(rng.sample(range(0, 1500), k))], [float(rng.randrange(1, 120)) for _ in range(k)]) for p in range(9) for k in [rng.randrange(1, 40)]}
    return n, local.Network(edges, tables, {v: float(rng.choice(stays)) for v in range(0, n, 3)} if stays else {})


@pytest.mark.parametrize("stays", [(), (0,), (0, 7, 60)])
def test_search_by_slices_leaves_out_nothing_of_a_least_route(stays):
    rng, found = random.Random(len(stays)), 0
    for k in range(60):
        n, net = _random_network(rng, stays)
        q = local.Query(k, rng.randrange(n), rng.randrange(n), 100.0, 100.0 + rng.choice((0, 90, 800)), 100.0 + rng.choice((250, 700, 1500)))
        want = local.solve_whole(net, q, prune=False)
        for s in (local.solve_whole(net, q), local.solve_banded(net, q, prune=True)):
            told, plain = s.answer(), want.answer()
            assert (told is None) == (plain is None) and (told is None or told == pytest.approx(plain, abs=1e-6)), (k, told, plain)
            assert sum(x.drive_to_next for x in local.retrieve(s)) == pytest.approx(plain[0] if plain else 0, abs=1e-6)
            found += told is not None
    assert found > 40


def test_bounds_by_slices_hold_and_get_tight():
    from tdroute.operators import ahead

    n, rng = 40, random.Random(8)
    ways = [(x * n + y, (x + a) * n + y + b) for x in range(n) for y in range(n) for a, b in ((0, 1), (1, 0)) if x + a < n and y + b < n]
    tables = {k: (ts := [float(t) for t in sorted(rng.sample(range(20_000, 60_000), 45))], [float(rng.randrange(5, 100)) for _ in ts]) for k in range(300)}
    net = local.Network([(u, v, rng.randrange(300), 1) for a, b in ways for u, v in ((a, b), (b, a))], tables, {v: 0.0 for v in range(0, n * n, 10)})
    for i in (0, 1):
        q = make_query(net, i, 20, 14_400.0, 14_400.0)
        for met in (net, net.with_parking({})):
            s = local.solve_whole(met, q)
            a = ahead.narrow(met, q)
            lows = []
            for k in (8, 64, 512):
                a = a.refined(k)
                lows.append(a.level.start.min())
                assert lows[-1] <= s.answer()[0] + 1e-6 <= a.most + 2e-6
            assert lows == sorted(lows) and lows[-1] > 0.9 * s.answer()[0]
            assert s.effort["visited"] < n * n / 8


def test_every_method_runs_at_every_distance(spark):
    from tdroute.workloads import METHODS, run_cells

    ways = [(k, k + 1) for k in range(80)]
    edges = spark.createDataFrame([(u, v, u % 3, 1) for a, b in ways for u, v in ((a, b), (b, a))], "src long, dst long, profile_id long, length int")
    points = spark.createDataFrame([(k, t, c) for k in range(3) for t, c in ((0, 30 + k), (40_000, 50 - k))], "profile_id long, t long, c long")
    for graph, far in (("grid", (12, 28)), ("ring", (7, 15))):
        cells = [{"workload": "W1", "graph": graph, "distance": d, "window": 3600, "density": 100, "parking": 10, "cell": f"distance={d}"} for d in far]
        rows = run_cells(spark, (edges, points), cells, queries=2).collect()
        assert {(r.cell, r.method) for r in rows} == {(c["cell"], m) for c in cells for m in METHODS} and len(rows) == 4 * len(METHODS)
        assert all(r.feasible for r in rows if r.method in ("lds", "iterated", "fastest"))


@pytest.mark.parametrize("name, solver", [("whole_answer_grid", "solve_whole"), ("banded_answer_grid", "solve_banded")])
def test_grid_answers_read_every_point(spark, monkeypatch, name, solver):
    from tdroute import queries
    from tdroute.operators import rounds

    class _Asked(Exception):
        pass

    def solve(e, p, k, q, **_):
        raise _Asked(p.count(), p.groupBy("profile_id").count().agg(F.max("count")).first()[0])

    monkeypatch.setattr(rounds, solver, solve)
    with pytest.raises(_Asked) as told:
        queries.QUERIES[name](spark, "/root/testdata/sf0.01")
    assert told.value.args[0] == graphs.lane_points(spark, "/root/testdata/sf0.01").count() and told.value.args[1] > 50
