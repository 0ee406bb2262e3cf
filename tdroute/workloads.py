"""The experiment sweeps on the given tables: distance, departure window, profile density, parking share; six methods each.

A cell is a batch of queries of one setting. Every query is one row for one task: it looks for its destination at the exact
distance, sets its deadline by the earliest arrival, and runs the methods asked for.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .plans.batch import Networks
from .plans.storage import Rounds
from .schema import COMPARISON, ddl
from .sources import graphs

HOUR = 3600
METHODS = ("lds", "iterated", "fastest", "earliest", "latest", "shortest")
#: the longest distance at which a method is run on a graph: all are run at every distance
REACH = {graph: dict.fromkeys(("fastest", "iterated", "lds", "lds_banded"), math.inf) for graph in ("grid", "ring")}
#: scale by number of vertices of the grid and the ring: cells of W1 and W2
GRID_DISTANCES = ((10_000, (10, 20, 30, 50)), (1_000, (5, 10, 15, 25)), (0, (3, 6, 9, 12)))
RING_HOPS = ((1_000, (5, 10, 15, 19)), (100, (4, 8, 11, 14)), (0, (1, 2, 3)))


def distances(table, n: int) -> tuple[int, ...]:
    return next(d for least, d in table if n >= least)


def cells(name: str, n: int, graph: str = "grid", near: bool = False) -> list[dict]:
    """The cells of a sweep: workload, cell, distance, window, density, parking. 

    The sweeps but those over distance use the second distance or, where near is set, the least.
    """
    table = distances(GRID_DISTANCES if graph == "grid" else RING_HOPS, n)
    mid = table[0 if near else 1]
    base = {"workload": name, "graph": graph, "distance": mid, "window": 4 * HOUR, "density": 100, "parking": 10}
    sweeps = {
        "W1": [("distance", d) for d in table], "W2": [("distance", d) for d in table], "W3": [("window", h * HOUR) for h in (1, 2, 3, 4)],
        "W4": [("density", d) for d in (50, 100, 200, 400)], "W5": [("parking", p) for p in (5, 10, 50, 100)],
    }
    return [base | {key: x, "cell": f"{key}={x}"} for key, x in sweeps[name]]


def graph_tables(spark: SparkSession, sf_dir: str, graph: str) -> tuple[DataFrame, DataFrame]:
    if graph == "grid":
        return graphs.grid_edges(spark, sf_dir), graphs.lane_points(spark, sf_dir)
    if graph == "ring":
        return graphs.ring_edges(spark, sf_dir), graphs.ring_points(spark, sf_dir)
    return graphs.lane_edges(spark, sf_dir), graphs.lane_points(spark, sf_dir)


def kept_tables(spark: SparkSession, sf_dir: str, graph: str) -> tuple[DataFrame, DataFrame]:
    """The same, written, for what reads them more than once."""
    r = Rounds(spark, "graph")
    return tuple(r.keep(df, name) for df, name in zip(graph_tables(spark, sf_dir, graph), ("edges", "points")))


def run_cells(spark: SparkSession, tables: tuple[DataFrame, DataFrame], cells_: list[dict], queries: int = 20, methods=METHODS, fixed_deadline: bool = True) -> DataFrame:
    """COMPARISON rows of all cells in one pass: first the queries, a task each, then a task for each query and method.

    methods: those of a cell that does not name its own.
    fixed_deadline: the deadline counts from a four-hour window, whatever the window, so that wider windows contain narrower ones.
    """
    edges, points = tables
    v, nets, made = graphs.vertices(edges), {}, Networks(edges)
    for c in cells_:
        if (c["density"], c["parking"]) not in nets:
            profiles = made.profiles(c["density"], lambda: graphs.thin(points, c["density"]))
            nets[c["density"], c["parking"]] = made.network(profiles, graphs.parking_share(v, c["parking"]))

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for k in b.column("id").to_pylist():
                c, i = cells_[k // queries], k % queries
                q = make_query(nets[c["density"], c["parking"]].value, i, c["distance"], float(c["window"]), 4.0 * HOUR if fixed_deadline else float(c["window"]))
                if q is not None:
                    rows.append((k // queries, *q))
            cols = list(zip(*rows)) if rows else [[]] * len(_ASKED)
            yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(cols, _ASKED)], schema=_ASKED)

    asked = spark.range(0, len(cells_) * queries, 1, len(cells_) * queries).mapInArrow(ask, _ASKED_DDL).collect()  # cells x queries rows
    # the longest first, each in a task of its own
    units = sorted(((*q, m) for q in asked for m in cells_[q.cell].get("methods", methods)), key=lambda u: (-cells_[u[0]]["distance"], -_WEIGHT.get(u[-1], 0), u[:2]))
    if not units:
        return spark.createDataFrame([], COMPARISON)
    rows = spark.createDataFrame(spark.sparkContext.parallelize(units, len(units)), f"{_ASKED_DDL}, method string")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from .operators import local

        for b in batches:
            rows = []
            for u in b.to_pylist():
                c = cells_[u["cell"]]
                q = local.Query(*(u[x] for x in ("query_id", "src", "dst", "t_s1", "t_s2", "t_d")))
                rows.append(compare(local, nets[c["density"], c["parking"]].value, q, c["workload"], c["cell"], u["method"]))
            cols = list(zip(*rows)) if rows else [[] for _ in COMPARISON]
            yield pa.RecordBatch.from_arrays([pa.array(x, _ARROW[f.dataType.simpleString()]) for x, f in zip(cols, COMPARISON)], COMPARISON.fieldNames())

    return rows.mapInArrow(run, ddl(COMPARISON))


_ASKED = pa.schema([("cell", pa.int32()), *((x, pa.int64()) for x in ("query_id", "src", "dst")), *((x, pa.float64()) for x in ("t_s1", "t_s2", "t_d"))])
_ASKED_DDL = "cell int, query_id long, src long, dst long, t_s1 double, t_s2 double, t_d double"
#: methods by how long they take
_WEIGHT = {"lds_banded": 4, "iterated": 3, "lds": 2, "fastest": 1}
_ARROW = {"string": pa.string(), "bigint": pa.int64(), "double": pa.float64(), "boolean": pa.bool_()}


def make_query(net, i: int, distance: int, window: float, span: float):
    """src by a hash rule, dst the next vertex at exactly ``distance`` hops, deadline twice the quickest way past the window."""
    from .operators.local import Query, earliest

    order = net.order()
    src = order[(i * 7919 + 13) % len(order)]
    level, seen = [src], {src}
    for _ in range(distance):
        level = list({v for u in level for v, _, _ in net.out[u]} - seen)
        seen.update(level)
    if not level:
        return None
    dst = min(level, key=lambda v: (v <= src, v))
    t = 28_800.0 + 600 * i
    probe = earliest(net, Query(i, src, dst, t, t, 10**7), relaxed=False, until=dst)
    return Query(i, src, dst, t, t + window, t + span + 2 * (probe[dst][0] - t))


def compare(local, net, q, workload, cell, method):
    """One row of COMPARISON."""
    from time import perf_counter

    began, effort = perf_counter(), {}
    if method in ("lds", "lds_banded"):
        s = local.solve_whole(net, q) if method == "lds" else local.solve_banded(net, q, prune=True)
        stops, effort = local.retrieve(s), s.effort | {"labels": len(s.labels)}
        feasible = bool(stops)
    else:
        stops, feasible = local.METHODS[method](net, q)
    told = [float(x) if isinstance(x, (int, float)) and not isinstance(x, bool) else x for x in local.summary(stops, feasible)]
    counts = [effort.get(k) for k in ("visited", "scanned_edges", "updates", "turning_points", "sub_intervals", "rounds", "labels")]
    return (workload, cell, q.query_id, method, *told, perf_counter() - began, *counts)


def sweep(spark: SparkSession, sf_dir: str, name: str, graph: str = "grid", near: bool = False, **how) -> DataFrame:
    """All cells of a sweep. The graph is written once, and gathered once for each density and parking share."""
    return sweeps(spark, sf_dir, {name: how.pop("methods", METHODS)}, graph, near, **how)


def sweeps(spark: SparkSession, sf_dir: str, names: dict[str, tuple], graph: str = "grid", near: bool = False, **how) -> DataFrame:
    """All cells of some sweeps of one graph, each with its methods."""
    tables = kept_tables(spark, sf_dir, graph)
    n = graphs.vertices(tables[0]).count()
    return run_cells(spark, tables, [c | {"methods": methods} for name, methods in names.items() for c in cells(name, n, graph, near)], **how)
