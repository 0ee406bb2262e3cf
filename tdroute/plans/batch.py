"""Choosing a physical route for a batch of queries, and the route for graphs that fit a worker."""

from __future__ import annotations

from collections.abc import Iterator
from uuid import uuid4

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import SCHEDULE, ddl
from .storage import small

#: edges and turning points that one worker may hold, packed: 25 and 8 bytes each for keys and instants below 2**31, some 300 MB in all
MAX_EDGES, MAX_POINTS = 5_000_000, 20_000_000


def choose(edges: DataFrame, points: DataFrame, parking: DataFrame, queries: DataFrame, whole_profile: bool = False) -> str:
    """scalar: static costs; local: many queries on a graph that fits a worker; banded: whole profiles; rounds: the rest."""
    if points.groupBy("profile_id").agg(F.count_distinct("c").alias("n")).where("n > 1").isEmpty():
        return "scalar"
    if small(edges, MAX_EDGES) and small(points, MAX_POINTS):
        return "local"
    return "banded" if whole_profile else "rounds"


class Handle:
    """A network in three broadcast parts, put together once in each process."""

    def __init__(self, *parts):
        self.parts, self.key = parts, uuid4().hex

    @property
    def value(self):
        from ..operators.local import PackedNetwork

        edges, profiles, parking = (x.value for x in self.parts)
        if self.key not in edges.joined:
            edges.joined[self.key] = PackedNetwork(edges, profiles, parking)
        return edges.joined[self.key]


class Networks:
    """Broadcast networks that share a graph; refuses graphs beyond the bound of a worker."""

    def __init__(self, edges: DataFrame):
        self.edges, self.known, self.shared = edges, {}, None

    def _gather(self, df: DataFrame, most: int, *columns: str):
        if not small(df, most):
            raise ValueError("the graph is too large for one worker: use the relational solvers")
        whole = {f.name for f in df.schema if f.dataType.typeName() in ("long", "integer", "short", "byte")}
        rows = df.select(*[F.col(c).cast("long" if c in whole else "double") for c in columns]).toArrow()
        return [rows.column(c).to_numpy() for c in columns]

    def profiles(self, name, points) -> tuple:
        """Broadcast profiles of the table that points() gives, gathered once a name, and their keys."""
        import numpy as np

        from ..operators.local import PackedProfiles

        if name not in self.known:
            k, t, c = self._gather(points(), MAX_POINTS, "profile_id", "t", "c")
            if len(c) and c.min() <= 0:
                raise ValueError("an edge must take time")
            by = np.lexsort((t, k))
            packed = PackedProfiles(k[by], t[by], c[by])
            self.known[name] = self.edges.sparkSession.sparkContext.broadcast(packed), packed.keys_
        return self.known[name]

    def network(self, profiles: tuple, parking: DataFrame) -> Handle:
        import numpy as np

        from ..operators.local import PackedEdges, PackedStays

        context, (told, keys) = self.edges.sparkSession.sparkContext, profiles
        if self.shared is None or not np.array_equal(self.shared[0], keys):
            rows = self._gather(self.edges, MAX_EDGES, "src", "dst", "profile_id", "length")
            there = np.isin(rows[2], keys)
            self.shared = keys, context.broadcast(PackedEdges(*(x[there] for x in rows)))
        v, stay = self._gather(parking, MAX_EDGES, "v", "t_min")
        by = np.argsort(v, kind="stable")
        return Handle(self.shared[1], told, context.broadcast(PackedStays(v[by], stay[by])))


def network(edges: DataFrame, points: DataFrame, parking: DataFrame) -> Handle:
    """A broadcast network; refuses graphs beyond the bound of a worker."""
    nets = Networks(edges)
    return nets.network(nets.profiles("points", lambda: points), parking)


def local_batch(net, queries: DataFrame, solver: str = "whole", tasks: int = 8) -> DataFrame:
    """SCHEDULE rows of every query; queries are dealt over tasks, nothing else moves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from ..operators.local import Query, retrieve, solve_banded, solve_whole

        solve = {"whole": solve_whole, "banded": solve_banded}[solver]
        for b in batches:
            rows = [
                (q["query_id"], *(float(x) if k > 1 else x for k, x in enumerate(stop)))
                for q in b.to_pylist()
                for stop in retrieve(solve(net.value, Query(**q), prune=True))
            ]
            cols = list(zip(*rows)) if rows else [[]] * 7
            kinds = [pa.int64(), pa.int32(), pa.int64(), *[pa.float64()] * 4]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], SCHEDULE.fieldNames())

    asked = queries.select("query_id", "src", "dst", "t_s1", "t_s2", "t_d")
    return asked.repartition(tasks, "query_id").mapInArrow(run, ddl(SCHEDULE))
