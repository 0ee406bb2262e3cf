"""Reading and writing: given tables, graphs in other formats, the literal example, generated rings, label storage."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..schema import EDGES, PARKING, QUERIES, TURNING_POINTS, ddl


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_graph(spark: SparkSession, path: str, fmt: str = "parquet", kind: str = "edges") -> DataFrame:
    """Edges or turning points from parquet, orc, csv (with a header) or json lines, with a fixed schema."""
    schema = {"edges": EDGES, "points": TURNING_POINTS, "parking": PARKING, "queries": QUERIES}[kind]
    reader = spark.read.format(fmt).schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).load(path)


#: The worked example's edges (src, dst), turning points, parking vertex and query.
EXAMPLE = {
    (1, 2): [(0, 40.0), (30, 40.0), (70, 27.5)],
    (2, 3): [(0, 30.0)],
    (2, 4): [(40, 55.0), (100, 100.0)],
    (3, 5): [(0, 35.0)],
    (4, 5): [(20, 40.0), (120, 5.0)],
}
EXAMPLE_PARKING = [(4, 0)]
EXAMPLE_QUERY = (1, 1, 5, 0.0, 30.0, 130.0)


def example_graph(spark: SparkSession) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """edges, turning points (cost as double), parking, queries of the worked example."""
    keys = list(EXAMPLE)
    edges = spark.createDataFrame([("example", u, v, k, 1) for k, (u, v) in enumerate(keys)], EDGES)
    points = spark.createDataFrame([(k, t, c) for k, e in enumerate(keys) for t, c in EXAMPLE[e]], "profile_id long, t long, c double")
    return edges, points, spark.createDataFrame(EXAMPLE_PARKING, PARKING), spark.createDataFrame([EXAMPLE_QUERY], QUERIES)


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _RingReader(DataSourceReader):
    def __init__(self, options):
        self.n, self.k, self.p = int(options["n"]), int(options.get("k", 4)), int(options.get("p", 10))
        self.parts = int(options.get("partitions", 8))

    def partitions(self):
        step = -(-self.n // self.parts)
        return [_Range(lo, min(lo + step, self.n)) for lo in range(0, self.n, step)]

    def read(self, part):
        shifts = [s * d for d in range(1, self.k // 2 + 1) for s in (1, -1)]
        for u in range(part.lo, part.hi):
            heads = set()
            for k, shift in enumerate(shifts):
                far = (u * 31 + k * 17) % 100 < self.p
                heads.add((u * 7919 + k * 104729 + 1) % self.n if far else (u + shift) % self.n)
            for v in sorted(heads - {u}):
                yield ("ring", u, v, u, 1)


class RingSource(DataSource):
    """``spark.read.format("ring").option("n", ...)``: a ring of n vertices with k neighbours each, p percent of them rewired."""

    @classmethod
    def name(cls):
        return "ring"

    def schema(self):
        return ddl(EDGES)

    def reader(self, schema):
        return _RingReader(self.options)


def save_labels(labels: DataFrame, path: str, bucket_seconds: int = 900) -> None:
    """Labels or pieces by time bucket, sorted by vertex inside, so that a band and an area of a graph are read alone."""
    at = "lo" if "lo" in labels.columns else "t1"
    by = "v" if "v" in labels.columns else "profile_id"
    bucketed = labels.withColumn("time_bucket", F.floor(F.col(at) / bucket_seconds).cast("int"))
    bucketed.repartition("time_bucket").sortWithinPartitions("time_bucket", by, at).write.partitionBy("time_bucket").mode("overwrite").parquet(path)


def drain(df: DataFrame) -> None:
    """Computes every row and keeps none."""
    df.write.format("noop").mode("overwrite").save()
