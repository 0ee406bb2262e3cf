"""Schemas of the engine's tables. Instants are seconds of one day; nothing is inferred from data."""

from pyspark.sql.types import BooleanType, DoubleType, IntegerType, LongType, StringType, StructField, StructType


def _schema(**columns) -> StructType:
    return StructType([StructField(n, t) for n, t in columns.items()])


_L, _D, _I, _S = LongType(), DoubleType(), IntegerType(), StringType()
EDGES = _schema(graph=_S, src=_L, dst=_L, profile_id=_L, length=_I)
TURNING_POINTS = _schema(profile_id=_L, t=_L, c=_L)
PIECES = _schema(profile_id=_L, t1=_L, t2=_L, c1=_L, c2=_L, bucket=_I)
PARKING = _schema(v=_L, t_min=_L)
QUERIES = _schema(query_id=_L, src=_L, dst=_L, t_s1=_D, t_s2=_D, t_d=_D)
WINDOWS = _schema(query_id=_L, v=_L, ea=_D, ld=_D)
LABELS = _schema(
    query_id=_L, v=_L, lo=_D, hi=_D, c_lo=_D, c_hi=_D, kind=_I, anchor=_D, pred=_L, dep_lo=_D, dep_hi=_D, changed=BooleanType()
)
TICK_LABELS = _schema(query_id=_L, v=_L, t=_L, cost=_L)
SCHEDULE = _schema(query_id=_L, step=_I, v=_L, arrive=_D, depart=_D, wait=_D, drive_to_next=_D)
COMPARISON = _schema(
    workload=_S, cell=_S, query_id=_L, method=_S, depart=_D, arrive=_D, on_road=_D, total=_D, wait=_D, feasible=BooleanType(),
    seconds=_D, visited=_L, scanned_edges=_L, updates=_L, turning_points=_L, sub_intervals=_L, rounds=_L, labels=_L,
)
EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
EVENT_PROPS = "k int"


def ddl(schema: StructType) -> str:
    return ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in schema)
