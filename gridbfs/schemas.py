"""Declared schemas of the engine's tables."""

from pyspark.sql import types as T

L, I, S, D, B = T.LongType(), T.IntegerType(), T.StringType(), T.DoubleType(), T.BooleanType()


def _struct(**fields: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in fields.items()])


EDGES = _struct(u=L, v=L)
VERTICES = _struct(vid=L, kind=S, key=S)
ADJ = _struct(src=L, dst=L)
STATE = _struct(v=L, parent=L, level=I)
PACKETS = _struct(level=I, snd_i=I, snd_j=I, rcv_i=I, rcv_j=I, packet=L, n=I, payload=T.BinaryType())
LEVELS = _struct(method=S, root_id=L, level=I, frontier=L, scanned=L, tuples=L, discovered=L, expand_bytes=L, fold_raw_bytes=L, fold_bytes=L)
RULES = _struct(rule=I, name=S, violations=L, ok=B)
RUNS = _struct(method=S, root_id=L, p=I, scale=I, edges=L, seconds=D, teps=D, ok=B)
