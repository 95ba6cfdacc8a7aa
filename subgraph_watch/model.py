"""Schemas of the internal tables. Graph keys may be several columns, such as (stream_id, t)."""

from __future__ import annotations

from pyspark.sql import types as T

_L, _S, _I = T.LongType(), T.StringType(), T.IntegerType()


def _schema(**cols) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in cols.items()])


VERTEX = _schema(graph_id=_L, vid=_L, label=_S)
EDGE = _schema(graph_id=_L, src=_L, dst=_L, src_label=_S, dst_label=_S, elabel=_S)
CHANGE = _schema(stream_id=_L, t=_L, op=_S, u=_L, v=_L, u_label=_S, v_label=_S, elabel=_S)
TEDGE = _schema(stream_id=_L, src=_L, dst=_L, src_label=_S, dst_label=_S, elabel=_S, valid_from=_L, valid_to=_L)
AXIS = _schema(axis_id=_I, depth=_I, lab1=_S, lab2=_S)
MEASURE = _schema(workload=_S, method=_S, param=_S, metric=_S, num=_L, den=_L, value=T.DoubleType())
#: ``valid_to`` of an edge that is never deleted.
FOREVER = 1 << 40
