"""Row schemas, checked by name and type where data enters."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

L, D, S, I, B = T.LongType(), T.DoubleType(), T.StringType(), T.IntegerType(), T.BooleanType()


def struct(**columns: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in columns.items()])


VERTEX = struct(x=D, y=D)
FIX = struct(trace_id=L, seq=L, ts=T.TimestampNTZType(), x=D, y=D)
GEO_FIX = struct(trace_id=L, seq=L, ts=T.TimestampNTZType(), lon=D, lat=D)
SEGMENT = struct(trace_id=L, gap_no=L, trip_no=L, seg_no=L, ax=D, ay=D, bx=D, by=D, len_m=D, heading_deg=D, interval_s=D, speed_kmh=D)
ROAD = struct(road_id=L, vertices=T.ArrayType(VERTEX), oneway=B)
PROFILE = struct(road_id=L, prof_no=L, px=D, py=D, tx=D, ty=D, half_w=D)
CROSSING = struct(road_id=L, prof_no=L, trip_id=L, offset_m=D, speed_kmh=D, cos_angle=D)


def assert_schema(df: DataFrame, schema: T.StructType) -> DataFrame:
    """``df`` with the schema's columns in its order; raises if a column is absent or of another type."""
    kinds = dict(df.dtypes)
    for f in schema:
        if kinds.get(f.name) != f.dataType.simpleString():
            raise TypeError(f"column {f.name} is {kinds.get(f.name, 'absent')}, not {f.dataType.simpleString()}")
    return df.select(*schema.names)
