"""Explicit schemas of all derived tables; nothing is inferred."""

from pyspark.sql.types import ArrayType, BooleanType, DoubleType, IntegerType, LongType, StringType, StructField, StructType, TimestampNTZType


def _struct(**fields: object) -> StructType:
    return StructType([StructField(k, v) for k, v in fields.items()])


LONG, INT, DOUBLE, STRING, BOOLEAN = LongType(), IntegerType(), DoubleType(), StringType(), BooleanType()
POINT = _struct(lon=DOUBLE, lat=DOUBLE)
RECTANGLE = _struct(xmin=DOUBLE, ymin=DOUBLE, xmax=DOUBLE, ymax=DOUBLE)

GPS = _struct(object_id=LONG, ts=TimestampNTZType(), lon=DOUBLE, lat=DOUBLE, speed_kmh=DOUBLE, heading=DOUBLE, occupied=BOOLEAN)
ROADS = _struct(road_id=LONG, shape=ArrayType(POINT), oneway=BOOLEAN, level=STRING)
NODES = _struct(node_id=LONG, lon=DOUBLE, lat=DOUBLE, kind=STRING)
SEGMENTS = _struct(segment_id=LONG, road_id=LONG, piece_no=INT, src_node=LONG, dst_node=LONG, shape=ArrayType(POINT), length_m=LONG, oneway=BOOLEAN, level=STRING, mbr=RECTANGLE, zkey=LONG)
ADJACENCY = _struct(src_segment=LONG, dst_segment=LONG)
VISITS = _struct(segment_id=LONG, day_no=INT, tod_s=INT, traj_id=LONG, seq=INT, speed_kmh=DOUBLE, crossing_s=INT)
PRESENCE = _struct(slot_hour=INT, segment_id=LONG, slot=INT, day_no=INT, traj_id=LONG, first_s=INT, last_s=INT)
SPEEDS = _struct(segment_id=LONG, slot=INT, fast_s=INT, slow_s=INT, n_obs=LONG)
HOPS = _struct(slot=INT, kind=STRING, segment_id=LONG, dst_segment=LONG, cost_s=INT)
QUERIES = _struct(query_id=LONG, start_no=INT, lon=DOUBLE, lat=DOUBLE, t_s=INT, dur_s=INT, prob_pct=INT)
REGION = _struct(query_id=LONG, segment_id=LONG, days_hit=INT, days_total=INT, role=STRING)
