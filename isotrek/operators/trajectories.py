"""Queries on trajectories that users of reachability compare with: ranges, nearest trajectories, next moves, sampled counts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from isotrek.functions import spatial


def in_range(records: DataFrame, area: Column, t0: int, t1: int) -> DataFrame:
    """(day_no, object_id, first_s, last_s): trajectories in an area within [t0, t1)."""
    rows = records.where(area & (F.col("tod_s") >= t0) & (F.col("tod_s") < t1))
    return rows.groupBy("day_no", "object_id").agg(F.min("tod_s").alias("first_s"), F.max("tod_s").alias("last_s"))


def next_shares(visits: DataFrame) -> DataFrame:
    """(segment_id, next_segment, moves, share): where trajectories went next from a segment."""
    order = Window.partitionBy("traj_id").orderBy("tod_s", "seq", "segment_id")
    moves = visits.withColumn("next_segment", F.lead("segment_id").over(order)).where("next_segment IS NOT NULL AND next_segment <> segment_id")
    counted = moves.groupBy("segment_id", "next_segment").agg(F.count(F.lit(1)).alias("moves"))
    return counted.withColumn("share", F.round(F.col("moves") / F.sum("moves").over(Window.partitionBy("segment_id")), 6))


def nearest_trajectories(spark: SparkSession, records: DataFrame, points: list[tuple[float, float]], k: int) -> DataFrame:
    """The k trajectories with the least sum, over at most 100 points, of their distance to each point: (traj_id, metres)."""
    if len(points) > 100:
        raise ValueError("at most 100 points")
    rows = records
    parts = [F.min(spatial.haversine_m(F.col("lon"), F.col("lat"), F.lit(lon), F.lit(lat))) for lon, lat in points]
    total = parts[0]
    for p in parts[1:]:
        total = total + p
    return rows.groupBy("traj_id").agg(F.round(total).cast("long").alias("metres")).orderBy("metres", "traj_id").limit(k)


def sampled_count(records: DataFrame, area: Column, keep: int, of: int) -> DataFrame:
    """(estimate, low, high): trajectories in an area, from a hash sample of keep in ``of`` whole trajectories."""
    hit = records.where((F.col("traj_id") * 2_654_435_761 % of) < keep).where(area).agg(F.countDistinct("traj_id").alias("n"))
    scale, n = of / keep, F.col("n")
    spread = 1.96 * F.sqrt(n * (1 - keep / of))
    return hit.select(F.round(n * scale).cast("long").alias("estimate"), F.round(F.greatest(F.lit(0.0), n - spread) * scale).cast("long").alias("low"), F.round((n + spread) * scale).cast("long").alias("high"))


def last_before(records: DataFrame, tod_s: int) -> DataFrame:
    """As-of: the last record of each object and day at or before a time of day."""
    key = F.struct("tod_s", "event_id")
    return records.where(F.col("tod_s") <= tod_s).groupBy("object_id", "day_no").agg(F.max_by("cell", key).alias("cell"), F.max("tod_s").alias("at_s"))
