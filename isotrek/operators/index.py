"""The two indexes: presence (which trajectories passed a segment, by slot and day) and speeds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from isotrek.functions import slots


def presence(visits: DataFrame, delta_s: int, order: str = "segment") -> DataFrame:
    """(slot_hour, segment_id, slot, day_no, traj_id, first_s, last_s): one row for each trajectory of a segment, slot and day.

    ``order`` says how a sink clusters it: by segment, or by trajectory for the forward plan.
    """
    slot = slots.of(F.col("tod_s"), delta_s)
    rows = visits.withColumn("slot", slot).groupBy("segment_id", "slot", "day_no", "traj_id").agg(F.min("tod_s").alias("first_s"), F.max("tod_s").alias("last_s"))
    return rows.withColumn("slot_hour", F.floor(F.col("slot") * delta_s / 3600).cast("int"))


#: Sort keys of both layouts below the folder of the hour.
LAYOUTS = {"segment": ["segment_id", "day_no"], "trajectory": ["day_no", "traj_id"]}


def write_presence(rows: DataFrame, path: str, order: str = "segment", files: int = 64) -> None:
    from isotrek.sources.sinks import clustered

    clustered(rows, path, "slot_hour", LAYOUTS[order], files)


def nested(rows: DataFrame) -> DataFrame:
    """(segment_id, slot, days): a map from day to the sorted list of trajectory ids; for display of a few segments."""
    by_day = rows.groupBy("segment_id", "slot", "day_no").agg(F.array_sort(F.collect_set("traj_id")).alias("ids"))
    return by_day.groupBy("segment_id", "slot").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("day_no", "ids")))).alias("days"))


def scan(rows: DataFrame, delta_s: int, t_s: int, dur_s: int) -> DataFrame:
    """Presence rows that a window can need: hours (folders) and slots as plain predicates, so that they prune."""
    first, last = t_s // delta_s, (min(t_s + dur_s, slots.DAY_S) - 1) // delta_s
    return rows.where(F.col("slot_hour").between(first * delta_s // 3600, last * delta_s // 3600) & F.col("slot").between(first, last))


def profile(visits: DataFrame, delta_s: int, segments: DataFrame, source: str = "derived", fallback: bool = True, quantiles: tuple[float, float] | None = None) -> DataFrame:
    """Crossing seconds of every (segment, slot): (segment_id, slot, fast_s, slow_s, n_obs).

    ``derived`` takes the seconds a cell took on the hop that entered it, ``reported`` the length
    over the recorded speed; zero speeds and hops without time give no observation. A slot without any takes
    the segment's all-day value, else the slot's over all segments, else the overall one (``fallback``).
    """
    if source == "derived":
        seconds = F.col("crossing_s")
        rows = visits.where("crossing_s > 0")
    elif source == "reported":
        rows = visits.where("speed_kmh > 0").join(segments.select("segment_id", "length_m"), "segment_id")
        seconds = F.floor(F.col("length_m") * 3.6 / F.col("speed_kmh")).cast("int")
    else:
        raise ValueError(f"source: {source}")
    rows = rows.withColumn("slot", slots.of(F.col("tod_s"), delta_s)).withColumn("s", seconds)
    fast, slow = (F.min("s"), F.max("s")) if quantiles is None else (F.percentile_approx("s", quantiles[0]), F.percentile_approx("s", quantiles[1]))
    seen = rows.groupBy("segment_id", "slot").agg(fast.cast("int").alias("fast_s"), slow.cast("int").alias("slow_s"), F.count(F.lit(1)).alias("n_obs"))
    if not fallback:
        return seen
    low, high = F.min("fast_s"), F.max("slow_s")
    by_segment = seen.groupBy("segment_id").agg(low.alias("f1"), high.alias("s1"))
    by_slot = seen.groupBy("slot").agg(low.alias("f2"), high.alias("s2"))
    overall = seen.agg(low.alias("f3"), high.alias("s3"))
    all_slots = F.explode(F.sequence(F.lit(0), F.lit(slots.in_day(delta_s) - 1))).alias("slot")
    grid = segments.select("segment_id", all_slots)
    full = grid.join(seen, ["segment_id", "slot"], "left").join(by_segment, "segment_id", "left").join(by_slot, "slot", "left").join(F.broadcast(overall), F.lit(True), "left")
    return full.select("segment_id", "slot", F.coalesce("fast_s", "f1", "f2", "f3").alias("fast_s"), F.coalesce("slow_s", "s1", "s2", "s3").alias("slow_s"), F.coalesce("n_obs", F.lit(0)).cast("long").alias("n_obs"))
