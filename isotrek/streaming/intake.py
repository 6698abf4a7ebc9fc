"""Live intake of records: deduplication, slot counts, trips, connecting, and an ordered live reach.

Times are TIMESTAMPs (watermarks refuse TIMESTAMP_NTZ); all queries run in append mode.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def deduplicated(stream: DataFrame, late: str = "10 minutes") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["object_id", "ts"])


def slot_counts(stream: DataFrame, delta: str = "1 hour", late: str = "10 minutes", slide: str | None = None) -> DataFrame:
    """(start, end, segment_id, records, v_min, v_max) of tumbling (or, with ``slide``, sliding) windows; zero speeds don't lower v_min."""
    w = F.window("ts", delta, slide) if slide else F.window("ts", delta)
    rows = stream.withWatermark("ts", late).groupBy(w.alias("w"), "segment_id")
    return rows.agg(F.count(F.lit(1)).alias("records"), F.min(F.when(F.col("speed_kmh") > 0, F.col("speed_kmh"))).alias("v_min"), F.max("speed_kmh").alias("v_max")).select("w.start", "w.end", "segment_id", "records", "v_min", "v_max")


def trips(stream: DataFrame, gap: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """(object_id, start, end, records): sessions parted by idle time."""
    s = F.session_window("ts", gap)
    return stream.withWatermark("ts", late).groupBy(s.alias("s"), "object_id").agg(F.count(F.lit(1)).alias("records")).select("object_id", "s.start", "s.end", "records")


def matched(stream: DataFrame, cells: DataFrame) -> DataFrame:
    """Stream-static join of a record's cell with the segments."""
    return stream.join(cells, "cell")


def live_reach(stream: DataFrame, start_segment: int, within: str = "2 hours", late: str = "10 minutes") -> DataFrame:
    """(object_id, segment_id, t1, t2): an object at the start and then, less than ``within`` later, at a segment."""
    a = stream.where(F.col("segment_id") == start_segment).select(F.col("object_id").alias("o1"), F.col("ts").alias("t1")).withWatermark("t1", late)
    b = stream.select("object_id", "segment_id", F.col("ts").alias("t2")).withWatermark("t2", late)
    return b.join(a, (F.col("object_id") == F.col("o1")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") < F.col("t1") + F.expr(f"interval {within}"))).drop("o1")


def connected(stream: DataFrame, ttl_ms: int = 3_600_000, late: str = "10 minutes") -> DataFrame:
    """(object_id, from_cell, to_cell, from_ts, to_ts): consecutive records of an object, its last one kept as state for ``ttl_ms``."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key: tuple, parts: Iterator, state) -> Iterator:
        import pandas as pd

        last = state.get if state.exists else None
        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(parts)).sort_values(["ts", "cell"])
        out = []
        for cell, ts in zip(rows["cell"], rows["ts"], strict=True):
            us = int(ts.value // 1000)
            if last is not None:
                out.append((key[0], last[0], int(cell), pd.Timestamp(last[1] * 1000), ts))
            last = (int(cell), us)
        state.update(last)
        state.setTimeoutTimestamp(max(state.getCurrentWatermarkMs(), last[1] // 1000) + ttl_ms)
        yield pd.DataFrame(out, columns=["object_id", "from_cell", "to_cell", "from_ts", "to_ts"])

    return stream.withWatermark("ts", late).groupBy("object_id").applyInPandasWithState(step, "object_id long, from_cell int, to_cell int, from_ts timestamp, to_ts timestamp", "cell int, us long", "append", GroupStateTimeout.EventTimeTimeout)


def append_by_hour(path: str) -> Callable[[DataFrame, int], None]:
    """A foreachBatch sink: rows by hour of day under one folder for each batch id, so a batch that is run again replaces itself."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.withColumn("slot_hour", F.hour("ts")).write.mode("overwrite").partitionBy("slot_hour").parquet(f"{path}/batch={batch_id}")

    return write


def _slots_of(raw: DataFrame, delta: str) -> DataFrame:
    w = F.window("ts", delta)
    return raw.groupBy(w.alias("w"), "segment_id").agg(F.count(F.lit(1)).alias("records"), F.min(F.when(F.col("speed_kmh") > 0, F.col("speed_kmh"))).alias("v_min"), F.max("speed_kmh").alias("v_max")).select("w.start", "w.end", "segment_id", "records", "v_min", "v_max")


def late_slots(counts: DataFrame, raw: DataFrame, delta: str = "1 hour") -> DataFrame:
    """(start, segment_id, emitted, records): slots that were given out before all their records came, by the stored records.

    Slots that start after the last one given out are still open and not compared.
    """
    closed = counts.agg(F.max("start").alias("last"))
    whole = _slots_of(raw, delta).join(F.broadcast(closed), F.col("start") <= F.col("last")).drop("last")
    both = whole.join(counts.select("start", "segment_id", F.col("records").alias("emitted")), ["start", "segment_id"], "left")
    return both.where(F.coalesce("emitted", F.lit(0)) < F.col("records")).select("start", "segment_id", F.coalesce("emitted", F.lit(0)).cast("long").alias("emitted"), "records")


def repaired(counts: DataFrame, raw: DataFrame, delta: str = "1 hour") -> DataFrame:
    """The slots given out, those that missed late records counted anew from the stored records."""
    late = late_slots(counts, raw, delta).select("start", "segment_id")
    again = _slots_of(raw, delta).join(late, ["start", "segment_id"], "left_semi")
    return counts.join(late, ["start", "segment_id"], "left_anti").select(*again.columns).unionByName(again)
