"""Time of day in seconds, slots of a day, and their arithmetic modulo the day."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

DAY_S = 86_400


def seconds_of_day(ts: Column) -> Column:
    return (F.hour(ts) * 3600 + F.minute(ts) * 60 + F.second(ts).cast("int")).cast("int")


def day_no(ts: Column, origin: str) -> Column:
    """1 for the day ``origin``, 2 for the next, ..."""
    return (F.datediff(ts.cast("date"), F.lit(origin).cast("date")) + 1).cast("int")


def of(tod_s: Column, delta_s: int) -> Column:
    return F.floor(tod_s / delta_s).cast("int")


def in_day(delta_s: int) -> int:
    return -(-DAY_S // delta_s)


def touched(t_s: Column, dur_s: Column, delta_s: int, steps: str = "ceil") -> Column:
    """Rounds of a bounding search: slots that [T, T+L) touches (``ceil``), whole slots in L (``floor``), or one more (``inclusive``)."""
    if steps == "ceil":
        return (F.floor((t_s + dur_s - 1) / delta_s) - F.floor(t_s / delta_s) + 1).cast("int")
    if steps == "floor":
        return F.floor(dur_s / delta_s).cast("int")
    if steps == "inclusive":
        return (F.floor(dur_s / delta_s) + 1).cast("int")
    raise ValueError(f"steps: {steps}")


def at_round(t_s: Column, delta_s: int, i: int | Column) -> Column:
    """The slot of round i, past midnight from 0 on."""
    return F.pmod(F.floor(t_s / delta_s) + i, F.lit(in_day(delta_s))).cast("int")


def within(tod_s: Column, t_s: Column, dur_s: Column, closed: bool = False) -> Column:
    """Whether a time of day lies in [T, T+L), or [T, T+L] if closed; times past midnight are over 86,400 (``next_day``)."""
    end = t_s + dur_s
    return (tod_s >= t_s) & ((tod_s <= end) if closed else (tod_s < end))


def next_day(visits: DataFrame) -> DataFrame:
    """Visits for windows that cross midnight: each also as one of the day before, 86,400 seconds later.

    The vehicle's days are told apart by its trajectory ids, so ``traj_id`` must name the
    vehicle (object_id) for a trip to go on past midnight; day 1 has no day before it.
    """
    late = visits.where("day_no > 1").withColumns({"day_no": F.col("day_no") - 1, "tod_s": F.col("tod_s") + DAY_S})
    return visits.unionByName(late)
