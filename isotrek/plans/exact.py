"""Shares of days by the trajectories themselves: the exact answer, and the outward search of the baseline.

questions: (query_id, start_no, segment_id, t_s, dur_s, prob_pct) with segment_id the start's segment.
Several start_no of one query are several places; their ids are united (``any_start``) or each
is judged alone and the best counts (``best_start``).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from isotrek.functions import slots
from isotrek.plans.cut import cut


#: Slots of presence rows are no longer than this.
LONGEST_SLOT_S = 4 * 3600


@dataclass(frozen=True)
class Batch:
    """What the driver knows of a batch of questions: its different (T, L), and how many starts there are and between which segments."""

    times: tuple[tuple[int, int], ...]
    starts: tuple[int, int | None, int | None]


def batch(questions: DataFrame) -> Batch:
    """Read once for each frame of questions, in one small job."""
    known = getattr(questions, "_isotrek_batch", None)
    if known is None:
        r = questions.agg(F.collect_set(F.struct("t_s", "dur_s")).alias("times"), F.count(F.lit(1)).alias("n"), F.min("segment_id").alias("a"), F.max("segment_id").alias("b")).first()
        known = questions._isotrek_batch = Batch(tuple(sorted((x.t_s, x.dur_s) for x in r.times)), (r.n, r.a, r.b))
    return known


def slot_exact(questions: DataFrame, delta_s: int, window_s: int, rule: str = "overlap") -> bool:
    """Whether presence rows decide these questions exactly: no window lies inside a slot without touching an end of it; ``onward``: budgets are whole slots."""
    times = batch(questions).times
    if rule == "onward":
        return delta_s <= LONGEST_SLOT_S and all(t % delta_s == 0 and d % delta_s == 0 for t, d in times)
    inside = lambda a, b: a // delta_s == (b - 1) // delta_s and a % delta_s != 0 and b % delta_s != 0
    return delta_s <= LONGEST_SLOT_S and not any(inside(t, t + window_s) or inside(t, t + d) for t, d in times)


def seen_within(rows: DataFrame, start: Column, end: Column, closed: bool = False) -> Column:
    """Whether a visit, or one of the visits that a presence row stands for, lies in [start, end).

    A presence row has the first and last second of a trajectory in a segment and slot: exact
    unless a window lies inside one slot and touches neither of its ends (``slot_exact``).
    """
    if "tod_s" in rows.columns:
        return (F.col("tod_s") >= start) & ((F.col("tod_s") <= end) if closed else (F.col("tod_s") < end))
    one = lambda c: (F.col(c) >= start) & (F.col(c) < end)
    return one("first_s") | one("last_s") | ((F.col("first_s") < start) & (F.col("last_s") >= end))


def spans(questions: DataFrame, window_s: int) -> tuple[int, int, int, tuple]:
    """(earliest T, end of the last start window, end of the last budget, extent of the starts) of a batch: a few numbers for the scan's filters."""
    known = batch(questions)
    ts, ends = [t for t, _ in known.times] or [0], [t + d for t, d in known.times] or [0]
    return min(ts), max(ts) + window_s, max(ends), known.starts


def extent(segments: DataFrame) -> tuple[int, int | None, int | None]:
    """(rows, lowest segment, highest segment), in one small job."""
    r = segments.agg(F.count(F.lit(1)).alias("n"), F.min("segment_id").alias("a"), F.max("segment_id").alias("b")).first()
    return r.n, r.a, r.b


def pruned(rows: DataFrame, first: int, end: int, around: tuple | None = None) -> DataFrame:
    """Rows that [first, end) can need, by literals that reach the scan: hour folders, slots or seconds, and the range of the segments asked for."""
    if "tod_s" in rows.columns:
        rows = rows.where((F.col("tod_s") >= first) & (F.col("tod_s") < end))
    else:
        # a row stands in the hour that its slot starts in; slots last a few hours at most
        rows = rows.where(F.col("slot_hour").between((first - LONGEST_SLOT_S) // 3600, (end - 1) // 3600) & (F.col("last_s") >= first) & (F.col("first_s") < end))
    if around is not None and around[1] is not None:
        rows = rows.where(F.col("segment_id").between(around[1], around[2]))
    return rows


def start_ids(questions: DataFrame, visits: DataFrame, window_s: int, span: tuple | None = None) -> DataFrame:
    """(query_id, start_no, day_no, traj_id, t1): trajectories at a start within [T, T + window), and when first. visits: visits or presence rows."""
    q = questions.select("query_id", "start_no", F.col("segment_id"), "t_s")
    first, end, _, starts = span or spans(questions, window_s)
    rows = pruned(visits, first, end, starts).join(q, "segment_id").where(seen_within(visits, F.col("t_s"), F.col("t_s") + window_s))
    seen = F.col("tod_s") if "tod_s" in visits.columns else F.greatest("first_s", "t_s")
    return rows.groupBy("query_id", "start_no", "day_no", "traj_id").agg(F.min(seen).alias("t1"))


def probability(questions: DataFrame, visits: DataFrame, window_s: int, days: int, candidates: DataFrame | None = None, rule: str = "overlap", closed: bool = False, combine: str = "best_start", ids: DataFrame | None = None, counted: DataFrame | None = None, span: tuple | None = None, around: tuple | None = None) -> DataFrame:
    """(query_id, segment_id, days_hit, days_total) of candidate segments (all, if none are given) with a day at least.

    ``overlap``: a trajectory of the start is seen at the segment in [T, T+L). ``onward``: seen there in
    [T, T+L) and no earlier than at the start, which is what a network of one-way streets asks for. ``ordered``: seen there
    no earlier than at the start, and less than L after it. visits: visits, or (not ``ordered``) presence
    rows, which are read once for all questions, with the batch's window and the candidates' range pushed to
    the scan; ``ids`` are the start trajectories, ``span`` and ``around`` the numbers of ``spans`` and ``extent``, if they are known. Days collapse to bits before the
    shuffle where 63 bits hold them. ``counted``: the days (day_no) that count, all if not given.
    """
    times = questions.select("query_id", "t_s", "dur_s").distinct()
    span = span or spans(questions, window_s)
    first, window_end, end, starts_at = span
    if candidates is not None and around is None:
        around = extent(candidates)
    if rule in ("overlap", "onward"):
        ids = start_ids(questions, visits, window_s, span) if ids is None else ids
        rows = pruned(visits, first, end + int(closed), around)
        hit = rows.join(ids, ["day_no", "traj_id"]).join(times, "query_id").where(seen_within(visits, F.col("t1") if rule == "onward" else F.col("t_s"), F.col("t_s") + F.col("dur_s"), closed))
    elif rule == "ordered":
        q = questions.select("query_id", "start_no", F.col("segment_id").alias("r0"), F.col("t_s"))
        near = pruned(visits, first, window_end, starts_at)
        seen = near.join(q, F.col("segment_id") == F.col("r0")).where((F.col("tod_s") >= F.col("t_s")) & (F.col("tod_s") < F.col("t_s") + window_s)).select("query_id", "start_no", "day_no", "traj_id", F.col("tod_s").alias("t1")).distinct()
        later = F.col("tod_s") - F.col("t1")
        rows = pruned(visits, first, end + window_s + int(closed), around)
        hit = rows.join(seen, ["day_no", "traj_id"]).join(times, "query_id").where((later >= 0) & ((later <= F.col("dur_s")) if closed else (later < F.col("dur_s"))))
    else:
        raise ValueError(f"rule: {rule}")
    if counted is not None:
        hit = hit.join(F.broadcast(counted.select("day_no")), "day_no", "left_semi")
    if candidates is not None:
        hit = hit.join(candidates.select("query_id", "segment_id").distinct(), ["query_id", "segment_id"], "left_semi")
    starts = ["start_no"] if combine == "best_start" else []
    if days <= 63:
        count = F.bit_count(F.bit_or(F.expr("shiftleft(1L, day_no - 1)")))
    else:
        count = F.countDistinct("day_no")
    shares = hit.groupBy("query_id", *starts, "segment_id").agg(count.cast("int").alias("days_hit"))
    if starts:
        shares = shares.groupBy("query_id", "segment_id").agg(F.max("days_hit").alias("days_hit"))
    return shares.withColumn("days_total", F.lit(days))


def counted_days(visits: DataFrame, which: str, origin: str | None = None) -> DataFrame:
    """(day_no) that count in a share: ``observed`` days with any visit, ``weekday`` those from Monday to Friday (day 1 is ``origin``)."""
    days = visits.select("day_no").distinct()
    if which == "observed":
        return days
    if which == "weekday":
        return days.where(F.weekday(F.date_add(F.lit(origin).cast("date"), F.col("day_no") - 1)) < 5)
    raise ValueError(f"days: {which}")


def qualifies() -> object:
    """At least the asked share, in whole numbers."""
    return F.col("days_hit") * 100 >= F.col("prob_pct") * F.col("days_total")


def asked(questions: DataFrame) -> DataFrame:
    return questions.select("query_id", "prob_pct").distinct()


def reachable(questions: DataFrame, segment_id: int, visits: DataFrame, window_s: int, days: int, rule: str = "ordered") -> DataFrame:
    """(query_id, segment_id, reachable): whether any trajectory reaches one segment."""
    target = questions.select("query_id").distinct().withColumn("segment_id", F.lit(segment_id).cast("long"))
    p = probability(questions, visits, window_s, days, target, rule)
    return target.join(p, ["query_id", "segment_id"], "left").select("query_id", "segment_id", F.col("days_hit").isNotNull().alias("reachable"))


def verify_all(questions: DataFrame, visits: DataFrame, window_s: int, days: int, rule: str = "overlap", **more: object) -> DataFrame:
    """The exact region: all segments with the asked share of days, in one pass."""
    return probability(questions, visits, window_s, days, rule=rule, **more).join(asked(questions), "query_id").where(qualifies()).drop("prob_pct")


def verify_forward(questions: DataFrame, by_segment: DataFrame, by_trajectory: DataFrame, window_s: int, days: int, rule: str = "overlap") -> DataFrame:
    """The same region from both layouts of the presence rows: start trajectories by segment, then their own rows by trajectory, whatever the region.

    Rows of other trajectories are skipped by the range of (day, trajectory) that each row group holds.
    """
    span = spans(questions, window_s)
    ids = cut(start_ids(questions, by_segment, window_s, span), "start-ids")
    r = ids.agg(F.min("day_no").alias("d0"), F.max("day_no").alias("d1"), F.min("traj_id").alias("t0"), F.max("traj_id").alias("t1")).first()
    rows = by_trajectory
    if r.d0 is not None:
        rows = rows.where(F.col("day_no").between(r.d0, r.d1) & F.col("traj_id").between(r.t0, r.t1))
    return probability(questions, rows, window_s, days, rule=rule, ids=ids, span=span).join(asked(questions), "query_id").where(qualifies()).drop("prob_pct")


#: Levels after which the rows seen so far are written as one table again.
COMPACT = 8


def expand_verify(questions: DataFrame, visits: DataFrame, adjacency: DataFrame, window_s: int, days: int, prune: bool = True, max_hops: int | None = None, rule: str = "overlap") -> tuple[DataFrame, dict]:
    """The baseline: outward from the start, verify each neighbour, go on from those that qualify.

    Returns the region and the work done (verified segments, levels). All questions advance
    together, one job a level, until nothing new is met (or for ``max_hops`` levels, if that is asked for). The start
    expands whether it qualifies or not; with ``prune`` off so does every segment.
    """
    key = ["query_id", "segment_id"]
    span = spans(questions, window_s)
    ids = cut(start_ids(questions, visits, window_s, span), "start-ids")
    front = cut(questions.select(*key).distinct())
    seen, found, verified, level = front, None, 0, 0
    want = asked(questions)
    while max_hops is None or level <= max_hops:
        around = extent(front)
        if not around[0]:
            break
        verified += around[0]
        p = probability(questions, visits, window_s, days, front, rule, ids=ids, span=span, around=around)
        passed = cut(p.join(want, "query_id").where(qualifies()).drop("prob_pct"))
        found = passed if found is None else found.unionByName(passed)
        out = front if level == 0 or not prune else passed.select(*key)
        then = out.join(adjacency, F.col("segment_id") == F.col("src_segment")).select("query_id", F.col("dst_segment").alias("segment_id")).distinct()
        front = cut(then.join(seen, key, "left_anti"))
        seen = seen.unionByName(front)
        level += 1
        if level % COMPACT == 0:
            seen, found = cut(seen), cut(found)
    return found, {"verified": verified, "levels": level}
