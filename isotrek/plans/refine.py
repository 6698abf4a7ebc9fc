"""From the outer region inwards: verify the belt between both bounds only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from isotrek.plans.cut import cut
from isotrek.plans.exact import COMPACT, asked, extent, probability, qualifies, spans, start_ids

KEY = ["query_id", "segment_id"]


def belt(outer: DataFrame, inner: DataFrame) -> DataFrame:
    return outer.select(*KEY).distinct().join(inner.select(*KEY).distinct(), KEY, "left_anti")


def oneshot(questions: DataFrame, outer: DataFrame, inner: DataFrame, visits: DataFrame, window_s: int, days: int, trust_inner: bool = False, combine: str = "best_start", rule: str = "overlap") -> tuple[DataFrame, dict]:
    """The whole belt verified in one job. Unless trusted, the inner region is verified in the same job."""
    todo = belt(outer, inner) if trust_inner else outer.select(*KEY).distinct()
    around = extent(todo)
    p = probability(questions, visits, window_s, days, todo, rule, combine=combine, around=around)
    kept = p.join(asked(questions), "query_id").where(qualifies()).select(*KEY, "days_hit", "days_total").withColumn("role", F.lit("checked"))
    if trust_inner:
        trusted = inner.select(*KEY).distinct().withColumns({"days_hit": F.lit(None).cast("int"), "days_total": F.lit(days), "role": F.lit("inner")})
        kept = kept.unionByName(trusted)
    return kept, {"verified": around[0], "levels": 1}


def refine_inward(questions: DataFrame, front: DataFrame, outer: DataFrame, inner: DataFrame, adjacency: DataFrame, visits: DataFrame, window_s: int, days: int, inward: str = "any", distance: DataFrame | None = None, trust_inner: bool = False, order: str = "level", revisit: bool = False, rule: str = "overlap") -> tuple[DataFrame, dict]:
    """Level by level: verify the queue; who passes stays, the unvisited belt neighbours of who fails come next.

    ``front`` is the first queue: the last ring of a frontier search (whose enclosed
    segments are never read) or the whole belt. Neighbours outside the outer region never
    come in. ``closer`` also asks that a neighbour is nearer to the start than the one that
    failed; distance: (query_id, segment_id, cost). ``order``: a whole level at a time, or
    ``farthest`` first (the waiting segments of the highest cost, ``distance`` again): the answer is the same,
    with more and smaller steps. Nothing is verified twice, unless ``revisit`` leaves out the marks of what was
    seen (the ablation: a segment is verified again each time that another neighbour of it fails).
    """
    ring = cut(belt(outer, inner))
    waiting = cut(front.select(*KEY).distinct().join(ring, KEY, "left_semi"))
    seen, kept, verified, levels = waiting, None, 0, 0
    want = asked(questions)
    span = spans(questions, window_s)
    ids = cut(start_ids(questions, visits, window_s, span), "start-ids")
    while True:
        queue = waiting
        if order == "farthest":
            far = waiting.join(distance.select(*KEY, "cost"), KEY, "left").withColumn("cost", F.coalesce("cost", F.lit(-1)))
            queue = cut(far.join(far.groupBy("query_id").agg(F.max("cost").alias("cost")), ["query_id", "cost"], "left_semi").select(*KEY))
        elif order != "level":
            raise ValueError(f"order: {order}")
        around = extent(queue)
        if not around[0]:
            break
        verified, levels = verified + around[0], levels + 1
        p = probability(questions, visits, window_s, days, queue, rule, ids=ids, span=span, around=around)
        passed = cut(p.join(want, "query_id").where(qualifies()).select(*KEY, "days_hit", "days_total"))
        kept = passed if kept is None else kept.unionByName(passed)
        failed = queue.join(passed, KEY, "left_anti")
        near = failed.join(adjacency, F.col("segment_id") == F.col("src_segment")).select("query_id", F.col("segment_id").alias("from_"), F.col("dst_segment").alias("segment_id"))
        if inward == "closer":
            d = distance.select("query_id", "segment_id", "cost")
            near = near.join(d, KEY).join(d.withColumnRenamed("segment_id", "from_").withColumnRenamed("cost", "far"), ["query_id", "from_"]).where("cost < far")
        elif inward != "any":
            raise ValueError(f"inward: {inward}")
        new = near.select(*KEY, "from_").distinct() if revisit else near.select(*KEY).distinct()
        new = new.join(ring, KEY, "left_semi").join(seen, KEY, "left_anti")
        if revisit:
            verified += max(0, new.count() - new.select(*KEY).distinct().count())
            new = new.select(*KEY).distinct()
        rest = waiting.join(queue, KEY, "left_anti") if order == "farthest" else None
        new = cut(new)
        seen = seen.unionByName(new)
        waiting = new if rest is None else cut(rest.unionByName(new))
        if levels % COMPACT == 0:
            seen, kept = cut(seen), cut(kept)
    rows = inner.select(*KEY).distinct()
    if trust_inner or kept is None:
        own = rows.withColumns({"days_hit": F.lit(None).cast("int"), "days_total": F.lit(days)})
    else:
        rows = cut(rows)
        around = extent(rows)
        verified += around[0]
        own = probability(questions, visits, window_s, days, rows, rule, ids=ids, span=span, around=around).join(want, "query_id").where(qualifies()).select(*KEY, "days_hit", "days_total")
    out = own.withColumn("role", F.lit("inner"))
    if kept is not None:
        out = out.unionByName(kept.withColumn("role", F.lit("outline")))
    return out, {"verified": verified, "levels": levels, "failed": seen}


def fill(questions: DataFrame, outline: DataFrame, outer: DataFrame, rejected: DataFrame, adjacency: DataFrame) -> DataFrame:
    """(query_id, segment_id): what the outline encloses, flooded from the start inside the outer region.

    The flood enters an outline segment but doesn't leave it, and never enters a rejected one.
    """
    edge = outline.select(*KEY).distinct().withColumn("edge", F.lit(True))
    room = cut(outer.select(*KEY).distinct().join(rejected.select(*KEY).distinct(), KEY, "left_anti").join(edge, KEY, "left"))
    now = cut(questions.select(*KEY).distinct())
    flood, rounds = now, 0
    while True:
        inside = now.join(room.where("edge"), KEY, "left_anti")
        then = inside.join(adjacency, F.col("segment_id") == F.col("src_segment")).select("query_id", F.col("dst_segment").alias("segment_id")).distinct()
        now = cut(then.join(room, KEY, "left_semi").join(flood, KEY, "left_anti"))
        if now.isEmpty():
            break
        rounds += 1
        flood = flood.unionByName(now)
        if rounds % COMPACT == 0:
            flood = cut(flood)
    return flood.unionByName(outline.select(*KEY)).distinct()


def choose(start_ids: int, rows_per_segment: float, belt_size: int, levels: int, later_visits: float, forward: bool, job_s: float = 0.5, rows_per_s: float = 1e7) -> str:
    """The plan with the least estimated seconds: forward (if its index is there), oneshot or levelwise."""
    cost = {"oneshot": job_s + belt_size * rows_per_segment / rows_per_s, "levelwise": levels * job_s + belt_size * rows_per_segment / rows_per_s * 0.5}
    if forward:
        cost["forward"] = job_s + start_ids * later_visits / rows_per_s
    return min(cost, key=cost.get)
