"""Bounding regions from the hop index, without a look at trajectories."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from isotrek.functions import slots
from isotrek.plans.cut import cut
from isotrek.plans.exact import batch


def rounds_of(questions: DataFrame, delta_s: int, kind: str, steps: str) -> DataFrame:
    """Adds first_slot and rounds. An inner search leaves out slots that T or T+L cut; an outer one takes them whole."""
    if kind == "near":
        first = F.ceil(F.col("t_s") / delta_s)
        return questions.withColumns({"first_slot": first.cast("int"), "rounds": F.greatest(F.lit(0), F.floor((F.col("t_s") + F.col("dur_s")) / delta_s) - first).cast("int")})
    return questions.withColumns({"first_slot": F.floor(F.col("t_s") / delta_s).cast("int"), "rounds": slots.touched(F.col("t_s"), F.col("dur_s"), delta_s, steps)})


def most_rounds(questions: DataFrame, delta_s: int, kind: str, steps: str) -> int:
    """The most rounds that a question of the batch has (see ``rounds_of``)."""
    count = {
        "ceil": lambda t, d: (t + d - 1) // delta_s - t // delta_s + 1,
        "floor": lambda t, d: d // delta_s,
        "inclusive": lambda t, d: d // delta_s + 1,
    }[steps]
    if kind == "near":
        count = lambda t, d: max(0, (t + d) // delta_s + -t // delta_s)
    return max((count(t, d) for t, d in batch(questions).times), default=0)


#: Rows of a round's state that are sent to every task; beyond it state and lists meet by a shuffle.
SENT_STATE = 100_000


def listed(here: DataFrame, rows: int, lists: DataFrame, on: list) -> DataFrame:
    """State joined to the hop lists: ``rows`` of state are sent if they are few, the lists never.

    Lists are stored in a few bytes a row, so that Spark would take millions of them for a small table and build it on the driver.
    """
    return F.broadcast(here).join(lists, on) if rows <= SENT_STATE else here.join(lists.hint("merge"), on)


def bound_both(questions: DataFrame, hops: DataFrame, delta_s: int, steps: str = "ceil") -> DataFrame:
    """(kind, query_id, start_no, segment_id, round): outer and inner regions of all questions together, cumulative.

    Both kinds advance in the same join, one job a round.
    """
    both = None
    for kind in ("far", "near"):
        q = rounds_of(questions, delta_s, kind, steps).select(F.lit(kind).alias("kind"), "query_id", "start_no", "segment_id", "first_slot", "rounds", F.lit(0).alias("round"))
        both = q if both is None else both.unionByName(q)
    most = max(most_rounds(questions, delta_s, kind, steps) for kind in ("far", "near"))
    lists = hops.select("slot", F.col("kind").alias("list_kind"), F.col("segment_id").alias("src"), "dst_segment")
    key = ["kind", "query_id", "start_no", "segment_id", "first_slot", "rounds"]
    seen = cut(both)
    for i in range(most):
        here = seen.where(F.col("rounds") > i).withColumn("at", F.pmod(F.col("first_slot") + i, F.lit(slots.in_day(delta_s))))
        then = listed(here, seen.count(), lists, [F.col("at") == F.col("slot"), F.col("kind") == F.col("list_kind"), F.col("segment_id") == F.col("src")])
        then = then.select("kind", "query_id", "start_no", F.col("dst_segment").alias("segment_id"), "first_slot", "rounds", F.lit(i + 1).alias("round"))
        seen = cut(seen.unionByName(then).groupBy(*key).agg(F.min("round").alias("round")))
    return seen.select("kind", "query_id", "start_no", "segment_id", "round")


def bound_single(questions: DataFrame, hops: DataFrame, delta_s: int, kind: str = "far", steps: str = "ceil", shape: str = "cumulative") -> DataFrame:
    """(query_id, start_no, segment_id, round): the outer (far) or inner (near) region of each start.

    Round i joins the frontier with the lists of the slot of that round; all questions
    advance in one job. ``cumulative`` keeps all segments and the first round of each;
    ``frontier`` only those that the last round reached anew.
    """
    q = rounds_of(questions, delta_s, kind, steps)
    per_day = slots.in_day(delta_s)
    lists = hops.where(F.col("kind") == kind).select("slot", F.col("segment_id").alias("src"), "dst_segment")
    seen = cut(q.select("query_id", "start_no", "segment_id", "first_slot", "rounds", F.lit(0).alias("round")))
    front = seen
    most = most_rounds(questions, delta_s, kind, steps)
    for i in range(most):
        here = front.where(F.col("rounds") > i).withColumn("slot", F.pmod(F.col("first_slot") + i, F.lit(per_day)))
        then = listed(here, front.count(), lists, [here.slot == lists.slot, here.segment_id == lists.src]).select("query_id", "start_no", F.col("dst_segment").alias("segment_id"), "first_slot", "rounds").distinct()
        new = cut(then.join(seen.select("query_id", "start_no", "segment_id"), ["query_id", "start_no", "segment_id"], "left_anti").withColumn("round", F.lit(i + 1)).select(*seen.columns))
        seen = cut(seen.unionByName(new))
        front = new if shape == "frontier" else seen
    out = seen
    if shape == "frontier":
        last = seen.groupBy("query_id", "start_no").agg(F.max("round").alias("round"))
        out = seen.join(last, ["query_id", "start_no", "round"])
    elif shape != "cumulative":
        raise ValueError(f"shape: {shape}")
    return out.select("query_id", "start_no", "segment_id", "round")


def bound_multi(questions: DataFrame, hops: DataFrame, distance: DataFrame | None, delta_s: int, kind: str = "far", steps: str = "ceil", dedupe: str = "assign", anchor: str = "current") -> tuple[DataFrame, dict]:
    """(query_id, segment_id, source, round): one region for all starts of a query; and the number of list look-ups.

    Each round unites the lists of all sources. ``nearest`` drops a segment that its nearest
    source doesn't list (as the method says; it can lose a segment that a farther start reaches); ``none`` keeps
    every pair; ``assign`` keeps every segment, for the listing source that reaches it soonest (the lists'
    own cost), so that it is expanded once. ``anchor``: distances from the sources of this round, or from the
    original starts. distance: (source, segment_id, cost), asked for by ``nearest`` only; it need
    not reach farther than a list does.
    """
    q = rounds_of(questions, delta_s, kind, steps)
    per_day = slots.in_day(delta_s)
    lists = hops.where(F.col("kind") == kind).select("slot", F.col("segment_id").alias("src"), F.col("dst_segment").alias("b"), F.col("cost_s").alias("cost"))
    start = cut(q.select("query_id", F.col("segment_id").alias("source"), "first_slot", "rounds").distinct())
    region = cut(start.select("query_id", F.col("source").alias("segment_id"), "source", F.lit(0).alias("round")))
    front = start
    most = most_rounds(questions, delta_s, kind, steps)
    for i in range(most):
        here = front.where(F.col("rounds") > i).withColumn("slot", F.pmod(F.col("first_slot") + i, F.lit(per_day)))
        pairs = listed(here, front.count(), lists, [here.slot == lists.slot, here.source == lists.src]).select("query_id", "source", "b", "first_slot", "rounds", "cost")
        if dedupe == "none":
            kept = pairs
        elif dedupe == "assign":
            kept = pairs.groupBy("query_id", "b", "first_slot", "rounds").agg(F.min_by("source", F.struct("cost", "source")).alias("source"))
        elif dedupe == "nearest":
            sources = (start if anchor == "origin" else here).select("query_id", "source").distinct()
            near = pairs.select("query_id", "b").distinct().join(sources, "query_id").join(distance.withColumnRenamed("segment_id", "b"), ["source", "b"]).groupBy("query_id", "b").agg(F.min_by("source", F.struct("cost", "source")).alias("source"))
            kept = pairs.join(near, ["query_id", "b", "source"], "left_semi")
        else:
            raise ValueError(f"dedupe: {dedupe}")
        new = kept.select("query_id", F.col("b").alias("segment_id"), "source").groupBy("query_id", "segment_id").agg(F.min("source").alias("source"))
        new = new.join(region.select("query_id", "segment_id"), ["query_id", "segment_id"], "left_anti").withColumn("round", F.lit(i + 1))
        region = cut(region.unionByName(new.select(*region.columns)))
        front = region.select("query_id", F.col("segment_id").alias("source")).join(start.select("query_id", "first_slot", "rounds").distinct(), "query_id")
    # a segment found in round i is a source of all later rounds
    spent = region.join(start.select("query_id", "rounds").distinct(), "query_id").agg(F.sum(F.greatest(F.col("rounds") - F.col("round"), F.lit(0))).alias("n"))
    return region, {"lookups": spent.first().n or 0}


#: The outer region of one start in one statement; ``hops`` is a view, :start, :slot and :rounds are arguments.
#: A round keeps each segment once: the ways to it multiply with every round, beyond any limit of rows.
SINGLE_SQL = """
    WITH RECURSIVE chain(segment_id, round) AS (
      SELECT CAST(:start AS BIGINT), 0
      UNION ALL
      SELECT DISTINCT h.dst_segment, c.round + 1
      FROM chain c JOIN hops h ON h.segment_id = c.segment_id AND h.slot = (:slot + c.round) % :slots AND h.kind = :kind
      WHERE c.round < :rounds
    )
    SELECT segment_id, min(round) AS round FROM chain GROUP BY segment_id
"""
