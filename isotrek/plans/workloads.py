"""The experiments: parameter sweeps over one set of movements, one row for each point.

The clock runs twelve times slower than the original study's: its minutes are twelve of ours.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isotrek.plans import exact, metrics, reach
from isotrek.plans.reach import Movement, located
from isotrek.sources.readers import table

HOUR = 3600
CENTRE, CORNERS = 55, (0, 9, 90, 99)
THREE, NINE = (55, 22, 77), (55, 22, 77, 27, 72, 0, 99, 9, 90)
#: Fixed values of the parameter table, in minutes of the original clock.
DURATIONS, SHARES, DELTAS = (5, 10, 15, 20, 25, 30, 35), (20, 40, 60, 80, 100), (1, 5, 10, 20)
SCALE_S = 12 * 60


def q_duration(spark: SparkSession, cell: int = CENTRE, t: int = 11, prob: int = 20) -> DataFrame:
    return located(spark, [(h, 0, cell, t * HOUR, h * HOUR, prob) for h in range(1, 8)])


def q_share(spark: SparkSession, cell: int = CENTRE, t: int = 11, hours: int = 2) -> DataFrame:
    return located(spark, [(p, 0, cell, t * HOUR, hours * HOUR, p) for p in SHARES])


def q_time(spark: SparkSession, cell: int = CENTRE, hours: int = 1, prob: int = 20) -> DataFrame:
    return located(spark, [(t, 0, cell, t * HOUR, hours * HOUR, prob) for t in range(24)])


def q_places(spark: SparkSession, cells: tuple[int, ...], t: int, hours: int, prob: int = 20, query_id: int = 1) -> DataFrame:
    return located(spark, [(query_id, n, c, t * HOUR, hours * HOUR, prob) for n, c in enumerate(cells)])


def q_growing(spark: SparkSession, t: int = 10, hours: int = 4, prob: int = 20) -> DataFrame:
    """Query k has the first k of nine places."""
    return located(spark, [(k, n, c, t * HOUR, hours * HOUR, prob) for k in range(1, 10) for n, c in enumerate(NINE[:k])])


def region_of(m: Movement, questions: DataFrame, plan: str = "exact") -> DataFrame:
    """The regions by a plan: ``exact`` (all segments in one pass), ``bounded`` (one place each), ``shared`` (several places), ``repeated`` (place by place)."""
    if plan == "exact":
        return exact.verify_all(questions, m.rows(questions), m.window, m.days, m.rule)
    if plan == "bounded":
        return reach.single(m, questions)[0]
    if plan == "shared":
        return reach.multi(m, questions)[0]
    if plan == "repeated":
        return reach.each_then_union(m, questions)[0]
    raise ValueError(f"plan: {plan}")


def lengths(m: Movement, questions: DataFrame, plan: str = "exact") -> DataFrame:
    """(param, segments, length_m) of the region of each query."""
    return metrics.covered_length(region_of(m, questions, plan), m.segments).withColumnRenamed("query_id", "param")


def members(m: Movement, questions: DataFrame, plan: str = "exact") -> DataFrame:
    """(param, segment_id, days_hit): the map of each query."""
    return region_of(m, questions, plan).select(F.col("query_id").alias("param"), "segment_id", "days_hit")


def static_against_timed(m: Movement, cell: int = CENTRE, hours: int = 2, prob: int = 20) -> DataFrame:
    """(param hour, static_segments, timed_segments): the range by the all-day fastest seconds, the same at every hour, beside the region that recorded movements allow at each."""
    q = q_time(m.spark, cell, hours, prob)
    flat = m.speeds.groupBy("segment_id").agg(F.min("fast_s").alias("step"))
    from isotrek.operators import network

    still = network.within_time(q.limit(1), hours * HOUR, m.adjacency, flat).agg(F.count(F.lit(1)).alias("static_segments"))
    timed = region_of(m, q).groupBy("query_id").agg(F.count(F.lit(1)).alias("n"))
    return q.select("query_id").join(timed, "query_id", "left").crossJoin(F.broadcast(still)).select(F.col("query_id").alias("param"), "static_segments", F.coalesce("n", F.lit(0)).alias("timed_segments"))


def costs(m: Movement, points: dict[int, DataFrame], strategies: tuple[str, ...]) -> DataFrame:
    """(param, strategy, seconds, verified, levels) of each point by each strategy, run one by one."""
    m.presence, m.speeds
    rows = []
    for param, q in points.items():
        for s in strategies:
            began = time.perf_counter()
            region, work = reach.multi(m, q) if s == "shared" else reach.each_then_union(m, q, batched=False) if s == "repeated" else reach.each_then_union(m, q) if s == "repeated_batched" else reach.single(m, q, s)
            region.count()
            rows.append((param, s, time.perf_counter() - began, int(work["verified"]), int(work["levels"])))
    return m.spark.createDataFrame(rows, "param int, strategy string, seconds double, verified int, levels int")


def by_count(m: Movement, questions: DataFrame) -> DataFrame:
    """(param, places, shared_verified, repeated_verified): segments each way verifies, for every query."""
    lists = m.hops(questions)
    from isotrek.plans.bounds import bound_multi, bound_single

    shared, _ = bound_multi(questions, lists, None, m.delta_s)
    apart = bound_single(questions, lists, m.delta_s)
    a = shared.groupBy("query_id").agg(F.countDistinct("segment_id").alias("shared_verified"))
    b = apart.groupBy("query_id").agg(F.countDistinct("start_no", "segment_id").alias("repeated_verified"))
    n = questions.groupBy("query_id").agg(F.countDistinct("start_no").alias("places"))
    return n.join(a, "query_id").join(b, "query_id").withColumnRenamed("query_id", "param")


def grid(spark: SparkSession, hours: DataFrame) -> DataFrame:
    """All parameter combinations at the given hours (id), in seconds of our clock: (dur_s, prob_pct, t_s, delta_s, algorithm)."""
    values = lambda name, xs: spark.createDataFrame([(x,) for x in xs], f"{name} int")
    frames = (values("prob_pct", SHARES), hours.select((F.col("id") * HOUR).cast("int").alias("t_s")), values("delta_s", [d * SCALE_S for d in DELTAS]), spark.createDataFrame([("exhaustive",), ("bounded",)], "algorithm string"))
    out = values("dur_s", [d * SCALE_S for d in DURATIONS])
    for f in frames:
        out = out.crossJoin(F.broadcast(f))  # lists of a few values each
    return out


def recommend(m: Movement, questions: DataFrame, k: int = 10, plan: str = "exact") -> DataFrame:
    """The k best venues inside a region: (s_suppkey, segment_id, s_acctbal)."""
    venues = table(m.spark, m.sf_dir, "supplier").select("s_suppkey", (F.col("s_suppkey") % 100).cast("long").alias("segment_id"), "s_acctbal")
    region = region_of(m, questions, plan).select("segment_id").distinct()
    return venues.join(region, "segment_id", "left_semi").orderBy(F.desc("s_acctbal"), "s_suppkey").limit(k)


def advertising(m: Movement, questions: DataFrame, plan: str = "exact") -> DataFrame:
    """Customers inside a region by market segment: (c_mktsegment, customers)."""
    audience = table(m.spark, m.sf_dir, "customer").select("c_mktsegment", (F.col("c_custkey") % 100).cast("long").alias("segment_id"))
    region = region_of(m, questions, plan).select("segment_id").distinct()
    return audience.join(region, "segment_id", "left_semi").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("customers"))


def chain(m: Movement, nation: int, t_s: int, dur_s: int, prob_pct: int, plan: str = "exact") -> DataFrame:
    """Coverage of a chain: the union over its branches, the suppliers of one nation: (segment_id, days_hit)."""
    branches = table(m.spark, m.sf_dir, "supplier").where(F.col("s_nationkey") == nation).select((F.col("s_suppkey") % 100).cast("long").alias("segment_id")).distinct()
    q = branches.select(F.lit(1).cast("long").alias("query_id"), F.col("segment_id").cast("int").alias("start_no"), "segment_id", F.lit(t_s).alias("t_s"), F.lit(dur_s).alias("dur_s"), F.lit(prob_pct).alias("prob_pct"))
    return region_of(m, q, plan).select("segment_id", "days_hit")


def dispatch(m: Movement, depots: tuple[int, ...], t_s: int, dur_s: int, prob_pct: int, plan: str = "exact") -> DataFrame:
    """Which depots reach the place of an incident: (cell, incidents, depots)."""
    q = located(m.spark, [(d, 0, d, t_s, dur_s, prob_pct) for d in depots])
    reached = region_of(m, q, plan).groupBy("segment_id").agg(F.count(F.lit(1)).alias("depots"))
    incidents = m.records.where((F.col("status") == "error") & (F.col("tod_s") >= t_s) & (F.col("tod_s") < t_s + dur_s)).groupBy(F.col("cell").cast("long").alias("segment_id")).agg(F.count(F.lit(1)).alias("incidents"))
    return incidents.join(reached, "segment_id", "left").select("segment_id", "incidents", F.coalesce("depots", F.lit(0)).cast("long").alias("depots"))


def ablation(m: Movement, questions: DataFrame, flag: str) -> tuple[DataFrame, dict]:
    """Parts of the method left out: no_inner, no_outer, no_dedupe, no_visited."""
    if flag == "no_outer":
        every = questions.select("query_id").distinct().crossJoin(F.broadcast(m.segments.select("segment_id")))
        from isotrek.plans.refine import oneshot

        return oneshot(questions, every, every.limit(0), m.rows(questions), m.window, m.days)
    if flag == "no_inner":
        return reach.single(m, questions, "oneshot", trust_inner=False)
    if flag == "with_inner":
        return reach.single(m, questions, "oneshot", trust_inner=True)
    if flag == "no_dedupe":
        return reach.multi(m, questions, dedupe="none")
    if flag == "no_visited":
        from isotrek.plans.refine import refine_inward

        outer, inner = reach.regions(m, questions)
        last = outer.groupBy("query_id").agg(F.max("round").alias("last"))
        ring = outer.join(last, "query_id").where("round = last")
        region, work = refine_inward(questions, ring, outer, inner, m.adjacency, m.rows(questions), m.window, m.days, revisit=True)
        work.pop("failed")
        return region, work
    raise ValueError(f"flag: {flag}")
