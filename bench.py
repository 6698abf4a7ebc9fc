"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
PLAIN = ("verify_all", "verify_forward", "prob_ordered", "len_by_L", "len_by_prob", "len_by_T", "multi_len_by_count", "hops_far_slot11", "presence_rows", "match_nearest")


def main() -> None:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from isotrek import queries
    from isotrek.plans import exact, metrics, reach, workloads
    from isotrek.plans.metrics import reduction
    from isotrek.plans.reach import Movement
    from isotrek.sources.sinks import noop

    spent: dict[str, float] = {}

    def timed(name: str, make) -> object:
        began = time.perf_counter()
        out = make()
        spent[name] = round(time.perf_counter() - began, 3)
        return out

    noop(queries.QUERIES["gps_records"](spark, SF_DIR))  # starts the session
    for name in PLAIN:
        timed(name, lambda name=name: noop(queries.QUERIES[name](spark, SF_DIR)))

    # the experiments' comparisons: indexes are built once and timed apart, then each strategy answers the same questions
    work: dict[str, int] = {}
    sweeps: dict[str, dict[str, float]] = {}

    def answered(m: Movement, q, strategy: str) -> tuple[float, int]:
        """(seconds, verified segments) of one question by one strategy."""
        began = time.perf_counter()
        make = {"shared": lambda: reach.multi(m, q), "repeated": lambda: reach.each_then_union(m, q, batched=False)}.get(strategy, lambda: reach.single(m, q, strategy))
        region, own = make()
        noop(region)
        return round(time.perf_counter() - began, 3), own["verified"]

    def headline(name: str, m: Movement, q, strategy: str) -> None:
        spent[name], work[name] = answered(m, q, strategy)

    def swept(name: str, m: Movement, points: dict, strategies: tuple[str, ...]) -> None:
        for point, q in points.items():
            m.hops(q)
            for s in strategies:
                known = f"{name}_{s}_{point}"
                seconds, verified = (spent[known], work[known]) if known in spent else answered(m, q, s)
                sweeps.setdefault(f"{name}_{s}", {})[str(point)] = seconds
                sweeps.setdefault(f"{name}_{s}_verified", {})[str(point)] = verified

    m = Movement(spark, SF_DIR, split="speedcap")
    timed("index_build", lambda: (m.presence, m.by_trajectory, m.speeds, m.hops(workloads.q_duration(spark))))
    for hours in (1, 4, 7):
        q = workloads.q_places(spark, (workloads.CENTRE,), 11, hours)
        for strategy in ("expand", "oneshot", "all"):
            headline(f"single_{strategy}_{hours}h", m, q, strategy)
    for places in (1, 3, 9):
        q = workloads.q_places(spark, workloads.NINE[:places], 10, 4)
        m.hops(q)
        for strategy in ("shared", "repeated"):
            headline(f"multi_{strategy}_{places}", m, q, strategy)
    centre = (workloads.CENTRE,)
    swept("single", m, {f"{h}h": workloads.q_places(spark, centre, 11, h) for h in range(1, 8)}, ("expand", "oneshot", "all"))
    swept("share", m, {p: workloads.q_places(spark, centre, 11, 2, p) for p in workloads.SHARES}, ("expand", "oneshot"))
    swept("hour", m, {t: workloads.q_places(spark, centre, t, 1) for t in (6, 7, 8, 11, 17, 18, 20)}, ("expand", "oneshot"))
    swept("places", m, {k: workloads.q_places(spark, workloads.NINE[:k], 10, 4) for k in (1, 3, 5, 7, 9)}, ("shared",))
    swept("three", m, {f"{h}h": workloads.q_places(spark, workloads.THREE, 11, h) for h in (1, 3, 5, 7)}, ("shared", "repeated"))
    for d in workloads.DELTAS:
        apart = Movement(spark, SF_DIR, split="speedcap", delta_s=d * workloads.SCALE_S, window_s=workloads.HOUR)
        apart.presence, apart.speeds
        swept("slot", apart, {apart.delta_s: workloads.q_places(spark, centre, 11, 4)}, ("oneshot",))

    # streets cut to 3,600 directed segments: what the levels of an outward search cost
    q = queries.lane_places(spark, centre, dur_s=workloads.HOUR, prob=20)
    lanes = queries.lane_movement(spark, SF_DIR)
    timed("lane_index_build", lambda: (lanes.presence, lanes.speeds, lanes.hops(q)))
    for strategy in ("expand", "oneshot", "all"):
        headline(f"lane_{strategy}_1h", lanes, q, strategy)
    q = workloads.q_places(spark, centre, 11, 2)
    read = {"visits": metrics.scanned(exact.verify_all(q, m.visits, m.window, m.days)), "presence": metrics.scanned(exact.verify_all(q, m.presence, m.window, m.days)), "forward": metrics.scanned(reach.single(m, q, "forward")[0])}
    size = {name: metrics.stored(spark, df._isotrek_path) for name, df in (("presence", m.presence), ("by_trajectory", m.by_trajectory), ("visits", m.visits), ("lane_presence", lanes.presence))}
    saved = lambda own, base: round(reduction(own, base), 3)
    measures = {
        "verified": work,
        "time_saved_single": {k: saved(v, sweeps["single_expand"][k]) for k, v in sweeps["single_oneshot"].items()},
        "time_saved_share": {k: saved(v, sweeps["share_expand"][k]) for k, v in sweeps["share_oneshot"].items()},
        "time_saved_hour": {k: saved(v, sweeps["hour_expand"][k]) for k, v in sweeps["hour_oneshot"].items()},
        "time_saved_lanes": {"1h": saved(spent["lane_oneshot_1h"], spent["lane_expand_1h"])},
        "time_saved_multi": {k: saved(spent[f"multi_shared_{k}"], spent[f"multi_repeated_{k}"]) for k in (1, 3, 9)},
        "time_saved_three": {k: saved(v, sweeps["three_repeated"][k]) for k, v in sweeps["three_shared"].items()},
        "verified_saved_multi": {k: saved(work[f"multi_shared_{k}"], work[f"multi_repeated_{k}"]) for k in (1, 3, 9)},
        "scanned": read,
        "stored": size,
        "sweeps": sweeps,
    }
    try:
        from isotrek.llm.queries import QUERIES as training
    except ImportError:
        training = {}
    for name, make in training.items():
        timed(name, lambda make=make: noop(make(spark, SF_DIR)))
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(spent.values()), 3), "unit": "sec", "queries": spent, "sf": os.path.basename(SF_DIR.rstrip("/")).removeprefix("sf"), "measures": measures}))


if __name__ == "__main__":
    main()
