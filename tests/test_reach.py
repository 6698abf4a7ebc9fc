"""Worked examples on small literal networks, invariants, and the readings that matter."""

import pytest
from pyspark.sql import functions as F

from isotrek.functions import slots, spatial
from isotrek.operators import hops, index, matching, network
from isotrek.plans import bounds, exact, metrics, reach, refine, workloads
from isotrek.plans.cut import cut
from isotrek.plans.reach import Movement, located

H = "slot int, kind string, segment_id long, dst_segment long, cost_s int"
Q = "query_id long, start_no int, segment_id long, t_s int, dur_s int, prob_pct int"
V = "segment_id long, day_no int, tod_s int, traj_id long, seq int, speed_kmh double, crossing_s int"


def ask(spark, *rows):
    return spark.createDataFrame(list(rows), Q)


def hop_rows(spark, lists, slot=0, kind="far"):
    return spark.createDataFrame([(slot, kind, a, b, 0) for a, bs in lists.items() for b in bs], H)


def visit_rows(spark, rows):
    return spark.createDataFrame([(s, d, t, i, n, 10.0, None) for n, (s, d, t, i) in enumerate(rows)], V)


def ids(df, column="segment_id"):
    return {r[column] for r in df.select(column).collect()}


def undirected(spark, pairs):
    return spark.createDataFrame([x for a, b in pairs for x in ((a, b), (b, a))], "src_segment long, dst_segment long")


def test_share_of_days(spark):
    """A common trajectory on 20 of 100 days is 20 percent."""
    rows = [x for d in range(1, 21) for x in ((1, d, 10, d), (2, d, 500, d))] + [(2, d, 500, 1000 + d) for d in range(21, 101)]
    q = ask(spark, (1, 0, 1, 0, 600, 20))
    got = {r.segment_id: r for r in exact.probability(q, visit_rows(spark, rows), 300, 100).collect()}
    assert (got[2].days_hit, got[2].days_total) == (20, 100)
    assert ids(exact.verify_all(q, visit_rows(spark, rows), 300, 100)) == {1, 2}
    assert ids(exact.verify_all(ask(spark, (1, 0, 1, 0, 600, 21)), visit_rows(spark, rows), 300, 100)) == set()


def test_order_and_end_of_window(spark):
    rows = visit_rows(spark, [(1, 1, 100, 7), (2, 1, 50, 7), (3, 1, 700, 7), (4, 1, 600, 7), (5, 1, 699, 7)])
    q = ask(spark, (1, 0, 1, 0, 600, 1))
    assert ids(exact.probability(q, rows, 300, 30)) == {1, 2}
    assert ids(exact.probability(q, rows, 300, 30, closed=True)) == {1, 2, 4}
    assert ids(exact.probability(q, rows, 300, 30, rule="ordered")) == {1, 4, 5}
    assert ids(exact.probability(q, rows, 300, 30, rule="ordered", closed=True)) == {1, 3, 4, 5}


def test_onward_leaves_out_what_came_before(spark):
    rows = visit_rows(spark, [(2, 1, 50, 7), (1, 1, 100, 7), (2, 1, 400, 8), (3, 1, 500, 7), (4, 1, 650, 7), (1, 1, 300, 8)])
    q = ask(spark, (1, 0, 1, 0, 600, 1))
    assert ids(exact.probability(q, rows, 300, 30, rule="onward")) == {1, 3}
    assert ids(exact.probability(q, rows, 301, 30, rule="onward")) == {1, 2, 3}
    assert ids(exact.probability(q, rows, 300, 30)) == {1, 2, 3}


def test_any_start_unites_days(spark):
    rows = visit_rows(spark, [(1, 1, 0, 1), (3, 1, 5, 1), (2, 2, 0, 2), (3, 2, 5, 2)])
    q = ask(spark, (1, 0, 1, 0, 60, 100), (1, 1, 2, 0, 60, 100))
    best = {r.segment_id: r.days_hit for r in exact.probability(q, rows, 60, 2).collect()}
    united = {r.segment_id: r.days_hit for r in exact.probability(q, rows, 60, 2, combine="any_start").collect()}
    assert best[3] == 1 and united[3] == 2


def test_chain_of_lists(spark):
    far = hop_rows(spark, {1: [2, 6]}).unionByName(hop_rows(spark, {2: [5, 7], 6: [7, 9]}, 1))
    near = hop_rows(spark, {1: [3, 6]}, kind="near").unionByName(hop_rows(spark, {3: [3, 8], 6: [6]}, 1, "near"))
    q = ask(spark, (1, 0, 1, 0, 600, 20))
    assert ids(bounds.bound_single(q, far, 300)) == {1, 2, 6, 5, 7, 9}
    assert ids(bounds.bound_single(q, far, 300, shape="frontier")) == {5, 7, 9}
    assert ids(bounds.bound_single(q, near, 300, "near")) == {1, 3, 6, 8}
    assert ids(bounds.bound_single(q, far, 300, steps="floor")) == {1, 2, 6, 5, 7, 9}
    late = ask(spark, (1, 0, 1, 150, 300, 20))
    assert ids(bounds.bound_single(late, far, 300)) == {1, 2, 6, 5, 7, 9}, "both touched slots count"
    assert ids(bounds.bound_single(late, near, 300, "near")) == {1}, "no slot lies whole in the window"


@pytest.mark.parametrize("sent", [100_000, 0])
def test_lists_are_never_sent(spark, monkeypatch, sent):
    """Lists take a few bytes a row on disk: neither few nor many rows of state make Spark build them on the driver."""
    far = hop_rows(spark, {1: [1, 2, 6]}).unionByName(hop_rows(spark, {1: [1], 2: [2, 5], 6: [6, 7]}, 1))
    lists = cut(far.unionByName(hop_rows(spark, {1: [1, 2]}, kind="near")))
    monkeypatch.setattr(bounds, "SENT_STATE", sent)
    plans = []
    monkeypatch.setattr(bounds, "cut", lambda df, tag="state": plans.append(df._jdf.queryExecution().executedPlan().toString()) or cut(df, tag))
    q = ask(spark, (1, 0, 1, 0, 600, 20))
    both = {(r.kind, r.segment_id, r.round) for r in bounds.bound_both(q, lists, 300).collect()}
    assert both == {("far", 1, 0), ("far", 2, 1), ("far", 6, 1), ("far", 5, 2), ("far", 7, 2), ("near", 1, 0), ("near", 2, 1)}
    assert ids(bounds.bound_multi(q, lists, None, 300)[0]) == {1, 2, 5, 6, 7}
    joins = [line for p in plans for line in p.splitlines() if "Join" in line and "src#" in line]
    assert joins and not any("BuildRight" in j for j in joins)
    assert all(("BuildLeft" in j) == (sent > 0) for j in joins)


def test_statement_keeps_a_segment_once_a_round(spark):
    """Twelve segments that all list each other: 12 ** 4 ways, 12 rows a round."""
    far = None
    for slot in range(4):
        own = hop_rows(spark, {a: list(range(12)) for a in range(12)}, slot)
        far = own if far is None else far.unionByName(own)
    cut(far).createOrReplaceTempView("hops")
    spark.conf.set("spark.sql.cteRecursionRowLimit", 1000)
    try:
        got = spark.sql(bounds.SINGLE_SQL, args={"start": 3, "slot": 0, "slots": 24, "kind": "far", "rounds": 4}).collect()
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")
    assert {(r.segment_id, r.round) for r in got} == {(s, int(s != 3)) for s in range(12)}


def test_list_of_both_kinds(spark):
    near, far = hop_rows(spark, {1: [2, 5, 7, 9]}, kind="near"), hop_rows(spark, {1: [4, 6, 8, 10, 12, 14, 15]})
    row = hops.table(near, far, 0).collect()[0]
    assert row.near == [2, 5, 7, 9] and row.far == [4, 6, 8, 10, 12, 14, 15]


def test_elimination_across_starts(spark):
    """3 is on the list of 2 only, but nearer to 1; 4 is on the list of 1."""
    far = hop_rows(spark, {1: [1, 4], 2: [2, 3]})
    d = spark.createDataFrame([(1, 3, 1), (2, 3, 2), (1, 4, 1), (2, 4, 5), (1, 1, 0), (2, 2, 0), (1, 2, 3), (2, 1, 3)], "source long, segment_id long, cost long")
    q = ask(spark, (1, 0, 1, 0, 300, 20), (1, 1, 2, 0, 300, 20))
    assert ids(bounds.bound_multi(q, far, d, 300, dedupe="nearest")[0]) == {1, 2, 4}
    for way in ("none", "assign"):
        assert ids(bounds.bound_multi(q, far, d, 300, dedupe=way)[0]) == {1, 2, 3, 4}


def test_inward_visits_once_and_stays_inside(spark):
    """Two inward paths from failing 4 and 5 meet in 3; 9 is a neighbour outside the outer region."""
    adj = undirected(spark, [(1, 2), (2, 3), (3, 4), (3, 5), (5, 9)])
    rows = visit_rows(spark, [(1, 1, 0, 1), (2, 1, 5, 1), (3, 1, 9, 1), (9, 1, 9, 1)])
    q = ask(spark, (1, 0, 1, 0, 60, 100))
    region = lambda *xs: spark.createDataFrame([(1, x) for x in xs], "query_id long, segment_id long")
    kept, work = refine.refine_inward(q, region(4, 5), region(1, 2, 3, 4, 5), region(1), adj, rows, 60, 1)
    assert ids(kept.where("role = 'outline'")) == {3}
    assert work["verified"] == 2 + 1 + 1 and work["levels"] == 2
    full = refine.fill(q, kept.where("role = 'outline'"), region(1, 2, 3, 4, 5), region(4, 5), adj)
    assert ids(full) == {1, 2, 3}


def test_expansion_misses_what_lies_behind_a_hole(spark):
    adj = undirected(spark, [(1, 2), (2, 3)])
    rows = visit_rows(spark, [(1, 1, 0, 1), (3, 1, 5, 1)])
    q = ask(spark, (1, 0, 1, 0, 60, 100))
    assert ids(exact.expand_verify(q, rows, adj, 60, 1)[0]) == {1}
    assert ids(exact.expand_verify(q, rows, adj, 60, 1, prune=False)[0]) == {1, 3}
    assert ids(exact.verify_all(q, rows, 60, 1)) == {1, 3}


def test_zero_speed_gives_no_lower_bound(spark):
    rows = spark.createDataFrame([(1, 1, 0, 1, 0, 0.0, None), (1, 1, 5, 1, 1, 36.0, None), (1, 1, 9, 1, 2, 72.0, None)], V)
    seg = spark.createDataFrame([(1, 1000)], "segment_id long, length_m long")
    r = index.profile(rows, 3600, seg, "reported", fallback=False).collect()[0]
    assert (r.fast_s, r.slow_s, r.n_obs) == (50, 100, 2)


def test_both_builders_of_lists_agree(spark, sf_dir):
    m = Movement(spark, sf_dir, split="speedcap")
    for kind, partial in (("far", "touch"), ("far", "finish"), ("near", "touch")):
        a = hops.build(m.adjacency, m.speeds, [11, 12], 3600, kind, partial)
        b = hops.relaxed(m.adjacency, m.speeds, [11, 12], 3600, kind, partial)
        assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty(), (kind, partial)


def test_plans_agree_and_bounds_hold(spark, sf_dir):
    m = Movement(spark, sf_dir, split="speedcap")
    q = located(spark, [(c, 0, c, 11 * 3600, 2 * 3600, 1) for c in (0, 23, 55, 99)])
    truth = reach.single(m, q, "all")[0]
    for s in ("forward", "oneshot"):
        got = reach.single(m, q, s)[0].select("query_id", "segment_id", "days_hit")
        want = truth.select("query_id", "segment_id", "days_hit")
        assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty(), s
    outer, inner = reach.regions(m, q)
    t = metrics.tightness(outer, inner, truth).collect()
    assert all(r.outside == 0 and r.inner <= r.outer for r in t)
    found = reach.single(m, q, "expand")[0]
    assert found.join(truth, ["query_id", "segment_id"], "left_anti").isEmpty()


def test_one_place_of_several_is_the_single_question(spark, sf_dir):
    m = Movement(spark, sf_dir, split="speedcap")
    q = located(spark, [(1, 0, 55, 11 * 3600, 2 * 3600, 1)])
    twice = located(spark, [(1, 0, 55, 11 * 3600, 2 * 3600, 1), (1, 1, 55, 11 * 3600, 2 * 3600, 1)])
    single = ids(reach.single(m, q)[0])
    assert ids(reach.multi(m, q)[0]) == single == ids(reach.multi(m, twice)[0])


def test_trends(spark, sf_dir):
    m = Movement(spark, sf_dir)
    by_l = {r.param: r.length_m for r in workloads.lengths(m, workloads.q_duration(spark, prob=1)).collect()}
    assert [by_l[k] for k in sorted(by_l)] == sorted(by_l.values())
    q = located(spark, [(p, 0, 55, 11 * 3600, 4 * 3600, p) for p in (1, 5, 10)])
    rows = exact.verify_all(q, m.visits, m.window, m.days).groupBy("query_id").agg(F.collect_set("segment_id").alias("s")).collect()
    sets = {r.query_id: set(r.s) for r in rows}
    assert sets.get(10, set()) <= sets.get(5, set()) <= sets[1]


def test_place_off_the_network_has_no_answer(spark):
    from isotrek.sources import fixtures
    from isotrek.sources.readers import questions

    q = questions(spark, [(1, 0, 0.0, 0.0, 0, 600, 20), (2, 0, fixtures.LON_0, fixtures.LAT_0, 0, 600, 20)])
    assert [(r.query_id, r.segment_id) for r in reach.locate(q, fixtures.cells(spark)).collect()] == [(2, 55)]
    with pytest.raises(ValueError):
        questions(spark, [(1, 0, 0.0, 0.0, 0, 600, 0)])


def test_places_on_roads_are_located_once(spark):
    """Plans use questions many times over: they hold the found segments, not the search for them."""
    from isotrek import queries

    q = queries.lane_places(spark, (55,))
    plan = q._jdf.queryExecution().executedPlan().toString()
    assert "FileScan parquet" in plan and "Join" not in plan and ids(q) == {queries.LANE_START}


def test_cutting_keeps_length(spark):
    pieces = spark.createDataFrame([(1, 1, 10, 11, 1234, False, "primary"), (2, 1, 11, 12, 500, True, "primary"), (3, 1, 12, 13, 499, True, "primary")], "road_id long, piece_no int, src_node long, dst_node long, length_m long, oneway boolean, level string")
    for mode in ("equal", "fixed"):
        cut = network.resegment(pieces, 500, mode)
        total = {(r.road_id, r.forward): (r.n, r.m, r.most) for r in cut.groupBy("road_id", "forward").agg(F.count(F.lit(1)).alias("n"), F.sum("length_m").alias("m"), F.max("length_m").alias("most")).collect()}
        assert total[1, True][:2] == (3, 1234) == total[1, False][:2] and total[1, True][2] <= 500
        assert total[2, True][:2] == (1, 500) and (2, False) not in total and total[3, True][0] == 1
        adj = network.adjacency(cut)
        assert not adj.isEmpty() and adj.where("src_segment = dst_segment").isEmpty()


def test_matching_with_heading_and_chain(spark):
    line = "segment_id long, oneway boolean, shape array<struct<lon:double,lat:double>>"
    seg = spark.createDataFrame([(1, True, [(0.0, 0.0), (0.01, 0.0)]), (2, True, [(0.01, 0.0001), (0.0, 0.0001)])], line)
    pts = spark.createDataFrame([(1, 0.005, 0.00004, 90.0), (2, 0.005, 0.00004, 270.0), (3, 5.0, 5.0, 0.0)], "point_id long, lon double, lat double, heading double")
    plain = {r.point_id: r.segment_id for r in matching.nearest(pts, seg, 100, 0.02).collect()}
    aware = {r.point_id: r.segment_id for r in matching.nearest(pts, seg, 100, 0.02, heading=True).collect()}
    assert plain == {1: 1, 2: 1} and aware == {1: 1, 2: 2}
    cand = spark.createDataFrame([(1, 0, 1, 1.0), (1, 1, 2, 5.0), (1, 1, 9, 4.0), (1, 2, 3, 1.0)], "traj_id long, seq int, segment_id long, distance_m double")
    chain = matching.sequence(cand, [(1, 2), (2, 3)]).orderBy("seq").collect()
    assert [r.segment_id for r in chain] == [1, 2, 3]


def test_connect_by_table(spark):
    rows = spark.createDataFrame([(1, 1, 0, 0, 1), (1, 1, 30, 1, 4), (1, 1, 40, 2, 9)], "traj_id long, day_no int, tod_s int, seq int, segment_id long")
    paths = spark.createDataFrame([(1, 4, [2, 3, 4])], "src long, dst long, hops array<long>")
    got = sorted((r.tod_s, r.segment_id) for r in matching.connect_by_table(rows, paths).collect())
    assert got == [(0, 1), (10, 2), (20, 3), (30, 4), (40, 9)]


def test_slots(spark):
    r = spark.range(1).select(slots.touched(F.lit(100), F.lit(600), 300).alias("c"), slots.touched(F.lit(0), F.lit(600), 300, "floor").alias("f"), slots.touched(F.lit(0), F.lit(600), 300, "inclusive").alias("i"), slots.at_round(F.lit(86_000), 3600, 2).alias("r")).collect()[0]
    assert (r.c, r.f, r.i, r.r) == (3, 2, 3, 1)


def test_spatial_builds(spark):
    from isotrek.sources import fixtures

    cells = fixtures.cells(spark)
    assert spatial.with_keys(cells, 0.4).select("zkey").distinct().count() > 50
    assert spatial.build(cells, 10, "str").select("strip", "leaf").distinct().count() >= 9
    assert spatial.build(cells, 0.5).count() >= 100


def test_choice_of_plan():
    assert refine.choose(10, 1e6, 50, 20, 5, forward=True) == "forward"
    assert refine.choose(10, 1.0, 50, 20, 5, forward=False) == "oneshot"
    assert refine.choose(10, 1e9, 50, 2, 5, forward=False) == "levelwise"


def test_plans_prune_and_stay_native(spark, sf_dir, tmp_path):
    m = Movement(spark, sf_dir)
    index.write_presence(m.presence, str(tmp_path / "p"), files=4)
    rows = index.scan(spark.read.parquet(str(tmp_path / "p")), 3600, 11 * 3600, 7200)
    plan = rows.where("segment_id = 55")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(slot_hour" in plan and "PushedFilters: [IsNotNull(" in plan and "IsNotNull(segment_id)" in plan
    text = exact.verify_all(located(spark, [(1, 0, 55, 39600, 7200, 10)]), m.visits, 3600, 30)._jdf.queryExecution().toString()
    assert "Python" not in text and "Cartesian" not in text and "NestedLoop" not in text


def scans(df):
    """The file scans of a plan, as text."""
    df.sparkSession.conf.set("spark.sql.maxMetadataStringLength", 10_000)
    text = df._jdf.queryExecution().executedPlan().toString()
    return [line for line in text.splitlines() if "FileScan parquet" in line]


def test_plans_read_the_presence_index_with_filters(spark, sf_dir):
    m = Movement(spark, sf_dir, split="speedcap")
    q = located(spark, [(1, 0, 55, 11 * 3600, 2 * 3600, 1)])
    assert m.rows(q) is m.presence
    pruned = lambda line, column: "slot_hour" in line.split("PartitionFilters")[1].split("]")[0] and f"({column}," in line.split("PushedFilters")[1]
    starts = [x for x in scans(exact.start_ids(q, m.presence, m.window)) if "slot_hour" in x]
    assert starts and all(pruned(x, "segment_id") for x in starts)
    for strategy in ("all", "oneshot"):
        own = [x for x in scans(reach.single(m, q, strategy)[0]) if "slot_hour" in x]
        assert own and all("slot_hour" in x.split("PartitionFilters")[1].split("]")[0] for x in own), strategy
    some = spark.createDataFrame([(1, 55), (1, 56)], "query_id long, segment_id long")
    level = [x for x in scans(exact.probability(q, m.presence, m.window, m.days, some)) if "slot_hour" in x]
    assert level and all(pruned(x, "segment_id") for x in level)
    forward = [x for x in scans(reach.single(m, q, "forward")[0]) if "slot_hour" in x]
    assert any(pruned(x, "traj_id") for x in forward)
    # a window inside one slot is decided by the visits themselves
    odd = located(spark, [(1, 0, 55, 11 * 3600 + 60, 600, 1)])
    assert m.rows(odd) is m.visits
    whole = exact.start_ids(q, m.presence, m.window)
    assert whole.exceptAll(exact.start_ids(q, m.visits, m.window)).isEmpty() and not whole.isEmpty()
    got, want = reach.single(m, odd, "all")[0], exact.verify_all(odd, m.visits, m.window, m.days)
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_any_network_answers(spark, sf_dir):
    """Streets cut into directed parts, with denser vehicles: all plans agree, places are found on the roads."""
    from isotrek import queries
    from isotrek.sources import fixtures

    segments = queries.lane_segments_of(spark)
    records = matching.trajectory_id(fixtures.gps(spark, "/root/testdata/sf0.01", pool=40), "speedcap")
    visits = fixtures.lane_visits(matching.connect(records, ends=True), queries.PARTS)
    m = Movement.on(segments, network.adjacency(segments), visits, window_s=3600)
    q = queries.lane_places(spark, (55,), dur_s=3600, prob=10)
    truth = reach.single(m, q, "all")[0].select("query_id", "segment_id", "days_hit")
    assert truth.count() > 5
    for s in ("forward", "oneshot"):
        got = reach.single(m, q, s)[0].select("query_id", "segment_id", "days_hit")
        assert got.exceptAll(truth).isEmpty() and truth.exceptAll(got).isEmpty(), s
    found, work = reach.single(m, q, "expand")
    assert found.join(truth, ["query_id", "segment_id"], "left_anti").isEmpty() and work["levels"] > 5
    for dedupe in ("assign", "nearest"):
        both = queries.lane_places(spark, (55, 22), dur_s=3600, prob=10)
        got = reach.multi(m, both, dedupe)[0].select("query_id", "segment_id", "days_hit")
        want = reach.single(m, both, "all")[0].select("query_id", "segment_id", "days_hit")
        assert got.exceptAll(want).isEmpty() and (dedupe == "nearest" or want.exceptAll(got).isEmpty()), dedupe


def test_records_on_given_roads(spark, sf_dir):
    """Raw points off their junctions, one-way streets, shortest ways between: every visit follows its neighbour, and a question is answered."""
    from isotrek import queries
    from isotrek.sources import fixtures

    whole = queries.pieces(spark, sf_dir).withColumn("length_m", F.lit(50_000).cast("long"))
    segments = network.with_shapes(network.resegment(whole, 50_000), whole).cache()
    adjacency = network.adjacency(segments, u_turns=True).cache()
    records = fixtures.jittered(fixtures.gps(spark, sf_dir, pool=5)).where("tod_s BETWEEN 36000 AND 54000")
    m = Movement.from_records(segments, adjacency, records, 30_000, 0.5, 400_000, rule="onward", window_s=3600)
    assert m.visits.count() > records.count()
    order = "PARTITION BY traj_id ORDER BY tod_s, seq"
    m.visits.createOrReplaceTempView("road_visits")
    adjacency.createOrReplaceTempView("road_adjacency")
    moves = spark.sql(f"SELECT crossing_s, segment_id, lag(segment_id) OVER ({order}) AS before FROM road_visits").where("crossing_s IS NOT NULL AND before <> segment_id")
    broken = moves.join(adjacency, (F.col("before") == F.col("src_segment")) & (F.col("segment_id") == F.col("dst_segment")), "left_anti")
    assert moves.count() > 100 and broken.count() < 0.02 * moves.count()  # two records of one second may come in either order
    busy = m.visits.where("tod_s BETWEEN 39600 AND 43199").groupBy("segment_id").count().orderBy(F.desc("count"), "segment_id").first().segment_id
    q = ask(spark, (1, 0, busy, 39_600, 7200, 3))
    truth = reach.single(m, q, "all")[0]
    assert truth.count() >= 1
    got = reach.single(m, q)[0]
    assert got.join(truth, ["query_id", "segment_id"], "left_anti").isEmpty()


def test_reading_is_observed(spark, sf_dir):
    m = Movement(spark, sf_dir, split="speedcap")
    q = located(spark, [(1, 0, 55, 11 * 3600, 2 * 3600, 1)])
    whole = metrics.scanned(exact.verify_all(q, m.visits, m.window, m.days))
    part = metrics.scanned(exact.verify_all(q, m.presence, m.window, m.days))
    assert 0 < part["rows"] < whole["rows"] and part["files"] > 0 and part["bytes"] > 0
    assert metrics.stored(spark, m.presence._isotrek_path)["bytes"] > 0


def test_tables_of_a_database_and_buckets(spark, tmp_path):
    from isotrek.sources import readers, sinks

    url = f"jdbc:derby:{tmp_path}/db;create=true"
    rows = spark.sql("SELECT id AS object_id, timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(0, CAST(id AS INT)) AS ts, 1.0D AS lon, 2.0D AS lat, 3.0D AS speed_kmh, 4.0D AS heading, true AS occupied FROM range(24)")
    rows.write.format("jdbc").options(url=url, dbtable="gps").mode("overwrite").save()
    read = readers.gps_jdbc(spark, url, "gps", "2024-01-01 00:00:00", "2024-01-02 00:00:00", 4)
    assert read.count() == 24 and read.rdd.getNumPartitions() == 4
    for name in ("left_b", "right_b"):
        sinks.bucketed(spark.range(100).withColumnRenamed("id", "segment_id"), name, 4, "segment_id")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        plan = spark.table("left_b").join(spark.table("right_b"), "segment_id")._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "SortMergeJoin" in plan and "Exchange" not in plan
    for name in ("left_b", "right_b"):
        spark.sql(f"DROP TABLE {name}")


def test_lists_of_a_large_grid(spark):
    from isotrek.sources import fixtures

    side = 224
    adj = fixtures.lattice_adjacency(spark, side).cache()
    speeds = spark.range(side * side).select(F.col("id").alias("segment_id"), F.explode(F.array(F.lit(3), F.lit(4))).alias("slot"), F.lit(60).alias("fast_s"), F.lit(90).alias("slow_s"))
    far = hops.build(adj, speeds, [3, 4], 120, "far").groupBy("slot").agg(F.count(F.lit(1)).alias("n"), F.max("cost_s").alias("most"))
    n = side * side
    reachable = 1 + 4 + 8 + 12  # itself, one free step, then two paid ones
    assert all(0.9 * reachable * n < r.n <= reachable * n and r.most == 120 for r in far.collect())


def test_midnight_and_days_that_count(spark):
    rows = visit_rows(spark, [(1, 1, 86_000, 7), (2, 2, 100, 7), (3, 2, 5000, 7)])
    q = ask(spark, (1, 0, 1, 85_000, 3600, 1))
    assert ids(exact.probability(q, rows, 1800, 30)) == {1}
    assert ids(exact.probability(q, slots.next_day(rows), 1800, 30)) == {1, 2}
    days = exact.counted_days(rows, "weekday", "2024-01-06")  # a Saturday
    assert days.isEmpty() and exact.counted_days(rows, "observed").count() == 2
    assert exact.probability(q, rows, 1800, 30, counted=days).isEmpty()


def test_outward_search_goes_on_to_the_end(spark):
    n = 230
    adj = spark.createDataFrame([(i, i + 1) for i in range(n)], "src_segment long, dst_segment long")
    rows = visit_rows(spark, [(i, 1, 0, 1) for i in range(n + 1)])
    found, work = exact.expand_verify(ask(spark, (1, 0, 218, 0, 60, 100)), rows, adj, 60, 1)
    assert found.count() == 13 and work["levels"] == 13


def test_ablations_cost_more(spark, sf_dir):
    m = Movement(spark, sf_dir, split="speedcap")
    q = located(spark, [(1, 0, 0, 11 * 3600, 3600, 1)])
    base = reach.single(m, q)
    wide = workloads.ablation(m, q, "no_outer")
    assert wide[1]["verified"] == 100 > base[1]["verified"]
    assert ids(wide[0]) == ids(base[0])
    assert workloads.ablation(m, q, "with_inner")[1]["verified"] < base[1]["verified"]


def test_costs_table(spark, sf_dir):
    m = Movement(spark, sf_dir, split="speedcap")
    q = workloads.q_places(spark, (55, 22), 11, 1, 5)
    rows = {r.strategy: r for r in workloads.costs(m, {1: q}, ("shared", "repeated_batched")).collect()}
    assert rows["shared"].verified <= rows["repeated_batched"].verified


def test_sources_and_sinks(spark, tmp_path, sf_dir):
    from isotrek.sources import readers, sinks

    (tmp_path / "r.wkt").write_text("7\ttrue\tprimary\tLINESTRING(1 2, 3 4.5)\n")
    r = readers.roads_wkt(spark, str(tmp_path / "r.wkt")).collect()[0]
    assert (r.road_id, r.oneway, [tuple(p) for p in r.shape]) == (7, True, [(1.0, 2.0), (3.0, 4.5)])
    (tmp_path / "r.json").write_text('{"type":"Feature","geometry":{"type":"LineString","coordinates":[[1,2],[3,4]]},"properties":{"road_id":8,"oneway":false,"level":"x"}}\n')
    assert readers.roads_geojson(spark, str(tmp_path / "r.json")).collect()[0].road_id == 8
    (tmp_path / "g.csv").write_text("object_id,ts,lon,lat,speed_kmh,heading,occupied\n1,2024-01-01 10:00:00,1.0,2.0,30.0,,true\nx,y\n")
    rows = readers.gps_csv(spark, str(tmp_path / "g.csv")).collect()
    assert rows[0].object_id == 1 and rows[0]._corrupt is None and rows[1]._corrupt == "x,y"
    m = Movement(spark, sf_dir)
    region = exact.verify_all(located(spark, [(1, 0, 55, 39600, 7200, 1)]), m.visits, 3600, 30)
    sinks.geojson(region, m.segments, str(tmp_path / "out"))
    assert spark.read.text(str(tmp_path / "out")).count() == region.count()
    assert sinks.wkt(m.segments).count() == 100


def test_streams(spark, sf_dir, tmp_path):
    from isotrek.streaming import intake

    src = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("user_id").alias("object_id"), F.col("ts").cast("timestamp").alias("ts"), F.get_json_object("props", "$.k").cast("int").alias("cell"), F.col("value").alias("speed_kmh"))
    src.repartition(1).sortWithinPartitions("ts").write.parquet(str(tmp_path / "in"))
    stream = lambda: spark.readStream.schema(src.schema).parquet(str(tmp_path / "in"))

    def run(df, name):
        df.writeStream.format("parquet").option("path", str(tmp_path / name)).option("checkpointLocation", str(tmp_path / f"{name}-log")).outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(str(tmp_path / name))

    assert run(intake.deduplicated(stream()), "dedupe").count() == src.dropDuplicates(["object_id", "ts"]).count()
    seg = stream().withColumn("segment_id", F.col("cell").cast("long"))
    assert run(intake.trips(stream()), "trips").count() > 0
    pairs = run(intake.live_reach(seg, 55, "6 hours"), "reach")
    assert pairs.where("t2 < t1").isEmpty()
    linked = run(intake.connected(stream()), "connected")
    assert linked.count() == src.count() - src.select("object_id").distinct().count()
    for _ in range(2):  # a batch that is run again replaces itself
        intake.append_by_hour(str(tmp_path / "sink"))(src, 3)
    assert spark.read.parquet(str(tmp_path / "sink")).count() == src.count()


def test_late_records_are_found_and_repaired(spark, sf_dir, tmp_path):
    from isotrek.streaming import intake

    rows = [("2024-01-01 10:05:00", 1, 30.0), ("2024-01-01 11:10:00", 1, 20.0), ("2024-01-01 15:00:00", 2, 10.0)]
    late = [("2024-01-01 10:20:00", 1, 50.0), ("2024-01-01 10:30:00", 3, 5.0), ("2024-01-01 18:00:00", 2, 11.0), ("2024-01-01 22:00:00", 2, 11.0)]
    kind = "ts timestamp, segment_id long, speed_kmh double"
    for n, part in enumerate((rows, late)):
        frame = spark.createDataFrame([(spark.sql(f"SELECT timestamp'{t}'").first()[0], s, v) for t, s, v in part], kind)
        frame.coalesce(1).write.parquet(str(tmp_path / f"part{n}"))
        (tmp_path / "in").mkdir(exist_ok=True)
        for f in (tmp_path / f"part{n}").glob("*.parquet"):
            f.rename(tmp_path / "in" / f"{n}.parquet")
        # one run for each file, with one log: the second run meets records behind the watermark
        stream = spark.readStream.schema(kind).parquet(str(tmp_path / "in"))
        counts = intake.slot_counts(stream)
        counts.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "log")).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    out, raw = spark.read.schema(counts.schema).parquet(str(tmp_path / "out")), spark.read.schema(kind).parquet(str(tmp_path / "in"))
    missed = {(r.start.hour, r.segment_id): (r.emitted, r.records) for r in intake.late_slots(out, raw).collect()}
    assert missed == {(10, 1): (1, 2), (10, 3): (0, 1)}
    whole = {(r.start.hour, r.segment_id): (r.records, r.v_max) for r in intake.repaired(out, raw).collect()}
    assert whole[10, 1] == (2, 50.0) and whole[10, 3] == (1, 5.0) and whole[11, 1] == (1, 20.0)


def test_llm_is_used_by_nothing_else():
    import pathlib

    root = pathlib.Path(__file__).resolve().parents[1] / "isotrek"
    for f in root.rglob("*.py"):
        if "llm" not in f.relative_to(root).parts:
            assert "llm" not in f.read_text(), f
