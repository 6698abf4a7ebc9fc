"""Named queries over the given tables, and the same answers stated in SQL for another engine."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isotrek.functions import slots, spatial
from isotrek.functions.sql import PROBABILITY_SQL, register
from isotrek.operators import hops, index, matching, network, trajectories
from isotrek.plans import bounds, exact, metrics, reach, workloads
from isotrek.plans.cut import cut, shared_dir, there
from isotrek.plans.reach import Movement, located
from isotrek.sources import fixtures, sinks
from isotrek.sources.readers import table

HOUR = 3600
T, WINDOW, DUR, PROB, DAYS, CENTRE = 11 * HOUR, 2 * HOUR, 4 * HOUR, 10, fixtures.DAYS, 55

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    """Register a query under its function's name, with its SQL twin."""

    def keep(f: Callable) -> Callable:
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


_MADE: dict[tuple, Movement] = {}


def kept(spark: SparkSession, key: tuple, make: Callable[[], Movement]) -> Movement:
    """One set of movements and indexes for all queries of a session, as long as its tables are there."""
    key = (spark.sparkContext.applicationId, shared_dir(spark), *key)
    m = _MADE.get(key)
    if m is None or not there(m.visits):
        _MADE[key] = m = make()
    return m


def movement(spark: SparkSession, sf_dir: str, split: str = "none", **more: object) -> Movement:
    options = {"window_s": WINDOW} | more
    return kept(spark, (sf_dir, split, *sorted(options.items())), lambda: Movement(spark, sf_dir, split=split, **options))


def one(spark: SparkSession, cell: int = CENTRE, prob: int = PROB, dur: int = DUR) -> DataFrame:
    return located(spark, [(1, 0, cell, T, dur, prob)])


# ---- the same movements in SQL

GPS = """gps AS (
  SELECT event_id, user_id AS object_id, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) + 1 AS INTEGER) AS day_no,
         CAST(hour(ts) * 3600 + minute(ts) * 60 + second(ts) AS INTEGER) AS tod_s,
         CAST(regexp_extract(props, '[0-9]+') AS INTEGER) AS cell, value AS speed_kmh, event_type AS status
  FROM events)"""
RUSH_GPS = GPS.replace("value AS speed_kmh", "CASE WHEN hour(ts) IN (7, 8, 17, 18) THEN value * 0.4 ELSE value END AS speed_kmh").replace("FROM events)", "FROM events WHERE hour(ts) NOT IN (7, 8, 17, 18) OR event_id % 3 = 0)")
HOPS = "(abs(c0 % 10 - cell % 10) + abs(c0 // 10 - cell // 10))"


def visits_sql(split: str = "none", gps: str = GPS) -> str:
    ids = """ids AS (SELECT *, object_id * 1000 + day_no AS traj_id FROM gps)"""
    if split == "speedcap":
        ids = """days AS (SELECT *, object_id * 1000 + day_no AS day_id FROM gps),
          lags AS (SELECT *, lag(cell) OVER w AS c0, lag(tod_s) OVER w AS t0 FROM days WINDOW w AS (PARTITION BY day_id ORDER BY tod_s, event_id)),
          ids AS (SELECT event_id, object_id, day_no, tod_s, cell, speed_kmh, status,
                    day_id * 100 + CAST(sum(CASE WHEN tod_s - t0 < 1200 * (abs(c0 % 10 - cell % 10) + abs(c0 // 10 - cell // 10)) THEN 1 ELSE 0 END)
                      OVER (PARTITION BY day_id ORDER BY tod_s, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS traj_id FROM lags)"""
    return f"""{gps}, {ids},
      pairs AS (SELECT *, lag(cell) OVER w AS c0, lag(tod_s) OVER w AS t0 FROM ids WINDOW w AS (PARTITION BY traj_id ORDER BY tod_s, event_id)),
      counted AS (SELECT *, coalesce({HOPS}, 0) AS n FROM pairs),
      steps AS (SELECT *, unnest(CASE WHEN n > 1 THEN range(1, n + 1) ELSE [n] END) AS j FROM counted),
      visits AS (SELECT
          CAST(CASE WHEN n = 0 OR j = n THEN cell
               WHEN j <= abs(c0 % 10 - cell % 10) THEN c0 // 10 * 10 + c0 % 10 + sign(cell % 10 - c0 % 10) * j
               ELSE (c0 // 10 + sign(cell // 10 - c0 // 10) * (j - abs(c0 % 10 - cell % 10))) * 10 + cell % 10 END AS BIGINT) AS segment_id,
          day_no, CAST(CASE WHEN n = 0 THEN tod_s ELSE t0 + (tod_s - t0) * j // n END AS INTEGER) AS tod_s, traj_id, CAST(j AS INTEGER) AS seq, speed_kmh,
          CASE WHEN n > 0 THEN CAST((tod_s - t0) // n AS INTEGER) END AS crossing_s
        FROM steps)"""


def asked_sql(rows: str) -> str:
    """questions(query_id, start_no, segment_id, t_s, dur_s, prob_pct) from a VALUES list or a select."""
    return f"q AS (SELECT * FROM ({rows}) AS x(query_id, start_no, segment_id, t_s, dur_s, prob_pct))"


def shares_sql(window: int = WINDOW, days: int = DAYS) -> str:
    return f"""sid AS (SELECT DISTINCT query_id, start_no, q.t_s, dur_s, prob_pct, day_no, traj_id FROM visits v JOIN q ON v.segment_id = q.segment_id AND v.tod_s >= q.t_s AND v.tod_s < q.t_s + {window}),
      alone AS (SELECT query_id, start_no, prob_pct, v.segment_id, count(DISTINCT v.day_no) AS days_hit
                FROM visits v JOIN sid ON v.day_no = sid.day_no AND v.traj_id = sid.traj_id AND v.tod_s >= sid.t_s AND v.tod_s < sid.t_s + sid.dur_s
                GROUP BY query_id, start_no, prob_pct, v.segment_id),
      shares AS (SELECT query_id, prob_pct, segment_id, CAST(max(days_hit) AS INTEGER) AS days_hit, CAST({days} AS INTEGER) AS days_total FROM alone GROUP BY query_id, prob_pct, segment_id),
      region AS (SELECT query_id, segment_id, days_hit, days_total FROM shares WHERE days_hit * 100 >= prob_pct * days_total)"""


ONE = f"VALUES (1, 0, {CENTRE}, {T}, {DUR}, {PROB})"
ADJ = "adj AS (SELECT a.range AS a, b.range AS b FROM range(100) a, range(100) b WHERE abs(a.range // 10 - b.range // 10) + abs(a.range % 10 - b.range % 10) = 1)"
SPEEDS = """obs AS (SELECT segment_id, CAST(tod_s // 3600 AS INTEGER) AS slot, min(crossing_s) AS fast_s, max(crossing_s) AS slow_s, count(*) AS n_obs FROM visits WHERE crossing_s > 0 GROUP BY 1, 2),
      speeds AS (SELECT s.range AS segment_id, CAST(h.range AS INTEGER) AS slot,
          coalesce(o.fast_s, (SELECT min(fast_s) FROM obs x WHERE x.segment_id = s.range), (SELECT min(fast_s) FROM obs x WHERE x.slot = h.range), (SELECT min(fast_s) FROM obs)) AS fast_s,
          coalesce(o.slow_s, (SELECT max(slow_s) FROM obs x WHERE x.segment_id = s.range), (SELECT max(slow_s) FROM obs x WHERE x.slot = h.range), (SELECT max(slow_s) FROM obs)) AS slow_s,
          coalesce(o.n_obs, 0) AS n_obs
        FROM range(100) s CROSS JOIN range(24) h LEFT JOIN obs o ON o.segment_id = s.range AND o.slot = h.range)"""


def hops_sql(kind: str, slot_list: str) -> str:
    cross, first = ("fast_s", "0") if kind == "far" else ("slow_s", "1")
    return f"""{kind}_walk AS (
        SELECT slot, segment_id AS src, segment_id AS cur, CAST(0 AS BIGINT) AS cost FROM speeds WHERE slot IN ({slot_list})
        UNION
        SELECT w.slot, w.src, adj.b, w.cost + CASE WHEN w.cur = w.src THEN {first} * s.{cross} ELSE s.{cross} END
        FROM {kind}_walk w JOIN adj ON adj.a = w.cur JOIN speeds s ON s.segment_id = w.cur AND s.slot = w.slot
        WHERE w.cost + CASE WHEN w.cur = w.src THEN {first} * s.{cross} ELSE s.{cross} END <= 3600 AND adj.b <> w.src),
      {kind} AS (SELECT slot, src AS segment_id, cur AS dst_segment, CAST(min(cost) AS INTEGER) AS cost_s FROM {kind}_walk GROUP BY 1, 2, 3)"""


def chain_sql(kind: str, start: str, first: int, rounds: int) -> str:
    """Rounds of the bounding search from the rows (query_id, start_no, segment_id) of ``start``."""
    parts = [f"{kind}_r0 AS (SELECT query_id, start_no, CAST(segment_id AS BIGINT) AS segment_id, 0 AS round FROM {start})"]
    for i in range(rounds):
        parts.append(f"""{kind}_r{i + 1} AS (SELECT query_id, start_no, segment_id, min(round) AS round FROM (
            SELECT * FROM {kind}_r{i} UNION ALL
            SELECT r.query_id, r.start_no, h.dst_segment, {i + 1} FROM {kind}_r{i} r JOIN {kind} h ON h.segment_id = r.segment_id AND h.slot = {first + i}) GROUP BY 1, 2, 3)""")
    return ", ".join(parts)


# ---- network, records, visits

#: The cells that records name, and the neighbours among them.
SEEN = """seen AS (SELECT DISTINCT TRY_CAST(regexp_extract(props, '"k": *([0-9]+)', 1) AS BIGINT) AS c FROM events WHERE TRY_CAST(regexp_extract(props, '"k": *([0-9]+)', 1) AS BIGINT) BETWEEN 0 AND 99)"""
SEEN_ADJ = f"{SEEN}, adj AS (SELECT x.c AS a, y.c AS b FROM seen x, seen y WHERE abs(x.c // 10 - y.c // 10) + abs(x.c % 10 - y.c % 10) = 1)"


def seen_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fixtures.cells(spark, fixtures.seen(spark, sf_dir))


@query(f"WITH {SEEN} SELECT c AS segment_id, CAST(50000 AS BIGINT) AS length_m, CASE WHEN c % 10 = 5 OR c // 10 = 5 THEN 'primary' ELSE 'secondary' END AS level FROM seen")
def net_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    return seen_cells(spark, sf_dir).select("segment_id", "length_m", "level")


@query(f"WITH {SEEN_ADJ} SELECT a AS src_segment, b AS dst_segment FROM adj")
def net_adjacency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fixtures.seen_adjacency(spark, sf_dir)


def pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return network.split_at_junctions(fixtures.roads(spark, sf_dir), fixtures.junctions(spark))


PIECES = """pieces AS (SELECT r.range AS road_id, CAST(p.range AS INTEGER) AS piece_no,
    CASE WHEN r.range < 10 THEN r.range * 10 + p.range - 1 ELSE (p.range - 1) * 10 + r.range - 10 END AS src_node,
    CASE WHEN r.range < 10 THEN r.range * 10 + p.range ELSE p.range * 10 + r.range - 10 END AS dst_node,
    coalesce((SELECT min(p_size % 2 = 1) FROM part WHERE p_partkey = r.range), false) AS oneway,
    coalesce((SELECT min(CASE WHEN n_regionkey < 2 THEN 'primary' ELSE 'secondary' END) FROM nation WHERE n_nationkey = r.range), 'secondary') AS level
  FROM range(20) r, range(1, 10) p)"""


@query(f"WITH {PIECES} SELECT * FROM pieces")
def net_split_junctions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces(spark, sf_dir).select("road_id", "piece_no", "src_node", "dst_node", "oneway", "level")


RESEGMENTED = """parts AS (SELECT road_id, piece_no, part.range AS part, oneway, 50000 * part.range // 3 AS from_m, 50000 * (part.range + 1) // 3 AS to_m FROM pieces, range(3) part),
  both_ways AS (SELECT *, true AS forward FROM parts UNION ALL SELECT *, false FROM parts WHERE NOT oneway)"""


@query(f"WITH {PIECES}, {RESEGMENTED} SELECT road_id, piece_no, CAST(part AS INTEGER) AS part, forward, from_m, to_m, to_m - from_m AS length_m FROM both_ways")
def net_resegmented(spark: SparkSession, sf_dir: str) -> DataFrame:
    whole = pieces(spark, sf_dir).withColumn("length_m", F.lit(50_000).cast("long"))
    return network.resegment(whole, 20_000).select("road_id", "piece_no", "part", "forward", "from_m", "to_m", "length_m")


def streets(spark: SparkSession, sf_dir: str, g_m: int = 25_000) -> DataFrame:
    whole = pieces(spark, sf_dir).withColumn("length_m", F.lit(50_000).cast("long"))
    return network.with_shapes(network.resegment(whole, g_m, directed=False), whole)


@query(f"WITH {PIECES}, {RESEGMENTED}, n AS (SELECT road_id, piece_no, part, forward, CASE WHEN forward THEN [road_id, piece_no, part] ELSE [road_id, piece_no, part + 1] END AS s FROM both_ways) SELECT count(*) AS segments, sum(CASE WHEN forward THEN 0 ELSE 1 END)::BIGINT AS reverse FROM n")
def net_directed_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    whole = pieces(spark, sf_dir).withColumn("length_m", F.lit(50_000).cast("long"))
    return network.resegment(whole, 20_000).agg(F.count(F.lit(1)).alias("segments"), F.sum((~F.col("forward")).cast("long")).alias("reverse"))


@query(f"""WITH {PIECES}, cut_ AS (SELECT *, part.range AS k FROM pieces, range(2) part),
      ahead AS (SELECT (road_id * 100000 + piece_no) * 20000 + k * 2 AS id, CASE WHEN k = 0 THEN src_node ELSE -((road_id * 100000 + piece_no) * 10000 + k) END AS a,
                CASE WHEN k = 1 THEN dst_node ELSE -((road_id * 100000 + piece_no) * 10000 + k + 1) END AS b, oneway FROM cut_),
      every_ AS (SELECT id, a, b FROM ahead UNION ALL SELECT id + 1, b, a FROM ahead WHERE NOT oneway)
    SELECT x.id AS src_segment, y.id AS dst_segment FROM every_ x JOIN every_ y ON x.b = y.a WHERE x.id <> y.id AND NOT (x.a = y.b AND abs(x.id - y.id) = 1)""")
def net_street_adjacency(spark: SparkSession, sf_dir: str) -> DataFrame:
    whole = pieces(spark, sf_dir).withColumn("length_m", F.lit(50_000).cast("long"))
    return network.adjacency(network.resegment(whole, 25_000))


@query(f"WITH {GPS} SELECT event_id, object_id, day_no, tod_s, cell, speed_kmh, status FROM gps")
def gps_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fixtures.gps(spark, sf_dir).select("event_id", "object_id", "day_no", "tod_s", "cell", "speed_kmh", "status")


@query(f"""WITH {GPS}, {PIECES},
    p AS (SELECT event_id AS point_id, 114.055 + (cell % 10 - 5) * 0.4863 + (((event_id * 7919) % 1000) / 1000.0 - 0.5) * 0.4 * 0.4863 AS lon,
                 22.5311 + (cell // 10 - 5) * 0.4492 + (((event_id * 104729) % 1000) / 1000.0 - 0.5) * 0.4 * 0.4492 AS lat FROM gps),
    s AS (SELECT road_id * 100000 * 20000 + piece_no * 20000 + part.range * 2 AS segment_id,
                 114.055 + (src_node % 10 - 5) * 0.4863 AS x0, 22.5311 + (src_node // 10 - 5) * 0.4492 AS y0,
                 114.055 + (dst_node % 10 - 5) * 0.4863 AS x1, 22.5311 + (dst_node // 10 - 5) * 0.4492 AS y1, part.range AS k FROM pieces, range(2) part),
    e AS (SELECT segment_id, x0 + (x1 - x0) * k / 2 AS ax, y0 + (y1 - y0) * k / 2 AS ay, x0 + (x1 - x0) * (k + 1) / 2 AS ex, y0 + (y1 - y0) * (k + 1) / 2 AS ey FROM s),
    c AS (SELECT point_id, segment_id, (ax - lon) * f AS px, (ay - lat) * 111195.08 AS py, (ex - lon) * f AS qx, (ey - lat) * 111195.08 AS qy
          FROM (SELECT *, cos(radians(lat)) * 111195.08 AS f FROM p) p JOIN e ON abs((ax + ex) / 2 - lon) < 0.7 AND abs((ay + ey) / 2 - lat) < 0.7),
    t AS (SELECT *, qx - px AS dx, qy - py AS dy FROM c),
    u AS (SELECT *, greatest(0.0, least(1.0, -(px * dx + py * dy) / (dx * dx + dy * dy))) AS k FROM t),
    d AS (SELECT point_id, segment_id, sqrt((px + k * dx) * (px + k * dx) + (py + k * dy) * (py + k * dy)) AS m FROM u)
    SELECT point_id, arg_min(segment_id, (round(m, 3), segment_id)) AS segment_id FROM d WHERE m <= 30000 GROUP BY point_id""")
def match_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = fixtures.jittered(fixtures.gps(spark, sf_dir)).select(F.col("event_id").alias("point_id"), "lon", "lat")
    return matching.nearest(points, streets(spark, sf_dir), 30_000, 0.5).select("point_id", "segment_id")


@query(f"WITH {visits_sql()} SELECT segment_id, day_no, tod_s, traj_id, seq, crossing_s FROM visits")
def visits_connected(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matching.connect(matching.trajectory_id(fixtures.gps(spark, sf_dir))).select("segment_id", "day_no", "tod_s", "traj_id", "seq", "crossing_s")


@query(f"WITH {visits_sql('speedcap')} SELECT event_id, traj_id FROM ids")
def traj_ids_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matching.trajectory_id(fixtures.gps(spark, sf_dir), "speedcap").select("event_id", "traj_id")


@query(f"""WITH {GPS}, a AS (SELECT *, lag(tod_s) OVER w AS t0 FROM gps WINDOW w AS (PARTITION BY object_id, day_no ORDER BY tod_s, event_id))
    SELECT event_id, (object_id * 1000 + day_no) * 100 + CAST(sum(CASE WHEN tod_s - t0 > 3600 THEN 1 ELSE 0 END) OVER (PARTITION BY object_id, day_no ORDER BY tod_s, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS traj_id FROM a""")
def traj_ids_gap(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matching.trajectory_id(fixtures.gps(spark, sf_dir), "gap").select("event_id", "traj_id")


# ---- indexes


@query(f"WITH {GPS} SELECT CAST(tod_s // 3600 AS INTEGER) AS slot, count(*) AS records FROM gps GROUP BY 1")
def slots_of_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fixtures.gps(spark, sf_dir).groupBy(slots.of(F.col("tod_s"), HOUR).alias("slot")).agg(F.count(F.lit(1)).alias("records"))


PRESENCE = "pres AS (SELECT segment_id, CAST(tod_s // 3600 AS INTEGER) AS slot, day_no, traj_id, min(tod_s) AS first_s, max(tod_s) AS last_s FROM visits GROUP BY 1, 2, 3, 4)"


@query(f"WITH {visits_sql()}, {PRESENCE} SELECT slot AS slot_hour, * FROM pres")
def presence_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return movement(spark, sf_dir).presence


@query(f"WITH {visits_sql()}, {PRESENCE}, d AS (SELECT segment_id, slot, day_no, string_agg(traj_id, ',' ORDER BY traj_id) AS ids FROM pres GROUP BY 1, 2, 3) SELECT segment_id, slot, string_agg(day_no || ':' || ids, ' ' ORDER BY day_no) AS days FROM d GROUP BY 1, 2")
def presence_nested(spark: SparkSession, sf_dir: str) -> DataFrame:
    shown = F.transform(F.array_sort(F.map_keys("days")), lambda d: F.concat(d.cast("string"), F.lit(":"), F.array_join(F.transform(F.element_at("days", d), lambda i: i.cast("string")), ",")))
    return index.nested(movement(spark, sf_dir).presence).select("segment_id", "slot", F.array_join(shown, " ").alias("days"))


@query(f"WITH {visits_sql('speedcap')}, {SPEEDS} SELECT * FROM speeds")
def speed_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return movement(spark, sf_dir, "speedcap").speeds


@query(f"""WITH {visits_sql()} SELECT segment_id, CAST(tod_s // 3600 AS INTEGER) AS slot, CAST(min(trunc(50000 * 3.6 / speed_kmh)) AS INTEGER) AS fast_s, CAST(max(trunc(50000 * 3.6 / speed_kmh)) AS INTEGER) AS slow_s, count(*) AS n_obs FROM visits WHERE speed_kmh > 0 GROUP BY 1, 2""")
def speed_profile_reported(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir)
    return index.profile(m.visits, HOUR, m.segments, "reported", fallback=False)


@query("SELECT s_suppkey AS query_id, CAST(s_suppkey % 100 AS BIGINT) AS segment_id FROM supplier")
def locate_start(spark: SparkSession, sf_dir: str) -> DataFrame:
    cell = F.col("s_suppkey") % 100
    q = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("query_id"), F.lit(0).alias("start_no"), (fixtures.lon_of(cell) + 0.1).alias("lon"), (fixtures.lat_of(cell) - 0.1).alias("lat"), F.lit(T).alias("t_s"), F.lit(DUR).alias("dur_s"), F.lit(PROB).alias("prob_pct"))
    return reach.locate(q, fixtures.cells(spark)).select("query_id", "segment_id")


CAPPED = f"{visits_sql('speedcap')}, {SPEEDS}, {ADJ}"


def _hops(spark: SparkSession, sf_dir: str, kind: str, make=hops.build) -> DataFrame:
    m = movement(spark, sf_dir, "speedcap")
    return make(m.adjacency, m.speeds, [11], HOUR, kind)


@query(f"WITH RECURSIVE {CAPPED}, {hops_sql('far', '11')} SELECT slot, 'far' AS kind, * EXCLUDE slot FROM far")
def hops_far_slot11(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hops(spark, sf_dir, "far")


@query(f"WITH RECURSIVE {CAPPED}, {hops_sql('near', '11')} SELECT slot, 'near' AS kind, * EXCLUDE slot FROM near")
def hops_near_slot11(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hops(spark, sf_dir, "near")


@query(f"WITH RECURSIVE {CAPPED}, {hops_sql('far', '11')} SELECT slot, 'far' AS kind, * EXCLUDE slot FROM far")
def hops_far_by_joins(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hops(spark, sf_dir, "far", hops.relaxed)


@query(f"WITH RECURSIVE {CAPPED}, {hops_sql('far', '11')}, {hops_sql('near', '11')}, f AS (SELECT segment_id, string_agg(dst_segment, ',' ORDER BY dst_segment) AS far FROM far GROUP BY 1), n AS (SELECT segment_id, string_agg(dst_segment, ',' ORDER BY dst_segment) AS near FROM near GROUP BY 1) SELECT segment_id, coalesce(near, '') AS near, far FROM f LEFT JOIN n USING (segment_id)")
def hops_table_slot11(spark: SparkSession, sf_dir: str) -> DataFrame:
    shown = lambda c: F.array_join(F.transform(c, lambda x: x.cast("string")), ",").alias(c)
    return hops.table(_hops(spark, sf_dir, "near"), _hops(spark, sf_dir, "far"), 11).select("segment_id", shown("near"), shown("far"))


@query(f"WITH RECURSIVE {CAPPED}, {hops_sql('far', '11')}, {hops_sql('near', '11')} SELECT 11 AS slot, 'far' AS kind, f.segment_id, f.dst_segment, f.cost_s FROM far f ANTI JOIN near n ON f.segment_id = n.segment_id AND f.dst_segment = n.dst_segment WHERE f.segment_id <> f.dst_segment")
def hops_ring_slot11(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir, "speedcap")
    return hops.build(m.adjacency, m.speeds, [11], HOUR, "far", ring=True)


@query("SELECT * FROM (VALUES ('near_in_far', CAST(0 AS BIGINT)), ('own_list', CAST(0 AS BIGINT))) AS x(rule, violations)")
def hops_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hops.check(_hops(spark, sf_dir, "near"), _hops(spark, sf_dir, "far"))


# ---- exact shares


BASE = f"{visits_sql()}, {asked_sql(ONE)}, {shares_sql()}"


@query(f"WITH {BASE} SELECT CAST(1 AS BIGINT) AS query_id, CAST(66 AS BIGINT) AS segment_id, EXISTS (SELECT 1 FROM shares WHERE segment_id = 66) AS reachable")
def traj_reachable(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact.reachable(one(spark), 66, movement(spark, sf_dir).visits, WINDOW, DAYS, "overlap")


@query(f"WITH {BASE} SELECT segment_id FROM shares")
def area_any_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact.probability(one(spark), movement(spark, sf_dir).visits, WINDOW, DAYS).select("segment_id")


@query(f"WITH {BASE} SELECT CAST(query_id AS BIGINT) AS query_id, segment_id, days_hit, days_total FROM shares")
def prob_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact.probability(one(spark), movement(spark, sf_dir).visits, WINDOW, DAYS)


@query(f"""WITH {visits_sql()}, st AS (SELECT DISTINCT day_no, traj_id, tod_s AS t1 FROM visits WHERE segment_id = {CENTRE} AND tod_s >= {T} AND tod_s < {T + WINDOW})
    SELECT CAST(1 AS BIGINT) AS query_id, segment_id, CAST(count(DISTINCT v.day_no) AS INTEGER) AS days_hit, CAST({DAYS} AS INTEGER) AS days_total
    FROM visits v JOIN st ON v.day_no = st.day_no AND v.traj_id = st.traj_id AND v.tod_s >= t1 AND v.tod_s - t1 < {DUR} GROUP BY segment_id""")
def prob_ordered(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact.probability(one(spark), movement(spark, sf_dir).visits, WINDOW, DAYS, rule="ordered")


REGION_ROWS = "SELECT CAST(query_id AS BIGINT) AS query_id, segment_id, days_hit, days_total FROM region"


@query(f"WITH {BASE} {REGION_ROWS}")
def verify_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact.verify_all(one(spark), movement(spark, sf_dir).visits, WINDOW, DAYS)


@query(f"WITH {BASE} {REGION_ROWS}")
def verify_forward(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.single(movement(spark, sf_dir), one(spark), "forward")[0]


@query(f"WITH {BASE} SELECT segment_id, days_hit FROM region")
def sql_verify_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir)
    m.visits.createOrReplaceTempView("visits")
    return spark.sql(PROBABILITY_SQL, args={"start": CENTRE, "t": T, "window": WINDOW, "dur": DUR, "prob": PROB, "days": DAYS})


@query(f"""WITH RECURSIVE {BASE}, {ADJ}, walk AS (SELECT CAST({CENTRE} AS BIGINT) AS s UNION SELECT adj.b FROM walk JOIN adj ON adj.a = walk.s WHERE walk.s = {CENTRE} OR walk.s IN (SELECT segment_id FROM region))
    {REGION_ROWS} WHERE segment_id IN (SELECT s FROM walk)""")
def expand_verify(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir)
    return exact.expand_verify(one(spark), m.visits, m.adjacency, WINDOW, DAYS)[0]


@query(f"WITH {BASE} {REGION_ROWS}")
def expand_unpruned(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir)
    return exact.expand_verify(one(spark), m.visits, m.adjacency, WINDOW, DAYS, prune=False)[0]


# ---- bounds and refinement

SLOTS = "11, 12, 13, 14"
TWO = f"VALUES (1, 0, {CENTRE}, {T}, {DUR}, {PROB}), (2, 0, 0, {T}, {DUR}, {PROB})"


def two(spark: SparkSession) -> DataFrame:
    return located(spark, [(1, 0, CENTRE, T, DUR, PROB), (2, 0, 0, T, DUR, PROB)])


def _bound(spark: SparkSession, sf_dir: str, kind: str, **options: str) -> DataFrame:
    m = movement(spark, sf_dir, "speedcap")
    q = two(spark)
    return bounds.bound_single(q, m.hops(q), HOUR, kind, **options).select("query_id", "segment_id", F.col("round").cast("int").alias("round"))


def bound_oracle(kind: str, rounds: int = 4) -> str:
    return f"WITH RECURSIVE {CAPPED}, {asked_sql(TWO)}, {hops_sql(kind, SLOTS)}, {chain_sql(kind, 'q', 11, rounds)} SELECT CAST(query_id AS BIGINT) AS query_id, segment_id, CAST(round AS INTEGER) AS round FROM {kind}_r{rounds}"


@query(bound_oracle("far"))
def bound_single_far(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _bound(spark, sf_dir, "far")


@query(bound_oracle("near"))
def bound_single_near(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _bound(spark, sf_dir, "near")


@query(bound_oracle("far") + " WHERE round = (SELECT max(round) FROM far_r4 x WHERE x.query_id = far_r4.query_id)")
def bound_single_frontier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _bound(spark, sf_dir, "far", shape="frontier")


@query(f"WITH RECURSIVE {CAPPED}, {asked_sql(ONE)}, {hops_sql('far', SLOTS)}, {chain_sql('far', 'q', 11, 4)} SELECT segment_id, CAST(round AS INTEGER) AS round FROM far_r4")
def sql_bound_single(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir, "speedcap")
    # without folders: Spark's dynamic pruning of them fails inside a recursive statement
    cut(m.hops(one(spark)), "hops").createOrReplaceTempView("hops")
    return spark.sql(bounds.SINGLE_SQL, args={"start": CENTRE, "slot": 11, "slots": 24, "kind": "far", "rounds": 4})


CAPPED_BASE = f"{visits_sql('speedcap')}, {asked_sql(ONE)}, {shares_sql(HOUR)}"


@query(f"WITH {CAPPED_BASE} {REGION_ROWS}")
def single_oneshot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.single(movement(spark, sf_dir, "speedcap", window_s=HOUR), one(spark))[0].drop("role")


@query(f"WITH RECURSIVE {CAPPED}, {asked_sql(ONE)}, {shares_sql(HOUR)}, {hops_sql('far', SLOTS)}, {hops_sql('near', SLOTS)}, {chain_sql('far', 'q', 11, 4)}, {chain_sql('near', 'q', 11, 4)} SELECT segment_id FROM near_r4 UNION SELECT segment_id FROM region WHERE segment_id IN (SELECT segment_id FROM far_r4)")
def single_trusted_inner(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.single(movement(spark, sf_dir, "speedcap", window_s=HOUR), one(spark), trust_inner=True)[0].select("segment_id")


LEVELWISE = """outer_ AS (SELECT DISTINCT query_id, segment_id FROM far_r4), inner_ AS (SELECT DISTINCT query_id, segment_id FROM near_r4),
    last_ AS (SELECT query_id, max(round) AS round FROM far_r4 GROUP BY 1),
    belt AS (SELECT * FROM outer_ EXCEPT SELECT * FROM inner_),
    first_ AS (SELECT DISTINCT r.query_id, r.segment_id FROM far_r4 r JOIN last_ l ON r.query_id = l.query_id AND r.round = l.round JOIN belt b ON b.query_id = r.query_id AND b.segment_id = r.segment_id),
    verified AS (SELECT * FROM first_ UNION
      SELECT v.query_id, b.segment_id FROM verified v JOIN adj ON adj.a = v.segment_id JOIN belt b ON b.query_id = v.query_id AND b.segment_id = adj.b
      WHERE NOT EXISTS (SELECT 1 FROM region x WHERE x.query_id = v.query_id AND x.segment_id = v.segment_id)),
    outline AS (SELECT v.* FROM verified v SEMI JOIN region r ON r.query_id = v.query_id AND r.segment_id = v.segment_id),
    rejected AS (SELECT * FROM verified EXCEPT SELECT * FROM outline),
    room AS (SELECT * FROM outer_ EXCEPT SELECT * FROM rejected),
    flood AS (SELECT DISTINCT query_id, CAST(segment_id AS BIGINT) AS segment_id FROM q UNION
      SELECT f.query_id, r.segment_id FROM flood f JOIN adj ON adj.a = f.segment_id JOIN room r ON r.query_id = f.query_id AND r.segment_id = adj.b
      WHERE NOT EXISTS (SELECT 1 FROM outline o WHERE o.query_id = f.query_id AND o.segment_id = f.segment_id)),
    passed AS (SELECT i.* FROM inner_ i SEMI JOIN region r ON r.query_id = i.query_id AND r.segment_id = i.segment_id),
    levelwise AS (SELECT * FROM flood UNION SELECT * FROM outline UNION SELECT * FROM passed)"""


def level_sql(rows: str, tail: str) -> str:
    return f"WITH RECURSIVE {CAPPED}, {asked_sql(rows)}, {shares_sql(HOUR)}, {hops_sql('far', SLOTS)}, {hops_sql('near', SLOTS)}, {chain_sql('far', 'q', 11, 4)}, {chain_sql('near', 'q', 11, 4)}, {LEVELWISE} {tail}"


@query(level_sql(ONE, "SELECT CAST(query_id AS BIGINT) AS query_id, segment_id FROM levelwise"))
def single_levelwise(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.single(movement(spark, sf_dir, "speedcap", window_s=HOUR), one(spark), "levelwise")[0]


@query(level_sql(TWO, "SELECT CAST(query_id AS BIGINT) AS query_id, segment_id FROM outline"))
def single_outline(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.single(movement(spark, sf_dir, "speedcap", window_s=HOUR), two(spark), "levelwise", output="outline")[0]


@query(level_sql(TWO, "SELECT CAST(query_id AS BIGINT) AS query_id, segment_id FROM outline UNION SELECT query_id, segment_id FROM passed"))
def single_checked(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.single(movement(spark, sf_dir, "speedcap", window_s=HOUR), two(spark), "levelwise", output="checked")[0]


@query(level_sql(TWO, "SELECT CAST(query_id AS BIGINT) AS query_id, segment_id FROM levelwise"))
def single_farthest_first(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.single(movement(spark, sf_dir, "speedcap", window_s=HOUR), two(spark), "levelwise", order="farthest")[0]


@query(level_sql(TWO, "SELECT CAST((SELECT count(*) FROM verified) + (SELECT count(*) FROM inner_) AS INTEGER) AS verified"))
def levelwise_work(spark: SparkSession, sf_dir: str) -> DataFrame:
    work = reach.single(movement(spark, sf_dir, "speedcap", window_s=HOUR), two(spark), "levelwise")[1]
    return spark.createDataFrame([(work["verified"],)], "verified int")


def _steps(spark: SparkSession, sf_dir: str, steps: str) -> DataFrame:
    return _bound(spark, sf_dir, "far", steps=steps)


@query(bound_oracle("far", 4))
def bound_steps_floor(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _steps(spark, sf_dir, "floor")


@query(f"WITH RECURSIVE {CAPPED}, {asked_sql(TWO)}, {hops_sql('far', SLOTS + ', 15')}, {chain_sql('far', 'q', 11, 5)} SELECT CAST(query_id AS BIGINT) AS query_id, segment_id, CAST(round AS INTEGER) AS round FROM far_r5")
def bound_steps_inclusive(spark: SparkSession, sf_dir: str) -> DataFrame:
    m, q = movement(spark, sf_dir, "speedcap"), two(spark)
    m.hops(q)
    later = located(spark, [(1, 0, CENTRE, T, DUR + HOUR, PROB)])
    return bounds.bound_single(q, m.hops(later), HOUR, "far", steps="inclusive").select("query_id", "segment_id", F.col("round").cast("int").alias("round"))


THREE = ", ".join(f"(1, {n}, {c}, {T}, {DUR}, {PROB})" for n, c in enumerate(workloads.THREE))
MULTI_BASE = f"{visits_sql('speedcap')}, {asked_sql('VALUES ' + THREE)}, {shares_sql(HOUR)}"


def three(spark: SparkSession) -> DataFrame:
    return workloads.q_places(spark, workloads.THREE, 11, 4, PROB)


@query(f"WITH RECURSIVE {CAPPED}, {asked_sql('VALUES ' + THREE)}, {hops_sql('far', SLOTS)}, {chain_sql('far', 'q', 11, 4)} SELECT DISTINCT CAST(query_id AS BIGINT) AS query_id, segment_id FROM far_r4")
def bound_multi_far(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir, "speedcap")
    q = three(spark)
    return bounds.bound_multi(q, m.hops(q), None, HOUR)[0].select("query_id", "segment_id").distinct()


def nearest_sql(anchor: str) -> str:
    """Rounds of the shared search in which a segment is kept only if its nearest source lists it."""
    parts = [f"n_r0 AS (SELECT CAST(segment_id AS BIGINT) AS s FROM ({'VALUES ' + THREE}) AS x(query_id, start_no, segment_id, t_s, dur_s, prob_pct))"]
    for i in range(4):
        sources = f"n_r{i if anchor == 'current' else 0}"
        parts.append(f"""n_r{i + 1} AS (SELECT s FROM n_r{i} UNION SELECT b FROM (
            SELECT l.b, arg_min(o.s, (abs(o.s // 10 - l.b // 10) + abs(o.s % 10 - l.b % 10), o.s)) AS source
            FROM (SELECT DISTINCT f.dst_segment AS b FROM far f JOIN n_r{i} r ON f.segment_id = r.s WHERE f.slot = {11 + i}) l CROSS JOIN {sources} o GROUP BY l.b) x
            WHERE EXISTS (SELECT 1 FROM far f JOIN n_r{i} r ON f.segment_id = r.s WHERE f.slot = {11 + i} AND f.segment_id = x.source AND f.dst_segment = x.b))""")
    return f"WITH RECURSIVE {CAPPED}, {hops_sql('far', SLOTS)}, {', '.join(parts)} SELECT CAST(1 AS BIGINT) AS query_id, s AS segment_id FROM n_r4"


@query(nearest_sql("origin"))
def bound_multi_origin(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir, "speedcap")
    q = three(spark)
    apart = network.distances(q.select(F.col("segment_id").alias("source"), "segment_id"), m.adjacency, m.segments, ["source"])
    return bounds.bound_multi(q, m.hops(q), apart, HOUR, dedupe="nearest", anchor="origin")[0].select("query_id", "segment_id")


@query(nearest_sql("current"))
def bound_multi_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir, "speedcap")
    q = three(spark)
    return bounds.bound_multi(q, m.hops(q), m.distance, HOUR, dedupe="nearest")[0].select("query_id", "segment_id")


@query(f"WITH {MULTI_BASE} {REGION_ROWS}")
def multi_3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.multi(movement(spark, sf_dir, "speedcap", window_s=HOUR), three(spark))[0].drop("role")


@query(f"WITH {MULTI_BASE} {REGION_ROWS}")
def each_then_union_3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.each_then_union(movement(spark, sf_dir, "speedcap", window_s=HOUR), three(spark))[0]


@query(f"""WITH {MULTI_BASE}, united AS (SELECT v.segment_id, count(DISTINCT v.day_no) AS n FROM visits v JOIN (SELECT DISTINCT day_no, traj_id FROM sid) s ON v.day_no = s.day_no AND v.traj_id = s.traj_id WHERE v.tod_s >= {T} AND v.tod_s < {T + DUR} GROUP BY 1)
    SELECT CAST(1 AS BIGINT) AS query_id, segment_id, CAST(n AS INTEGER) AS days_hit, CAST({DAYS} AS INTEGER) AS days_total FROM united WHERE n * 100 >= {PROB * DAYS}""")
def multi_any_start(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.multi(movement(spark, sf_dir, "speedcap", window_s=HOUR), three(spark), combine="any_start")[0].drop("role")


# ---- measures


def _truth(spark: SparkSession, sf_dir: str) -> tuple[Movement, DataFrame, DataFrame]:
    m = movement(spark, sf_dir, "speedcap", window_s=HOUR)
    q = two(spark)
    return m, q, exact.verify_all(q, m.visits, HOUR, DAYS)


@query(level_sql(TWO, """, walk AS (SELECT DISTINCT query_id, CAST(segment_id AS BIGINT) AS s, CAST(segment_id AS BIGINT) AS start FROM q UNION
      SELECT w.query_id, adj.b, w.start FROM walk w JOIN adj ON adj.a = w.s WHERE w.s = w.start OR EXISTS (SELECT 1 FROM region r WHERE r.query_id = w.query_id AND r.segment_id = w.s)),
    truth AS (SELECT query_id, segment_id FROM region),
    answers AS (SELECT 'levelwise' AS method, * FROM levelwise
      UNION SELECT 'trusted_inner', * FROM inner_ UNION SELECT 'trusted_inner', r.query_id, r.segment_id FROM region r SEMI JOIN outer_ o ON o.query_id = r.query_id AND o.segment_id = r.segment_id
      UNION SELECT 'expand', r.query_id, r.segment_id FROM region r SEMI JOIN walk w ON w.query_id = r.query_id AND w.s = r.segment_id),
    methods AS (SELECT DISTINCT method FROM answers),
    every_ AS (SELECT method, query_id, segment_id FROM answers UNION SELECT method, query_id, segment_id FROM truth CROSS JOIN methods),
    sides AS (SELECT e.method, e.query_id, a.segment_id IS NOT NULL AS a, t.segment_id IS NOT NULL AS t FROM every_ e
      LEFT JOIN answers a ON a.method = e.method AND a.query_id = e.query_id AND a.segment_id = e.segment_id LEFT JOIN truth t ON t.query_id = e.query_id AND t.segment_id = e.segment_id),
    n AS (SELECT method, query_id, count(*) FILTER (a AND t) AS both_, count(*) FILTER (a AND NOT t) AS fo, count(*) FILTER (t AND NOT a) AS tr FROM sides GROUP BY 1, 2)
    SELECT method, CAST(query_id AS BIGINT) AS query_id, both_ AS "both", fo AS found_only, tr AS truth_only,
      round(CASE WHEN both_ + fo = 0 THEN 1.0 ELSE both_ / (both_ + fo) END, 6) AS "precision", round(CASE WHEN both_ + tr = 0 THEN 1.0 ELSE both_ / (both_ + tr) END, 6) AS recall,
      round(CASE WHEN both_ + fo + tr = 0 THEN 1.0 ELSE both_ / (both_ + fo + tr) END, 6) AS jaccard FROM n"""))
def accuracy_bounded_vs_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    m, q, truth = _truth(spark, sf_dir)
    trusted, _ = reach.single(m, q, trust_inner=True)
    level, _ = reach.single(m, q, "levelwise")
    expand, _ = reach.single(m, q, "expand")
    rows = [metrics.accuracy(df, truth).withColumn("method", F.lit(name)) for name, df in (("trusted_inner", trusted), ("levelwise", level), ("expand", expand))]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


@query(level_sql(TWO, """SELECT CAST(o.query_id AS BIGINT) AS query_id, count(*) AS "outer", count(i.segment_id) AS "inner",
      (SELECT count(*) FROM region r WHERE r.query_id = o.query_id) AS answer,
      (SELECT count(*) FROM region r WHERE r.query_id = o.query_id AND r.segment_id NOT IN (SELECT segment_id FROM outer_ x WHERE x.query_id = r.query_id)) AS outside,
      count(*) FILTER (i.segment_id IS NOT NULL AND NOT EXISTS (SELECT 1 FROM region r WHERE r.query_id = i.query_id AND r.segment_id = i.segment_id)) AS inner_wrong
    FROM outer_ o LEFT JOIN inner_ i ON i.query_id = o.query_id AND i.segment_id = o.segment_id GROUP BY o.query_id"""))
def tightness(spark: SparkSession, sf_dir: str) -> DataFrame:
    m, q, truth = _truth(spark, sf_dir)
    outer, inner = reach.regions(m, q)
    return metrics.tightness(outer, inner, truth)


@query(f"""WITH RECURSIVE {CAPPED}, {asked_sql(TWO)}, {hops_sql('far', SLOTS)}, {chain_sql('far', 'q', 11, 4)}
    SELECT CAST(r.query_id AS BIGINT) AS query_id, count(DISTINCT r.segment_id) AS verified_segments, count(v.segment_id) AS rows_read
    FROM far_r4 r LEFT JOIN visits v ON v.segment_id = r.segment_id AND v.tod_s >= {T} AND v.tod_s < {T + DUR} GROUP BY 1""")
def io_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir, "speedcap", window_s=HOUR)
    q = two(spark)
    return metrics.io(q, reach.regions(m, q)[0], m.visits)


@query(f"WITH {visits_sql()}, {PRESENCE} SELECT slot AS slot_hour, count(*) AS rows FROM pres GROUP BY 1")
def index_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.index_size(movement(spark, sf_dir).presence, "slot_hour").select("slot_hour", "rows")


@query(f"WITH {GPS} SELECT count(DISTINCT day_no) AS days, count(DISTINCT object_id) AS objects, count(DISTINCT object_id * 1000 + day_no) AS trajectories, count(*) AS records, min(tod_s) AS first_s, max(tod_s) AS last_s FROM gps")
def dataset_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.describe(fixtures.gps(spark, sf_dir))


@query(f"WITH {BASE} SELECT CAST(1 AS BIGINT) AS query_id, segment_id, count(*) AS features FROM region GROUP BY 2")
def geojson_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir)
    drawn = sinks.features(exact.verify_all(one(spark), m.visits, WINDOW, DAYS), m.segments)
    parsed = F.from_json("feature", "struct<type:string,properties:struct<segment_id:bigint>>")
    return drawn.withColumn("f", parsed).where("f.type = 'Feature'").groupBy("query_id", F.col("f.properties.segment_id").alias("segment_id")).agg(F.count(F.lit(1)).alias("features"))


# ---- workloads


def sweep(rows: str, window: int = HOUR, tail: str = "", gps: str = GPS) -> str:
    return f"WITH {visits_sql(gps=gps)}, {asked_sql(rows)}, {shares_sql(window)} " + (tail or "SELECT CAST(query_id AS BIGINT) AS param, count(*) AS segments, count(*) * 50000 AS length_m FROM region GROUP BY 1")


BY_L = "VALUES " + ", ".join(f"({h}, 0, 55, {T}, {h * HOUR}, 20)" for h in range(1, 8))
BY_P = "VALUES " + ", ".join(f"({p}, 0, 55, {T}, {2 * HOUR}, {p})" for p in workloads.SHARES)
BY_T = "VALUES " + ", ".join(f"({t}, 0, 55, {t * HOUR}, {HOUR}, 20)" for t in range(24))
BY_K = "VALUES " + ", ".join(f"({k}, {n}, {c}, {10 * HOUR}, {4 * HOUR}, 20)" for k in range(1, 10) for n, c in enumerate(workloads.NINE[:k]))
MAP = "SELECT CAST(query_id AS BIGINT) AS param, segment_id, days_hit FROM region"


def plain(spark: SparkSession, sf_dir: str, **more: object) -> Movement:
    return movement(spark, sf_dir, **({"window_s": None} | more))


@query(sweep(BY_L))
def len_by_L(spark: SparkSession, sf_dir: str) -> DataFrame:  # noqa: N802
    return workloads.lengths(plain(spark, sf_dir), workloads.q_duration(spark))


@query(sweep(BY_P))
def len_by_prob(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.lengths(plain(spark, sf_dir), workloads.q_share(spark))


@query(sweep(BY_T))
def len_by_T(spark: SparkSession, sf_dir: str) -> DataFrame:  # noqa: N802
    return workloads.lengths(plain(spark, sf_dir), workloads.q_time(spark))


@query(sweep(BY_T.replace(", 20)", ", 5)"), gps=RUSH_GPS))
def len_by_T_rush(spark: SparkSession, sf_dir: str) -> DataFrame:  # noqa: N802
    return workloads.lengths(plain(spark, sf_dir, rush=True), workloads.q_time(spark, prob=5))


@query(" UNION ALL ".join(f"SELECT {d * workloads.SCALE_S} AS delta_s, * FROM ({sweep(f'VALUES (4, 0, 55, {T}, {4 * HOUR}, 20)')})" for d in workloads.DELTAS))
def len_by_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The start window is held fixed, so the slot's length must not change the answer that each slot length's own index gives."""
    q = located(spark, [(4, 0, CENTRE, T, 4 * HOUR, 20)])
    out = None
    for d in workloads.DELTAS:
        m = plain(spark, sf_dir, delta_s=d * workloads.SCALE_S, window_s=HOUR)
        region = workloads.region_of(m, q, "exact")
        rows = metrics.covered_length(region, m.segments).select(F.lit(m.delta_s).alias("delta_s"), F.col("query_id").alias("param"), "segments", "length_m")
        out = rows if out is None else out.unionByName(rows)
    return out


@query(sweep(BY_K))
def multi_len_by_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.lengths(plain(spark, sf_dir), workloads.q_growing(spark))


@query(f"""WITH RECURSIVE {CAPPED}, {asked_sql(BY_K)}, {hops_sql('far', '10, 11, 12, 13')}, {chain_sql('far', 'q', 10, 4)}
    SELECT CAST(query_id AS BIGINT) AS param, count(DISTINCT start_no) AS places, count(DISTINCT segment_id) AS shared_verified, count(*) AS repeated_verified FROM far_r4 GROUP BY 1""")
def multi_by_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.by_count(movement(spark, sf_dir, "speedcap", window_s=HOUR), workloads.q_growing(spark))


@query(sweep("VALUES (1, 0, 55, 39600, 3600, 5), (2, 0, 55, 39600, 7200, 5)", tail=MAP))
def maps_by_L(spark: SparkSession, sf_dir: str) -> DataFrame:  # noqa: N802
    return workloads.members(plain(spark, sf_dir), located(spark, [(h, 0, CENTRE, T, h * HOUR, 5) for h in (1, 2)]))


@query(sweep(BY_P, tail=MAP))
def maps_by_prob(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.members(plain(spark, sf_dir), workloads.q_share(spark))


@query(sweep("VALUES " + ", ".join(f"({t}, 0, 55, {t * HOUR}, {HOUR}, 5)" for t in (1, 6, 12, 13, 18, 19)), tail=MAP, gps=RUSH_GPS))
def maps_by_T(spark: SparkSession, sf_dir: str) -> DataFrame:  # noqa: N802
    return workloads.members(plain(spark, sf_dir, rush=True), located(spark, [(t, 0, CENTRE, t * HOUR, HOUR, 5) for t in (1, 6, 12, 13, 18, 19)]))


@query("""SELECT CAST(d.x * 720 AS INTEGER) AS dur_s, p.x AS prob_pct, CAST(t.range * 3600 AS INTEGER) AS t_s, CAST(e.x * 720 AS INTEGER) AS delta_s, a.x AS algorithm
    FROM (VALUES (5), (10), (15), (20), (25), (30), (35)) d(x), (VALUES (20), (40), (60), (80), (100)) p(x), (SELECT DISTINCT hour(ts) AS range FROM events WHERE ts IS NOT NULL) t, (VALUES (1), (5), (10), (20)) e(x), (VALUES ('exhaustive'), ('bounded')) a(x)""")
def param_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The experiments' parameters, for the hours of the day that have records."""
    hours = table(spark, sf_dir, "events").where("ts is not null").select(F.hour("ts").cast("long").alias("id")).distinct()
    return workloads.grid(spark, hours)


@query(f"WITH {BASE} SELECT s_suppkey, CAST(s_suppkey % 100 AS BIGINT) AS segment_id, s_acctbal FROM supplier WHERE s_suppkey % 100 IN (SELECT segment_id FROM region) ORDER BY s_acctbal DESC, s_suppkey LIMIT 10")
def recommend_top10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.recommend(movement(spark, sf_dir), one(spark))


@query(f"WITH {BASE} SELECT c_mktsegment, count(*) AS customers FROM customer WHERE c_custkey % 100 IN (SELECT segment_id FROM region) GROUP BY 1")
def ads_coverage(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.advertising(movement(spark, sf_dir), one(spark))


@query(f"WITH {visits_sql()}, {asked_sql(f'SELECT DISTINCT 1, s_suppkey % 100, s_suppkey % 100, {T}, {DUR}, {PROB} FROM supplier WHERE s_nationkey = 7')}, {shares_sql()} SELECT segment_id, days_hit FROM region")
def chain_coverage(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.chain(movement(spark, sf_dir), 7, T, DUR, PROB)


@query(f"""WITH {visits_sql()}, {asked_sql(f'VALUES (55, 0, 55, {T}, {DUR}, 5), (22, 0, 22, {T}, {DUR}, 5), (77, 0, 77, {T}, {DUR}, 5)')}, {shares_sql()}
    SELECT CAST(cell AS BIGINT) AS segment_id, count(*) AS incidents, (SELECT count(*) FROM region r WHERE r.segment_id = cell) AS depots FROM gps WHERE status = 'error' AND tod_s >= {T} AND tod_s < {T + DUR} GROUP BY cell""")
def dispatch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.dispatch(movement(spark, sf_dir), workloads.THREE, T, DUR, 5)


SHIPPED = """visits AS (SELECT CAST(s_nationkey AS BIGINT) AS segment_id, CAST(year(l_shipdate) - 1994 AS INTEGER) AS day_no, CAST(dayofyear(l_shipdate) AS INTEGER) AS tod_s, o_custkey * 10 + year(l_shipdate) - 1994 AS traj_id
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey)"""
FIRST_NATION = "(SELECT min(s_nationkey) FROM supplier)"


def _shipments(spark: SparkSession, sf_dir: str, durations: tuple[int, ...], prob: int) -> DataFrame:
    visits = fixtures.shipments(spark, sf_dir).withColumnRenamed("t", "tod_s")
    first = table(spark, sf_dir, "supplier").agg(F.min("s_nationkey").cast("long").alias("segment_id"))
    q = first.select(F.explode(F.array(*[F.lit(d) for d in durations])).alias("dur_s"), "segment_id").select(F.col("dur_s").cast("long").alias("query_id"), F.lit(0).alias("start_no"), "segment_id", F.lit(91).alias("t_s"), "dur_s", F.lit(prob).alias("prob_pct"))
    return exact.verify_all(q, visits, 30, 7)


@query(f"WITH {SHIPPED}, {asked_sql(f'SELECT 60, 0, {FIRST_NATION}, 91, 60, 1')}, {shares_sql(30, 7)} {REGION_ROWS}")
def orders_prob_60d(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _shipments(spark, sf_dir, (60,), 1)


@query(f"WITH {SHIPPED}, {asked_sql(' UNION ALL '.join(f'SELECT {d}, 0, {FIRST_NATION}, 91, {d}, 40' for d in (30, 60, 90)))}, {shares_sql(30, 7)} SELECT CAST(query_id AS BIGINT) AS param, count(*) AS segments FROM region GROUP BY 1")
def orders_len_by_L(spark: SparkSession, sf_dir: str) -> DataFrame:  # noqa: N802
    return _shipments(spark, sf_dir, (30, 60, 90), 40).groupBy(F.col("query_id").alias("param")).agg(F.count(F.lit(1)).alias("segments"))


# ---- ranges by distance, related queries, general operators


def seen_network(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Adjacency and segments of the cells that have records, written: searches read them in every round."""
    ids = cut(fixtures.seen(spark, sf_dir), "seen")
    pairs = fixtures.lattice_adjacency(spark).join(ids.withColumnRenamed("id", "src_segment"), "src_segment", "left_semi").join(ids.withColumnRenamed("id", "dst_segment"), "dst_segment", "left_semi")
    return pairs, fixtures.cells(spark, ids)


@query(f"""WITH RECURSIVE {SEEN_ADJ}, walk AS (SELECT CAST({CENTRE} AS BIGINT) AS s, 0 AS n UNION SELECT b, n + 1 FROM walk JOIN adj ON a = s WHERE n < 3)
    SELECT CAST(1 AS BIGINT) AS query_id, s AS segment_id, CAST(50000 * min(n) AS BIGINT) AS metres FROM walk GROUP BY s""")
def dist_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    return network.within_distance(one(spark), 150_000, *seen_network(spark, sf_dir))


@query(f"""WITH RECURSIVE {SEEN_ADJ}, walk AS (SELECT c AS source, c AS s, 0 AS n FROM seen UNION SELECT source, b, n + 1 FROM walk JOIN adj ON a = s WHERE n + 1 < (SELECT count(*) FROM seen))
    SELECT source, s AS segment_id, CAST(50000 * min(n) AS BIGINT) AS cost FROM walk GROUP BY source, s""")
def dist_all_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return network.all_distances(*seen_network(spark, sf_dir))


@query(f"""WITH RECURSIVE {CAPPED}, flat AS (SELECT segment_id, min(fast_s) AS step FROM speeds GROUP BY 1),
    walk AS (SELECT CAST(55 AS BIGINT) AS s, CAST(0 AS BIGINT) AS c UNION SELECT adj.b, c + step FROM walk JOIN flat ON flat.segment_id = s JOIN adj ON adj.a = s WHERE c + step <= 5400)
    SELECT CAST(1 AS BIGINT) AS query_id, s AS segment_id, min(c) AS seconds FROM walk GROUP BY 2""")
def time_range_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir, "speedcap")
    flat = m.speeds.groupBy("segment_id").agg(F.min("fast_s").alias("step"))
    return network.within_time(one(spark), 5400, m.adjacency, flat)


@query(f"WITH {GPS} SELECT day_no, object_id, min(tod_s) AS first_s, max(tod_s) AS last_s FROM gps WHERE cell % 10 BETWEEN 4 AND 6 AND cell // 10 BETWEEN 4 AND 6 AND tod_s >= {T} AND tod_s < {T + DUR} GROUP BY 1, 2")
def range_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    area = spatial.in_box(F.col("lon"), F.col("lat"), fixtures.LON_0 - 0.6, fixtures.LAT_0 - 0.6, fixtures.LON_0 + 0.6, fixtures.LAT_0 + 0.6)
    return trajectories.in_range(fixtures.gps(spark, sf_dir), area, T, T + DUR)


def _haversine(lon: float, lat: float) -> str:
    return f"2 * 6371008.8 * asin(sqrt(least(1.0, pow(sin((radians(CAST({lat} AS DOUBLE)) - radians(lat)) / 2), 2) + cos(radians(lat)) * cos(radians(CAST({lat} AS DOUBLE))) * pow(sin(radians(CAST({lon} AS DOUBLE) - lon) / 2), 2))))"


NEAR_POINTS = ((114.1, 22.6), (114.9, 23.3))


@query(f"WITH {GPS}, p AS (SELECT object_id * 1000 + day_no AS traj_id, CAST(114.055 AS DOUBLE) + (cell % 10 - 5) * CAST(0.4863 AS DOUBLE) AS lon, CAST(22.5311 AS DOUBLE) + (cell // 10 - 5) * CAST(0.4492 AS DOUBLE) AS lat FROM gps) SELECT traj_id, CAST(round({' + '.join(f'min({_haversine(*x)})' for x in NEAR_POINTS)}) AS BIGINT) AS metres FROM p GROUP BY 1 ORDER BY 2, 1 LIMIT 10")
def knn_trajectories(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trajectories.nearest_trajectories(spark, matching.trajectory_id(fixtures.gps(spark, sf_dir)), list(NEAR_POINTS), 10)


@query(f"""WITH {visits_sql()}, n AS (SELECT segment_id, lead(segment_id) OVER (PARTITION BY traj_id ORDER BY tod_s, seq, segment_id) AS next_segment FROM visits), c AS (SELECT segment_id, next_segment, count(*) AS moves FROM n WHERE next_segment IS NOT NULL AND next_segment <> segment_id GROUP BY 1, 2)
    SELECT *, round(moves / sum(moves) OVER (PARTITION BY segment_id), 6) AS share FROM c""")
def next_segment(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trajectories.next_shares(movement(spark, sf_dir).visits)


@query("SELECT a.range AS u, b.range AS v FROM range(100) a, range(100) b WHERE a.range <> b.range AND abs(a.range // 10 - b.range // 10) + abs(a.range % 10 - b.range % 10) <= 3")
def closure_3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return network.closure(fixtures.lattice_adjacency(spark), 3)


@query(f"""WITH {GPS}, h AS (SELECT count(DISTINCT object_id * 1000 + day_no) AS n FROM gps WHERE (object_id * 1000 + day_no) * 2654435761 % 4 < 1 AND cell % 10 BETWEEN 4 AND 6)
    SELECT CAST(round(n * 4.0) AS BIGINT) AS estimate, CAST(round(greatest(0.0, n - 1.96 * sqrt(n * 0.75)) * 4.0) AS BIGINT) AS low, CAST(round((n + 1.96 * sqrt(n * 0.75)) * 4.0) AS BIGINT) AS high FROM h""")
def sample_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trajectories.sampled_count(matching.trajectory_id(fixtures.gps(spark, sf_dir)), (F.col("cell") % 10).between(4, 6), 1, 4)


@query("SELECT b.range AS dst, CAST(50000 * (b.range // 10 + b.range % 10) AS BIGINT) AS metres, CAST(b.range // 10 + b.range % 10 AS INTEGER) AS hops FROM range(100) b")
def shortest_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = fixtures.cells(spark).select(F.lit(0).cast("long").alias("src"), F.col("segment_id").alias("dst"))
    return network.shortest_path(pairs, fixtures.lattice_adjacency(spark), fixtures.cells(spark)).select("dst", "metres", F.size("hops").alias("hops"))


@query(f"""WITH {SEEN_ADJ}, near AS (SELECT a, b FROM adj UNION ALL SELECT c, c FROM seen), meet AS (SELECT DISTINCT x.a AS u, y.a AS v FROM near x JOIN near y ON x.b = y.b)
    SELECT p.c AS u, q.c AS v, meet.u IS NOT NULL AS reaches FROM seen p JOIN seen q ON p.c < 10 LEFT JOIN meet ON meet.u = p.c AND meet.v = q.c""")
def two_hop_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = seen_cells(spark, sf_dir)
    near = fixtures.seen_adjacency(spark, sf_dir).unionByName(c.select(F.col("segment_id").alias("src_segment"), F.col("segment_id").alias("dst_segment")))
    labels = near.groupBy(F.col("src_segment").alias("id")).agg(F.collect_set("dst_segment").alias("outs")).withColumn("ins", F.col("outs"))
    pairs = c.where("segment_id < 10").select(F.col("segment_id").alias("u")).crossJoin(F.broadcast(c.select(F.col("segment_id").alias("v"))))
    return network.two_hop(pairs, labels)


@query(f"WITH {GPS}, r AS (SELECT object_id, day_no, arg_max(cell, (tod_s, event_id)) AS cell, max(tod_s) AS at_s FROM gps WHERE tod_s <= {T} GROUP BY 1, 2) SELECT * FROM r")
def asof_last_record(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trajectories.last_before(fixtures.gps(spark, sf_dir), T)


LEVELS = "CASE WHEN segment_id % 10 = 5 OR segment_id // 10 = 5 THEN 'primary' ELSE 'secondary' END"


@query(f"WITH {visits_sql()} SELECT {LEVELS} AS level, CAST(tod_s // 3600 AS INTEGER) AS slot, count(*) AS visits FROM visits GROUP BY ROLLUP (1, 2)")
def rollup_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir)
    rows = m.visits.join(m.segments.select("segment_id", "level"), "segment_id").withColumn("slot", slots.of(F.col("tod_s"), HOUR))
    return rows.rollup("level", "slot").agg(F.count(F.lit(1)).alias("visits"))


@query("SELECT c_mktsegment, n_regionkey, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY CUBE (c_mktsegment, n_regionkey)")
def cube_coverage(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, n = table(spark, sf_dir, "customer"), table(spark, sf_dir, "nation")
    return c.join(n, c.c_nationkey == n.n_nationkey).cube("c_mktsegment", "n_regionkey").agg(F.count(F.lit(1)).alias("customers"))


SET_Q = asked_sql(f"VALUES (1, 0, 55, {T}, {DUR}, 5), (2, 0, 56, {T}, {DUR}, 5)")


@query(f"""WITH {visits_sql()}, {SET_Q}, {shares_sql()}, a AS (SELECT segment_id FROM region WHERE query_id = 1), b AS (SELECT segment_id FROM region WHERE query_id = 2)
    SELECT 'union' AS op, segment_id FROM (SELECT * FROM a UNION SELECT * FROM b) UNION ALL SELECT 'both', segment_id FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'only_first', segment_id FROM (SELECT * FROM a EXCEPT SELECT * FROM b)""")
def setops_regions(spark: SparkSession, sf_dir: str) -> DataFrame:
    region = exact.verify_all(located(spark, [(1, 0, 55, T, DUR, 5), (2, 0, 56, T, DUR, 5)]), movement(spark, sf_dir).visits, WINDOW, DAYS)
    a, b = region.where("query_id = 1").select("segment_id"), region.where("query_id = 2").select("segment_id")
    named = lambda df, op: df.select(F.lit(op).alias("op"), "segment_id")
    return named(a.union(b).distinct(), "union").unionByName(named(a.intersect(b), "both")).unionByName(named(a.subtract(b), "only_first"))


@query(f"WITH {GPS} SELECT cell, quantile_disc(speed_kmh, 0.5) AS median_kmh FROM gps GROUP BY 1")
def speed_medians(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fixtures.gps(spark, sf_dir).groupBy("cell").agg(F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY speed_kmh)").alias("median_kmh"))


@query(f"WITH {visits_sql()} SELECT CAST(tod_s // 3600 AS INTEGER) AS slot, count(DISTINCT CASE WHEN segment_id < 50 THEN day_no END) AS south_days, count(DISTINCT CASE WHEN segment_id >= 50 THEN day_no END) AS north_days FROM visits GROUP BY 1")
def pivot_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = movement(spark, sf_dir).visits.select(slots.of(F.col("tod_s"), HOUR).alias("slot"), F.when(F.col("segment_id") < 50, "south_days").otherwise("north_days").alias("half"), "day_no")
    return rows.groupBy("slot").pivot("half", ["south_days", "north_days"]).agg(F.countDistinct("day_no")).na.fill(0)


@query(f"""WITH {GPS}, moves AS (SELECT DISTINCT lag(cell) OVER (PARTITION BY object_id, day_no ORDER BY tod_s, event_id) AS c0, cell FROM gps),
    counted AS (SELECT *, {HOPS} AS n FROM moves WHERE c0 <> cell), steps AS (SELECT *, unnest(range(1, n + 1)) AS j FROM counted)
    SELECT c0 AS src, cell AS dst, CAST(j AS INTEGER) AS step, CAST(CASE WHEN j = n THEN cell
        WHEN j <= abs(c0 % 10 - cell % 10) THEN c0 // 10 * 10 + c0 % 10 + sign(cell % 10 - c0 % 10) * j
        ELSE (c0 // 10 + sign(cell // 10 - c0 // 10) * (j - abs(c0 % 10 - cell % 10))) * 10 + cell % 10 END AS BIGINT) AS segment_id FROM steps""")
def sql_lattice_path(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ways of all moves between two records of a vehicle's day, each pair of cells once, by the table function."""
    from pyspark.sql.window import Window

    register(spark)
    order = Window.partitionBy("object_id", "day_no").orderBy("tod_s", "event_id")
    moves = fixtures.gps(spark, sf_dir).select(F.lag("cell").over(order).alias("src"), F.col("cell").alias("dst")).where("src <> dst").distinct()
    moves.createOrReplaceTempView("moves")
    return spark.sql("SELECT src, dst, step, segment_id FROM moves, LATERAL lattice_path(src, dst)")


def _replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The records as a file stream in one pass."""
    schema = table(spark, sf_dir, "events").schema
    # a stream reads a folder: the table's file is named by a pattern
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir).select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("object_id"), F.get_json_object("props", "$.k").cast("long").alias("segment_id"), F.col("value").alias("speed_kmh"))


@query("""SELECT date_trunc('hour', ts) AS start, CAST(regexp_extract(props, '[0-9]+') AS BIGINT) AS segment_id, count(*) AS records FROM events
    WHERE date_trunc('hour', ts) + INTERVAL 1 HOUR <= (SELECT max(ts) FROM events) - INTERVAL 10 MINUTE GROUP BY 1, 2""")
def stream_slot_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from isotrek.streaming import intake

    root = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    counts = intake.slot_counts(_replay(spark, sf_dir))
    counts.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/log").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(counts.schema).parquet(f"{root}/out").select(F.col("start").cast("timestamp_ntz").alias("start"), "segment_id", "records")


# ---- a network of thousands of segments: every street re-segmented, each direction apart

PARTS, LANE_M = 10, 5_000
LANE_START = ((55 * 100 + 56) * 100_000 + 1) * 20_000


def lane_segments_of(spark: SparkSession, adjacency: DataFrame | None = None) -> DataFrame:
    """Lanes of the whole lattice, or between the given neighbours."""
    pieces = fixtures.lanes(spark, adjacency)
    return network.with_shapes(network.resegment(pieces, LANE_M), pieces)


def lane_movement(spark: SparkSession, sf_dir: str, **more: object) -> Movement:
    options = {"window_s": HOUR} | more

    def make() -> Movement:
        segments = lane_segments_of(spark)
        records = matching.trajectory_id(fixtures.gps(spark, sf_dir), "speedcap")
        visits = fixtures.lane_visits(matching.connect(records, ends=True), PARTS)
        return Movement.on(segments, network.adjacency(segments), visits, **options)

    return kept(spark, (sf_dir, "lanes", *sorted(options.items())), make)


def lane_places(spark: SparkSession, cells: tuple[int, ...], t_s: int = T, dur_s: int = DUR, prob: int = PROB) -> DataFrame:
    """Places a twentieth of a street east of a junction, found on the network by the grid join."""
    at = [(1, n, fixtures.LON_0 + (c % 10 - 5 + 0.05) * fixtures.D_LON, fixtures.LAT_0 + (c // 10 - 5) * fixtures.D_LAT, t_s, dur_s, prob) for n, c in enumerate(cells)]
    return located(spark, at, lane_segments_of(spark))


def lane_id(a: str, b: str, part: str) -> str:
    return f"((({a}) * 100 + ({b})) * 100000 + 1) * 20000 + ({part}) * 2"


LANE_ADJ = f"""{ADJ}, ladj AS (SELECT {lane_id('x.a', 'x.b', 'p.range')} AS a, {lane_id('x.a', 'x.b', 'p.range + 1')} AS b FROM adj x, range({PARTS - 1}) p
    UNION ALL SELECT {lane_id('x.a', 'x.b', str(PARTS - 1))}, {lane_id('y.a', 'y.b', '0')} FROM adj x JOIN adj y ON x.b = y.a)"""
LANE_VISITS = visits_sql("speedcap").replace("visits AS (SELECT", "jumps AS (SELECT", 1) + f""",
    moved AS (SELECT day_no, traj_id, speed_kmh, j,
        CAST(CASE WHEN j = n THEN cell WHEN j <= abs(c0 % 10 - cell % 10) THEN c0 // 10 * 10 + c0 % 10 + sign(cell % 10 - c0 % 10) * j
             ELSE (c0 // 10 + sign(cell // 10 - c0 // 10) * (j - abs(c0 % 10 - cell % 10))) * 10 + cell % 10 END AS BIGINT) AS to_cell,
        CAST(CASE WHEN j - 1 <= abs(c0 % 10 - cell % 10) THEN c0 // 10 * 10 + c0 % 10 + sign(cell % 10 - c0 % 10) * (j - 1)
             ELSE (c0 // 10 + sign(cell // 10 - c0 // 10) * (j - 1 - abs(c0 % 10 - cell % 10))) * 10 + cell % 10 END AS BIGINT) AS from_cell,
        t0 + (tod_s - t0) * (j - 1) // n AS from_s, t0 + (tod_s - t0) * j // n AS to_s, (tod_s - t0) // n AS took FROM steps WHERE n > 0),
    visits AS (SELECT {lane_id('from_cell', 'to_cell', 'p.range')} AS segment_id, day_no, CAST(from_s + (to_s - from_s) * p.range // {PARTS} AS INTEGER) AS tod_s, traj_id,
        CAST(j * 100 + p.range AS BIGINT) AS seq, CAST(took // {PARTS} AS INTEGER) AS crossing_s FROM moved, range({PARTS}) p)"""
LANE_ONE = f"VALUES (1, 0, {LANE_START}, {T}, {DUR}, {PROB})"
ONWARD = shares_sql(HOUR).replace("SELECT DISTINCT query_id, start_no, q.t_s, dur_s, prob_pct, day_no, traj_id FROM", "SELECT query_id, start_no, q.t_s, dur_s, prob_pct, day_no, traj_id, min(v.tod_s) AS t1 FROM").replace("\n      alone AS", " GROUP BY ALL),\n      alone AS", 1).replace(f"{HOUR}), GROUP BY ALL)", f"{HOUR} GROUP BY ALL)").replace("v.tod_s >= sid.t_s", "v.tod_s >= sid.t1")
LANE_BASE = f"{LANE_VISITS}, {asked_sql(LANE_ONE)}, {ONWARD}"
LANE_THREE = "VALUES " + ", ".join(f"(1, {n}, {((c * 100 + c + 1) * 100_000 + 1) * 20_000}, {T}, {DUR}, {PROB})" for n, c in enumerate(workloads.THREE))


def seen_lanes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lane_segments_of(spark, fixtures.seen_adjacency(spark, sf_dir))


@query(f"WITH {SEEN_ADJ} SELECT {lane_id('a', 'b', 'p.range')} AS segment_id, CAST({LANE_M} AS BIGINT) AS length_m FROM adj, range({PARTS}) p")
def lane_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    return seen_lanes(spark, sf_dir).select("segment_id", "length_m")


@query(f"WITH {LANE_ADJ.replace(ADJ, SEEN_ADJ)} SELECT a AS src_segment, b AS dst_segment FROM ladj")
def lane_adjacency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return network.adjacency(seen_lanes(spark, sf_dir))


@query(f"WITH {LANE_VISITS} SELECT segment_id, day_no, tod_s, traj_id, seq, crossing_s FROM visits")
def lane_visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lane_movement(spark, sf_dir).visits.select("segment_id", "day_no", "tod_s", "traj_id", F.col("seq").cast("long").alias("seq"), "crossing_s")


@query(f"""WITH {SEEN_ADJ}, p AS (SELECT DISTINCT s_suppkey % 100 AS c, CAST(114.055 AS DOUBLE) + (s_suppkey % 100 % 10 - 5) * CAST(0.4863 AS DOUBLE) + CAST(0.024315 AS DOUBLE) AS lon, CAST(22.5311 AS DOUBLE) + (s_suppkey % 100 // 10 - 5) * CAST(0.4492 AS DOUBLE) AS lat FROM supplier),
    e AS (SELECT {lane_id('a', 'b', 'p.range')} AS segment_id, a % 10 + (b % 10 - a % 10) * p.range / {PARTS} AS ac, a // 10 + (b // 10 - a // 10) * p.range / {PARTS} AS ar,
                 a % 10 + (b % 10 - a % 10) * (p.range + 1) / {PARTS} AS ec, a // 10 + (b // 10 - a // 10) * (p.range + 1) / {PARTS} AS er FROM adj, range({PARTS}) p),
    x AS (SELECT c, segment_id, (114.055 + (ac - 5) * CAST(0.4863 AS DOUBLE) - lon) * f AS px, (22.5311 + (ar - 5) * CAST(0.4492 AS DOUBLE) - lat) * 111195.08 AS py,
                 (114.055 + (ec - 5) * CAST(0.4863 AS DOUBLE) - lon) * f AS qx, (22.5311 + (er - 5) * CAST(0.4492 AS DOUBLE) - lat) * 111195.08 AS qy FROM (SELECT *, cos(radians(lat)) * 111195.08 AS f FROM p) p, e),
    u AS (SELECT *, greatest(0.0, least(1.0, -(px * (qx - px) + py * (qy - py)) / ((qx - px) * (qx - px) + (qy - py) * (qy - py)))) AS k FROM x),
    d AS (SELECT c, segment_id, sqrt((px + k * (qx - px)) * (px + k * (qx - px)) + (py + k * (qy - py)) * (py + k * (qy - py))) AS m FROM u),
    n AS (SELECT c, arg_min(segment_id, (round(m, 3), segment_id)) AS segment_id FROM d WHERE m <= 5000 GROUP BY c)
    SELECT s_suppkey AS query_id, segment_id FROM supplier JOIN n ON n.c = s_suppkey % 100""")
def lane_locate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every supplier, a twentieth of a street east of its junction, found on the lanes between cells that have records."""
    cell = F.col("s_suppkey") % 100
    q = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("query_id"), F.lit(0).alias("start_no"), (fixtures.lon_of(cell) + 0.05 * fixtures.D_LON).alias("lon"), fixtures.lat_of(cell).alias("lat"))
    return matching.locate(q, seen_lanes(spark, sf_dir), 5_000.0, 0.05).select("query_id", "segment_id")


@query(f"WITH {LANE_BASE} {REGION_ROWS}")
def lane_verify_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.single(lane_movement(spark, sf_dir), lane_places(spark, (CENTRE,)), "all")[0]


@query(f"WITH {LANE_BASE} {REGION_ROWS}")
def lane_forward(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.single(lane_movement(spark, sf_dir), lane_places(spark, (CENTRE,)), "forward")[0]


@query(f"WITH {LANE_BASE} {REGION_ROWS}")
def lane_single(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The bounded method on a network of 3,600 directed segments."""
    return reach.single(lane_movement(spark, sf_dir), lane_places(spark, (CENTRE,)))[0].drop("role")


@query(f"""WITH RECURSIVE {LANE_BASE}, {LANE_ADJ}, walk AS (SELECT CAST({LANE_START} AS BIGINT) AS s UNION SELECT ladj.b FROM walk JOIN ladj ON ladj.a = walk.s WHERE walk.s = {LANE_START} OR walk.s IN (SELECT segment_id FROM region))
    {REGION_ROWS} WHERE segment_id IN (SELECT s FROM walk)""")
def lane_expand(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.single(lane_movement(spark, sf_dir), lane_places(spark, (CENTRE,)), "expand")[0]


@query(f"WITH {LANE_VISITS}, {asked_sql(LANE_THREE)}, {ONWARD} {REGION_ROWS}")
def lane_multi(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reach.multi(lane_movement(spark, sf_dir), lane_places(spark, workloads.THREE))[0].drop("role")


@query("SELECT CAST(0 AS BIGINT) AS outside")
def lane_bound_is_sound(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Segments of the answer outside the outer region: none."""
    m, q = lane_movement(spark, sf_dir), lane_places(spark, (CENTRE,))
    truth = reach.single(m, q, "all")[0]
    return truth.join(reach.regions(m, q)[0], ["query_id", "segment_id"], "left_anti").agg(F.count(F.lit(1)).alias("outside"))


# ---- the experiments by the bounded plans


def capped(spark: SparkSession, sf_dir: str, **more: object) -> Movement:
    return movement(spark, sf_dir, "speedcap", **({"window_s": HOUR} | more))


def capped_sweep(rows: str, tail: str = "", gps: str = GPS) -> str:
    return f"WITH {visits_sql('speedcap', gps)}, {asked_sql(rows)}, {shares_sql(HOUR)} " + (tail or "SELECT CAST(query_id AS BIGINT) AS param, count(*) AS segments, count(*) * 50000 AS length_m FROM region GROUP BY 1")


@query(capped_sweep(BY_L.replace(", 20)", ", 5)")))
def len_by_L_bounded(spark: SparkSession, sf_dir: str) -> DataFrame:  # noqa: N802
    return workloads.lengths(capped(spark, sf_dir), workloads.q_duration(spark, prob=5), "bounded")


@query(capped_sweep("VALUES " + ", ".join(f"({p}, 0, 55, {T}, {2 * HOUR}, {p})" for p in (5, 10, 20, 40))))
def len_by_prob_bounded(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.lengths(capped(spark, sf_dir), located(spark, [(p, 0, CENTRE, T, 2 * HOUR, p) for p in (5, 10, 20, 40)]), "bounded")


@query(capped_sweep(BY_T.replace(", 20)", ", 5)")))
def len_by_T_bounded(spark: SparkSession, sf_dir: str) -> DataFrame:  # noqa: N802
    return workloads.lengths(capped(spark, sf_dir), workloads.q_time(spark, prob=5), "bounded")


@query(capped_sweep(BY_K.replace(", 20)", ", 10)")))
def multi_len_by_count_shared(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.lengths(capped(spark, sf_dir), workloads.q_growing(spark, prob=10), "shared")


THREE_BY_L = "VALUES " + ", ".join(f"({h}, {n}, {c}, {T}, {h * HOUR}, 10)" for h in range(1, 8) for n, c in enumerate(workloads.THREE))


@query(capped_sweep(THREE_BY_L))
def multi_len_by_L_shared(spark: SparkSession, sf_dir: str) -> DataFrame:  # noqa: N802
    return workloads.lengths(capped(spark, sf_dir), located(spark, [(h, n, c, T, h * HOUR, 10) for h in range(1, 8) for n, c in enumerate(workloads.THREE)]), "shared")


@query(capped_sweep(BY_P.replace(f"{2 * HOUR}", f"{4 * HOUR}"), tail=MAP))
def maps_by_prob_bounded(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.members(capped(spark, sf_dir), workloads.q_share(spark, hours=4), "bounded")


POOL_GPS = GPS.replace("user_id AS object_id", "user_id % 15 AS object_id")
POOL_RUSH = RUSH_GPS.replace("user_id AS object_id", "user_id % 15 AS object_id")


@query(sweep("VALUES (1, 0, 55, 39600, 3600, 20), (2, 0, 55, 39600, 7200, 20)", tail=MAP, gps=POOL_GPS))
def maps_by_L_20(spark: SparkSession, sf_dir: str) -> DataFrame:  # noqa: N802
    """The published share of 20 %, on vehicles merged into fifteen."""
    return workloads.members(plain(spark, sf_dir, pool=15), located(spark, [(h, 0, CENTRE, T, h * HOUR, 20) for h in (1, 2)]))


BY_T_80 = "VALUES " + ", ".join(f"({t}, 0, 55, {t * HOUR}, {4 * HOUR}, 80)" for t in (1, 6, 12, 13, 18, 19))


@query(sweep(BY_T_80, tail=MAP, gps=POOL_RUSH))
def maps_by_T_80(spark: SparkSession, sf_dir: str) -> DataFrame:  # noqa: N802
    """The published share of 80 %, on vehicles merged into fifteen."""
    return workloads.members(plain(spark, sf_dir, rush=True, pool=15), located(spark, [(t, 0, CENTRE, t * HOUR, 4 * HOUR, 80) for t in (1, 6, 12, 13, 18, 19)]))


@query(f"WITH {CAPPED_BASE} SELECT s_suppkey, CAST(s_suppkey % 100 AS BIGINT) AS segment_id, s_acctbal FROM supplier WHERE s_suppkey % 100 IN (SELECT segment_id FROM region) ORDER BY s_acctbal DESC, s_suppkey LIMIT 10")
def recommend_top10_bounded(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.recommend(capped(spark, sf_dir), one(spark), plan="bounded")


@query(f"WITH {CAPPED_BASE} SELECT c_mktsegment, count(*) AS customers FROM customer WHERE c_custkey % 100 IN (SELECT segment_id FROM region) GROUP BY 1")
def ads_coverage_bounded(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.advertising(capped(spark, sf_dir), one(spark), "bounded")


@query(f"WITH {visits_sql('speedcap')}, {asked_sql(f'SELECT DISTINCT 1, s_suppkey % 100, s_suppkey % 100, {T}, {DUR}, {PROB} FROM supplier WHERE s_nationkey = 7')}, {shares_sql(HOUR)} SELECT segment_id, days_hit FROM region")
def chain_coverage_shared(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.chain(capped(spark, sf_dir), 7, T, DUR, PROB, "shared")


@query(f"""WITH RECURSIVE {CAPPED}, flat AS (SELECT segment_id, min(fast_s) AS step FROM speeds GROUP BY 1),
    reached AS (SELECT CAST(55 AS BIGINT) AS s, CAST(0 AS BIGINT) AS c UNION SELECT adj.b, c + step FROM reached JOIN flat ON flat.segment_id = s JOIN adj ON adj.a = s WHERE c + step <= 7200),
    {asked_sql(BY_T.replace(f', {HOUR}, 20)', f', {2 * HOUR}, 5)'))}, {shares_sql(HOUR)}
    SELECT CAST(q.query_id AS BIGINT) AS param, (SELECT count(DISTINCT s) FROM reached) AS static_segments, (SELECT count(*) FROM region r WHERE r.query_id = q.query_id) AS timed_segments FROM q""")
def static_against_timed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.static_against_timed(capped(spark, sf_dir), prob=5)


# ---- further readings and operators

LATE = f"VALUES (1, 0, {CENTRE}, {22 * HOUR}, {5 * HOUR}, {PROB})"


@query(f"""WITH {visits_sql().replace('visits AS (SELECT', 'own AS (SELECT', 1)}, by_object AS (SELECT segment_id, day_no, tod_s, traj_id // 1000 AS traj_id FROM own),
    visits AS (SELECT * FROM by_object UNION ALL SELECT segment_id, day_no - 1, tod_s + 86400, traj_id FROM by_object WHERE day_no > 1), {asked_sql(LATE)}, {shares_sql(2 * HOUR)}
    SELECT CAST(query_id AS BIGINT) AS query_id, segment_id, days_hit, days_total FROM shares""")
def prob_overnight(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A budget that crosses midnight: the visits of the next day's first hours count for the day before."""
    by_object = movement(spark, sf_dir).visits.withColumn("traj_id", F.floor(F.col("traj_id") / 1000))
    return exact.probability(located(spark, [(1, 0, CENTRE, 22 * HOUR, 5 * HOUR, PROB)]), slots.next_day(by_object), 2 * HOUR, DAYS)


WEEKDAYS = "isodow(DATE '2024-01-01' + CAST(day_no - 1 AS INTEGER)) < 6"


@query(f"WITH {visits_sql().replace('FROM steps)', f'FROM steps WHERE {WEEKDAYS})')}, {asked_sql(ONE)}, {shares_sql(days=22)} SELECT CAST(query_id AS BIGINT) AS query_id, segment_id, days_hit, days_total FROM shares")
def prob_weekdays(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = movement(spark, sf_dir)
    days = exact.counted_days(m.visits, "weekday", fixtures.ORIGIN)
    return exact.probability(one(spark), m.visits, WINDOW, days.count(), counted=days)


@query("SELECT CAST(1 AS BIGINT) AS query_id, c.range AS segment_id, arg_min(s.x, (abs(s.x // 10 - c.range // 10) + abs(s.x % 10 - c.range % 10), s.x)) AS source FROM range(100) c, (VALUES (CAST(55 AS BIGINT)), (22), (77)) AS s(x) GROUP BY 2")
def nearest_place(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells, starts = fixtures.cells(spark), workloads.q_places(spark, workloads.THREE, 11, 4)
    sources = starts.select("query_id", F.col("segment_id").alias("source"))
    apart = network.distances(sources.select("source", F.col("source").alias("segment_id")), fixtures.lattice_adjacency(spark), cells, ["source"])
    return network.nearest_source(cells.select(F.lit(1).cast("long").alias("query_id"), "segment_id"), sources, apart)


@query(f"""WITH {SEEN}, c AS (SELECT c AS id, CAST(114.055 AS DOUBLE) + (c % 10 - 5) * CAST(0.4863 AS DOUBLE) AS lon, CAST(22.5311 AS DOUBLE) + (c // 10 - 5) * CAST(0.4492 AS DOUBLE) AS lat FROM seen)
    SELECT CAST(1 AS BIGINT) AS query_id, s.id AS source, c.id AS segment_id, CAST(round(2 * 6371008.8 * asin(sqrt(least(1.0, pow(sin((radians(s.lat) - radians(c.lat)) / 2), 2) + cos(radians(c.lat)) * cos(radians(s.lat)) * pow(sin(radians(s.lon - c.lon) / 2), 2))))) AS BIGINT) AS cost FROM c, c s WHERE s.id IN (55, 22, 77)""")
def straight_distances(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = seen_cells(spark, sf_dir)
    sources = workloads.q_places(spark, workloads.THREE, 11, 4).select("query_id", F.col("segment_id").alias("source"))
    return network.euclidean(cells.select(F.lit(1).cast("long").alias("query_id"), "segment_id"), sources, cells)


@query(f"""WITH {PIECES}, c AS (SELECT road_id, piece_no, CAST(114.055 AS DOUBLE) + ((src_node % 10 + dst_node % 10) / 2.0 - 5) * CAST(0.4863 AS DOUBLE) AS x, CAST(22.5311 AS DOUBLE) + ((src_node // 10 + dst_node // 10) / 2.0 - 5) * CAST(0.4492 AS DOUBLE) AS y FROM pieces),
    k AS (SELECT *, CAST(floor(x / 0.5) AS BIGINT) + 524288 AS cx, CAST(floor(y / 0.5) AS BIGINT) + 524288 AS cy FROM c)
    SELECT road_id, piece_no, CAST(list_sum(list_transform(range(0, 20), lambda i: (((cx >> CAST(i AS INTEGER)) & 1) << CAST(2 * i AS INTEGER)) + (((cy >> CAST(i AS INTEGER)) & 1) << CAST(2 * i + 1 AS INTEGER)))) AS BIGINT) AS zkey FROM k""")
def net_spatial_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spatial.with_keys(pieces(spark, sf_dir), 0.5).select("road_id", "piece_no", "zkey")


@query(f"WITH {visits_sql()} SELECT segment_id, count(DISTINCT day_no) AS by_bitmap, count(DISTINCT day_no) AS by_sketch FROM visits GROUP BY 1")
def day_sketches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Days of a segment by a bitmap and by a distinct-count sketch (exact at so few)."""
    rows = movement(spark, sf_dir).visits.select("segment_id", F.col("day_no").cast("long").alias("day_no"))
    bits = F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position("day_no")))
    return rows.groupBy("segment_id").agg(bits.alias("by_bitmap"), F.hll_sketch_estimate(F.hll_sketch_agg("day_no")).alias("by_sketch"))


@query(f"WITH {GPS} SELECT event_id, count(*) OVER (PARTITION BY object_id, day_no ORDER BY tod_s RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS last_hour, CAST(ntile(4) OVER (PARTITION BY day_no ORDER BY speed_kmh, event_id) AS INTEGER) AS quarter FROM gps")
def record_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql.window import Window

    hour = Window.partitionBy("object_id", "day_no").orderBy("tod_s").rangeBetween(-HOUR, 0)
    return fixtures.gps(spark, sf_dir).select("event_id", F.count(F.lit(1)).over(hour).alias("last_hour"), F.ntile(4).over(Window.partitionBy("day_no").orderBy("speed_kmh", "event_id")).alias("quarter"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One place, 11:00, four hours, one day of the thirty: the bounded method end to end."""
    return reach.single(movement(spark, sf_dir, "speedcap"), one(spark, prob=3))[0]
