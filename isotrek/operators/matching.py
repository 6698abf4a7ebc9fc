"""Records to visits: snapping to segments, connecting, trajectory ids."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from isotrek.functions import spatial
from isotrek.sources.fixtures import SIDE


def trajectory_id(records: DataFrame, split: str = "none", cap_s_per_cell: int = 1200, gap_s: int = 3600) -> DataFrame:
    """Add traj_id: one for each object and day.

    ``speedcap`` opens a new trip where a hop takes less than ``cap_s_per_cell``
    for each cell of distance; ``gap`` where nothing is recorded for
    ``gap_s``. Trips have traj_id * 100 + number.
    """
    rows = records.withColumn("traj_id", F.col("object_id") * 1000 + F.col("day_no"))
    if split == "none":
        return rows
    order = Window.partitionBy("traj_id").orderBy("tod_s", "event_id")
    before_c, before_t = F.lag("cell").over(order), F.lag("tod_s").over(order)
    if split == "speedcap":
        opens = F.col("tod_s") - before_t < cap_s_per_cell * lattice_hops(before_c, F.col("cell"))
    elif split == "gap":
        opens = F.col("tod_s") - before_t > gap_s
    else:
        raise ValueError(f"split: {split}")
    trip = F.sum(F.coalesce(opens, F.lit(False)).cast("int")).over(order.rowsBetween(Window.unboundedPreceding, 0))
    return rows.withColumn("trip", trip).withColumn("traj_id", F.col("traj_id") * 100 + F.col("trip")).drop("trip")


def lattice_hops(a: Column, b: Column) -> Column:
    """Cells between two cells of the lattice, along columns and rows."""
    return (F.abs(a % SIDE - b % SIDE) + F.abs(F.floor(a / SIDE) - F.floor(b / SIDE))).cast("int")


def lattice_step(a: Column, b: Column, j: Column) -> Column:
    """Cell number j of the path that moves along columns first, then along rows."""
    across = F.abs(a % SIDE - b % SIDE)
    col = F.when(j <= across, a % SIDE + F.signum(b % SIDE - a % SIDE) * j).otherwise(b % SIDE)
    row = F.floor(a / SIDE) + F.when(j <= across, 0).otherwise(F.signum(F.floor(b / SIDE) - F.floor(a / SIDE)) * (j - across))
    return (row * SIDE + col).cast("long")


def connect(records: DataFrame, ends: bool = False) -> DataFrame:
    """Visits of lattice cells: each record, and the cells passed on the way to the next one with times in proportion.

    With ``ends`` also the cell that each was entered from, and when it was left: (from_cell, from_s).

    (segment_id, day_no, tod_s, traj_id, seq, speed_kmh, crossing_s): crossing_s is the
    whole seconds a cell took on the hop that entered it, null where no hop did.
    """
    order = Window.partitionBy("traj_id").orderBy("tod_s", "event_id")
    c0, t0 = F.lag("cell").over(order), F.lag("tod_s").over(order)
    rows = records.withColumns({"c0": c0, "t0": t0}).withColumn("n", F.coalesce(lattice_hops(F.col("c0"), F.col("cell")), F.lit(0)))
    j = F.explode(F.when(F.col("n") > 1, F.sequence(F.lit(1), F.col("n"))).otherwise(F.array(F.col("n"))))
    steps = rows.withColumn("j", j)
    here = F.when((F.col("n") == 0) | (F.col("j") == F.col("n")), F.col("cell").cast("long")).otherwise(lattice_step(F.col("c0"), F.col("cell"), F.col("j")))
    elapsed = F.col("tod_s") - F.col("t0")
    tod = F.when(F.col("n") == 0, F.col("tod_s")).otherwise(F.col("t0") + F.floor(elapsed * F.col("j") / F.col("n"))).cast("int")
    crossing = F.when(F.col("n") > 0, F.floor(elapsed / F.col("n")).cast("int"))
    entered = []
    if ends:
        back = F.col("j") - 1
        entered = [F.when(F.col("n") > 0, lattice_step(F.col("c0"), F.col("cell"), back)).alias("from_cell"), F.when(F.col("n") > 0, F.col("t0") + F.floor(elapsed * back / F.col("n"))).cast("int").alias("from_s")]
    return steps.select(here.alias("segment_id"), "day_no", tod.alias("tod_s"), "traj_id", F.col("j").alias("seq"), "speed_kmh", crossing.alias("crossing_s"), *entered)


def nearest(points: DataFrame, segments: DataFrame, radius_m: float, cell: float, heading: bool = False, most_turn: float = 60.0) -> DataFrame:
    """Snap each point (point_id, lon, lat[, heading]) to the nearest segment within ``radius_m``, ties to the lower id.

    Segments are laid into every grid cell within ``radius_m`` of them (the network is the small
    side), so a point looks into its own cell only. With ``heading`` a segment is a candidate only in its own
    direction (either one if it is two-way). Points with no candidate are dropped.
    """
    boxes = spatial.build(segments, cell, margin_m=radius_m)
    probes = points.withColumns({"cx": spatial.grid(F.col("lon"), cell), "cy": spatial.grid(F.col("lat"), cell)})
    pieces = boxes.withColumn("piece", F.explode(F.transform(F.sequence(F.lit(1), F.size("shape") - 1), lambda k: F.struct(F.element_at("shape", k).alias("a"), F.element_at("shape", k + 1).alias("b")))))
    pieces = pieces.select("cx", "cy", "segment_id", "oneway", "piece")
    near = probes.join(pieces, ["cx", "cy"])
    near = spatial.with_distance(near)
    if heading:
        along = spatial.bearing_deg(F.col("piece.a.lon"), F.col("piece.a.lat"), F.col("piece.b.lon"), F.col("piece.b.lat"))
        turn = spatial.turn_deg(F.col("heading"), along)
        near = near.where((turn <= most_turn) | (~F.col("oneway") & (turn >= 180 - most_turn)))
    best = F.min_by("segment_id", F.struct(F.round("distance_m", 3), "segment_id"))
    # the radius is asked of the best only: as a filter of candidates it would be pushed into the join, formulas inlined
    found = near.groupBy("point_id").agg(best.alias("segment_id"), F.min("distance_m").alias("distance_m"))
    return found.where(F.col("distance_m") <= radius_m).withColumn("distance_m", F.round("distance_m", 3))


def locate(questions: DataFrame, segments: DataFrame, radius_m: float, cell: float) -> DataFrame:
    """Questions (query_id, start_no, lon, lat, ...) with the segment_id that their place lies nearest to; places farther than ``radius_m`` are left out."""
    keyed = questions.withColumn("point_id", F.struct("query_id", "start_no"))
    found = nearest(keyed.select("point_id", "lon", "lat"), segments, radius_m, cell).select("point_id", "segment_id")
    return keyed.join(found, "point_id").drop("point_id", "lon", "lat")


def sequence(candidates: DataFrame, adjacency: list[tuple[int, int]], far_cost: float = 10.0) -> DataFrame:
    """Best chain of candidates of each trajectory: (traj_id, seq, segment_id).

    candidates: (traj_id, seq, segment_id, distance_m). A hidden-Markov chain: the cost
    of a candidate is its distance in units of its trajectory's mean, that of a move 0 within a
    segment, 1 to a neighbour, ``far_cost`` elsewhere. ``adjacency`` is shipped with the task:
    pass the pairs around the trajectories' area only.
    """
    import pandas as pd

    near = set(adjacency)

    def chain(rows: pd.DataFrame) -> pd.DataFrame:
        unit = max(rows["distance_m"].mean(), 1e-9)
        best: dict[int, tuple[float, list[int]]] = {}
        seqs = sorted(rows["seq"].unique())
        for n, s in enumerate(seqs):
            layer = rows[rows["seq"] == s].sort_values("segment_id")
            now = {}
            for seg, d in zip(layer["segment_id"], layer["distance_m"], strict=True):
                own = float(d) / unit
                if n == 0:
                    now[seg] = (own, [seg])
                else:
                    cost, path = min((c + (0 if p == seg else 1 if (p, seg) in near else far_cost), way) for p, (c, way) in best.items())
                    now[seg] = (cost + own, [*path, seg])
            best = now
        _, path = min(best.values())
        return pd.DataFrame({"traj_id": rows["traj_id"].iloc[0], "seq": seqs, "segment_id": path})

    return candidates.groupBy("traj_id").applyInPandas(chain, "traj_id long, seq int, segment_id long")


def connect_by_table(matched: DataFrame, paths: DataFrame) -> DataFrame:
    """Visits on a general network: between consecutive segments the stored shortest path, none where it is too long.

    matched: (traj_id, day_no, tod_s, seq, segment_id[, speed_kmh]); paths: (src, dst, hops array of segments
    after src up to dst). A pair without a path is a gap: only its ends are visits. (segment_id, day_no, tod_s, traj_id,
    seq, speed_kmh, crossing_s): whole seconds a segment took on the way that entered it, null where no way did.
    """
    if "speed_kmh" not in matched.columns:
        matched = matched.withColumn("speed_kmh", F.lit(None).cast("double"))
    order = Window.partitionBy("traj_id").orderBy("tod_s", "seq")
    rows = matched.withColumns({"src": F.lag("segment_id").over(order), "t0": F.lag("tod_s").over(order)})
    joined = rows.join(paths.select("src", F.col("dst").alias("segment_id"), "hops"), ["src", "segment_id"], "left")
    moved = F.col("src").isNotNull() & (F.col("src") != F.col("segment_id")) & F.col("hops").isNotNull()
    way = F.when(moved, F.col("hops")).otherwise(F.array("segment_id"))
    steps = joined.select("traj_id", "day_no", "tod_s", "t0", "seq", "speed_kmh", moved.alias("moved"), F.posexplode(way).alias("j", "here"), F.size(way).alias("n"))
    took = F.col("tod_s") - F.col("t0")
    tod = F.when(F.col("moved"), F.col("t0") + F.floor(took * (F.col("j") + 1) / F.col("n"))).otherwise(F.col("tod_s"))
    return steps.select(F.col("here").alias("segment_id"), "day_no", tod.cast("int").alias("tod_s"), "traj_id", (F.col("seq") * 1000 + F.col("j")).alias("seq"), "speed_kmh", F.when(F.col("moved"), F.floor(took / F.col("n")).cast("int")).alias("crossing_s"))


def paths_between(matched: DataFrame, adjacency: DataFrame, segments: DataFrame, longest_m: int) -> DataFrame:
    """(src, dst, hops): shortest ways of at most ``longest_m`` between segments that follow each other in some trajectory, each pair once."""
    from isotrek.operators import network

    order = Window.partitionBy("traj_id").orderBy("tod_s", "seq")
    pairs = matched.select(F.lag("segment_id").over(order).alias("src"), F.col("segment_id").alias("dst")).where("src <> dst").distinct()
    return network.shortest_path(pairs, adjacency, segments, longest_m).select("src", "dst", "hops")


def python_lattice_path(a: int, b: int) -> Iterator[int]:
    """The same path as ``lattice_step``, cell by cell (for a table function and tests)."""
    col, row = a % SIDE, a // SIDE
    while col != b % SIDE:
        col += 1 if b % SIDE > col else -1
        yield row * SIDE + col
    while row != b // SIDE:
        row += 1 if b // SIDE > row else -1
        yield row * SIDE + col
