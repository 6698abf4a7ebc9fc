"""The road network: cutting, adjacency, distances, closure."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from isotrek.functions import spatial
from isotrek.plans.cut import cut


def split_at_junctions(roads: DataFrame, nodes: DataFrame, digits: int = 6) -> DataFrame:
    """Cut every road at the junctions on it: (road_id, piece_no, src_node, dst_node, shape, oneway, level).

    A road's first and last points count as junctions, known or not (then their
    node is null); points meet by their rounded coordinates.
    """
    key = lambda lon, lat: (F.round(lon, digits).alias("kx"), F.round(lat, digits).alias("ky"))
    points = roads.select("road_id", "oneway", "level", F.size("shape").alias("n"), F.posexplode("shape").alias("pos", "p")).select("road_id", "oneway", "level", "n", "pos", "p", *key(F.col("p.lon"), F.col("p.lat")))
    known = points.join(nodes.select("node_id", *key(F.col("lon"), F.col("lat"))), ["kx", "ky"], "left")
    order = Window.partitionBy("road_id").orderBy("pos")
    ends = F.col("node_id").isNotNull() | (F.col("pos") == 0) | (F.col("pos") == F.col("n") - 1)
    numbered = known.withColumn("cut", ends).withColumn("piece", F.sum(F.col("cut").cast("int")).over(order))
    # a junction ends one piece and starts the next
    both = numbered.select("*", F.explode(F.when(F.col("cut"), F.array(F.col("piece") - 1, F.col("piece"))).otherwise(F.array("piece"))).alias("piece_no"))
    pieces = both.where("piece_no > 0").groupBy("road_id", "piece_no", "oneway", "level").agg(F.sort_array(F.collect_list(F.struct("pos", "p", "node_id"))).alias("s")).where(F.size("s") > 1)
    return pieces.select("road_id", F.col("piece_no").cast("int"), F.element_at("s", 1)["node_id"].alias("src_node"), F.element_at("s", -1)["node_id"].alias("dst_node"), F.transform("s", lambda x: x["p"]).alias("shape"), "oneway", "level")


def length_m(shape: Column) -> Column:
    steps = F.transform(F.sequence(F.lit(1), F.size(shape) - 1), lambda k: spatial.haversine_m(F.element_at(shape, k)["lon"], F.element_at(shape, k)["lat"], F.element_at(shape, k + 1)["lon"], F.element_at(shape, k + 1)["lat"]))
    return F.aggregate(steps, F.lit(0.0), lambda a, x: a + x)


def resegment(pieces: DataFrame, g_m: int, mode: str = "equal", directed: bool = True) -> DataFrame:
    """Cut pieces (road_id, piece_no, src_node, dst_node, length_m, oneway, level) so that none is longer than ``g_m``.

    ``equal``: ceil(length / g) parts that differ by a metre at most; ``fixed``: g, g, ..., and the
    rest. Whole metres are kept: the parts of a piece sum up to its length. A piece of at most g
    stays whole. Inner nodes are (road, piece, part) numbers, negative. With ``directed`` a two-way
    part also yields its reverse.
    """
    n = F.greatest(F.lit(1), F.ceil(F.col("length_m") / g_m)).cast("int")
    parts = pieces.withColumn("parts", n).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    if mode == "equal":
        upto = lambda k: F.floor(F.col("length_m") * k / F.col("parts"))
    elif mode == "fixed":
        upto = lambda k: F.least(F.col("length_m"), k * g_m)
    else:
        raise ValueError(f"mode: {mode}")
    inner = lambda k: -((F.col("road_id") * 100_000 + F.col("piece_no")) * 10_000 + k)
    cut_ = parts.select(
        "road_id", "piece_no", "part", "parts", "oneway", "level",
        upto(F.col("part")).cast("long").alias("from_m"),
        upto(F.col("part") + 1).cast("long").alias("to_m"),
        F.when(F.col("part") == 0, F.col("src_node")).otherwise(inner(F.col("part"))).cast("long").alias("src_node"),
        F.when(F.col("part") == F.col("parts") - 1, F.col("dst_node")).otherwise(inner(F.col("part") + 1)).cast("long").alias("dst_node"),
    )
    cut_ = cut_.withColumn("length_m", F.col("to_m") - F.col("from_m")).withColumn("forward", F.lit(True))
    if directed:
        back = cut_.where(~F.col("oneway")).withColumns({"src_node": F.col("dst_node"), "dst_node": F.col("src_node"), "forward": F.lit(False)})
        cut_ = cut_.unionByName(back)
    number = (F.col("road_id") * 100_000 + F.col("piece_no")) * 20_000 + F.col("part") * 2 + (~F.col("forward")).cast("int")
    return cut_.withColumn("segment_id", number.cast("long")).drop("parts")


def with_shapes(segments: DataFrame, pieces: DataFrame) -> DataFrame:
    """Straight shapes of cut segments by their share of the piece (whose shape has its ends first and last)."""
    ends = pieces.select("road_id", "piece_no", F.element_at("shape", 1).alias("a"), F.element_at("shape", -1).alias("b"), F.col("length_m").alias("whole"))
    at = lambda m: F.struct((F.col("a.lon") + (F.col("b.lon") - F.col("a.lon")) * m / F.col("whole")).alias("lon"), (F.col("a.lat") + (F.col("b.lat") - F.col("a.lat")) * m / F.col("whole")).alias("lat"))
    rows = segments.join(ends, ["road_id", "piece_no"])
    line = F.array(at(F.col("from_m")), at(F.col("to_m")))
    return rows.withColumn("shape", F.when(F.col("forward"), line).otherwise(F.reverse(line))).drop("a", "b", "whole")


def adjacency(segments: DataFrame, u_turns: bool = False) -> DataFrame:
    """(src_segment, dst_segment): segments that start where another ends; not straight back unless ``u_turns``."""
    a = segments.select(F.col("segment_id").alias("src_segment"), F.col("src_node").alias("a_from"), F.col("dst_node").alias("node"))
    b = segments.select(F.col("segment_id").alias("dst_segment"), F.col("src_node").alias("node"), F.col("dst_node").alias("b_to"))
    rows = a.join(b, "node").where("src_segment <> dst_segment")
    if not u_turns:
        rows = rows.where("NOT (a_from <=> b_to AND abs(src_segment - dst_segment) = 1)")
    return rows.select("src_segment", "dst_segment")


def relax(starts: DataFrame, edges: DataFrame, keys: list[str], limit: int | Column | None, most_rounds: int = 200) -> DataFrame:
    """Least costs by rounds of joins: starts (keys..., segment_id, cost), edges (src_segment, dst_segment, step).

    Every round carries on only what got cheaper; a state has one row for each key and
    segment. Costs over ``limit`` are cut.
    """
    best = cut(starts.groupBy(*keys, "segment_id").agg(F.min("cost").alias("cost")).withColumn("fresh", F.lit(True)))
    for _ in range(most_rounds):
        reach = best.where("fresh").join(edges, F.col("segment_id") == F.col("src_segment")).select(*keys, F.col("dst_segment").alias("segment_id"), (F.col("cost") + F.col("step")).alias("cost"))
        if limit is not None:
            reach = reach.where(F.col("cost") <= limit)
        both = best.select(*keys, "segment_id", F.col("cost").alias("old"), F.lit(None).cast("long").alias("new")).unionByName(reach.select(*keys, "segment_id", F.lit(None).cast("long").alias("old"), F.col("cost").cast("long").alias("new")))
        then = both.groupBy(*keys, "segment_id").agg(F.min("old").alias("old"), F.min("new").alias("new"))
        fresh = F.col("new").isNotNull() & (F.col("old").isNull() | (F.col("new") < F.col("old")))
        best = cut(then.select(*keys, "segment_id", F.least("old", "new").alias("cost"), fresh.alias("fresh")))
        if best.where("fresh").isEmpty():
            return best.drop("fresh")
    raise RuntimeError(f"costs still fall after {most_rounds} rounds")


def distances(starts: DataFrame, adjacency_: DataFrame, segments: DataFrame, keys: list[str], limit: int | None = None) -> DataFrame:
    """Network metres from start segments: entering a segment costs the length of the one left."""
    edges = adjacency_.join(segments.select(F.col("segment_id").alias("src_segment"), F.col("length_m").alias("step")), "src_segment")
    return relax(starts.withColumn("cost", F.lit(0).cast("long")), edges, keys, limit)


#: Network rows that may be sent to every task.
SENT_ROWS = 2_000_000


def all_distances(adjacency_: DataFrame, segments: DataFrame, limit: int | None = None) -> DataFrame:
    """(source, segment_id, cost) between all segments, or those within ``limit`` metres.

    Searches in tasks where the network is small enough to send (a checked size), else rounds of joins.
    """
    every = segments.select(F.col("segment_id").alias("source"), "segment_id")
    if adjacency_.limit(SENT_ROWS + 1).count() > SENT_ROWS:
        return distances(every, adjacency_, segments, ["source"], limit)
    near: dict[int, list[int]] = {}
    for r in adjacency_.collect():
        near.setdefault(r.src_segment, []).append(r.dst_segment)
    metres = {r.segment_id: r.length_m for r in segments.select("segment_id", "length_m").collect()}

    def search(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            for source in part["source"]:
                best, queue = {source: 0}, [(0, source)]
                while queue:
                    cost, at = heapq.heappop(queue)
                    then = cost + metres[at]
                    if cost > best[at] or (limit is not None and then > limit):
                        continue
                    for to in near.get(at, ()):
                        if then < best.get(to, then + 1):
                            best[to] = then
                            heapq.heappush(queue, (then, to))
                yield pd.DataFrame({"source": source, "segment_id": list(best), "cost": list(best.values())})

    return every.select("source").mapInPandas(search, "source long, segment_id long, cost long")


def within_distance(starts: DataFrame, metres: int, adjacency_: DataFrame, segments: DataFrame) -> DataFrame:
    """The traditional range: (query_id, segment_id, metres) within a travel distance, whatever the time."""
    return distances(starts.select("query_id", "segment_id"), adjacency_, segments, ["query_id"], metres).withColumnRenamed("cost", "metres")


def within_time(starts: DataFrame, seconds: int, adjacency_: DataFrame, crossing: DataFrame) -> DataFrame:
    """The static range by time: crossing (segment_id, step) is the same at all hours."""
    edges = adjacency_.join(crossing.select(F.col("segment_id").alias("src_segment"), "step"), "src_segment")
    return relax(starts.select("query_id", "segment_id", F.lit(0).cast("long").alias("cost")), edges, ["query_id"], seconds).withColumnRenamed("cost", "seconds")


def nearest_source(targets: DataFrame, sources: DataFrame, distance: DataFrame) -> DataFrame:
    """(query_id, segment_id, source): the source with the least network distance, ties to the lower id.

    distance: (source, segment_id, cost).
    """
    rows = targets.join(sources.select("query_id", "source"), "query_id").join(distance, ["source", "segment_id"])
    return rows.groupBy("query_id", "segment_id").agg(F.min_by("source", F.struct("cost", "source")).alias("source"))


def euclidean(targets: DataFrame, sources: DataFrame, segments: DataFrame) -> DataFrame:
    """Straight-line metres between sources and targets of a query: (query_id, source, segment_id, cost)."""
    at = segments.select("segment_id", F.element_at("shape", 1).alias("p"))
    a = targets.join(at, "segment_id")
    b = sources.join(at.withColumnRenamed("segment_id", "source").withColumnRenamed("p", "s"), "source")
    return a.join(b, "query_id").select("query_id", "source", "segment_id", F.round(spatial.haversine_m(F.col("p.lon"), F.col("p.lat"), F.col("s.lon"), F.col("s.lat"))).cast("long").alias("cost"))


def shortest_path(pairs: DataFrame, adjacency_: DataFrame, segments: DataFrame, limit: int | None = None) -> DataFrame:
    """(src, dst, metres, hops): for each pair the least distance and the segments on the way, ties to the lower id.

    Distances first, then each target is traced back by joining every segment to the
    neighbour that its distance came from.
    """
    edges = adjacency_.join(segments.select(F.col("segment_id").alias("src_segment"), F.col("length_m").alias("step")), "src_segment")
    cost = cut(relax(pairs.select(F.col("src"), F.col("src").alias("segment_id"), F.lit(0).cast("long").alias("cost")).distinct(), edges, ["src"], limit))
    from_ = cost.withColumnRenamed("segment_id", "src_segment").withColumnRenamed("cost", "c0")
    back = from_.join(edges, "src_segment").join(cost.withColumnRenamed("segment_id", "dst_segment"), ["src", "dst_segment"]).where("c0 + step = cost").groupBy("src", "dst_segment").agg(F.min("src_segment").alias("before"))
    back = cut(back)
    way = cut(pairs.select("src", "dst").distinct().join(cost.withColumnRenamed("segment_id", "dst").withColumnRenamed("cost", "metres"), ["src", "dst"]).select("src", "dst", "metres", F.col("dst").alias("at"), F.array().cast("array<long>").alias("hops")))
    done = None
    while True:
        ended = way.where("at = src").select("src", "dst", "metres", "hops")
        done = ended if done is None else done.unionByName(ended)
        open_ = way.where("at <> src")
        if open_.isEmpty():
            return done
        way = cut(open_.join(back.withColumnRenamed("dst_segment", "at"), ["src", "at"]).select("src", "dst", "metres", F.col("before").alias("at"), F.concat(F.array("at"), "hops").alias("hops")))


def closure(adjacency_: DataFrame, max_hops: int) -> DataFrame:
    """(u, v): v can be reached from u in 1 to ``max_hops`` steps, u itself left out."""
    step = adjacency_.select(F.col("src_segment").alias("u"), F.col("dst_segment").alias("v"))
    all_, front = cut(step.distinct()), None
    front = all_
    for _ in range(max_hops - 1):
        then = front.join(adjacency_, F.col("v") == F.col("src_segment")).select("u", F.col("dst_segment").alias("v")).where("u <> v").distinct()
        front = cut(then.join(all_, ["u", "v"], "left_anti"))
        if front.isEmpty():
            break
        all_ = cut(all_.unionByName(front))
    return all_.where("u <> v")


def two_hop(pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """(u, v, reaches): whether the out-label set of u meets the in-label set of v; labels: (id, outs, ins)."""
    a = labels.select(F.col("id").alias("u"), "outs")
    b = labels.select(F.col("id").alias("v"), "ins")
    return pairs.join(a, "u", "left").join(b, "v", "left").select("u", "v", F.coalesce(F.arrays_overlap("outs", "ins"), F.lit(False)).alias("reaches"))
