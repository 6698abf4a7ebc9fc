"""Questions answered end to end: from one place, and from several."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isotrek.functions import slots
from isotrek.operators import hops as hop_lists
from isotrek.operators import index, matching, network
from isotrek.plans import bounds, exact, refine
from isotrek.plans.cut import cut, folder
from isotrek.sources import fixtures


@dataclass
class Movement:
    """A network, its visits and both indexes; tables are made when first asked for.

    Without more it is the test lattice; ``on`` takes any network.
    """

    spark: SparkSession
    sf_dir: str = ""
    delta_s: int = 3600
    split: str = "none"
    rush: bool = False
    pool: int = 0
    days: int = fixtures.DAYS
    window_s: int | None = None
    #: files of each written index; more for more data
    files: int = 16
    #: how a trajectory joins a place and a segment (see ``exact.probability``)
    rule: str = "overlap"
    slots_built: dict[str, tuple[frozenset, DataFrame]] = field(default_factory=dict)

    @classmethod
    def on(cls, segments: DataFrame, adjacency: DataFrame, visits: DataFrame, **options: object) -> Movement:
        """Movements on a given network: segments (segment_id, length_m, shape, oneway, level), adjacency, and visits (segment_id, day_no, tod_s, traj_id, speed_kmh, crossing_s).

        Trajectories count ``onward`` from the place unless said otherwise: with one-way streets what a vehicle passed before is not
        reached from there, and no bound along the streets would hold it.
        """
        m = cls(segments.sparkSession, **({"rule": "onward"} | options))
        m.__dict__ |= {"segments": cut(segments, "segments"), "adjacency": cut(adjacency, "adjacency"), "visits": cut(visits, "visits")}
        return m

    @classmethod
    def from_records(cls, segments: DataFrame, adjacency: DataFrame, records: DataFrame, radius_m: float, cell: float, longest_m: int, heading: bool = False, **options: object) -> Movement:
        """From raw records (event_id, object_id, day_no, tod_s, lon, lat, speed_kmh[, heading]) on given roads: snapped to the nearest segment, connected by shortest ways, one trajectory for each vehicle and day."""
        points = records.select(F.col("event_id").alias("point_id"), "lon", "lat", *(["heading"] if heading else []))
        on = matching.nearest(points, segments, radius_m, cell, heading).select(F.col("point_id").alias("event_id"), "segment_id")
        matched = records.join(on, "event_id").select((F.col("object_id") * 1000 + F.col("day_no")).alias("traj_id"), "day_no", "tod_s", F.col("event_id").alias("seq"), "segment_id", "speed_kmh")
        matched = cut(matched, "matched")
        ways = cut(matching.paths_between(matched, adjacency, segments, longest_m), "ways")
        return cls.on(segments, adjacency, matching.connect_by_table(matched, ways), **options)

    @property
    def window(self) -> int:
        """Length of the start window; a slot, unless given."""
        return self.window_s or self.delta_s

    @cached_property
    def segments(self) -> DataFrame:
        return fixtures.cells(self.spark)

    @cached_property
    def adjacency(self) -> DataFrame:
        return fixtures.lattice_adjacency(self.spark)

    @cached_property
    def records(self) -> DataFrame:
        return matching.trajectory_id(fixtures.gps(self.spark, self.sf_dir, self.rush, self.pool), self.split)

    @cached_property
    def visits(self) -> DataFrame:
        """Written once."""
        return cut(matching.connect(self.records), "visits")

    @cached_property
    def presence(self) -> DataFrame:
        """The presence index by hour and segment, written once: the plans read it with hour folders and segment ranges pushed to the scan."""
        return self._layout("segment")

    @cached_property
    def by_trajectory(self) -> DataFrame:
        """The same rows by hour, day and trajectory, for the forward plan."""
        return self._layout("trajectory")

    def _layout(self, order: str) -> DataFrame:
        path = folder(self.spark, f"presence-{order}")
        rows = index.presence(self.visits, self.delta_s)
        index.write_presence(rows, path, order, self.files)
        out = self.spark.read.schema(rows.schema).parquet(path)
        out._isotrek_path = path
        return out

    def rows(self, questions: DataFrame) -> DataFrame:
        """What the plans read: the presence index, or the visits where a window lies within one slot."""
        return self.presence if exact.slot_exact(questions, self.delta_s, self.window, self.rule) else self.visits

    @cached_property
    def speeds(self) -> DataFrame:
        return cut(index.profile(self.visits, self.delta_s, self.segments), "speeds")

    @cached_property
    def distance(self) -> DataFrame:
        """(source, segment_id, cost): network metres between segments as far apart as a slot can take one, at the highest speed seen."""
        r = self.speeds.join(self.segments.select("segment_id", "length_m"), "segment_id").agg(F.max(F.col("length_m") / F.greatest("fast_s", F.lit(1))).alias("v"), F.max("length_m").alias("longest")).first()
        limit = int((r.v or 0) * self.delta_s + (r.longest or 0)) + 1
        return cut(network.all_distances(self.adjacency, self.segments, limit), "distance")

    def hops(self, questions: DataFrame, partial: str = "touch") -> DataFrame:
        """Both lists of the slots that these questions touch; slots are built when first asked for, and kept."""
        first, _, end, _ = exact.spans(questions, 0)
        per_day = slots.in_day(self.delta_s)
        need = sorted({s % per_day for s in range(first // self.delta_s, -(-end // self.delta_s) + 1)})
        have, lists = self.slots_built.get(partial, (frozenset(), None))
        new = sorted(set(need) - have)
        if new:
            both = hop_lists.build(self.adjacency, self.speeds, new, self.delta_s, "far", partial).unionByName(hop_lists.build(self.adjacency, self.speeds, new, self.delta_s, "near"))
            path = folder(self.spark, "hops")
            # dealt by hash: a range would sample, and so search, everything twice
            bucket = F.pmod(F.hash("segment_id"), F.lit(max(1, self.files // 8)))
            both.repartition(self.files, "slot", bucket).sortWithinPartitions("slot", "kind", "segment_id").write.partitionBy("slot").parquet(path)
            own = self.spark.read.schema(both.schema).parquet(path)
            lists = own if lists is None else lists.unionByName(own)
            self.slots_built[partial] = (have | set(new), lists)
        return lists


def located(spark: SparkSession, places: list[tuple], segments: DataFrame | None = None, radius_m: float = 5_000.0, cell: float = 0.05) -> DataFrame:
    """Questions with their start segments: places are (query_id, start_no, cell, t_s, dur_s, prob_pct), or with ``segments`` (.., lon, lat, ..).

    Cells of the lattice are found by rounding, segments of a road network (with ``oneway``) by the grid
    join of ``matching.locate``. A place outside every cell, or farther than ``radius_m`` from
    every road, is left out, so its answer is empty.
    """
    if segments is None:
        return spark.createDataFrame(places, "query_id long, start_no int, segment_id long, t_s int, dur_s int, prob_pct int")
    from isotrek.sources.readers import questions

    if "oneway" in segments.columns:
        # written: the plans use questions many times over
        return cut(matching.locate(questions(spark, places), segments, radius_m, cell), "questions")
    return locate(questions(spark, places), segments)


def locate(questions: DataFrame, segments: DataFrame) -> DataFrame:
    """Place to lattice cell by rounding to the nearest centre; half-way goes to the higher cell."""
    col = F.floor((F.col("lon") - fixtures.LON_0) / fixtures.D_LON + 0.5) + 5
    row = F.floor((F.col("lat") - fixtures.LAT_0) / fixtures.D_LAT + 0.5) + 5
    on = questions.withColumn("segment_id", F.when(col.between(0, fixtures.SIDE - 1) & row.between(0, fixtures.SIDE - 1), row * fixtures.SIDE + col).cast("long"))
    return on.join(segments.select("segment_id"), "segment_id", "left_semi").select("query_id", "start_no", "segment_id", "t_s", "dur_s", "prob_pct")


def regions(m: Movement, questions: DataFrame, steps: str = "ceil", shape: str = "cumulative", partial: str = "touch") -> tuple[DataFrame, DataFrame]:
    lists = m.hops(questions, partial)
    if shape == "cumulative":
        both = bounds.bound_both(questions, lists, m.delta_s, steps)
        return both.where("kind = 'far'").drop("kind"), both.where("kind = 'near'").drop("kind")
    return bounds.bound_single(questions, lists, m.delta_s, "far", steps, shape), bounds.bound_single(questions, lists, m.delta_s, "near", steps)


def single(m: Movement, questions: DataFrame, strategy: str = "oneshot", trust_inner: bool = False, output: str = "region", inward: str = "any", order: str = "level", **options: str) -> tuple[DataFrame, dict]:
    """(region, work) of questions with one place each.

    ``oneshot``: bounds, then the belt in one job. ``levelwise``: a frontier search's last ring inwards,
    the outline filled. ``expand``: the baseline. ``all`` and ``forward``: exact plans without bounds.
    ``output`` of a levelwise search: the filled ``region``, its ``outline`` alone, or the segments
    that were verified and passed (``checked``: outline and inner region).
    """
    if strategy == "expand":
        return exact.expand_verify(questions, m.rows(questions), m.adjacency, m.window, m.days, rule=m.rule)
    if strategy == "all":
        return exact.verify_all(questions, m.rows(questions), m.window, m.days, m.rule), {"verified": m.segments.count(), "levels": 1}
    if strategy == "forward":
        rows = m.rows(questions)
        return exact.verify_forward(questions, rows, m.by_trajectory if rows is m.presence else m.visits, m.window, m.days, m.rule), {"verified": 0, "levels": 1}
    if strategy == "oneshot":
        outer, inner = regions(m, questions, **options)
        return refine.oneshot(questions, outer, inner, m.rows(questions), m.window, m.days, trust_inner, rule=m.rule)
    if strategy == "levelwise":
        outer, inner = regions(m, questions, **options)
        last = outer.groupBy("query_id").agg(F.max("round").alias("last"))
        ring = outer.join(last, "query_id").where("round = last")
        apart = None
        if order == "farthest" or inward == "closer":
            apart = cut(network.distances(questions.select("query_id", "segment_id").distinct(), m.adjacency, m.segments, ["query_id"]), "apart")
        kept, work = refine.refine_inward(questions, ring, outer, inner, m.adjacency, m.rows(questions), m.window, m.days, inward, apart, trust_inner, order, rule=m.rule)
        kept = cut(kept)
        seen = work.pop("failed")
        if output == "outline":
            return kept.where("role = 'outline'").select("query_id", "segment_id").distinct(), work
        if output == "checked":
            return kept.select("query_id", "segment_id").distinct(), work
        if output != "region":
            raise ValueError(f"output: {output}")
        rejected = seen.join(kept, ["query_id", "segment_id"], "left_anti")
        region = refine.fill(questions, kept.where("role = 'outline'"), outer, rejected, m.adjacency)
        return region.unionByName(kept.select("query_id", "segment_id")).distinct(), work
    raise ValueError(f"strategy: {strategy}")


def multi(m: Movement, questions: DataFrame, dedupe: str = "assign", combine: str = "best_start", trust_inner: bool = False, anchor: str = "current") -> tuple[DataFrame, dict]:
    """(region, work) of questions with several places each: one shared outer region, every segment verified once."""
    lists = m.hops(questions)
    apart = None
    if dedupe == "nearest" and anchor == "origin":  # the starts' own distances, however far
        starts = questions.select(F.col("segment_id").alias("source"), "segment_id").distinct()
        apart = cut(network.distances(starts, m.adjacency, m.segments, ["source"]), "distance")
    elif dedupe == "nearest":
        apart = m.distance
    outer, far = bounds.bound_multi(questions, lists, apart, m.delta_s, "far", dedupe=dedupe, anchor=anchor)
    near = {"lookups": 0}
    inner = outer.limit(0)
    if trust_inner:  # only a trusted inner region saves anything here
        inner, near = bounds.bound_multi(questions, lists, apart, m.delta_s, "near", dedupe=dedupe, anchor=anchor)
    region, work = refine.oneshot(questions, outer, inner, m.rows(questions), m.window, m.days, trust_inner, combine, m.rule)
    return region, work | {"lookups": far["lookups"] + near["lookups"], "outer": outer.select("query_id", "segment_id").distinct().count()}


def each_then_union(m: Movement, questions: DataFrame, batched: bool = True) -> tuple[DataFrame, dict]:
    """The baseline of several places: each place as a question of its own, then the union.

    ``batched`` runs them in one job each step; otherwise one after the other, as the baseline does.
    """
    apart = questions.withColumn("query_id", F.col("query_id") * 1000 + F.col("start_no"))
    whole = lambda region: region.select(F.floor(F.col("query_id") / 1000).cast("long").alias("query_id"), "segment_id", "days_hit", "days_total")
    if batched:
        region, work = single(m, apart)
        rows = whole(region)
    else:
        rows, work = None, {"verified": 0, "levels": 0}
        for r in apart.select("query_id").distinct().collect():
            region, own = single(m, apart.where(F.col("query_id") == r.query_id))
            rows = whole(region) if rows is None else rows.unionByName(whole(region))
            work = {k: work[k] + own[k] for k in work}
    return rows.groupBy("query_id", "segment_id").agg(F.max("days_hit").alias("days_hit"), F.max("days_total").alias("days_total")), work
