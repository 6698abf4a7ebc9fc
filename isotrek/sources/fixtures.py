"""Movement data made of the given tables by integer rules (no randomness), as FIXTURES.md states them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from isotrek.functions import slots
from isotrek.sources.readers import table

SIDE, CELL_M = 10, 50_000
ORIGIN = "2024-01-01"
DAYS = 30
#: Where cell 55 lies, and a cell's extent in degrees.
LON_0, LAT_0, D_LON, D_LAT = 114.0550, 22.5311, 0.4863, 0.4492
RUSH_HOURS = (7, 8, 17, 18)


def lon_of(cell: Column) -> Column:
    return F.lit(LON_0) + (cell % SIDE - 5) * D_LON


def lat_of(cell: Column) -> Column:
    return F.lit(LAT_0) + (F.floor(cell / SIDE) - 5) * D_LAT


def gps(spark: SparkSession, sf_dir: str, rush: bool = False, pool: int = 0) -> DataFrame:
    """Records of a month: (event_id, object_id, day_no, tod_s, cell, lon, lat, speed_kmh, status).

    ``rush`` thins records of the rush hours to a third and slows them; ``pool`` merges
    vehicles into that many, which gives denser trajectories.
    """
    tod = slots.seconds_of_day(F.col("ts"))
    cell = F.get_json_object("props", "$.k").cast("int")
    rows = table(spark, sf_dir, "events").select("event_id", (F.col("user_id") % pool if pool else F.col("user_id")).alias("object_id"), slots.day_no(F.col("ts"), ORIGIN).alias("day_no"), tod.alias("tod_s"), cell.alias("cell"), F.col("value").alias("speed_kmh"), F.col("event_type").alias("status"))
    if rush:
        hour = F.floor(F.col("tod_s") / 3600)
        rows = rows.where(~hour.isin(*RUSH_HOURS) | (F.col("event_id") % 3 == 0)).withColumn("speed_kmh", F.when(hour.isin(*RUSH_HOURS), F.col("speed_kmh") * 0.4).otherwise(F.col("speed_kmh")))
    return rows.withColumns({"lon": lon_of(F.col("cell")), "lat": lat_of(F.col("cell"))})


def jittered(records: DataFrame) -> DataFrame:
    """Records moved off their junction by up to a fifth of a cell, by rules on the event id."""
    shift = lambda k: ((F.col("event_id") * k) % 1000) / 1000.0 - 0.5
    return records.withColumns({"lon": F.col("lon") + shift(7919) * 0.4 * D_LON, "lat": F.col("lat") + shift(104729) * 0.4 * D_LAT})


def seen(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id): the cells of the lattice that some record names; records without a cell name none."""
    cell = F.get_json_object("props", "$.k").try_cast("int")
    return table(spark, sf_dir, "events").select(cell.cast("long").alias("id")).where(F.col("id").between(0, SIDE * SIDE - 1)).distinct()


def cells(spark: SparkSession, ids: DataFrame | None = None) -> DataFrame:
    """The lattice, or its cells of the given numbers (id), as segments: (segment_id, length_m, level, shape)."""
    cell = F.col("id").cast("long").alias("segment_id")
    at = F.struct(lon_of(F.col("id")).alias("lon"), lat_of(F.col("id")).alias("lat"))
    level = F.when((F.col("id") % SIDE == 5) | (F.floor(F.col("id") / SIDE) == 5), "primary").otherwise("secondary")
    return (spark.range(SIDE * SIDE) if ids is None else ids).select(cell, F.lit(CELL_M).cast("long").alias("length_m"), level.alias("level"), F.array(at, at).alias("shape"))


def lattice_adjacency(spark: SparkSession, side: int = SIDE) -> DataFrame:
    c, row, col = F.col("id"), F.floor(F.col("id") / side), F.col("id") % side
    near = F.array(F.when(col > 0, c - 1), F.when(col < side - 1, c + 1), F.when(row > 0, c - side), F.when(row < side - 1, c + side))
    return spark.range(side * side).select(c.alias("src_segment"), F.explode(F.array_compact(near)).alias("dst_segment"))


def seen_adjacency(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src_segment, dst_segment): neighbours on the lattice that both have records."""
    ids = seen(spark, sf_dir)
    return lattice_adjacency(spark).join(ids.withColumnRenamed("id", "src_segment"), "src_segment", "left_semi").join(ids.withColumnRenamed("id", "dst_segment"), "dst_segment", "left_semi").select("src_segment", "dst_segment")


def lanes(spark: SparkSession, adjacency: DataFrame | None = None) -> DataFrame:
    """Of the lattice, or of the given neighbours: one piece for each direction between two neighbouring junctions: (road_id from * 100 + to, piece_no, src_node, dst_node, shape, length_m, oneway, level)."""
    at = lambda c: F.struct(lon_of(F.col(c)).alias("lon"), lat_of(F.col(c)).alias("lat"))
    level = F.when((F.col("src_segment") % SIDE == 5) & (F.col("dst_segment") % SIDE == 5), "primary").otherwise("secondary")
    pairs = lattice_adjacency(spark) if adjacency is None else adjacency
    return pairs.select((F.col("src_segment") * 100 + F.col("dst_segment")).alias("road_id"), F.lit(1).alias("piece_no"), F.col("src_segment").alias("src_node"), F.col("dst_segment").alias("dst_node"), F.array(at("src_segment"), at("dst_segment")).alias("shape"), F.lit(CELL_M).cast("long").alias("length_m"), F.lit(True).alias("oneway"), level.alias("level"))


def lane_segment(a: Column, b: Column, part: Column) -> Column:
    """The number that re-segmentation gives to a part of the lane from one junction to the next."""
    return (((a * 100 + b) * 100_000 + 1) * 20_000 + part * 2).cast("long")


def lane_visits(hops: DataFrame, parts: int) -> DataFrame:
    """Visits of lane parts from visits of junctions (with ``ends``): each part is entered in proportion of the hop's time."""
    took = F.col("tod_s") - F.col("from_s")
    rows = hops.where("from_cell is not null").withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    enter = lambda k: F.col("from_s") + F.floor(took * k / parts)
    return rows.select(lane_segment(F.col("from_cell"), F.col("segment_id"), F.col("part")).alias("segment_id"), "day_no", enter(F.col("part")).cast("int").alias("tod_s"), "traj_id", (F.col("seq") * 100 + F.col("part")).alias("seq"), "speed_kmh", F.floor(F.col("crossing_s") / parts).cast("int").alias("crossing_s"))


def roads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Twenty streets through the lattice's junctions; level by the nation's region, one way by the part's size."""
    number = F.col("id")
    line = F.transform(F.sequence(F.lit(0), F.lit(SIDE - 1)), lambda k: F.struct(lon_of(F.when(number < SIDE, number * SIDE + k).otherwise(k * SIDE + number - SIDE)).alias("lon"), lat_of(F.when(number < SIDE, number * SIDE + k).otherwise(k * SIDE + number - SIDE)).alias("lat")))
    level = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("id"), F.when(F.col("n_regionkey") < 2, "primary").otherwise("secondary").alias("level"))
    oneway = table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("id"), (F.col("p_size") % 2 == 1).alias("oneway"))
    return spark.range(2 * SIDE).join(level, "id", "left").join(oneway, "id", "left").select(number.alias("road_id"), line.alias("shape"), F.coalesce("oneway", F.lit(False)).alias("oneway"), F.coalesce("level", F.lit("secondary")).alias("level"))


def junctions(spark: SparkSession) -> DataFrame:
    return spark.range(SIDE * SIDE).select(F.col("id").alias("node_id"), lon_of(F.col("id")).alias("lon"), lat_of(F.col("id")).alias("lat"), F.lit("junction").alias("kind"))


def shipments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The second domain: (segment_id nation, day_no year, t day of year, traj_id, speed_kmh)."""
    line, orders, supplier = (table(spark, sf_dir, x) for x in ("lineitem", "orders", "supplier"))
    year = F.year("l_shipdate") - 1994
    return line.join(orders, line.l_orderkey == orders.o_orderkey).join(supplier, line.l_suppkey == supplier.s_suppkey).select(F.col("s_nationkey").cast("long").alias("segment_id"), year.cast("int").alias("day_no"), F.dayofyear("l_shipdate").alias("t"), (F.col("o_custkey") * 10 + year).alias("traj_id"), F.col("l_quantity").alias("speed_kmh"))
