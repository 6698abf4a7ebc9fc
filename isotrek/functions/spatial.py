"""Distances, bearings, grid and Z-order keys as plain column expressions; places to segments by an equi-join on cells."""

from __future__ import annotations

from math import cos, radians

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

EARTH_M = 6_371_008.8
METRES_PER_DEGREE = 111_195.08


def haversine_m(lon1: Column, lat1: Column, lon2: Column, lat2: Column) -> Column:
    p1, p2 = F.radians(lat1), F.radians(lat2)
    a = F.pow(F.sin((p2 - p1) / 2), 2) + F.cos(p1) * F.cos(p2) * F.pow(F.sin(F.radians(lon2 - lon1) / 2), 2)
    return 2 * EARTH_M * F.asin(F.sqrt(F.least(F.lit(1.0), a)))


def bearing_deg(lon1: Column, lat1: Column, lon2: Column, lat2: Column) -> Column:
    """Direction of travel, clockwise from north, 0 to 360."""
    east = (lon2 - lon1) * F.cos(F.radians((lat1 + lat2) / 2))
    return F.pmod(F.degrees(F.atan2(east, lat2 - lat1)) + 360.0, F.lit(360.0))


def turn_deg(a: Column, b: Column) -> Column:
    """Smallest angle between two bearings."""
    d = F.pmod(F.abs(a - b), F.lit(360.0))
    return F.least(d, F.lit(360.0) - d)


def with_distance(rows: DataFrame) -> DataFrame:
    """Add distance_m of (lon, lat) to the straight ``piece`` (a, b): ``point_to_piece_m`` in steps that aren't computed twice."""
    k = METRES_PER_DEGREE
    out = rows.withColumn("_f", F.cos(F.radians("lat")) * k)
    out = out.withColumns({"_px": (F.col("piece.a.lon") - F.col("lon")) * F.col("_f"), "_py": (F.col("piece.a.lat") - F.col("lat")) * k, "_qx": (F.col("piece.b.lon") - F.col("lon")) * F.col("_f"), "_qy": (F.col("piece.b.lat") - F.col("lat")) * k})
    out = out.withColumns({"_dx": F.col("_qx") - F.col("_px"), "_dy": F.col("_qy") - F.col("_py")})
    length = F.col("_dx") * F.col("_dx") + F.col("_dy") * F.col("_dy")
    out = out.withColumn("_t", F.when(length == 0, 0.0).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), -(F.col("_px") * F.col("_dx") + F.col("_py") * F.col("_dy")) / length))))
    out = out.withColumns({"_x": F.col("_px") + F.col("_t") * F.col("_dx"), "_y": F.col("_py") + F.col("_t") * F.col("_dy")})
    return out.withColumn("distance_m", F.sqrt(F.col("_x") * F.col("_x") + F.col("_y") * F.col("_y"))).drop("_f", "_px", "_py", "_qx", "_qy", "_dx", "_dy", "_t", "_x", "_y")


def point_to_piece_m(lon: Column, lat: Column, lon1: Column, lat1: Column, lon2: Column, lat2: Column) -> Column:
    """Planar distance of a point to a straight piece, in metres at the point's latitude."""
    k = METRES_PER_DEGREE
    fx = F.cos(F.radians(lat)) * k
    ax, ay = (lon1 - lon) * fx, (lat1 - lat) * k
    bx, by = (lon2 - lon) * fx, (lat2 - lat) * k
    dx, dy = bx - ax, by - ay
    length = dx * dx + dy * dy
    t = F.when(length == 0, 0.0).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), -(ax * dx + ay * dy) / length)))
    x, y = ax + t * dx, ay + t * dy
    return F.sqrt(x * x + y * y)


def grid(x: Column, size: float) -> Column:
    return F.floor(x / size).cast("long")


def z_key(x: Column, y: Column, bits: int = 20) -> Column:
    """Interleaved bits of two cell numbers (offset to be non-negative): nearby cells have nearby keys."""
    spread = {4: 0x0000FFFF0000FFFF, 3: 0x00FF00FF00FF00FF, 2: 0x0F0F0F0F0F0F0F0F, 1: 0x3333333333333333, 0: 0x5555555555555555}

    def wide(v: Column) -> Column:
        v = (v + (1 << (bits - 1))).bitwiseAND(F.lit((1 << bits) - 1).cast("long"))
        for k, mask in spread.items():
            v = v.bitwiseOR(F.shiftleft(v, 1 << k)).bitwiseAND(F.lit(mask).cast("long"))
        return v

    return wide(x).bitwiseOR(F.shiftleft(wide(y), 1))


def mbr(shape: Column) -> Column:
    """Bounding rectangle of an array of (lon, lat)."""
    lon, lat = F.transform(shape, lambda p: p["lon"]), F.transform(shape, lambda p: p["lat"])
    return F.struct(F.array_min(lon).alias("xmin"), F.array_min(lat).alias("ymin"), F.array_max(lon).alias("xmax"), F.array_max(lat).alias("ymax"))


def with_keys(segments: DataFrame, cell: float) -> DataFrame:
    """Add mbr and zkey (of the rectangle's centre) to segments with a shape."""
    boxed = segments.withColumn("mbr", mbr(F.col("shape")))
    return boxed.withColumn("zkey", z_key(grid((F.col("mbr.xmin") + F.col("mbr.xmax")) / 2, cell), grid((F.col("mbr.ymin") + F.col("mbr.ymax")) / 2, cell)))


def build(segments: DataFrame, cell: float, kind: str = "grid", margin_m: float = 0.0) -> DataFrame:
    """Look-up rows of segments.

    ``grid``: one row for each cell that a segment's rectangle, ``margin_m`` wider on all sides, touches (cx, cy): what
    a point's own cell needs to find all segments within that many metres. ``zorder``: one row, ordered by zkey (a prefix of it is a
    quad-tree cell). ``str``: packed leaves of about ``cell`` segments, by
    tiles of x, then of y.
    """
    if kind == "grid":
        boxed = segments.withColumn("mbr", mbr(F.col("shape")))
        dy = margin_m / METRES_PER_DEGREE
        far = F.least(F.lit(89.0), F.greatest(F.abs("mbr.ymin"), F.abs("mbr.ymax")) + dy)
        dx = F.lit(dy) / F.cos(F.radians(far))
        cells = F.explode(F.sequence(grid(F.col("mbr.xmin") - dx, cell), grid(F.col("mbr.xmax") + dx, cell)))
        return boxed.withColumn("cx", cells).withColumn("cy", F.explode(F.sequence(grid(F.col("mbr.ymin") - dy, cell), grid(F.col("mbr.ymax") + dy, cell))))
    if kind == "zorder":
        return with_keys(segments, cell).orderBy("zkey")
    if kind == "str":
        boxed = segments.withColumn("mbr", mbr(F.col("shape")))
        size = max(1, int(cell))
        leaves = max(1, -(-segments.count() // size))
        strips = max(1, round(leaves**0.5))
        edges = boxed.select(((F.col("mbr.xmin") + F.col("mbr.xmax")) / 2).alias("x")).approxQuantile("x", [i / strips for i in range(1, strips)], 0.01) if strips > 1 else []
        strip = F.lit(0)
        for e in edges:
            strip = strip + (((F.col("mbr.xmin") + F.col("mbr.xmax")) / 2) > e).cast("int")
        leaf = F.ntile(max(1, leaves // strips)).over(Window.partitionBy("strip").orderBy((F.col("mbr.ymin") + F.col("mbr.ymax")) / 2, "segment_id"))
        return boxed.withColumn("strip", strip).withColumn("leaf", leaf)
    raise ValueError(f"kind: {kind}")


def in_box(lon: Column, lat: Column, xmin: float, ymin: float, xmax: float, ymax: float) -> Column:
    return lon.between(xmin, xmax) & lat.between(ymin, ymax)


def in_circle(lon: Column, lat: Column, at_lon: float, at_lat: float, radius_m: float) -> Column:
    """A rectangle that holds the circle (pushed to the scan), then the distance."""
    dy = radius_m / METRES_PER_DEGREE
    dx = dy / max(0.01, cos(radians(at_lat)))
    return in_box(lon, lat, at_lon - dx, at_lat - dy, at_lon + dx, at_lat + dy) & (haversine_m(lon, lat, F.lit(at_lon), F.lit(at_lat)) <= radius_m)
