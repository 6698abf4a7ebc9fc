"""Sinks: indexes as clustered tables, regions as map text."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def clustered(df: DataFrame, path: str, partition: str, order: list[str], files: int) -> None:
    """Parquet under ``partition`` folders; range-clustered by ``order``, so that row groups can be skipped."""
    df.repartitionByRange(files, partition, *order).sortWithinPartitions(partition, *order).write.partitionBy(partition).parquet(path)


def bucketed(df: DataFrame, name: str, buckets: int, *keys: str) -> None:
    """A table bucketed and sorted by keys: later joins on them need no exchange."""
    df.write.bucketBy(buckets, *keys).sortBy(*keys).mode("overwrite").saveAsTable(name)


def noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def features(region: DataFrame, segments: DataFrame) -> DataFrame:
    """(query_id, segment_id, feature): one GeoJSON feature for each segment of a region."""
    line = F.transform("shape", lambda p: F.array(p["lon"], p["lat"]))
    geometry = F.struct(F.lit("LineString").alias("type"), line.alias("coordinates"))
    properties = F.struct("segment_id", "days_hit", "days_total")
    return region.join(segments.select("segment_id", "shape"), "segment_id").select("query_id", "segment_id", F.to_json(F.struct(F.lit("Feature").alias("type"), geometry.alias("geometry"), properties.alias("properties"))).alias("feature"))


def wkt(segments: DataFrame) -> DataFrame:
    """(segment_id, wkt)."""
    points = F.array_join(F.transform("shape", lambda p: F.format_string("%s %s", p["lon"], p["lat"])), ", ")
    return segments.select("segment_id", F.format_string("LINESTRING(%s)", points).alias("wkt"))


def geojson(region: DataFrame, segments: DataFrame, path: str) -> None:
    """Features as text, one a line."""
    features(region, segments).select(F.col("feature").alias("value")).write.text(path)
