"""Sources of records, roads and questions."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from isotrek.sources.schemas import GPS, POINT, QUERIES


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _checked(schema: T.StructType) -> T.StructType:
    return T.StructType([*schema.fields, T.StructField("_corrupt", T.StringType())])


def gps_csv(spark: SparkSession, path: str, header: bool = True) -> DataFrame:
    """A dump of records in CSV; a line that doesn't fit the schema is kept in ``_corrupt``."""
    return spark.read.schema(_checked(GPS)).option("header", header).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt").csv(path)


def gps_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(_checked(GPS)).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt").json(path)


def gps_jdbc(spark: SparkSession, url: str, relation: str, first_day: str, last_day: str, parts: int, **options: str) -> DataFrame:
    """Records of a database, read in ``parts`` ranges of their time."""
    return spark.read.format("jdbc").options(url=url, dbtable=relation, partitionColumn="ts", lowerBound=first_day, upperBound=last_day, numPartitions=parts, **options).load().select(*GPS.fieldNames())


def roads_wkt(spark: SparkSession, path: str) -> DataFrame:
    """Lines of ``road_id<TAB>oneway<TAB>level<TAB>LINESTRING(lon lat, ...)`` as roads."""
    part = F.split("value", "\t")
    pairs = F.split(F.regexp_extract(part[3], r"\(([^)]*)\)", 1), r"\s*,\s*")
    shape = F.transform(pairs, lambda p: F.struct(F.split(F.trim(p), r"\s+")[0].cast("double").alias("lon"), F.split(F.trim(p), r"\s+")[1].cast("double").alias("lat")))
    return spark.read.text(path).select(part[0].cast("long").alias("road_id"), shape.alias("shape"), part[1].cast("boolean").alias("oneway"), part[2].alias("level"))


def roads_geojson(spark: SparkSession, path: str) -> DataFrame:
    """One GeoJSON feature a line (LineString; properties road_id, oneway, level) as roads."""
    feature = "struct<geometry:struct<type:string,coordinates:array<array<double>>>,properties:struct<road_id:bigint,oneway:boolean,level:string>>"
    rows = spark.read.text(path).select(F.from_json("value", feature).alias("f")).where("f.geometry.type = 'LineString'")
    shape = F.transform("f.geometry.coordinates", lambda c: F.struct(c[0].alias("lon"), c[1].alias("lat")).cast(POINT))
    return rows.select("f.properties.road_id", shape.alias("shape"), "f.properties.oneway", "f.properties.level")


def gps_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """New Parquet files of records as a stream; the time is a TIMESTAMP, which watermarks ask for."""
    raw = spark.readStream.schema(GPS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def questions(spark: SparkSession, rows: Iterable[tuple]) -> DataFrame:
    """(query_id, start_no, lon, lat, t_s, dur_s, prob_pct) tuples; shares are 1 to 100, durations positive."""
    rows = list(rows)
    for r in rows:
        if not (0 < r[6] <= 100 and r[5] > 0 and 0 <= r[4] < 86_400):
            raise ValueError(f"question out of range: {r}")
    return spark.createDataFrame(rows, QUERIES)
