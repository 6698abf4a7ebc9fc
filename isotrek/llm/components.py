"""Connected components of links between ids, without a driver-side graph.

Alternating star contraction: each round first links every larger neighbour of
an id to the smallest id around it, then does the same for smaller ones, until
the links are stars. Joins are made between written tables, so that an id with
very many links is split by AQE's skew join.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from isotrek.llm.tables import forget, written


def _sum(links: DataFrame) -> tuple:
    return tuple(links.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first())


def stars(links: DataFrame, a: str = "a", b: str = "b", most_rounds: int = 60) -> DataFrame:
    """(id, root): for every id with a link to another, the smallest id it can reach (itself never)."""
    now = written(links.select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b")).where("a <> b").distinct(), "links")
    before = _sum(now)
    for _ in range(most_rounds):
        if not before[0]:
            break
        both = now.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(now.select(F.col("b").alias("u"), F.col("a").alias("v")))
        least = written(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")), "least")
        large = written(both.join(least, "u").where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct(), "large")
        lower = written(large.groupBy("a").agg(F.min("b").alias("m")), "lower")
        small = large.join(lower, "a").select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b"))
        then = written(small.where("a <> b").distinct(), "links")
        after = _sum(then)
        for old in (now, least, large, lower):
            forget(old)
        now = then
        if after == before:
            break
        before = after
    else:
        raise RuntimeError(f"links still change after {most_rounds} rounds")
    return now.select(F.col("a").alias("id"), F.col("b").alias("root"))
