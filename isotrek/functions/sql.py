"""SQL surface: views, scalar functions and table functions under stable names."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from isotrek.operators.matching import python_lattice_path


@udtf(returnType="step int, segment_id long")
class LatticePath:
    """lattice_path(a, b): the cells after a up to b."""

    def eval(self, a: int, b: int) -> Iterator[tuple[int, int]]:
        yield from ((n, c) for n, c in enumerate(python_lattice_path(a, b), 1))


@udtf(returnType="part int, from_m long, to_m long")
class CutPolyline:
    """cut_length(length_m, g_m): near-equal parts no longer than g."""

    def eval(self, length_m: int, g_m: int) -> Iterator[tuple[int, int, int]]:
        n = max(1, -(-length_m // g_m))
        yield from ((k, length_m * k // n, length_m * (k + 1) // n) for k in range(n))


def register(spark: SparkSession, movement: object | None = None) -> None:
    """Functions slot_of, lattice_path and cut_length; with a Movement also its tables as views."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION slot_of(t INT, d INT) RETURNS INT RETURN t div d")
    spark.udtf.register("lattice_path", LatticePath)
    spark.udtf.register("cut_length", CutPolyline)
    if movement is not None:
        for name in ("segments", "adjacency", "visits", "presence", "speeds"):
            getattr(movement, name).createOrReplaceTempView(name)


#: Shares of days of all segments for one start, as one statement with named arguments over the view ``visits``.
PROBABILITY_SQL = """
    WITH starts AS (
      SELECT DISTINCT day_no, traj_id FROM visits
      WHERE segment_id = :start AND tod_s >= :t AND tod_s < :t + :window
    )
    SELECT v.segment_id, CAST(count(DISTINCT v.day_no) AS INT) AS days_hit
    FROM visits v JOIN starts s ON v.day_no = s.day_no AND v.traj_id = s.traj_id
    WHERE v.tod_s >= :t AND v.tod_s < :t + :dur
    GROUP BY v.segment_id
    HAVING count(DISTINCT v.day_no) * 100 >= :prob * :days
"""
