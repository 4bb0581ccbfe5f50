"""The geometry functions under SQL names, as SQL-defined temporary functions: no Python at run time."""

from __future__ import annotations

from pyspark.sql import SparkSession

POINTS = "ARRAY<STRUCT<x: DOUBLE, y: DOUBLE>>"

# name -> (arguments, result, body)
FUNCTIONS = {
    "contour_segdist": (
        "px DOUBLE, py DOUBLE, ax DOUBLE, ay DOUBLE, bx DOUBLE, by DOUBLE", "DOUBLE",
        "sqrt(pow(px - ax - {t} * (bx - ax), 2) + pow(py - ay - {t} * (by - ay), 2))".format(
            t="greatest(0D, least(1D, coalesce(((px - ax) * (bx - ax) + (py - ay) * (by - ay)) / nullif((bx - ax) * (bx - ax) + (by - ay) * (by - ay), 0D), 0D)))"
        ),
    ),
    "contour_length": (
        f"pts {POINTS}", "DOUBLE",
        "aggregate(zip_with(slice(pts, 1, greatest(size(pts) - 1, 0)), slice(pts, 2, greatest(size(pts) - 1, 0)), (a, b) -> sqrt(pow(a.x - b.x, 2) + pow(a.y - b.y, 2))), 0D, (s, v) -> s + v)",
    ),
    "contour_quarter": ("x DOUBLE, y DOUBLE", "INT", "CASE WHEN y >= 0 THEN CASE WHEN x < 0.5 THEN 1 ELSE 2 END ELSE CASE WHEN x < 0.5 THEN 3 ELSE 4 END END"),
}


def register(spark: SparkSession, names: tuple[str, ...] = tuple(FUNCTIONS)) -> None:
    """Define the functions in the session."""
    for name in names:
        args, result, body = FUNCTIONS[name]
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {result} RETURN {body}")
