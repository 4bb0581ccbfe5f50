"""Sources, SQL functions, sketches and measures of accuracy."""

import math

import pytest
from pyspark.sql import functions as F

from contour.functions import sql
from contour.operators import envelope, hashing, metrics, normalise
from contour.plans import sketch
from contour.sources import adapters as a
from contour.sources import io

LINES = "1\t1\tPOLYGON ((0 0, 2 0, 2 2, 0 2, 0 0))\n1\t2\tLINESTRING (0 0, 1 1, 3 1)"


def test_wkt_both_ways(spark, tmp_path):
    spark.dataSource.register(io.WktSource)
    df = spark.read.format("contour_wkt").option("data", LINES).load()
    rows = {r["shape_id"]: (r["closed"], r["n_vertices"], [tuple(p) for p in r["pts"]]) for r in df.collect()}
    assert rows == {1: (True, 4, [(0, 0), (2, 0), (2, 2), (0, 2)]), 2: (False, 3, [(0, 0), (1, 1), (3, 1)])}
    for fmt in ("wkt", "parquet", "json", "orc"):
        path = str(tmp_path / fmt)
        io.write_shapes(df, path, fmt)
        back = {r["shape_id"]: (r["closed"], r["n_vertices"], [tuple(p) for p in r["pts"]]) for r in io.read_shapes(spark, path, fmt).collect()}
        assert back == rows, fmt
    assert spark.createDataFrame([("nonsense",)], "t string").select(io.from_wkt(F.col("t")).isNull().alias("n")).first()["n"]


def test_sql_functions(spark):
    sql.register(spark)
    r = spark.sql("SELECT contour_segdist(0D, 1D, -1D, 0D, 1D, 0D) AS d, contour_segdist(3D, 4D, 0D, 0D, 0D, 0D) AS e, contour_quarter(0.7D, -0.1D) AS q").first()
    assert (r["d"], r["e"], r["q"]) == (1.0, 5.0, 4)


def test_scores(spark):
    answers = spark.createDataFrame([(1, 10, 1), (1, 11, 2), (2, 20, 1)], "query_id long, item_id long, place int")
    truth = spark.createDataFrame([(1, 11), (1, 12), (2, 20), (3, 30)], "query_id long, item_id long")
    r = metrics.retrieval_scores(answers, truth).first()
    assert r["asked"] == 3 and r["recall"] == pytest.approx((0.5 + 1 + 0) / 3) and r["precision"] == pytest.approx(0.75) and r["mrr"] == pytest.approx(0.5)
    assert metrics.growth_exponent([(1, 1), (2, 4), (4, 16)]) == pytest.approx(2)


def test_sketch_finds_its_shape(spark, sf):
    polygons = a.order_polygons(spark, sf).where("image_id < 30")
    one = polygons.orderBy("shape_id").first()
    drawn = [((p["x"] * math.cos(1) - p["y"] * math.sin(1), p["x"] * math.sin(1) + p["y"] * math.cos(1))) for p in one["pts"]]
    s = sketch.from_sketch(spark, [(drawn, True)])
    base = normalise.normalise(polygons, 0.1)
    family = hashing.curve_family(20)
    got = sketch.retrieve(s, base, hashing.characteristic(base, family), family, 1, cap=1.0).collect()
    assert [r["shape_id"] for r in got] == [one["shape_id"]] and got[0]["h"] == pytest.approx(0, abs=1e-9)
    twisted = sketch.from_sketch(spark, [([(0, 0), (2, 2), (2, 0), (0, 2)], True)])
    assert len(twisted.queries) == 2 and isinstance(s.queries["s1"], envelope.Query)
