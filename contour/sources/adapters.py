"""Shapes from the given tables: image_id, shape_id, closed, n_vertices, pts."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

POINT = T.StructType([T.StructField("x", T.DoubleType()), T.StructField("y", T.DoubleType())])
SHAPES = T.StructType([
    T.StructField("image_id", T.LongType()), T.StructField("shape_id", T.LongType()), T.StructField("closed", T.BooleanType()),
    T.StructField("n_vertices", T.IntegerType()), T.StructField("pts", T.ArrayType(POINT)),
])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def from_vertices(vertices: DataFrame, closed: bool = False) -> DataFrame:
    """Shapes from rows of image_id, shape_id, vid, x, y; a null coordinate is left out."""
    ok = vertices.where(F.col("x").isNotNull() & F.col("y").isNotNull())
    pts = F.array_sort(F.collect_list(F.struct("vid", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))))
    bare = F.transform(pts, lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y")))
    out = ok.groupBy(F.col("image_id").cast("long").alias("image_id"), F.col("shape_id").cast("long").alias("shape_id")).agg(bare.alias("pts"))
    return out.select("image_id", "shape_id", F.lit(closed).alias("closed"), F.size("pts").alias("n_vertices"), "pts")


def to_vertices(shapes: DataFrame) -> DataFrame:
    """image_id, shape_id, vid, x, y."""
    return shapes.select("image_id", "shape_id", F.posexplode("pts").alias("vid", "p")).select("image_id", "shape_id", "vid", F.col("p.x").alias("x"), F.col("p.y").alias("y"))


def _order_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity")
    place = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice")
    return lines.withColumn("vid", F.row_number().over(place) - 1)


def order_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An open polyline an order, images by customer: quantity along the lines of the order."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    lines = _order_lines(spark, sf_dir).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return from_vertices(lines.select(F.col("o_custkey").alias("image_id"), F.col("l_orderkey").alias("shape_id"), "vid", (F.col("vid") / 7).alias("x"), (F.col("l_quantity") / 50).alias("y")))


def order_polygons(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A placed star polygon an order of three lines or more: date across, key up, price sets its size."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice", "o_orderdate")
    lines = _order_lines(spark, sf_dir)
    sized = lines.withColumn("m", F.count(F.lit(1)).over(W.partitionBy("l_orderkey"))).where("m >= 3")
    both = sized.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    angle = 2 * math.pi * F.col("vid") / F.col("m")
    radius = (0.2 + 3 * F.pow(F.col("o_totalprice") / 500000, F.lit(2.0))) * (0.5 + F.col("l_quantity") / 100)
    cx = 4 * F.datediff("o_orderdate", F.lit("1995-01-01")) / 2404
    cy = 4 * (F.col("o_orderkey") % 97) / 97
    return from_vertices(both.select(F.col("o_custkey").alias("image_id"), F.col("l_orderkey").alias("shape_id"), "vid", (cx + radius * F.cos(angle)).alias("x"), (cy + radius * F.sin(angle)).alias("y")), closed=True)


def event_points(events: DataFrame) -> DataFrame:
    """Rows of events as vertices: hours of the month across, value up; a shape is a user and event type."""
    hours = (F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lit("2024-01-01").cast("timestamp"))) / 3.6e9
    kind = (F.ascii("event_type") * 31 + F.length("event_type")) % 1000
    return events.select(
        F.col("user_id").alias("image_id"), (F.col("user_id") * 1000 + kind).alias("shape_id"), "event_type", "ts", (hours / 240).alias("x"), (F.col("value") / 100).alias("y")
    )


def event_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An open polyline a user and event type."""
    points = event_points(table(spark, sf_dir, "events").select("user_id", "event_type", "ts", "value"))
    return from_vertices(points.withColumn("vid", F.row_number().over(W.partitionBy("shape_id").orderBy("x", "y")) - 1))


def embedding_stars(spark: SparkSession, sf_dir: str, group: int = 4) -> DataFrame:
    """A closed star a vector: every group-th sum of its dimensions as a radius around the origin."""
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("d", "v"))
    m = 64 // group
    grouped = vectors.groupBy("vec_id", F.floor(F.col("d") / group).cast("int").alias("vid")).agg(F.avg(F.col("v").cast("double")).alias("v"))
    angle = 2 * math.pi * F.col("vid") / m
    r = 1 + F.col("v")
    return from_vertices(grouped.select(F.floor(F.col("vec_id") / 5).alias("image_id"), F.col("vec_id").alias("shape_id"), "vid", (r * F.cos(angle)).alias("x"), (r * F.sin(angle)).alias("y")), closed=True)


def sentence_pieces(text: Column) -> Column:
    """Sentences of 8 words or more; one of over 40 words is cut into runs of 24."""
    words = F.transform(F.split(F.coalesce(text, F.lit("")), r"[.\n]+"), lambda s: F.filter(F.split(s, r"\s+"), lambda w: w != ""))
    cut = F.transform(
        words,
        lambda ws: F.when(F.size(ws) <= 40, F.array(ws)).otherwise(
            F.transform(F.sequence(F.lit(0), F.floor((F.size(ws) - 1) / 24).cast("int")), lambda i: F.slice(ws, i * 24 + 1, F.lit(24)))
        ),
    )
    return F.filter(F.flatten(cut), lambda ws: F.size(ws) >= 8)


def _text_shapes(rows: DataFrame) -> DataFrame:
    """rows: image_id, words array, piece; word lengths as heights."""
    pts = F.transform("words", lambda w, i: F.struct((i / 10).cast("double").alias("x"), (F.length(w) / 10).cast("double").alias("y")))
    return rows.select("image_id", "shape_id", F.lit(False).alias("closed"), F.size("words").alias("n_vertices"), pts.alias("pts"))


def document_sentences(spark: SparkSession, sf_dir: str, name: str = "documents", key: str = "doc_id") -> DataFrame:
    """An open polyline a sentence, images by document."""
    docs = table(spark, sf_dir, name).select(F.col(key).alias("image_id"), "text")
    return _text_shapes(docs.select("image_id", F.posexplode(sentence_pieces(F.col("text"))).alias("piece", "words")).withColumn("shape_id", F.col("image_id") * 100_000 + F.col("piece")))


def benchmark_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return document_sentences(spark, sf_dir, "benchmark", "item_id")


def conversation_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("image_id"), (F.col("conv_id") * 100_000 + F.col("turn")).alias("shape_id"), "text")
    words = F.filter(F.split(F.coalesce("text", F.lit("")), r"\s+"), lambda w: w != "")
    return _text_shapes(turns.withColumn("words", words).where("size(words) > 0"))


def page_outlines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nesting depth along the tags of a page."""
    pages = table(spark, sf_dir, "pages").select(F.col("page_id").alias("image_id"), "html")
    tags = F.regexp_extract_all(F.coalesce("html", F.lit("")), F.lit(r"<(/?[a-zA-Z][a-zA-Z0-9]*)"), F.lit(1))
    depth = F.aggregate(
        tags, F.struct(F.lit(0).alias("d"), F.array().cast("array<int>").alias("all")),
        lambda s, t: F.struct((s["d"] + F.when(t.startswith("/"), -1).otherwise(1)).alias("d"), F.concat(s["all"], F.array(s["d"] + F.when(t.startswith("/"), -1).otherwise(1))).alias("all")),
        lambda s: s["all"],
    )
    rows = pages.select("image_id", depth.alias("depths")).where("size(depths) > 1")
    pts = F.transform("depths", lambda d, i: F.struct((i / 10).cast("double").alias("x"), (d / 10).cast("double").alias("y")))
    return rows.select("image_id", F.col("image_id").alias("shape_id"), F.lit(False).alias("closed"), F.size("depths").alias("n_vertices"), pts.alias("pts"))


def part_boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A placed box a part, images by brand."""
    parts = table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type", "p_size", "p_retailprice")
    cx, cy = F.col("p_size").cast("double"), (F.col("p_retailprice") - 900) / 4
    hx, hy = 0.5 + 0.4 * F.length("p_type"), 0.5 + 0.9 * (F.col("p_partkey") % 7)
    corner = lambda sx, sy: F.struct((cx + sx * hx).alias("x"), (cy + sy * hy).alias("y"))
    image = F.regexp_extract("p_brand", r"(\d+)", 1).cast("long")
    return parts.select(image.alias("image_id"), F.col("p_partkey").alias("shape_id"), F.lit(True).alias("closed"), F.lit(4).alias("n_vertices"), F.array(corner(-1, -1), corner(1, -1), corner(1, 1), corner(-1, 1)).alias("pts"))


def images(shapes: DataFrame, every: DataFrame | None = None) -> DataFrame:
    """The image set: every image of shapes, and those of a table of image_id that have none."""
    own = shapes.select("image_id")
    return (own if every is None else own.unionByName(every.select("image_id"))).distinct()


def query_shapes(shapes: DataFrame, n: int = 15, least: int = 3) -> DataFrame:
    """The n shapes with the smallest shape_id * 7919 mod 10007, at least that many vertices."""
    return shapes.where(F.col("n_vertices") >= least).orderBy(F.pmod(F.col("shape_id") * 7919, F.lit(10007)), "shape_id").limit(n)


ADAPTERS = {
    "order_profiles": order_profiles, "order_polygons": order_polygons, "event_series": event_series, "embedding_stars": embedding_stars,
    "document_sentences": document_sentences, "benchmark_sentences": benchmark_sentences, "conversation_turns": conversation_turns,
    "page_outlines": page_outlines, "part_boxes": part_boxes,
}
