"""Light controls: other ways of comparing shapes that averaged distances are held against."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from contour.functions import geometry as g
from contour.scratch import Scratch


def _l2(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + F.coalesce(v, F.lit(0.0))))


def nearest_by_vector(rows: DataFrame, queries: DataFrame, k: int = 1, lengths: str = "pad") -> DataFrame:
    """The k shapes with the nearest vector: query_id, place, shape_id, d.  lengths='equal' compares only vectors of one length."""
    qs = queries.select(F.struct(F.col("shape_id").alias("query_id"), F.col("vec").alias("qv")).alias("s")).agg(F.collect_list("s").alias("q"))
    every = rows.withColumn("q", F.explode(qs.scalar()))
    if lengths == "equal":
        every = every.where(F.size("vec") == F.size("q.qv"))
    pad = lambda v, n: F.concat(v, F.transform(F.sequence(F.lit(1), F.greatest(n - F.size(v), F.lit(0)) + 1), lambda _: F.lit(0.0)))
    n = F.greatest(F.size("vec"), F.size("q.qv"))
    d = every.select(F.col("q.query_id").alias("query_id"), "shape_id", _l2(F.slice(pad(F.col("vec"), n), F.lit(1), n), F.slice(pad(F.col("q.qv"), n), F.lit(1), n)).alias("d"))
    best = d.groupBy("query_id", "shape_id").agg(F.min("d").alias("d"))
    return best.withColumn("place", F.row_number().over(W.partitionBy("query_id").orderBy("d", "shape_id"))).where(F.col("place") <= k)


def edge_vectors(edge_copies: DataFrame) -> DataFrame:
    """Every edge pose as one flat vector of vertices: favours shapes of the query's vertex count."""
    return edge_copies.select("shape_id", "copy_id", F.flatten(F.transform("pts", lambda p: F.array(p["x"], p["y"]))).alias("vec"))


def feature_vector(shapes: DataFrame) -> DataFrame:
    """Seven global numbers: area, perimeter, elongation, compactness, spread in x and y, vertices."""
    es = g.edges(F.col("pts"), F.lit(True))
    area = F.abs(g.total(F.transform(es, lambda e: e["a"]["x"] * e["b"]["y"] - e["b"]["x"] * e["a"]["y"]))) / 2
    per = g.perimeter(F.col("pts"), F.col("closed"))
    box = g.bounding_box(F.col("pts"))
    mean = lambda k: F.aggregate("pts", F.lit(0.0), lambda s, p: s + p[k]) / F.size("pts")
    out = shapes.withColumn("mx", mean("x")).withColumn("my", mean("y"))
    var = lambda k, m: F.aggregate("pts", F.lit(0.0), lambda s, p: s + (p[k] - F.col(m)) * (p[k] - F.col(m))) / F.size("pts")
    w, h = box["x1"] - box["x0"], box["y1"] - box["y0"]
    vec = F.array(area, per, F.least(w, h) / F.greatest(w, h, F.lit(1e-12)), 4 * math.pi * area / F.greatest(per * per, F.lit(1e-12)), var("x", "mx"), var("y", "my"), F.col("n_vertices").cast("double"))
    return out.select("shape_id", vec.alias("vec"))


def raster_cells(shapes: DataFrame, grid: int = 16, samples: int = 8) -> DataFrame:
    """shape_id, cells: grid cells of the pose's domain that the curve passes."""
    from contour.operators.measures import sample_points

    at = sample_points(F.col("pts"), F.col("closed"), samples)
    cell = lambda v: F.greatest(F.lit(0), F.least(F.lit(grid - 1), F.floor((v + 1) / 3 * grid)))
    return shapes.select("shape_id", F.array_sort(F.array_distinct(F.transform(at, lambda p: (cell(p["x"]) * grid + cell(p["y"])).cast("int")))).alias("cells"))


def raster_jaccard(rows: DataFrame, queries: DataFrame, k: int = 1) -> DataFrame:
    """The k shapes whose cells agree best: query_id, place, shape_id, d = 1 - Jaccard."""
    qs = queries.select(F.struct(F.col("shape_id").alias("query_id"), F.col("cells").alias("qc")).alias("s")).agg(F.collect_list("s").alias("q"))
    every = rows.withColumn("q", F.explode(qs.scalar()))
    common = F.size(F.array_intersect("cells", "q.qc"))
    d = 1 - common / (F.size("cells") + F.size("q.qc") - common)
    best = every.select(F.col("q.query_id").alias("query_id"), "shape_id", d.alias("d")).groupBy("query_id", "shape_id").agg(F.min("d").alias("d"))
    return best.withColumn("place", F.row_number().over(W.partitionBy("query_id").orderBy("d", "shape_id"))).where(F.col("place") <= k)


def chamfer(rows: DataFrame, queries: DataFrame, k: int = 1, grid: int = 16) -> DataFrame:
    """The k shapes with the smallest mean cell distance to the query's cells (a distance map read under the contour)."""
    qs = queries.select(F.struct(F.col("shape_id").alias("query_id"), F.col("cells").alias("qc")).alias("s")).agg(F.collect_list("s").alias("q"))
    every = rows.withColumn("q", F.explode(qs.scalar()))
    return _nearest_cells(every.select(F.col("q.query_id").alias("query_id"), F.col("q.qc").alias("qc"), "shape_id", "cells"), k, grid)


def _nearest_cells(pairs: DataFrame, k: int, grid: int) -> DataFrame:
    """The k best shapes a query of rows query_id, qc, shape_id, cells: query_id, place, shape_id, d."""
    off = lambda c, r: F.sqrt(F.pow(F.floor(c / grid) - F.floor(r / grid), F.lit(2.0)) + F.pow(c % grid - r % grid, F.lit(2.0)))
    d = F.aggregate(F.transform("cells", lambda c: F.array_min(F.transform("qc", lambda r: off(c, r)))), F.lit(0.0), lambda s, v: s + v) / F.size("cells")
    best = pairs.select("query_id", "shape_id", d.alias("d")).groupBy("query_id", "shape_id").agg(F.min("d").alias("d"))
    return best.withColumn("place", F.row_number().over(W.partitionBy("query_id").orderBy("d", "shape_id"))).where(F.col("place") <= k)


def _offsets(cells: Column, to: Column, grid: int, slack: int, scale: int) -> Column:
    """Summed over cells (struct c, n): n times the smallest distance on the finest grid that the cells' places allow to any of to.

    slack -1 is the least and 1 the most that two finest cells of the given coarse cells can be apart; scale finest cells make a coarse one.
    """
    axis = lambda u, v: F.when(u == v, F.lit(0.0 if slack < 0 else scale - 1.0)).otherwise(F.abs(u - v) * scale + slack * (scale - 1.0))
    off = lambda c, r: F.sqrt(F.pow(axis(F.floor(c / grid), F.floor(r / grid)), F.lit(2.0)) + F.pow(axis(c % grid, r % grid), F.lit(2.0)))
    return F.aggregate(F.transform(cells, lambda c: c["n"] * F.array_min(F.transform(to, lambda r: off(c["c"], r)))), F.lit(0.0), lambda s, v: s + v)


def hierarchical_chamfer(shapes: DataFrame, queries: DataFrame, k: int = 1, levels: tuple[int, ...] = (4, 8, 16)) -> DataFrame:
    """chamfer on the last grid, coarser grids first; each must divide the last.

    A coarse grid bounds every finest distance from below and above, each coarse cell counting as
    often as it holds finest cells.  A shape stays while its lower bound does not exceed the k-th
    smallest upper bound of the query, so the k best and all their ties reach the last grid.
    """
    finest, scratch = levels[-1], Scratch(shapes.sparkSession, "chamfer")
    if any(finest % grid for grid in levels):
        raise ValueError("each grid must divide the last")
    asked = raster_cells(queries, finest)
    left = raster_cells(shapes, finest).crossJoin(F.broadcast(asked.select(F.col("shape_id").alias("query_id"), F.col("cells").alias("qc"))))
    for grid in levels[:-1]:
        scale = finest // grid
        up = lambda c: (F.floor(F.floor(c / finest) / scale) * grid + F.floor(c % finest / scale)).cast("int")  # noqa: E731, B023
        own = F.transform("cells", up)
        counted = F.transform(F.array_distinct(own), lambda c: F.struct(c.alias("c"), F.size(F.filter("up", lambda x: x == c)).alias("n")))
        rows = left.withColumn("up", own).withColumn("counted", counted).withColumn("to", F.array_distinct(F.transform("qc", up)))
        low, high = (_offsets(F.col("counted"), F.col("to"), grid, s, scale) / F.size("cells") for s in (-1, 1))
        rows = scratch.save(rows.select("query_id", "shape_id", "cells", "qc", low.alias("low"), high.alias("high")))
        best = rows.groupBy("query_id", "shape_id").agg(F.min("high").alias("high"))
        kth = best.withColumn("place", F.row_number().over(W.partitionBy("query_id").orderBy("high"))).where(F.col("place") == k).select("query_id", F.col("high").alias("kth"))
        # a query with fewer than k shapes keeps them all
        left = rows.join(F.broadcast(kth), "query_id", "left").where(F.col("kth").isNull() | (F.col("low") <= F.col("kth") + 1e-9)).select("query_id", "shape_id", "cells", "qc")
    return _nearest_cells(left, k, finest)


def segment_signature(shapes: DataFrame, angles: int = 8, grid: int = 4) -> DataFrame:
    """shape_id, signature: a hash of where its segments lie and how they turn; sensitive to position and rotation."""
    es = g.edges(F.col("pts"), F.col("closed"))
    kind = lambda e: (
        F.floor((F.atan2(e["b"]["y"] - e["a"]["y"], e["b"]["x"] - e["a"]["x"]) + math.pi) / (2 * math.pi) * angles) * 1000
        + F.floor((e["a"]["x"] + e["b"]["x"]) / 2 * grid) * 30 + F.floor((e["a"]["y"] + e["b"]["y"]) / 2 * grid)
    ).cast("long")
    return shapes.select("shape_id", F.xxhash64(F.array_sort(F.array_distinct(F.transform(es, kind)))).alias("signature"))


def morph_distance(rows: DataFrame, queries: DataFrame, k: int = 1, grid: int = 16, sizes: tuple[int, ...] = (0, 1, 2)) -> DataFrame:
    """A simple reading of the largest morphological distance: over square dilations, the most cells in one but not the other."""
    grow = lambda cells, r: F.array_distinct(F.flatten(F.transform(cells, lambda c: F.transform(F.array(*[F.lit(dx * grid + dy) for dx in range(-r, r + 1) for dy in range(-r, r + 1)]), lambda o: c + o))))
    qs = queries.select(F.struct(F.col("shape_id").alias("query_id"), F.col("cells").alias("qc")).alias("s")).agg(F.collect_list("s").alias("q"))
    every = rows.withColumn("q", F.explode(qs.scalar()))
    each = []
    for r in sizes:
        a, b = grow(F.col("cells"), r), grow(F.col("q.qc"), r)
        each.append(F.size(a) + F.size(b) - 2 * F.size(F.array_intersect(a, b)))
    d = F.greatest(*each).cast("double")
    best = every.select(F.col("q.query_id").alias("query_id"), "shape_id", d.alias("d")).groupBy("query_id", "shape_id").agg(F.min("d").alias("d"))
    return best.withColumn("place", F.row_number().over(W.partitionBy("query_id").orderBy("d", "shape_id"))).where(F.col("place") <= k)
