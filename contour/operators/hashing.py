"""Curve hashing: a shape is filed under one equal-area arc in each quarter of the lune.

Arcs are unit circles through (0, 0) for the left quarters and through (1, 0) for the right ones,
spaced so that neighbours enclose equal areas.  A quarter's characteristic arc has the smallest
mean distance to the vertices of that quarter; 0 stands for a quarter without vertices.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from contour.functions import geometry as g
from contour.functions import kernel
from contour.operators.envelope import LUNE, Index, Query, brute_force, first_k, per_shape, score, search

ANCHOR, TIP = 1e-9, math.sqrt(3) / 2


def area(x: float) -> float:
    """Area of the part of the upper left quarter under the arc whose centre is at (x, -sqrt(1 - x^2))."""
    def f(u: float) -> float:
        u = max(-1.0, min(1.0, u))
        return 0.5 * (u * math.sqrt(1 - u * u) + math.asin(u))

    top = min(2 * x, 0.5)
    return f(top - x) - f(-x) - top * math.sqrt(1 - x * x)


def area_slope(x: float) -> float:
    """Derivative of the area: the integral over t of (t - x) / sqrt(1 - (t-x)^2) + x / sqrt(1 - x^2)."""
    top = min(2 * x, 0.5)
    root = lambda v: math.sqrt(max(1 - v * v, 0.0))
    return root(x) - root(top - x) + top * x / root(x)


def chord_area(x: float) -> float:
    """Area of the part of the upper left quarter left of a vertical line at x."""
    f = lambda u: 0.5 * (u * math.sqrt(max(1 - u * u, 0.0)) + math.asin(max(-1.0, min(1.0, u))))
    return f(x - 1) - f(-1)


@dataclass(frozen=True)
class Family:
    """The k curves of a quarter; quarters mirror each other.

    unit_circles: arcs by their centres' abscissas.  vertical_chords, a control: lines by their abscissas.
    """

    x: tuple[float, ...]
    kind: str = "unit_circles"

    def centre(self, quarter: int, i: int) -> tuple[float, float]:
        """Centre of arc i (from 1) in quarter 1 upper left, 2 upper right, 3 lower left, 4 lower right; of a line, a point on it."""
        cx = self.x[i - 1]
        cy = -math.sqrt(max(1 - cx * cx, 0.0)) if self.kind == "unit_circles" else 0.0
        return (1 - cx if quarter in (2, 4) else cx), (-cy if quarter in (3, 4) else cy)

    def rows(self) -> list[tuple[int, int, float, float, float]]:
        return [(q, i + 1, x, *self.centre(q, i + 1)) for q in (1, 2, 3, 4) for i, x in enumerate(self.x)]

    def off(self, xy: np.ndarray, quarter: int, x: np.ndarray) -> np.ndarray:
        """Distance of every point of a quarter to the curves of parameters x: points x curves."""
        px = 1 - xy[:, :1] if quarter in (2, 4) else xy[:, :1]
        if self.kind == "vertical_chords":
            return np.abs(px - x)
        py = -xy[:, 1:] if quarter in (3, 4) else xy[:, 1:]
        cy = -np.sqrt(np.maximum(1 - x * x, 0.0))
        return np.abs(np.sqrt((px - x) * (px - x) + (py - cy) * (py - cy)) - 1)


def curve_family(k: int = 50, solver: str = "bisect", steps: int = 80, kind: str = "unit_circles") -> Family:
    """Curves whose areas are 1/k, 2/k, ... of a quarter of the lune."""
    measure, top = (area, 1.0) if kind == "unit_circles" else (chord_area, 0.5)
    out = []
    for i in range(1, k + 1):
        want, lo, hi = LUNE / 4 * i / k, 0.0, top
        x = top * i / k
        for _ in range(steps):
            if measure(x) < want:
                lo = x
            else:
                hi = x
            slope = area_slope(min(x, 1 - 1e-12)) if solver == "newton" and kind == "unit_circles" else 0.0
            nxt = x - (measure(x) - want) / slope if slope > 1e-9 else (lo + hi) / 2
            x = nxt if lo < nxt < hi else (lo + hi) / 2
        out.append(top if i == k else x)
    return Family(tuple(out), kind)


def clamp_to_lune(x: Column, y: Column) -> Column:
    """The point itself inside both unit circles; else moved to the circle it is farther out of, or to the lune's tip if that still lies outside."""
    out_of = lambda u, v: F.greatest(F.sqrt(u * u + v * v), F.sqrt((u - 1) * (u - 1) + v * v))
    over = out_of(x, y)
    by_left = F.sqrt(x * x + y * y) >= F.sqrt((x - 1) * (x - 1) + y * y)
    cx = F.when(by_left, F.lit(0.0)).otherwise(F.lit(1.0))
    mx, my = cx + (x - cx) / over, y / over
    tip = out_of(mx, my) > 1 + ANCHOR
    return F.struct(
        F.when(over <= 1, x).when(tip, F.lit(0.5)).otherwise(mx).alias("x"),
        F.when(over <= 1, y).when(tip, F.signum(y) * TIP).otherwise(my).alias("y"),
    )


def quarter(x: Column, y: Column) -> Column:
    return F.when(y >= 0, F.when(x < 0.5, 1).otherwise(2)).otherwise(F.when(x < 0.5, 3).otherwise(4))


def placed_vertices(pts: Column) -> Column:
    """array<struct<quarter,x,y>> without the anchors, moved into the lune."""
    off = F.filter(pts, lambda p: ~(((F.abs(p["x"]) < ANCHOR) | (F.abs(p["x"] - 1) < ANCHOR)) & (F.abs(p["y"]) < ANCHOR)))
    inside = F.transform(off, lambda p: clamp_to_lune(p["x"], p["y"]))
    return F.transform(inside, lambda p: F.struct(quarter(p["x"], p["y"]).alias("quarter"), p["x"].alias("x"), p["y"].alias("y")))


def place(xy: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(points moved into the lune, their quarters): the columns' twin of clamp_to_lune and quarter."""
    x, y = xy[:, 0], xy[:, 1]
    dl, dr = np.sqrt(x * x + y * y), np.sqrt((x - 1) * (x - 1) + y * y)
    over = np.maximum(np.maximum(dl, dr), 1.0)
    cx = np.where(dl >= dr, 0.0, 1.0)
    out = np.where((over > 1)[:, None], np.column_stack([cx + (x - cx) / over, y / over]), xy)
    mx, my = out.T
    tip = (over > 1) & (np.maximum(np.sqrt(mx * mx + my * my), np.sqrt((mx - 1) * (mx - 1) + my * my)) > 1 + ANCHOR)
    out[tip] = np.column_stack([np.full(tip.sum(), 0.5), np.sign(y[tip]) * TIP])
    left = out[:, 0] < 0.5
    return out, np.where(out[:, 1] >= 0, np.where(left, 1, 2), np.where(left, 3, 4))


def _scan(family: Family, quarter: int, xy: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Number of the curve of smallest mean distance for each row: all curves are looked at."""
    means = np.round(kernel.row_means(family.off(xy, quarter, np.array(family.x)), off), 9)
    return means.argmin(1) + 1


def _bisect(family: Family, quarter: int, xy: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Halving on the sign of neighbours' difference: the variant that trusts a single minimum."""
    means = kernel.row_means(family.off(xy, quarter, np.array(family.x)), off)
    lo, hi, row = np.zeros(len(means), int), np.full(len(means), means.shape[1] - 1), np.arange(len(means))
    while (lo < hi).any():
        mid = (lo + hi) // 2
        left = means[row, mid] <= means[row, np.minimum(mid + 1, means.shape[1] - 1)]
        live = lo < hi
        lo, hi = np.where(live & ~left, mid + 1, lo), np.where(live & left, mid, hi)
    return lo + 1


GOLDEN = (math.sqrt(5) - 1) / 2


def _continuous(family: Family, quarter: int, xy: np.ndarray, off: np.ndarray, starts: int = 12, steps: int = 40) -> np.ndarray:
    """The minimum over all curves, not only the family's: golden sections around the best of a few starts, then the nearer
    of the two curves of the family beside it."""
    top = family.x[-1]
    grid = np.linspace(0.0, top, starts + 1)
    size = np.diff(off)

    def mean_at(x: np.ndarray) -> np.ndarray:
        own = np.repeat(x, size)[:, None]
        d = np.concatenate([family.off(xy[i : i + 1 << 16], quarter, own[i : i + 1 << 16]) for i in range(0, len(xy), 1 << 16)]) if len(xy) else np.zeros((0, 1))
        return kernel.row_means(d, off)[:, 0]

    first = kernel.row_means(family.off(xy, quarter, grid), off).argmin(1)
    lo, hi = grid[np.maximum(first - 1, 0)], grid[np.minimum(first + 1, starts)]
    for _ in range(steps):
        a, b = hi - GOLDEN * (hi - lo), lo + GOLDEN * (hi - lo)
        left = mean_at(a) <= mean_at(b)
        lo, hi = np.where(left, lo, a), np.where(left, b, hi)
    best, x = (lo + hi) / 2, np.array(family.x)
    at = np.clip(np.searchsorted(x, best), 0, len(x) - 1)
    below = np.maximum(at - 1, 0)
    return np.where(mean_at(x[below]) <= mean_at(x[at]), below, at) + 1


METHODS = {"scan": _scan, "bisect": _bisect, "continuous": _continuous}


def characteristic(base: DataFrame, family: Family, method: str = "scan") -> DataFrame:
    """base with c1..c4, 0 for a quarter without vertices.  Everything happens in the row: no shuffle."""
    pick, at = METHODS[method], base.columns.index("pts")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            xy, off = kernel.points(b.column(at))
            anchor = (np.abs(xy[:, 1]) < ANCHOR) & ((np.abs(xy[:, 0]) < ANCHOR) | (np.abs(xy[:, 0] - 1) < ANCHOR))
            found = np.zeros((4, b.num_rows), np.int32)
            for i, j in kernel.row_blocks(off, max(1, kernel.BLOCK // len(family.x))):
                live = np.flatnonzero(~anchor[off[i] : off[j]]) + off[i]
                row = np.searchsorted(off, live, "right") - 1
                points, quarters = place(xy[live])
                for q in (1, 2, 3, 4):
                    mine = quarters == q
                    own = np.searchsorted(row[mine], np.arange(i, j + 1))
                    has = np.diff(own) > 0
                    if has.any():
                        found[q - 1, i:j][has] = pick(family, q, points[mine], np.concatenate([own[:-1][has], own[-1:]]))
            yield pa.RecordBatch.from_arrays([*b.columns, *(pa.array(c) for c in found)], [*b.schema.names, "c1", "c2", "c3", "c4"])

    schema = T.StructType([*base.schema.fields, *(T.StructField(f"c{q}", T.IntegerType()) for q in (1, 2, 3, 4))])
    return base.mapInArrow(run, schema)


def postings(hashed: DataFrame) -> DataFrame:
    """shape_id, copy_id, quarter, c: one row a quarter with vertices."""
    qs = F.array(*[F.struct(F.lit(q).alias("quarter"), F.col(f"c{q}").alias("c")) for q in (1, 2, 3, 4)])
    return hashed.select("shape_id", "copy_id", F.explode(qs).alias("k")).select("shape_id", "copy_id", "k.quarter", "k.c").where("c > 0")


def bucket_stats(hashed: DataFrame) -> DataFrame:
    """quarter, buckets, copies, mean and largest bucket."""
    each = postings(hashed).groupBy("quarter", "c").agg(F.count(F.lit(1)).alias("n"))
    return each.groupBy("quarter").agg(F.count(F.lit(1)).alias("buckets"), F.sum("n").alias("copies"), F.round(F.avg("n"), 6).alias("mean_size"), F.max("n").alias("largest"))


def query_curves(spark, queries: list[Query], family: Family, method: str = "scan") -> DataFrame:
    """query_id, quarter, c of a query set."""
    rows = [(q.query_id, 0, len(q.pts), q.closed, [dict(x=x, y=y) for x, y in q.pts]) for q in queries]
    df = spark.createDataFrame(rows, f"shape_id long, copy_id int, n_vertices int, closed boolean, pts {g.POINTS}")
    return postings(characteristic(df, family, method)).select(F.col("shape_id").alias("query_id"), "quarter", "c")


def hash_candidates(hashed: DataFrame, curves: DataFrame, match: str = "any", need: int = 2, radius: int = 0) -> DataFrame:
    """query_id, shape_id, copy_id, hits: copies filed under the query's arcs or arcs within radius."""
    wide = curves.withColumn("c", F.explode(F.sequence(F.col("c") - radius, F.col("c") + radius))) if radius else curves
    wanted = curves.groupBy("query_id").agg(F.count(F.lit(1)).alias("asked"))
    hits = postings(hashed).join(F.broadcast(wide), ["quarter", "c"]).groupBy("query_id", "shape_id", "copy_id").agg(F.count_distinct("quarter").alias("hits"))
    if match == "any":
        return hits
    limit = F.col("asked") if match == "all" else F.least(F.col("asked"), F.lit(need))
    return hits.join(F.broadcast(wanted), "query_id").where(F.col("hits") >= limit).drop("asked")


def hash_lookup(hashed: DataFrame, queries: list[Query], family: Family, k: int = 1, match: str = "any", need: int = 2, radius: int = 0) -> DataFrame:
    """The k nearest of the copies under the query's arcs: query_id, place, image_id, shape_id, copy_id, h.

    Copies are found by their arcs first; only those are scored.
    """
    curves = query_curves(hashed.sparkSession, queries, family)
    scored = score(hashed, hash_candidates(hashed, curves, match, need, radius), queries)
    return first_k(per_shape(scored), k).select("query_id", "place", "image_id", "shape_id", "copy_id", "h")


def hash_recall(hashed: DataFrame, queries: list[Query], family: Family, k: int = 1, **options) -> DataFrame:
    """queries, found (of the true k best), excess: how much farther the hashed answers are on average."""
    truth = first_k(per_shape(brute_force(hashed, queries)), k).select("query_id", "shape_id", F.col("h").alias("h_true"), "place")
    got = hash_lookup(hashed, queries, family, k, **options)
    hit = truth.join(got.select("query_id", "shape_id", F.lit(1).alias("hit")), ["query_id", "shape_id"], "left")
    gap = truth.join(got.select("query_id", "place", F.col("h").alias("h_got")), ["query_id", "place"])
    return hit.agg(F.count(F.lit(1)).alias("asked"), F.coalesce(F.sum("hit"), F.lit(0)).alias("found")).withColumn("excess", gap.agg(F.round(F.avg(F.col("h_got") - F.col("h_true")), 6).alias("e")).scalar())


def coverage(base: DataFrame, family: Family) -> DataFrame:
    """quarter, band, n: how many vertices of each quarter fall between consecutive arcs; equal areas, not equal counts."""
    v = base.select(F.explode(placed_vertices(F.col("pts"))).alias("p")).select("p.*")
    arcs = v.sparkSession.createDataFrame([(q, [family.centre(q, i + 1) for i in range(len(family.x))]) for q in (1, 2, 3, 4)], "a_quarter int, arcs array<struct<cx:double,cy:double>>")
    both = v.join(F.broadcast(arcs), F.col("quarter") == F.col("a_quarter"))
    outside = F.filter("arcs", lambda a: F.sqrt((F.col("x") - a["cx"]) * (F.col("x") - a["cx"]) + (F.col("y") - a["cy"]) * (F.col("y") - a["cy"])) > 1)
    return both.groupBy("quarter", F.size(outside).alias("band")).agg(F.count(F.lit(1)).alias("n"))


def cascade(base: DataFrame, hashed: DataFrame, queries: list[Query], family: Family, k: int = 1, beta: float = 0.2, cap: float | None = None, index: Index | None = None) -> DataFrame:
    """Envelope answers, proven or the best so far at the cap, and hashing only for queries that have none; via says which."""
    found = search(base, queries, k, beta, cap, index=index)
    first = first_k(per_shape(found.scored), k)
    stop = base.sparkSession.createDataFrame(found.stops, "query_id long, round int, proven boolean")
    first = first.join(F.broadcast(stop), "query_id").select("query_id", "place", "image_id", "shape_id", "copy_id", "h", "proven", F.lit("envelope").alias("via"))
    answered = {r["query_id"] for r in found.scored.select("query_id").distinct().collect()}  # a row a query
    rest = [q for q in queries if q.query_id not in answered]
    if not rest:
        return first
    return first.unionByName(hash_lookup(hashed, rest, family, k).withColumn("proven", F.lit(False)).withColumn("via", F.lit("hashing")))
