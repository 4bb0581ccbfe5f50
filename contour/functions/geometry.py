"""Plane geometry as column expressions: everything here stays in the JVM.

Points are structs (x, y); shapes are arrays of points with a ``closed`` flag.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

POINTS = "array<struct<x:double,y:double>>"


def pdist(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """Distance of two points."""
    return F.sqrt((ax - bx) * (ax - bx) + (ay - by) * (ay - by))


def segdist(px, py, ax, ay, bx, by) -> Column:
    """Distance of a point to a segment; a segment of length 0 is a point."""
    dx, dy = bx - ax, by - ay
    length = dx * dx + dy * dy
    t = ((px - ax) * dx + (py - ay) * dy) / F.nullif(length, F.lit(0.0))
    t = F.greatest(F.lit(0.0), F.least(F.lit(1.0), F.coalesce(t, F.lit(0.0))))
    return pdist(px, py, ax + t * dx, ay + t * dy)


def edges(pts: Column, closed: Column) -> Column:
    """array<struct<a,b>>: consecutive vertices, and last to first if closed; a single vertex is an edge of length 0."""
    n = F.size(pts)
    ring = F.when(closed & (n > 2), F.concat(pts, F.slice(pts, 1, 1))).when(n == 1, F.concat(pts, pts)).otherwise(pts)
    return F.zip_with(F.slice(ring, F.lit(1), F.greatest(F.size(ring) - 1, F.lit(0))), F.slice(ring, F.lit(2), F.greatest(F.size(ring) - 1, F.lit(0))), lambda a, b: F.struct(a.alias("a"), b.alias("b")))


def total(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda s, v: s + v)


def edge_length(e: Column) -> Column:
    return pdist(e["a"]["x"], e["a"]["y"], e["b"]["x"], e["b"]["y"])


def perimeter(pts: Column, closed: Column) -> Column:
    return total(F.transform(edges(pts, closed), edge_length))


def nearest(px: Column, py: Column, edge_array: Column) -> Column:
    """Distance of a point to the nearest of an array of edges."""
    return F.array_min(F.transform(edge_array, lambda e: segdist(px, py, e["a"]["x"], e["a"]["y"], e["b"]["x"], e["b"]["y"])))


def nearest_literal(px: Column, py: Column, segments: list[tuple[float, float, float, float]]) -> Column:
    """The same for edges known on the driver: one ``least`` that code generation can take whole."""
    each = [segdist(px, py, *(F.lit(float(v)) for v in s)) for s in segments]
    return F.least(*each) if len(each) > 1 else each[0]


def pose(pts: Column, a: Column, b: Column) -> Column:
    """Points moved so that a is at (0, 0) and b at (1, 0): shift, rotation and scale, no reflection."""
    dx, dy = b["x"] - a["x"], b["y"] - a["y"]
    square = dx * dx + dy * dy

    def one(p: Column) -> Column:
        ux, uy = p["x"] - a["x"], p["y"] - a["y"]
        return F.struct(((ux * dx + uy * dy) / square).alias("x"), ((uy * dx - ux * dy) / square).alias("y"))

    return F.transform(pts, one)


def pose_inverse(a: Column, b: Column) -> Column:
    """struct<a,b,tx,ty>: what takes the unit segment back to (a, b)."""
    return F.struct((b["x"] - a["x"]).alias("a"), (b["y"] - a["y"]).alias("b"), a["x"].alias("tx"), a["y"].alias("ty"))


def apply_inverse(pts: Column, inv: Column) -> Column:
    return F.transform(
        pts,
        lambda p: F.struct(
            (inv["tx"] + p["x"] * inv["a"] - p["y"] * inv["b"]).alias("x"), (inv["ty"] + p["x"] * inv["b"] + p["y"] * inv["a"]).alias("y")
        ),
    )


def signed_angle(inv1: Column, inv2: Column) -> Column:
    """Angle from the first diameter to the second, both as the inverse poses place them."""
    return F.atan2(inv1["a"] * inv2["b"] - inv1["b"] * inv2["a"], inv1["a"] * inv2["a"] + inv1["b"] * inv2["b"])


def angle_is(angle: Column, theta: float | None, tol: float) -> Column:
    """Equality of angles modulo a full turn; None is any angle."""
    if theta is None:
        return F.lit(True)
    turn = 2 * math.pi
    return F.abs(F.pmod(angle - theta + math.pi, F.lit(turn)) - math.pi) <= tol


def vertex_angles(pts: Column, closed: Column) -> Column:
    """array<struct<angle, before, after>> of every vertex: its unsigned angle and adjacent edge lengths.

    The ends of an open shape have angle 0 and a length of 0 on the side without an edge.
    """
    n = F.size(pts)

    def one(p: Column, i: Column) -> Column:
        last = n - 1
        prev = F.when(i > 0, F.get(pts, i - 1)).when(closed & (n > 2), F.get(pts, last))
        nxt = F.when(i < last, F.get(pts, i + 1)).when(closed & (n > 2), F.get(pts, F.lit(0)))
        ux, uy = prev["x"] - p["x"], prev["y"] - p["y"]
        vx, vy = nxt["x"] - p["x"], nxt["y"] - p["y"]
        la, lb = F.sqrt(ux * ux + uy * uy), F.sqrt(vx * vx + vy * vy)
        cosine = (ux * vx + uy * vy) / F.nullif(la * lb, F.lit(0.0))
        angle = F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), cosine)))
        return F.struct(F.coalesce(angle, F.lit(0.0)).alias("angle"), F.coalesce(la, F.lit(0.0)).alias("before"), F.coalesce(lb, F.lit(0.0)).alias("after"))

    return F.transform(pts, one)


def significant_vertices(pts: Column, closed: Column) -> Column:
    """Half the sum over vertices of 4 a (pi - a) / pi^2 and the mean of the adjacent edge lengths."""
    terms = F.transform(vertex_angles(pts, closed), lambda v: (F.lit(math.pi) - v["angle"]) * v["angle"] * (4 / math.pi**2) + (v["before"] + v["after"]) / 2)
    return total(terms) / 2


def cross(ox, oy, ax, ay, bx, by) -> Column:
    return (ax - ox) * (by - oy) - (ay - oy) * (bx - ox)


def segments_meet(e: Column, f: Column, proper: bool = False) -> Column:
    """Do two segments share a point?  proper: do they cross inside both."""
    a, b, c, d = e["a"], e["b"], f["a"], f["b"]
    d1, d2 = cross(c["x"], c["y"], d["x"], d["y"], a["x"], a["y"]), cross(c["x"], c["y"], d["x"], d["y"], b["x"], b["y"])
    d3, d4 = cross(a["x"], a["y"], b["x"], b["y"], c["x"], c["y"]), cross(a["x"], a["y"], b["x"], b["y"], d["x"], d["y"])
    if proper:
        return (d1 * d2 < 0) & (d3 * d4 < 0)
    apart = (
        (F.greatest(a["x"], b["x"]) < F.least(c["x"], d["x"])) | (F.greatest(c["x"], d["x"]) < F.least(a["x"], b["x"]))
        | (F.greatest(a["y"], b["y"]) < F.least(c["y"], d["y"])) | (F.greatest(c["y"], d["y"]) < F.least(a["y"], b["y"]))
    )
    return ~apart & (d1 * d2 <= 0) & (d3 * d4 <= 0)


def point_in_polygon(px: Column, py: Column, edge_array: Column) -> Column:
    """Crossing parity of a ray to the right; a point on the lower or left side counts as inside."""
    def hit(e: Column) -> Column:
        ay, by = e["a"]["y"], e["b"]["y"]
        spans = (ay > py) != (by > py)
        at = e["a"]["x"] + (py - ay) * (e["b"]["x"] - e["a"]["x"]) / F.nullif(by - ay, F.lit(0.0))
        return F.coalesce(spans & (px < at), F.lit(False))

    return F.size(F.filter(edge_array, hit)) % 2 == 1


def is_simple(pts: Column, closed: Column) -> Column:
    """No two edges that are not neighbours share a point."""
    es = edges(pts, closed)
    n = F.size(es)
    numbered = F.transform(es, lambda e, i: F.struct(i.alias("i"), e["a"].alias("a"), e["b"].alias("b")))
    crossing = F.exists(
        numbered,
        lambda e: F.exists(numbered, lambda f: (f["i"] > e["i"] + 1) & ~(closed & (e["i"] == 0) & (f["i"] == n - 1)) & segments_meet(e, f)),
    )
    return ~crossing


def bounding_box(pts: Column) -> Column:
    low = lambda k: F.array_min(F.transform(pts, lambda p: p[k]))
    high = lambda k: F.array_max(F.transform(pts, lambda p: p[k]))
    return F.struct(low("x").alias("x0"), low("y").alias("y0"), high("x").alias("x1"), high("y").alias("y1"))
