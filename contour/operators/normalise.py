"""Poses: diameters, alpha-diameters, normalised copies, and shape preparation."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from contour.functions import geometry as g
from contour.functions import kernel
from contour.operators.components import connected_components

SLACK = 1e-12


DIRECTIONS = np.array([(math.cos(math.pi * i / 16), math.sin(math.pi * i / 16)) for i in range(16)])


def far_pairs(xy: np.ndarray, alpha: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(va, vb, d) of the vertex pairs at least (1 - alpha) of the diameter apart, va < vb, in that order.

    The farthest of a few extreme vertices bounds the diameter from below; a vertex of a kept pair cannot lie nearer
    to the box's centre than that bound allows, so inner vertices of a large shape are left out before pairs are made.
    """
    none = np.zeros(0, np.int64)
    if len(xy) < 2:
        return none, none, np.zeros(0)
    along = xy @ DIRECTIONS.T
    ends = np.unique(np.concatenate([along.argmin(0), along.argmax(0)]))
    e = xy[ends]
    low = math.sqrt(((e[:, None] - e[None]) ** 2).sum(2).max())
    out = np.hypot(*(xy - (xy.min(0) + xy.max(0)) / 2).T)
    at = np.flatnonzero(out >= (1 - alpha) * low - out.max() - 1e-9 * max(low, 1e-300))
    va, vb, ds = [], [], []
    step = max(1, kernel.BLOCK // len(at))
    for i in range(0, len(at), step):
        rows = at[i : i + step]
        dx, dy = xy[rows, None, 0] - xy[None, at, 0], xy[rows, None, 1] - xy[None, at, 1]
        d = np.sqrt(dx * dx + dy * dy)
        low = max(low, float(d.max()))
        p, q = np.nonzero((d >= (1 - alpha) * low - SLACK) & (rows[:, None] < at[None]))
        va.append(rows[p])
        vb.append(at[q])
        ds.append(d[p, q])
    va, vb, ds = np.concatenate(va), np.concatenate(vb), np.concatenate(ds)
    kept = (ds >= (1 - alpha) * low - SLACK) & (ds > 0)
    return va[kept], vb[kept], ds[kept]


SMALL = 64  # vertices up to which all pairs of a shape are looked at


def far_pairs_of(xy: np.ndarray, off: np.ndarray, alpha: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row, va, vb, d) of far_pairs of every row, in the rows' order; small shapes are worked out together."""
    size = np.diff(off)
    found = [(np.full(len(f[0]), i), *f) for i in np.flatnonzero(size > SMALL) for f in [far_pairs(xy[off[i] : off[i + 1]], alpha)]]
    some = np.flatnonzero((size >= 2) & (size <= SMALL))
    pairs = size[some] * (size[some] - 1) // 2
    for i, j in kernel.row_blocks(np.concatenate([[0], np.cumsum(pairs)]), kernel.BLOCK):
        rows = some[i:j]
        p, _ = kernel.runs(off[rows], size[rows])
        later = np.repeat(off[rows + 1], size[rows]) - p - 1
        q, _ = kernel.runs(p + 1, later)
        p = np.repeat(p, later)
        row = np.repeat(rows, pairs[i:j])
        dx, dy = (xy[p] - xy[q]).T
        d = np.sqrt(dx * dx + dy * dy)
        far = np.maximum.reduceat(d, np.concatenate([[0], np.cumsum(pairs[i:j])])[:-1])
        kept = (d >= (1 - alpha) * np.repeat(far, pairs[i:j]) - SLACK) & (d > 0)
        row = row[kept]
        found.append((row, p[kept] - off[row], q[kept] - off[row], d[kept]))
    if not found:
        return (*(np.zeros(0, np.int64) for _ in range(3)), np.zeros(0))
    row, va, vb, d = (np.concatenate([f[k] for f in found]) for k in range(4))
    order = np.argsort(row, kind="stable")
    return row[order], va[order], vb[order], d[order]


def _with_pairs(shapes: DataFrame, alpha: float) -> DataFrame:
    """shapes with e_all: array<struct<va,vb,d>> of far_pairs."""
    at = shapes.columns.index("pts")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            xy, off = kernel.points(b.column(at))
            row, va, vb, d = far_pairs_of(xy, off, alpha)
            ends = np.concatenate([[0], np.cumsum(np.bincount(row, minlength=b.num_rows))])
            flat = pa.StructArray.from_arrays([pa.array(va, pa.int32()), pa.array(vb, pa.int32()), pa.array(d, pa.float64())], ["va", "vb", "d"])
            yield pa.RecordBatch.from_arrays([*b.columns, pa.ListArray.from_arrays(pa.array(ends, pa.int32()), flat)], [*b.schema.names, "e_all"])

    pair = T.StructType([T.StructField("va", T.IntegerType()), T.StructField("vb", T.IntegerType()), T.StructField("d", T.DoubleType())])
    return shapes.mapInArrow(run, T.StructType([*shapes.schema.fields, T.StructField("e_all", T.ArrayType(pair))]))


def diameter(shapes: DataFrame) -> DataFrame:
    """shape_id, va, vb, d: the farthest vertex pair, the smallest indices on ties; null for vertices all alike."""
    rows = _with_pairs(shapes.where("n_vertices >= 2").select("shape_id", "pts"), 0.0)
    return rows.select("shape_id", F.get("e_all", 0).alias("e")).select("shape_id", "e.va", "e.vb", "e.d")


def alpha_diameters(shapes: DataFrame, alpha: float = 0.1) -> DataFrame:
    """shapes with one row an alpha-diameter: copy_no, va, vb, d; pairs at least (1 - alpha) of the diameter."""
    if not 0 <= alpha < 1:
        raise ValueError("alpha must be in [0, 1)")
    found = _with_pairs(shapes.where("n_vertices >= 2"), alpha)
    return found.select(*shapes.columns, F.posexplode("e_all").alias("copy_no", "e")).select(*shapes.columns, "copy_no", "e.va", "e.vb", "e.d")


def normalise(shapes: DataFrame, alpha: float = 0.1) -> DataFrame:
    """The shape base: every shape about each alpha-diameter, both ways round."""
    found = alpha_diameters(shapes.select("image_id", "shape_id", "closed", "n_vertices", "pts"), alpha)
    turned = found.withColumn("way", F.explode(F.array(F.lit(0), F.lit(1))))
    a, b = F.get("pts", F.when(F.col("way") == 0, F.col("va")).otherwise(F.col("vb"))), F.get("pts", F.when(F.col("way") == 0, F.col("vb")).otherwise(F.col("va")))
    posed = turned.select(
        "image_id", "shape_id", (F.col("copy_no") * 2 + F.col("way")).cast("int").alias("copy_id"), "va", "vb", "closed", "n_vertices",
        g.pose(F.col("pts"), a, b).alias("pts"), g.pose_inverse(a, b).alias("inv"),
    )
    return posed.withColumn("perimeter", g.perimeter(F.col("pts"), F.col("closed"))).withColumn("vs", g.significant_vertices(F.col("pts"), F.col("closed")))


def copies_of(xy: np.ndarray, off: np.ndarray, alpha: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row, from, to, places, offsets) of normalise's copies of every row, in its order: the vertices put at (0, 0) and (1, 0), and where each copy's vertices lie in xy."""
    row, va, vb, _ = far_pairs_of(xy, off, alpha)
    a, b = np.column_stack([va, vb]).ravel(), np.column_stack([vb, va]).ravel()
    row = np.repeat(row, 2)
    places, ends = kernel.runs(off[row], np.diff(off)[row])
    return row, off[row] + a, off[row] + b, places, ends


def posed(xy: np.ndarray, a: np.ndarray, b: np.ndarray, places: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """The points at places, each run moved as geometry.pose moves it: vertex a at (0, 0), b at (1, 0)."""
    size = np.diff(ends)
    dx, dy = (xy[b] - xy[a]).T
    square = dx * dx + dy * dy
    dx, dy, square = (np.repeat(v, size) for v in (dx, dy, square))
    ux, uy = (xy[places] - np.repeat(xy[a], size, axis=0)).T
    return np.column_stack([(ux * dx + uy * dy) / square, (uy * dx - ux * dy) / square])


def about_diameter(shapes: DataFrame) -> DataFrame:
    """image_id, shape_id, copy_id (0), closed, n_vertices, pts: every shape about its first diameter, shapes without one left out.

    Scaled by the diameter's length: to the last bit where the SQL twins have a query's points.
    """
    source = shapes.select("image_id", "shape_id", F.lit(0).alias("copy_id"), "closed", "n_vertices", "pts")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            xy, off = kernel.points(b.column(5))
            row, va, vb, d = far_pairs_of(xy, off, 0.0)
            live, lead = np.unique(row, return_index=True)
            size = np.diff(off)[live]
            at, ends = kernel.runs(off[live], size)
            a, b_, d = (np.repeat(x, size, axis=0) for x in (xy[off[live] + va[lead]], xy[off[live] + vb[lead]], d[lead]))
            (dx, dy), (ux, uy) = (b_ - a).T, (xy[at] - a).T
            pts = pa.StructArray.from_arrays([pa.array((ux * dx + uy * dy) / (d * d)), pa.array((uy * dx - ux * dy) / (d * d))], ["x", "y"])
            kept = pa.array(live)
            yield pa.RecordBatch.from_arrays([*(c.take(kept) for c in b.columns[:5]), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pts)], b.schema.names)

    return source.mapInArrow(run, source.schema)


def normalise_edges(shapes: DataFrame) -> DataFrame:
    """Baseline poses: every edge on the unit segment, both ways round."""
    es = shapes.withColumn("es", g.edges(F.col("pts"), F.col("closed"))).select(*shapes.columns, F.posexplode("es").alias("e_no", "e"))
    live = es.where(g.edge_length(F.col("e")) > 0).withColumn("way", F.explode(F.array(F.lit(0), F.lit(1))))
    a, b = F.when(F.col("way") == 0, F.col("e.a")).otherwise(F.col("e.b")), F.when(F.col("way") == 0, F.col("e.b")).otherwise(F.col("e.a"))
    return live.select("image_id", "shape_id", (F.col("e_no") * 2 + F.col("way")).cast("int").alias("copy_id"), "closed", "n_vertices", g.pose(F.col("pts"), a, b).alias("pts"))


def base_stats(base: DataFrame) -> DataFrame:
    """p copies, n vertices, shapes, copies a shape, bytes at 200 a copy, blocks of 5 copies."""
    return base.agg(
        F.count(F.lit(1)).alias("p"), F.sum(F.col("n_vertices").cast("long")).alias("n"), F.count_distinct("shape_id").alias("shapes"),
    ).select(
        "p", "n", "shapes", F.round(F.col("p") / F.col("shapes"), 6).alias("copies_per_shape"),
        (F.col("p") * 200).alias("bytes"), F.ceil(F.col("p") / 5).cast("long").alias("blocks"),
    )


def calibrate_alpha(shapes: DataFrame, target: float = 10.0, most: float = 0.5) -> float:
    """The alpha, up to most, at which a shape has about target copies on average; one pass over the distance ratios."""
    many = shapes.where("n_vertices >= 2")
    found = _with_pairs(many.select("shape_id", "pts"), most)
    longest = F.array_max(F.transform("e_all", lambda e: e["d"]))
    per = found.withColumn("longest", longest).where("longest > 0")
    ratios = per.select(F.explode("e_all").alias("e"), "longest").select((1 - F.col("e.d") / F.col("longest")).alias("r"))
    sizes = ratios.agg(F.count(F.lit(1)).alias("n")).crossJoin(many.agg(F.count(F.lit(1)).alias("shapes"))).first()
    share = min(1.0, target / 2 * sizes["shapes"] / max(sizes["n"], 1))
    return float(ratios.select(F.percentile_approx("r", share, 10_000)).first()[0] or 0.0)


def apply_transform(shapes: DataFrame, transform: str = "inv") -> DataFrame:
    """Shapes moved by their own transform column; with a base's inv, every copy back at its place in the image."""
    return shapes.withColumn("pts", g.apply_inverse(F.col("pts"), F.col(transform)))


def _unit(*keys: Column) -> Column:
    """A repeatable number in [-1, 1) from keys."""
    return (F.pmod(F.xxhash64(*keys), F.lit(2_000_003)).cast("double") / 1_000_001.5) - 1


def distort(shapes: DataFrame, amp: float, mode: str = "jitter", seed: int = 0) -> DataFrame:
    """Noisy copies: jitter every vertex, insert a vertex in every edge, drop every fourth, or cut corners.

    amp is relative to the diameter, which stays (jitter leaves the diameter's own vertices).
    """
    ends = diameter(shapes).withColumnRenamed("shape_id", "d_id")
    both = shapes.join(ends, F.col("shape_id") == F.col("d_id"))
    shift = lambda p, i, k: p + amp * F.col("d") * _unit(F.col("shape_id"), i, F.lit(k), F.lit(seed))
    held = lambda i: (i == F.col("va")) | (i == F.col("vb"))
    if mode == "jitter":
        pts = F.transform("pts", lambda p, i: F.when(held(i), p).otherwise(F.struct(shift(p["x"], i, 1).alias("x"), shift(p["y"], i, 2).alias("y"))))
    elif mode == "insert":
        mid = F.transform(
            g.edges(F.col("pts"), F.col("closed")),
            lambda e, i: F.array(e["a"], F.struct(shift((e["a"]["x"] + e["b"]["x"]) / 2, i, 1).alias("x"), shift((e["a"]["y"] + e["b"]["y"]) / 2, i, 2).alias("y"))),
        )
        pts = F.concat(F.flatten(mid), F.when(F.col("closed"), F.array().cast(g.POINTS)).otherwise(F.slice("pts", -1, 1)))
    elif mode == "drop":
        pts = F.filter("pts", lambda p, i: held(i) | (i % 4 != 2))
    elif mode == "corner":
        pts = F.flatten(
            F.transform("pts", lambda p, i: F.when(held(i), F.array(p)).otherwise(
                F.array(F.struct((p["x"] - amp * F.col("d")).alias("x"), p["y"].alias("y")), F.struct((p["x"] + amp * F.col("d")).alias("x"), p["y"].alias("y")))))
        )
    else:
        raise ValueError(f"no such mode: {mode}")
    out = both.select("image_id", "shape_id", "closed", pts.alias("pts"))
    return out.select("image_id", "shape_id", "closed", F.size("pts").alias("n_vertices"), "pts")


def move(shapes: DataFrame, scale: float = 1.0, theta: float = 0.0, tx: float = 0.0, ty: float = 0.0) -> DataFrame:
    c, s = scale * math.cos(theta), scale * math.sin(theta)
    pts = F.transform("pts", lambda p: F.struct((p["x"] * c - p["y"] * s + tx).alias("x"), (p["x"] * s + p["y"] * c + ty).alias("y")))
    return shapes.withColumn("pts", pts)


def simplify(shapes: DataFrame, tol: float) -> DataFrame:
    """Leave out inner vertices nearer than tol to the segment of their neighbours."""
    pts, n = F.col("pts"), F.size("pts")

    def keep(p: Column, i: Column) -> Column:
        a, b = F.get(pts, i - 1), F.get(pts, i + 1)
        return (i == 0) | (i == n - 1) | (g.segdist(p["x"], p["y"], a["x"], a["y"], b["x"], b["y"]) >= tol)

    out = shapes.withColumn("pts", F.filter(pts, keep))
    return out.withColumn("n_vertices", F.size("pts"))


def _meet(a, b, c, d) -> tuple[float, float] | None:
    """Where two segments cross inside both."""
    r, s = b - a, d - c
    den = r[0] * s[1] - r[1] * s[0]
    if den == 0:
        return None
    t = ((c[0] - a[0]) * s[1] - (c[1] - a[1]) * s[0]) / den
    u = ((c[0] - a[0]) * r[1] - (c[1] - a[1]) * r[0]) / den
    return (t, u) if 1e-12 < t < 1 - 1e-12 and 1e-12 < u < 1 - 1e-12 else None


def split_simple(pts: np.ndarray, closed: bool, how: str = "split") -> list[tuple[np.ndarray, bool]]:
    """Simple pieces of one polyline: loops at crossings cut off, or the longest simple beginnings."""
    path = np.vstack([pts, pts[:1]]) if closed and len(pts) > 2 else pts
    out, stack = [], [path]
    while stack:
        p = stack.pop()
        hit = None
        for j in range(2, len(p) - 1):
            for i in range(j - 1):
                at = _meet(p[i], p[i + 1], p[j], p[j + 1])
                if at:
                    hit = (i, j, p[i] + at[0] * (p[i + 1] - p[i]))
                    break
            if hit:
                break
        if hit is None:
            ring = len(p) > 3 and np.allclose(p[0], p[-1])
            out.append((p[:-1] if ring else p, bool(ring)))
            continue
        i, j, x = hit
        if how == "greedy":
            out.append((np.vstack([p[: j + 1]]), False))
            stack.append(p[j:])
        else:
            stack.append(np.vstack([p[: i + 1], x, p[j + 1 :]]))
            stack.append(np.vstack([x, p[i + 1 : j + 1], x]))
    return out


def decompose(shapes: DataFrame, how: str = "split") -> DataFrame:
    """Self-crossing shapes as several simple ones; shape_id stays, piece numbers them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for r in b.to_pylist():
                pts = np.array([(p["x"], p["y"]) for p in r["pts"]], float).reshape(-1, 2)
                for k, (q, closed) in enumerate(split_simple(pts, r["closed"], how)):
                    rows.append({"image_id": r["image_id"], "shape_id": r["shape_id"], "piece": k, "closed": closed, "n_vertices": len(q), "pts": [{"x": x, "y": y} for x, y in q.tolist()]})
            if rows:
                yield pa.RecordBatch.from_pylist(rows, _PIECES)

    return shapes.select("image_id", "shape_id", "closed", "pts").mapInArrow(run, f"image_id long, shape_id long, piece int, closed boolean, n_vertices int, pts {g.POINTS}")


_PIECES = pa.schema([
    ("image_id", pa.int64()), ("shape_id", pa.int64()), ("piece", pa.int32()), ("closed", pa.bool_()), ("n_vertices", pa.int32()),
    ("pts", pa.list_(pa.struct([("x", pa.float64()), ("y", pa.float64())]))),
])


def clusters(shapes: DataFrame, digits: int = 9) -> DataFrame:
    """shape_id, cluster_id: polylines that share a vertex, directly or through others."""
    v = shapes.select("shape_id", F.explode("pts").alias("p")).select("shape_id", F.round("p.x", digits).alias("x"), F.round("p.y", digits).alias("y")).distinct()
    hub = v.groupBy("x", "y").agg(F.min("shape_id").alias("hub"))
    found = connected_components(v.join(hub, ["x", "y"]).where("shape_id <> hub").select("hub", "shape_id").distinct(), "hub", "shape_id")
    return shapes.select("shape_id").distinct().join(found, F.col("shape_id") == F.col("node"), "left").select("shape_id", F.coalesce("component", "shape_id").alias("cluster_id"))
