"""Relations of placed shapes within an image: contain, overlap, disjoint (and tangent on request)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contour.functions import geometry as g
from contour.functions import kernel
from contour.operators.normalise import normalise

CELL_MEMBERS, MOST_LEVELS = 8, 12


def with_boxes(shapes: DataFrame) -> DataFrame:
    return shapes.withColumn("box", g.bounding_box(F.col("pts")))


def box_pairs(shapes: DataFrame) -> DataFrame:
    """image_id, a_id, b_id of the pairs a < b of one image whose boxes meet."""
    return _met(shapes).select("a.image_id", F.least("a.shape_id", "b.shape_id").alias("a_id"), F.greatest("a.shape_id", "b.shape_id").alias("b_id"))


def _met(shapes: DataFrame) -> DataFrame:
    """Columns a.* and b.* (image_id, shape_id, x0, y0, x1, y1, ...) of the pairs of one image whose boxes meet, each once.

    An image is cut into grids of 1, 2, 4, ... cells a side, the finest with about CELL_MEMBERS shapes a cell.  A shape is at home
    on the finest grid whose cells are no smaller than its box, where it touches four cells at most, and calls at the cells it
    touches on all coarser grids.  Two shapes meet on the coarser one's grid, in the first cell that both touch.
    """
    boxed = with_boxes(shapes).select("image_id", "shape_id", "box.*")
    frame = boxed.groupBy("image_id").agg(
        F.min("x0").alias("fx"), F.min("y0").alias("fy"), F.greatest(F.max("x1") - F.min("x0"), F.max("y1") - F.min("y0"), F.lit(1e-12)).alias("extent"), F.count(F.lit(1)).alias("members"),
    )
    finest = F.floor(F.log2(F.greatest(F.col("members") / CELL_MEMBERS, F.lit(1.0))) / 2)
    fits = F.floor(F.log2(F.col("extent") / F.greatest(F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0"), F.col("extent") / 2**MOST_LEVELS)))
    level = F.greatest(F.lit(0), F.least(finest, fits, F.lit(MOST_LEVELS))).cast("int")
    own = boxed.join(frame, "image_id").withColumn("home", level)
    calls = own.withColumn("level", F.explode(F.sequence(F.lit(0), F.col("home"))))
    side = F.pow(F.lit(2.0), F.col("level"))
    at = lambda v, low: F.least(side - 1, F.greatest(F.lit(0.0), F.floor((F.col(v) - F.col(low)) / F.col("extent") * side))).cast("int")
    calls = calls.select("image_id", "shape_id", "x0", "y0", "x1", "y1", "home", "level", at("x0", "fx").alias("cx0"), at("x1", "fx").alias("cx1"), at("y0", "fy").alias("cy0"), at("y1", "fy").alias("cy1"))
    dealt = calls.withColumn("cx", F.explode(F.sequence("cx0", "cx1"))).withColumn("cy", F.explode(F.sequence("cy0", "cy1")))
    a, b = dealt.where("home = level").alias("a"), dealt.alias("b")
    c = F.col
    meet = (c("a.x0") <= c("b.x1")) & (c("b.x0") <= c("a.x1")) & (c("a.y0") <= c("b.y1")) & (c("b.y0") <= c("a.y1"))
    first = (c("a.cx") == F.greatest("a.cx0", "b.cx0")) & (c("a.cy") == F.greatest("a.cy0", "b.cy0"))
    same = (c("a.image_id") == c("b.image_id")) & (c("a.level") == c("b.level")) & (c("a.cx") == c("b.cx")) & (c("a.cy") == c("b.cy"))
    once = (c("b.home") > c("b.level")) | (c("a.shape_id") < c("b.shape_id"))
    return a.join(b, same & (c("a.shape_id") != c("b.shape_id")) & once & meet & first)


def _meeting(ea: np.ndarray, a_off: np.ndarray, eb: np.ndarray, b_off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(share a point, cross inside both): for each row, whether any edge of a does so with any edge of b."""
    na, nb = np.diff(a_off), np.diff(b_off)
    touch, proper = np.zeros(len(na), bool), np.zeros(len(na), bool)
    cost = np.concatenate([[0], np.cumsum(na * nb)])
    i = 0
    while i < len(na):
        j = max(i + 1, int(np.searchsorted(cost, cost[i] + kernel.BLOCK, "right")) - 1)
        row = np.repeat(np.arange(i, j), (na * nb)[i:j])
        k = np.arange(cost[i], cost[j]) - cost[row]
        (ax, ay, bx, by), (cx, cy, dx, dy) = ea[a_off[row] + k // np.maximum(nb[row], 1)].T, eb[b_off[row] + k % np.maximum(nb[row], 1)].T
        cross = lambda ox, oy, px, py, qx, qy: (px - ox) * (qy - oy) - (py - oy) * (qx - ox)
        s, t = cross(cx, cy, dx, dy, ax, ay) * cross(cx, cy, dx, dy, bx, by), cross(ax, ay, bx, by, cx, cy) * cross(ax, ay, bx, by, dx, dy)
        apart = (np.maximum(ax, bx) < np.minimum(cx, dx)) | (np.maximum(cx, dx) < np.minimum(ax, bx)) | (np.maximum(ay, by) < np.minimum(cy, dy)) | (np.maximum(cy, dy) < np.minimum(ay, by))
        touch[row[~apart & (s <= 0) & (t <= 0)]] = True
        proper[row[(s < 0) & (t < 0)]] = True
        i = j
    return touch, proper


def _inside(points: np.ndarray, es: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Is each row's point inside the row's edges, by crossing parity of a ray to the right?"""
    row = np.repeat(np.arange(len(points)), np.diff(off))
    px, py = points[row].T
    ax, ay, bx, by = es.T
    at = ax + (py - ay) * (bx - ax) / np.where(by == ay, 1.0, by - ay)
    hit = ((ay > py) != (by > py)) & (px < at)
    return np.bincount(row[hit], minlength=len(points)) % 2 == 1


def relate(shapes: DataFrame, tangent: bool = False) -> DataFrame:
    """image_id, src, dst, label: src contains dst once; overlap both ways; disjoint pairs have no row.

    Boundaries that share a point overlap (with tangent: those that only touch are tangent);
    otherwise the shape that holds a vertex of the other contains it.  Only closed shapes contain.
    Pairs are found by ids and boxes; points are joined to the pairs that are left.
    """
    own = shapes.select("image_id", "shape_id", "closed", "pts")
    side = lambda s: own.select(F.col("image_id").alias(f"{s}_im"), F.col("shape_id").alias(f"{s}_key"), F.col("closed").alias(f"{s}_closed"), F.col("pts").alias(f"{s}_pts"))
    pairs = box_pairs(shapes)
    for s in ("a", "b"):
        pairs = pairs.join(side(s), (F.col("image_id") == F.col(f"{s}_im")) & (F.col(f"{s}_id") == F.col(f"{s}_key")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sides = []
            for at in (3, 5):
                xy, off = kernel.points(b.column(at))
                closed = np.asarray(b.column(at + 1).fill_null(False))
                sides.append((xy[off[:-1]], closed, *kernel.ring_edges(xy, off, closed)))
            (pa_, ca, ea, oa), (pb, cb, eb, ob) = sides
            touch, proper = _meeting(ea, oa, eb, ob)
            within, holds = cb & _inside(pa_, eb, ob), ca & _inside(pb, ea, oa)
            meets = np.where(proper, "overlap", "tangent") if tangent else np.full(len(touch), "overlap")
            label = np.where(touch, meets, np.where(holds, "contain", np.where(within, "within", "")))
            image, x, y = (b.column(c).to_numpy() for c in range(3))
            both = touch
            out = [(image[~both & holds], x[~both & holds], y[~both & holds], label[~both & holds])]
            turned = label == "within"
            out.append((image[turned], y[turned], x[turned], np.full(turned.sum(), "contain")))
            out += [(image[both], p[both], q[both], label[both]) for p, q in ((x, y), (y, x))]
            cols = [np.concatenate([o[k] for o in out]) for k in range(4)]
            yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in cols[:3]), pa.array(cols[3].tolist(), pa.string())], ["image_id", "src", "dst", "label"])

    rows = pairs.select("image_id", "a_id", "b_id", "a_pts", "a_closed", "b_pts", "b_closed")
    return rows.mapInArrow(run, "image_id long, src long, dst long, label string")


def relate_boxes(shapes: DataFrame) -> DataFrame:
    """relate of closed shapes that are their own bounding boxes: told by the boxes' sides, without points or Python."""
    c = F.col
    within = lambda p, q: (c(f"{q}.x0") < c(f"{p}.x0")) & (c(f"{p}.x1") < c(f"{q}.x1")) & (c(f"{q}.y0") < c(f"{p}.y0")) & (c(f"{p}.y1") < c(f"{q}.y1"))
    link = lambda p, q, label: F.struct(c(f"{p}.shape_id").alias("src"), c(f"{q}.shape_id").alias("dst"), F.lit(label).alias("label"))
    links = F.when(within("b", "a"), F.array(link("a", "b", "contain"))).when(within("a", "b"), F.array(link("b", "a", "contain"))).otherwise(F.array(link("a", "b", "overlap"), link("b", "a", "overlap")))
    return _met(shapes).select("a.image_id", F.explode(links).alias("l")).select("image_id", "l.src", "l.dst", "l.label")


def grow(relations: DataFrame, shapes: DataFrame, added: DataFrame) -> DataFrame:
    """relations of shapes and added images' shapes: only images that gained shapes are related again."""
    touched = added.select(F.col("image_id").alias("t_id")).distinct()
    kept = relations.join(touched, F.col("image_id") == F.col("t_id"), "left_anti")
    again = shapes.join(touched, F.col("image_id") == F.col("t_id"), "left_semi").unionByName(added.select(*shapes.columns))
    return kept.unionByName(relate(again))


def diameters(shapes: DataFrame) -> DataFrame:
    """shape_id, inv: where each shape's diameter lies in its image."""
    return normalise(shapes, 0.0).where("copy_id = 0").select("shape_id", "inv")


def with_angles(relations: DataFrame, inverses: DataFrame) -> DataFrame:
    """relations with angle: from src's diameter to dst's.  inverses has shape_id, inv."""
    one = inverses.select(F.col("shape_id").alias("i_src"), F.col("inv").alias("inv_src"))
    two = inverses.select(F.col("shape_id").alias("i_dst"), F.col("inv").alias("inv_dst"))
    both = relations.join(one, F.col("src") == F.col("i_src")).join(two, F.col("dst") == F.col("i_dst"))
    return both.select(*relations.columns, g.signed_angle(F.col("inv_src"), F.col("inv_dst")).alias("angle"))


def image_graph(relations: DataFrame) -> DataFrame:
    """image_id, graph: the labelled edges of each image by label."""
    per = relations.groupBy("image_id", "label").agg(F.array_sort(F.collect_list(F.struct("src", "dst"))).alias("es"))
    return per.groupBy("image_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("label", "es")))).alias("graph"))


def degrees(relations: DataFrame) -> DataFrame:
    return relations.groupBy("image_id", "label").agg(F.count(F.lit(1)).alias("edges"), F.count_distinct("src").alias("sources"))
