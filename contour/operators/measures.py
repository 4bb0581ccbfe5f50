"""Distances between shapes.  All run inside the row of a pair (a, b); pairs come from the caller.

A pair row has a_id, a_pts, a_closed, b_id, b_pts, b_closed.  Distances go from a to b.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from contour.functions import geometry as g
from contour.functions import kernel


MOST_STATED, MOST_STATED_VERTICES = 1_000, 200_000


def pair_rows(a: DataFrame, b: DataFrame, a_key: str = "shape_id", b_key: str = "shape_id") -> DataFrame:
    """Every shape of a stated, small set b against all rows of a; b's size is checked, then it is broadcast."""
    own = b.select(F.col(b_key).alias("b_id"), F.col("pts").alias("b_pts"), F.col("closed").alias("b_closed"))
    rows = own.limit(MOST_STATED + 1).collect()
    if len(rows) > MOST_STATED or sum(len(r["b_pts"] or []) for r in rows) > MOST_STATED_VERTICES:
        raise ValueError(f"over {MOST_STATED} shapes or {MOST_STATED_VERTICES} vertices on the stated side")
    stated = a.sparkSession.createDataFrame(rows, own.schema)
    every = a.select(F.col(a_key).alias("a_id"), F.col("pts").alias("a_pts"), F.col("closed").alias("a_closed"))
    return every.crossJoin(F.broadcast(stated))


def pair_distances(pairs: DataFrame, back: bool = False, samples: int = 0) -> DataFrame:
    """a_id, b_id, d (of every vertex of a to b) and with back also e (of every vertex of b to a).

    samples > 0 puts that many midpoints on every edge in the vertices' place and adds their weights, w and v.
    """
    names = ["d", "e"][: 1 + back] + (["w", "v"][: 1 + back] if samples else [])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sides = []
            for at in (2, 4):
                xy, off = kernel.points(batch.column(at))
                sides.append((xy, off, *kernel.ring_edges(xy, off, np.asarray(batch.column(at + 1).fill_null(False)))))
            found, weights = [], []
            for own, to in ((0, 1), (1, 0))[: 1 + back]:
                xy, off, es, e_off = sides[own]
                _, _, segments, s_off = sides[to]
                if samples:
                    xy, off, w = _midpoints(es, e_off, samples)
                    weights.append(kernel.lists(w, off))
                d, _ = kernel.to_own(xy, off, segments, s_off[:-1], np.diff(s_off))
                found.append(kernel.lists(d, off))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *found, *weights], ["a_id", "b_id", *names])

    source = pairs.select("a_id", "b_id", "a_pts", "a_closed", "b_pts", "b_closed")
    return source.mapInArrow(run, "a_id long, b_id long, " + ", ".join(f"{n} array<double>" for n in names))


def _midpoints(es: np.ndarray, e_off: np.ndarray, s: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(points, offsets, weights): s midpoints an edge, weighted by length."""
    t = (np.arange(s) + 0.5) / s
    xy = (es[:, None, :2] + t[None, :, None] * (es[:, None, 2:] - es[:, None, :2])).reshape(-1, 2)
    return xy, e_off * s, np.repeat(np.hypot(es[:, 2] - es[:, 0], es[:, 3] - es[:, 1]) / s, s)


def sample_points(pts: Column, closed: Column, s: int) -> Column:
    """array<struct<x,y,w>>: s midpoints an edge, weighted by length."""
    def one(e: Column) -> Column:
        w = g.edge_length(e) / s
        return F.transform(
            F.array(*[F.lit((k + 0.5) / s) for k in range(s)]),
            lambda t: F.struct((e["a"]["x"] + t * (e["b"]["x"] - e["a"]["x"])).alias("x"), (e["a"]["y"] + t * (e["b"]["y"] - e["a"]["y"])).alias("y"), w.alias("w")),
        )

    return F.flatten(F.transform(g.edges(pts, closed), one))


def mean(values: Column) -> Column:
    return g.total(values) / F.size(values)


def hausdorff(pairs: DataFrame, directed: bool = True) -> DataFrame:
    """a_id, b_id, h: the largest distance to the nearest point, from a or the larger of both ways."""
    return _measured(pairs, F.array_max, "max" if not directed else None)


def _measured(pairs: DataFrame, one: Callable[[Column], Column], sym: str | None) -> DataFrame:
    """a_id, b_id, h: one of the distances from a to b, or of both ways the larger or the mean."""
    d = pair_distances(pairs, sym is not None)
    there = one(F.col("d"))
    if sym is None:
        return d.select("a_id", "b_id", there.alias("h"))
    back = one(F.col("e"))
    return d.select("a_id", "b_id", (F.greatest(there, back) if sym == "max" else (there + back) / 2).alias("h"))


def _ranked(d: Column, k: Column) -> Column:
    return F.get(F.sort_array(d, False), k - 1)


def ranked_hausdorff(pairs: DataFrame, k: int | None = None, directed: bool = True) -> DataFrame:
    """a_id, b_id, h: the k-th largest distance; k is half the vertices, rounded up, unless given."""
    def one(d: Column) -> Column:
        half = F.ceil(F.size(d) / 2).cast("int")
        return _ranked(d, F.least(F.lit(k), F.size(d)) if k else half)

    return _measured(pairs, one, None if directed else "max")


def h_avg(pairs: DataFrame, kernel: str = "vertex", s: int = 8, sym: str | None = None) -> DataFrame:
    """a_id, b_id, h: average distance from a to b.

    kernel: vertex (mean over vertices), sampled (s points an edge, by length; within a
    quarter of L / s of an edge of length L) or continuous (exact along the curve).
    sym: max or mean of both ways.
    """
    if kernel == "continuous":
        return continuous(pairs, sym)
    if kernel == "vertex":
        return _measured(pairs, mean, sym)
    d = pair_distances(pairs, sym is not None, s)
    one = lambda x, w: g.total(F.zip_with(x, w, lambda p, q: p * q)) / F.nullif(g.total(F.col(w)), F.lit(0.0))
    there = one("d", "w")
    if sym is None:
        return d.select("a_id", "b_id", there.alias("h"))
    back = one("e", "v")
    return d.select("a_id", "b_id", (F.greatest(there, back) if sym == "max" else (there + back) / 2).alias("h"))


def h_med(pairs: DataFrame) -> DataFrame:
    """a_id, b_id, h: median vertex distance (the mean of the middle two of an even number)."""
    rows = pair_distances(pairs).select("a_id", "b_id", F.sort_array("d").alias("d"))
    n = F.size("d")
    return rows.select("a_id", "b_id", ((F.get("d", ((n - 1) / 2).cast("int")) + F.get("d", (n / 2).cast("int"))) / 2).alias("h"))


def within_tolerance(pairs: DataFrame, t: float) -> DataFrame:
    """Pairs of which no point of a is farther than t from b."""
    return hausdorff(pairs).where(F.col("h") <= t)


def nearest_feature(pairs: DataFrame) -> DataFrame:
    """a_id, b_id, vid, edge, d: the edge of b that owns each vertex of a, the first on ties."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            xy, off = kernel.points(b.column(2))
            to, to_off = kernel.points(b.column(3))
            es, e_off = kernel.ring_edges(to, to_off, np.asarray(b.column(4).fill_null(False)))
            d, who = kernel.to_own(xy, off, es, e_off[:-1], np.diff(e_off))
            row = np.repeat(np.arange(b.num_rows), np.diff(off))
            vid = np.arange(len(xy)) - off[row]
            yield pa.RecordBatch.from_arrays(
                [b.column(0).take(pa.array(row)), b.column(1).take(pa.array(row)), pa.array(vid, pa.int32()), pa.array(who, pa.int32()), pa.array(d)], ["a_id", "b_id", "vid", "edge", "d"]
            )

    return pairs.select("a_id", "b_id", "a_pts", "b_pts", "b_closed").mapInArrow(run, "a_id long, b_id long, vid int, edge int, d double")


def _as_edges(pts: list[dict], closed: bool) -> np.ndarray:
    p = np.array([(q["x"], q["y"]) for q in pts], float).reshape(-1, 2)
    if len(p) == 1:
        return np.array([[*p[0], *p[0]]])
    q = np.vstack([p, p[:1]]) if closed and len(p) > 2 else p
    return np.hstack([q[:-1], q[1:]])


def _dist(points: np.ndarray, es: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distance to the nearest edge and which edge."""
    p, v = es[:, :2], es[:, 2:] - es[:, :2]
    vv = (v * v).sum(1)
    w = points[:, None] - p[None]
    t = np.clip((w * v).sum(2) / np.where(vv > 0, vv, 1), 0, 1)
    d = np.hypot(*np.moveaxis(w - t[..., None] * v, 2, 0))
    return d.min(1), d.argmin(1)


PIECE = kernel.BLOCK >> 4


def _spans(row: np.ndarray, t: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, low, high) of the pieces between each row's cuts t, which may repeat."""
    order = np.lexsort((t, row))
    row, t = row[order], t[order]
    live = np.flatnonzero((row[1:] == row[:-1]) & (t[1:] > t[:-1]))
    return row[live], t[live], t[live + 1]


def _can_be_nearest(d0: np.ndarray, d1: np.ndarray, size: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Along a line of that size, from distances at its ends: segments not farther everywhere than another of their row is anywhere."""
    least = np.minimum.reduceat(np.maximum(d0, d1), off[:-1])
    return (d0 + d1 - size) / 2 <= np.repeat(least, np.diff(off)) + 1e-12


def _line_distance(a: np.ndarray, u: np.ndarray, es: np.ndarray, t: np.ndarray) -> np.ndarray:
    """Distance of a + t u to the segment of the same row."""
    x = a + t[:, None] * u
    v = es[:, 2:] - es[:, :2]
    vv = (v * v).sum(1)
    s = np.clip(((x - es[:, :2]) * v).sum(1) / np.where(vv > 0, vv, 1.0), 0.0, 1.0)
    return np.sqrt(((x - (es[:, :2] + s[:, None] * v)) ** 2).sum(1))


def _root_integral(a: np.ndarray, b: np.ndarray, c: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Integrals of sqrt(a t^2 + b t + c), perfect squares or positive and a > 0, in closed form."""
    m = -b / (2 * a)
    k = np.maximum(c - b * b / (4 * a), 0.0) / a

    def part(t: np.ndarray) -> np.ndarray:
        x = t - m
        r = np.sqrt(x * x + k)
        root = np.sqrt(np.where(k > 1e-24, k, 1.0))
        return 0.5 * (x * r + np.where(k > 1e-24, k * np.arcsinh(x / root), 0.0))

    return np.sqrt(a) * (part(hi) - part(lo))


def _edge_integrals(own: np.ndarray, first: np.ndarray, count: np.ndarray, segments: np.ndarray) -> np.ndarray:
    """For each edge own, integral over t in [0, 1] of the distance from a + t (b - a) to the nearest of its run of segments.

    Along a line the squared distance to a segment is quadratic in three zones.  An edge is cut at the zone borders of the
    segments that can be nearest; _span_integrals does the rest.
    """
    out = np.zeros(len(own))
    for i, j in kernel.row_blocks(np.concatenate([[0], np.cumsum(count)]), PIECE):
        at, off = kernel.runs(first[i:j], count[i:j])
        row = np.repeat(np.arange(i, j), count[i:j])
        a, u, es = own[row, :2], own[row, 2:] - own[row, :2], segments[at]
        size = np.hypot(u[:, 0], u[:, 1])
        keep = _can_be_nearest(_line_distance(a, u, es, np.zeros(len(row))), _line_distance(a, u, es, np.ones(len(row))), size, off)
        row, a, u, es = row[keep], a[keep], u[keep], es[keep]
        v = es[:, 2:] - es[:, :2]
        vv, uv, wv = (v * v).sum(1), (u * v).sum(1), ((a - es[:, :2]) * v).sum(1)
        slant = (vv > 0) & (np.abs(uv) > 1e-15)
        border = np.concatenate([-wv[slant] / uv[slant], (vv[slant] - wv[slant]) / uv[slant]])
        held = np.concatenate([row[slant], row[slant]])
        inner = (border > 0) & (border < 1)
        each = np.arange(i, j)
        span, lo, hi = _spans(np.concatenate([each, each, held[inner]]), np.concatenate([np.zeros(j - i), np.ones(j - i), border[inner]]))
        near = np.bincount(row - i, minlength=j - i)
        start = np.concatenate([[0], np.cumsum(near)])[:-1]
        n = near[span - i]
        for k, m in kernel.row_blocks(np.concatenate([[0], np.cumsum(n)]), 4 * PIECE):
            whole = _span_integrals(a, u, es, start[span[k:m] - i], n[k:m], lo[k:m], hi[k:m])
            out[i:j] += np.bincount(span[k:m] - i, whole, j - i)
    return out


def _span_integrals(a: np.ndarray, u: np.ndarray, es: np.ndarray, first: np.ndarray, count: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Integrals over [lo, hi], where no segment of the run changes its zone, of the distance to the nearest of them.

    A span is cut where two of its quadratics cross; between cuts one segment is nearest.
    """
    at, off = kernel.runs(first, count)
    row = np.repeat(np.arange(len(lo)), count)
    size = np.hypot(u[at, 0], u[at, 1]) * (hi - lo)[row]
    keep = _can_be_nearest(_line_distance(a[at], u[at], es[at], lo[row]), _line_distance(a[at], u[at], es[at], hi[row]), size, off)
    row, at = row[keep], at[keep]
    u, es = u[at], es[at]
    v, w = es[:, 2:] - es[:, :2], a[at] - es[:, :2]
    vv = (v * v).sum(1)
    place = ((w + ((lo + hi) / 2)[row, None] * u) * v).sum(1) / np.where(vv > 0, vv, 1.0)
    beside = (vv > 0) & (place > 0) & (place < 1)
    w = w - np.where((place >= 1)[:, None], v, 0.0)  # from the end that is nearest
    s = np.sqrt(np.where(vv > 0, vv, 1.0))
    c0, c1 = (w[:, 0] * v[:, 1] - w[:, 1] * v[:, 0]) / s, (u[:, 0] * v[:, 1] - u[:, 1] * v[:, 0]) / s
    uu, wu, ww = (u * u).sum(1), (w * u).sum(1), (w * w).sum(1)
    quad = np.where(beside, [c1 * c1, 2 * c0 * c1, c0 * c0], [uu, 2 * wu, ww])
    # where two of a span's quadratics cross
    k = np.bincount(row, minlength=len(lo))
    start = np.concatenate([[0], np.cumsum(k)])
    later = start[row + 1] - np.arange(len(row)) - 1
    other, _ = kernel.runs(np.arange(len(row)) + 1, later)
    d2, d1, d0 = np.repeat(quad, later, axis=1) - quad[:, other]
    with np.errstate(all="ignore"):
        h = -(d1 + np.copysign(np.sqrt(d1 * d1 - 4 * d2 * d0), d1)) / 2
        roots, held = np.concatenate([h / d2, d0 / h]), np.tile(np.repeat(row, later), 2)
        inner = (roots > lo[held]) & (roots < hi[held])
    each = np.arange(len(lo))
    span, low, high = _spans(np.concatenate([each, each, held[inner]]), np.concatenate([lo, hi, roots[inner]]))
    # the nearest between cuts, at the middle
    c, ends = kernel.runs(start[span], k[span])
    mid = np.repeat((low + high) / 2, k[span])
    x = w[c] + mid[:, None] * u[c]
    d = np.where(beside[c], (c0[c] + c1[c] * mid) ** 2, (x * x).sum(1))
    hit = np.flatnonzero(d == np.repeat(np.minimum.reduceat(d, ends[:-1]), k[span]))
    _, lead = np.unique(np.searchsorted(ends, hit, "right") - 1, return_index=True)
    who = c[hit[lead]]
    found = np.zeros(len(span))
    # beside the edge: the absolute value of a linear function
    b = beside[who]
    f, g = (c0[who] + c1[who] * low)[b], (c0[who] + c1[who] * high)[b]
    cross = f * g < 0
    split = (f * f + g * g) / (2 * np.where(cross, np.abs(g - f), 1.0))
    found[b] = np.where(cross, split, (np.abs(f) + np.abs(g)) / 2) * (high - low)[b]
    # beyond its ends: the distance to a point
    p = who[~b]
    found[~b] = _root_integral(uu[p], 2 * wu[p], ww[p], low[~b], high[~b])
    return np.bincount(span, found, len(lo))


def continuous_distance(a_pts: list[dict], a_closed: bool, b_pts: list[dict], b_closed: bool) -> float:
    """Average distance over the curve of a, exact up to rounding."""
    own, other = _as_edges(a_pts, a_closed), _as_edges(b_pts, b_closed)
    return float(curve_averages(own, np.array([0, len(own)]), other, np.array([0, len(other)]))[0])


def curve_averages(own: np.ndarray, off: np.ndarray, other: np.ndarray, other_off: np.ndarray) -> np.ndarray:
    """Each row's average distance over its own edges to its other edges; nan where either side has none."""
    per = np.diff(off)
    row = np.repeat(np.arange(len(per)), per)
    size = np.hypot(own[:, 2] - own[:, 0], own[:, 3] - own[:, 1])
    length = np.bincount(row, size, len(per))
    first, count = other_off[:-1], np.diff(other_off)
    out = np.full(len(per), np.nan)
    live = (per > 0) & (count > 0)
    long = np.flatnonzero((size > 0) & live[row])
    whole = _edge_integrals(own[long], first[row[long]], count[row[long]], other) * size[long]
    curved = live & (length > 0)
    out[curved] = np.bincount(row[long], whole, len(per))[curved] / length[curved]
    lone = np.flatnonzero(live & (length == 0))
    out[lone] = kernel.to_own(own[off[lone], :2], np.arange(len(lone) + 1), other, first[lone], count[lone])[0]
    return out


def continuous(pairs: DataFrame, sym: str | None = None) -> DataFrame:
    """a_id, b_id, h by the exact curve average; null where a shape has no vertices."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sides = []
            for at in (2, 4):
                xy, off = kernel.points(batch.column(at))
                sides.append(kernel.ring_edges(xy, off, np.asarray(batch.column(at + 1).fill_null(False))))
            h = curve_averages(*sides[0], *sides[1])
            if sym:
                back = curve_averages(*sides[1], *sides[0])
                h = np.maximum(h, back) if sym == "max" else (h + back) / 2
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(h, pa.float64(), mask=np.isnan(h))], ["a_id", "b_id", "h"])

    # an equal share of the pairs to every task: exact averages cost far more than their bytes suggest
    wide = pairs.select("a_id", "b_id", "a_pts", "a_closed", "b_pts", "b_closed").repartition(int(pairs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return wide.mapInArrow(run, "a_id long, b_id long, h double")


def elastic_cost(a: np.ndarray, b: np.ndarray, stretch: float = 0.0) -> float:
    """Cheapest monotone matching of two point rows: vertex distances plus stretch where one waits.

    One pass an anti-diagonal: its cells depend on the two before only.
    """
    n, m = len(a), len(b)
    d = np.hypot(a[:, None, 0] - b[None, :, 0], a[:, None, 1] - b[None, :, 1])
    last, before = np.full(n + 1, np.inf), np.full(n + 1, np.inf)  # place i + 1 holds row i; place 0 is the border
    for t in range(n + m - 1):
        low, high = max(0, t - m + 1), min(n - 1, t)
        i = np.arange(low, high + 1)
        now = np.full(n + 1, np.inf)
        best = np.minimum(before[i], np.minimum(last[i], last[i + 1]) + stretch) if t else np.zeros(1)
        now[i + 1] = best + d[i, t - i]
        before, last = last, now
    return float(last[n] / max(n, m))


def elastic(pairs: DataFrame, stretch: float = 0.0) -> DataFrame:
    """a_id, b_id, h: nonlinear elastic matching by dynamic programming over vertices."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            (xa, oa), (xb, ob) = kernel.points(b.column(2)), kernel.points(b.column(3))
            cost = [elastic_cost(xa[oa[i] : oa[i + 1]], xb[ob[i] : ob[i + 1]], stretch) if oa[i] < oa[i + 1] and ob[i] < ob[i + 1] else None for i in range(b.num_rows)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(cost, pa.float64())], ["a_id", "b_id", "h"])

    return pairs.select("a_id", "b_id", "a_pts", "b_pts").mapInArrow(run, "a_id long, b_id long, h double")


def metric_violations(shapes: DataFrame, slack: float = 1e-9) -> DataFrame:
    """symmetry, triangle: how often the vertex average breaks them over pairs and triples of a small set."""
    d = h_avg(pair_rows(shapes, shapes)).select(F.col("a_id").alias("a"), F.col("b_id").alias("b"), "h")
    back = d.select(F.col("a").alias("b"), F.col("b").alias("a"), F.col("h").alias("h_back"))
    asym = d.join(back, ["a", "b"]).where("a < b").agg(F.sum((F.abs(F.col("h") - F.col("h_back")) > slack).cast("long")).alias("symmetry"), F.count(F.lit(1)).alias("pairs"))
    via = d.select(F.col("a").alias("a"), F.col("b").alias("m"), F.col("h").alias("h1")).join(d.select(F.col("a").alias("m"), F.col("b").alias("b"), F.col("h").alias("h2")), "m")
    tri = via.join(d, ["a", "b"]).where("a <> b AND a <> m AND b <> m").agg(F.sum((F.col("h") > F.col("h1") + F.col("h2") + slack).cast("long")).alias("triangle"), F.count(F.lit(1)).alias("triples"))
    return asym.withColumn("triangle", tri.select("triangle").scalar()).withColumn("triples", tri.select("triples").scalar())
