"""Retrieval by widening envelopes around a query.

Vertices of the base lie in a grid index: directories by coarse cell, files sorted by fine cell.
A round looks at one ring, the vertices farther than the last width and at most as far as the new
one, and reads only the coarse cells that the rings of unproven queries touch; distances are computed only in
fine cells that the ring touches.  A copy with at least 1 - beta of its vertices inside is a
candidate and is scored once; every other copy keeps the sum over its covered vertices, which
with the current width for the rest bounds its average from below, and a copy that no ring has
met averages more than the width.  The k best candidates are proven once the k-th is no worse
than the smallest such bound; a proven query takes part in no further round.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from contour.functions import geometry as g
from contour.functions import kernel
from contour.operators import measures as m
from contour.operators.normalise import SLACK, about_diameter, copies_of, normalise, posed
from contour.scratch import Scratch

LUNE = 2 * math.pi / 3 - math.sqrt(3) / 2
MOST_QUERIES, MOST_QUERY_VERTICES, MOST_ALL_VERTICES = 200, 10_000, 200_000


@dataclass(frozen=True)
class Query:
    """A query shape about its diameter."""

    query_id: int
    pts: tuple[tuple[float, float], ...]
    closed: bool

    @property
    def segments(self) -> list[tuple[float, float, float, float]]:
        p = self.pts
        ring = p + p[:1] if self.closed and len(p) > 2 else p + p if len(p) == 1 else p
        return [(*a, *b) for a, b in zip(ring[:-1], ring[1:])]

    @property
    def length(self) -> float:
        return sum(math.hypot(c - a, d - b) for a, b, c, d in self.segments)


def read_queries(shapes: DataFrame) -> list[Query]:
    """Query shapes, posed about their diameters, on the driver; at most MOST_QUERIES of them."""
    posed = about_diameter(shapes).select("shape_id", "pts", "closed", "n_vertices")
    rows = posed.limit(MOST_QUERIES + 1).collect()
    if len(rows) > MOST_QUERIES or any(r["n_vertices"] > MOST_QUERY_VERTICES for r in rows) or sum(r["n_vertices"] for r in rows) > MOST_ALL_VERTICES:
        raise ValueError("too many or too large query shapes")
    return sorted((Query(r["shape_id"], tuple((p["x"], p["y"]) for p in r["pts"]), r["closed"]) for r in rows), key=lambda q: q.query_id)


def eps_start(p: int, length: float) -> float:
    """Width at which an envelope is expected to hold one shape's worth of vertices."""
    return LUNE / (2 * max(p, 1) * length)


def eps_cap(n: int, p: int, length: float, log_base: float = math.e) -> float:
    """Width beyond which no good match is expected."""
    return LUNE / (2 * max(p, 1) * length) * math.log(max(n, 2), log_base) ** 3


def schedule(start: float, cap: float, growth: float | list[float] = 2.0, kind: str = "geometric") -> list[float]:
    """Widths start, ... up to and with cap; growth as a list gives the widths themselves, those beyond cap left out."""
    if isinstance(growth, list | tuple):
        return sorted({min(w, cap) for w in growth})
    out, width = [], start
    while width < cap and len(out) < 200:
        out.append(width)
        width = width * growth if kind == "geometric" else width + start
    return [*out, cap]


def _packed(queries: list[Query]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(ids, segments, first segment, segment count) of a query set; MOST_ALL_VERTICES bounds what travels with a plan."""
    count = np.array([len(q.segments) for q in queries], np.int64)
    segments = np.array([s for q in queries for s in q.segments], float).reshape(-1, 4)
    return np.array([q.query_id for q in queries], np.int64), segments, np.concatenate([[0], np.cumsum(count)])[:-1].astype(np.int64), count


KEYS = ("image_id", "shape_id", "copy_id")


def _kinds(df: DataFrame, *names: str) -> str:
    kinds = dict(df.dtypes)
    return ", ".join(f"{n} {kinds[n]}" for n in names)


def with_distances(base: DataFrame, queries: list[Query], widths: dict[int, list[float]] | None = None) -> DataFrame:
    """A row a (query, copy): query_id, keys, n_vertices, d (distance of every vertex), widths.

    No shuffle: the query set travels with the plan, distances are computed where the copy is read.
    """
    ids, segments, first, _ = _packed(queries)
    keys = [c for c in KEYS if c in base.columns]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            xy, off = kernel.points(b.column(len(keys) + 1))
            for i, j in kernel.row_blocks(off, max(1, kernel.BLOCK // len(ids))):
                d = kernel.to_sets(xy[off[i] : off[j]], segments, first)
                held = [b.column(c).slice(i, j - i) for c in range(len(keys) + 1)]
                for k, q in enumerate(ids):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(j - i, q)), *held, kernel.lists(d[:, k], off[i : j + 1] - off[i])], ["query_id", *keys, "n_vertices", "d"])

    source = base.select(*keys, "n_vertices", "pts")
    rows = source.mapInArrow(run, f"query_id long, {_kinds(base, *keys, 'n_vertices')}, d array<double>") if queries else None
    if rows is None:
        rows = source.limit(0).select(F.lit(0).cast("long").alias("query_id"), *keys, "n_vertices", F.array().cast("array<double>").alias("d"))
    known = widths or {q.query_id: [0.0] for q in queries}
    at = base.sparkSession.createDataFrame([(q, [float(w) for w in ws]) for q, ws in known.items()], "w_id long, widths array<double>")
    return rows.join(F.broadcast(at), F.col("query_id") == F.col("w_id")).drop("w_id")


def brute_force(base: DataFrame, queries: list[Query], share: float | None = None) -> DataFrame:
    """query_id, image_id, shape_id, copy_id, h: the vertex average of every copy.

    share adds enters: the smallest width that covers that share of the copy's vertices.
    """
    ids, segments, first, _ = _packed(queries)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            xy, off = kernel.points(b.column(3))
            for i, j in kernel.row_blocks(off, max(1, kernel.BLOCK // max(len(ids), 1))):
                own = off[i : j + 1] - off[i]
                d = kernel.to_sets(xy[off[i] : off[j]], segments, first)
                h = kernel.row_means(d, own)
                size = np.diff(own)
                row = np.repeat(np.arange(j - i), size)
                at = own[:-1] + np.maximum(np.ceil(size * share - 1e-9).astype(int) - 1, 0) if share is not None else None
                for k, q in enumerate(ids):
                    cols = [pa.array(np.full(j - i, q)), *(b.column(c).slice(i, j - i) for c in range(3)), pa.array(h[:, k])]
                    if at is not None:
                        cols.append(pa.array(d[np.lexsort((d[:, k], row)), k][at] if len(d) else np.zeros(j - i)))
                    yield pa.RecordBatch.from_arrays(cols, ["query_id", *KEYS, "h", "enters"][: len(cols)])

    kinds = f"query_id long, {_kinds(base, *KEYS)}, h double" + (", enters double" if share is not None else "")
    return base.where("n_vertices > 0").select(*KEYS, "pts").mapInArrow(run, kinds)


def score(base: DataFrame, wanted: DataFrame, queries: list[Query]) -> DataFrame:
    """query_id, image_id, shape_id, copy_id, h of the copies in wanted (query_id, shape_id, copy_id) only: they are joined first."""
    ids, segments, first, count = _packed(queries)
    place = {int(q): k for k, q in enumerate(ids)}
    asked = wanted.select("query_id", F.col("shape_id").alias("w_shape"), F.col("copy_id").alias("w_copy"))
    rows = base.select(*KEYS, "pts").join(asked, (F.col("shape_id") == F.col("w_shape")) & (F.col("copy_id") == F.col("w_copy"))).select("query_id", *KEYS, "pts")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            xy, off = kernel.points(b.column(4))
            of = np.array([place[q] for q in b.column(0).to_pylist()], np.int64)
            d, _ = kernel.to_own(xy, off, segments, first[of], count[of])
            yield pa.RecordBatch.from_arrays([*b.columns[:4], pa.array(kernel.row_means(d, off))], ["query_id", *KEYS, "h"])

    return rows.mapInArrow(run, f"query_id long, {_kinds(base, *KEYS)}, h double")


def per_shape(scored: DataFrame) -> DataFrame:
    """The best copy of each shape: query_id, image_id, shape_id, copy_id, h."""
    best = F.min(F.struct("h", "copy_id", "image_id")).alias("b")
    return scored.groupBy("query_id", "shape_id").agg(best).select("query_id", F.col("b.image_id").alias("image_id"), "shape_id", F.col("b.copy_id").alias("copy_id"), F.col("b.h").alias("h"))


def first_k(shapes: DataFrame, k: int) -> DataFrame:
    place = W.partitionBy("query_id").orderBy("h", "shape_id")
    return shapes.withColumn("place", F.row_number().over(place)).where(F.col("place") <= k)


# -- the grid index ---------------------------------------------------------------------------

GRID, COARSE, FILE_ROWS = 64, 16, 4_000_000
EDGE = 4  # cells farther out than this many units are counted with the outermost


@dataclass
class Index:
    """Vertices of a base by cell, its size, and how many vertices each fine cell holds."""

    vertices: DataFrame
    copies: int
    n: int
    cells: np.ndarray
    counts: np.ndarray

    def near(self, q: Query, eps: float) -> int:
        """Vertices in cells that the envelope touches: at least as many as it holds, from the counts alone."""
        centre = (self.cells + 0.5) / GRID
        far = kernel.to_sets(centre, np.array(q.segments, float), np.zeros(1, np.int64))[:, 0] if len(centre) else np.zeros(0)
        return int(self.counts[far <= eps + math.sqrt(0.5) / GRID].sum())


def base_vertices(base: DataFrame, grid: int = GRID) -> DataFrame:
    """shape_id, copy_id, vid, x, y, gx, gy: vertices with the cell of a grid of 1 / grid."""
    v = base.select("shape_id", "copy_id", F.posexplode("pts").alias("vid", "p")).select("shape_id", "copy_id", "vid", F.col("p.x").alias("x"), F.col("p.y").alias("y"))
    return v.withColumn("gx", F.floor(F.col("x") * grid).cast("int")).withColumn("gy", F.floor(F.col("y") * grid).cast("int"))


def zoned_vertices(base: DataFrame, grid: int = GRID, coarse: int = COARSE) -> DataFrame:
    """image_id, shape_id, copy_id, n_vertices, x, y, gx, gy and the coarse cell zx, zy of every vertex."""
    v = base.select(*KEYS, "n_vertices", F.explode("pts").alias("p")).select(*KEYS, "n_vertices", F.col("p.x").alias("x"), F.col("p.y").alias("y"))
    cell = lambda c: F.greatest(F.lit(-EDGE * grid), F.least(F.lit(EDGE * grid - 1), F.floor(F.col(c) * grid))).cast("int")
    zone = lambda c: F.floor(F.col(c) / coarse).cast("int")
    return v.withColumn("gx", cell("x")).withColumn("gy", cell("y")).withColumn("zx", zone("gx")).withColumn("zy", zone("gy"))


def build_index(base: DataFrame) -> Index:
    """Write the grid index of a base to the shared folder.

    A coarse cell that may hold a third of all vertices is dealt over several files by shape.
    """
    scratch = Scratch(base.sparkSession, "index")
    size = base.agg(F.count(F.lit(1)).alias("p"), F.sum(F.col("n_vertices").cast("long")).alias("n")).first()
    splits = max(1, -(-int(size["n"] or 0) // (3 * FILE_ROWS)))
    rows = zoned_vertices(base).withColumn("salt", F.pmod(F.xxhash64("shape_id", "copy_id"), F.lit(splits)))
    rows = rows.repartition("zx", "zy", "salt").sortWithinPartitions("zx", "zy", "gx", "gy").drop("salt")
    vertices = scratch.save(rows, "zx", "zy")
    held = vertices.groupBy("gx", "gy").agg(F.count(F.lit(1)).alias("c")).toArrow()  # at most (2 EDGE GRID)^2 cells
    cells = np.column_stack([held.column("gx").to_numpy(), held.column("gy").to_numpy()]).reshape(-1, 2)
    return Index(vertices, int(size["p"]), int(size["n"] or 0), cells, held.column("c").to_numpy())


def _ring_mask(q: Query, inner: float, outer: float) -> tuple[int, int, np.ndarray]:
    """(lowest gx, lowest gy, which cells): cells that can hold a vertex of the ring; cells at the grid's rim stand for all beyond."""
    s = np.array(q.segments, float)
    limit = EDGE * GRID
    low = [max(-limit, math.floor((s[:, k::2].min() - outer) * GRID) - 1) for k in (0, 1)]
    high = [min(limit - 1, math.floor((s[:, k::2].max() + outer) * GRID) + 1) for k in (0, 1)]
    gx, gy = np.meshgrid(np.arange(low[0], high[0] + 1), np.arange(low[1], high[1] + 1), indexing="ij")
    far = kernel.to_sets((np.column_stack([gx.ravel(), gy.ravel()]) + 0.5) / GRID, s, np.zeros(1, np.int64))[:, 0].reshape(gx.shape)
    reach = math.sqrt(0.5) / GRID + 1e-9
    mask = (far - reach <= outer) & (far + reach > inner)
    rim = (gx == -limit) | (gx == limit - 1) | (gy == -limit) | (gy == limit - 1)
    return low[0], low[1], mask | rim


def ring_hits(index: Index, queries: list[Query], inner: dict[int, float], outer: dict[int, float]) -> DataFrame:
    """query_id, image_id, shape_id, copy_id, n_vertices, d of the vertices with inner < d <= outer."""
    rings = [(q.query_id, np.array(q.segments, float), inner[q.query_id], outer[q.query_id], *_ring_mask(q, inner[q.query_id], outer[q.query_id])) for q in queries]
    zones = set()
    for _, _, _, _, x0, y0, mask in rings:
        gx, gy = np.nonzero(mask)
        zones |= set(zip(((gx + x0) // COARSE).tolist(), ((gy + y0) // COARSE).tolist()))
    code = sorted(zx * 1000 + zy for zx, zy in zones)
    near = index.vertices.where((F.col("zx") * 1000 + F.col("zy")).isin(code))  # directories only
    keys = [*KEYS, "n_vertices"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x, y, gx, gy = (b.column(4 + c).to_numpy() for c in range(4))
            for q, segments, low, high, x0, y0, mask in rings:
                ix, iy = gx - x0, gy - y0
                at = np.flatnonzero((ix >= 0) & (iy >= 0) & (ix < mask.shape[0]) & (iy < mask.shape[1]))
                at = at[mask[ix[at], iy[at]]]
                d = kernel.to_sets(np.column_stack([x[at], y[at]]), segments, np.zeros(1, np.int64))[:, 0]
                keep = (d > low + SLACK) & (d <= high + SLACK)
                pick = pa.array(at[keep])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(pick), q)), *(b.column(c).take(pick) for c in range(4)), pa.array(d[keep])], ["query_id", *keys, "d"])

    return near.select(*keys, "x", "y", "gx", "gy").mapInArrow(run, f"query_id long, {_kinds(index.vertices, *keys)}, d double")


def covered(hits: DataFrame) -> DataFrame:
    """query_id, image_id, shape_id, copy_id, n_vertices, cnt, sum_d of ring_hits rows."""
    return hits.groupBy("query_id", *KEYS, "n_vertices").agg(F.count(F.lit(1)).alias("cnt"), F.sum("d").alias("sum_d"))


def adjust_start(index: Index, q: Query, widths: list[float], need: float) -> list[float]:
    """The widths from the first one whose cells hold need vertices, by the cell counts: no vertex is read."""
    for i, w in enumerate(widths[:-1]):
        if index.near(q, w) >= need:
            return widths[i:]
    return widths[-1:]


def plan_widths(index: Index, queries: list[Query], cap: float | None = None, growth: float | list[float] = 2.0, log_base: float = math.e) -> dict[int, list[float]]:
    """Widths of each query.  The first is where a shape's worth of vertices beside every copy's two anchors
    may lie inside, and no finer than half a cell, below which a ring has the same cells."""
    p, n, out = index.copies, index.n, {}
    for q in queries:
        most = cap if cap is not None else eps_cap(n, p, q.length, log_base)
        widths = schedule(min(most, max(eps_start(p, q.length), 0.5 / GRID)), most, growth)
        out[q.query_id] = widths if isinstance(growth, list | tuple) else adjust_start(index, q, widths, 2 * p + n / max(p, 1))
    return out


def _is_candidate(beta: float) -> Column:
    return (F.col("cnt") >= F.col("n_vertices") * (1 - beta) - 1e-9) & (F.col("cnt") > 0)


@dataclass
class Search:
    """What a search leaves: candidates with their averages, when each query stopped, and a row a query and round."""

    scored: DataFrame
    stops: list[tuple[int, int, bool]]
    rounds: list[tuple]


def search(base: DataFrame, queries: list[Query], k: int = 1, beta: float = 0.2, cap: float | None = None, growth: float | list[float] = 2.0, index: Index | None = None) -> Search:
    """Widen the envelopes of all queries round by round until each is proven or at its cap."""
    spark, scratch = base.sparkSession, Scratch(base.sparkSession, "match")
    index = index or build_index(base)
    widths = plan_widths(index, queries, cap, growth)
    live, state, scored, stops, rounds, r = list(queries), None, None, [], [], 0
    while live:
        at = {q.query_id: widths[q.query_id][r] for q in live}
        before = {q.query_id: widths[q.query_id][r - 1] if r else -1.0 for q in live}
        fresh = covered(ring_hits(index, live, before, at))
        if state is None:
            merged = fresh.withColumn("had", F.lit(0).cast("long"))
        else:
            old = state.where(F.col("query_id").isin([q.query_id for q in live])).withColumn("had", F.col("cnt"))
            both = old.unionByName(fresh.withColumn("had", F.lit(0).cast("long")))
            merged = both.groupBy("query_id", *KEYS, "n_vertices").agg(*(F.sum(c).alias(c) for c in ("cnt", "sum_d", "had")))
        held = scratch.save(merged)
        late = held.where(_is_candidate(beta) & ~((F.col("had") >= F.col("n_vertices") * (1 - beta) - 1e-9) & (F.col("had") > 0)))
        new = scratch.save(score(base, late, live))
        scored = new if scored is None else scored.unionByName(new)
        width = F.lit(None).cast("double")
        for q, w in at.items():
            width = F.when(F.col("query_id") == q, F.lit(float(w))).otherwise(width)
        bound = F.when(~_is_candidate(beta), (F.col("sum_d") + (F.col("n_vertices") - F.col("cnt")) * width) / F.col("n_vertices"))
        seen = held.groupBy("query_id").agg(
            F.sum("cnt").alias("vertices"), F.sum(_is_candidate(beta).cast("long")).alias("candidates"), F.count(F.lit(1)).alias("copies"), F.min(bound).alias("bound"),
        )
        best = first_k(per_shape(scored), k).groupBy("query_id").agg(F.min("h").alias("best"), F.max(F.when(F.col("place") == k, F.col("h"))).alias("kth"))
        told = {row["query_id"]: row for row in seen.join(best, "query_id", "left").collect()}  # a row a query
        left = []
        for q in live:
            row, w = told.get(q.query_id), at[q.query_id]
            low = min([b for b in (row["bound"] if row else None, w if (row["copies"] if row else 0) < index.copies else None) if b is not None], default=None)
            kth = row["kth"] if row else None
            proven = kth is not None and (low is None or kth <= low)
            rounds.append((q.query_id, r, float(w), row["vertices"] if row else 0, row["candidates"] if row else 0, row["best"] if row else None, low))
            if proven or r + 1 >= len(widths[q.query_id]):
                stops.append((q.query_id, r, proven))
            else:
                left.append(q)
        if state is not None:
            scratch.drop(state)
        state, live, r = held.drop("had"), left, r + 1
        state._contour_path = held._contour_path
    if scored is None:
        scored = spark.createDataFrame([], f"query_id long, {_kinds(base, *KEYS)}, h double")
    return Search(scored, stops, rounds)


def match(base: DataFrame, queries: list[Query], k: int = 1, beta: float = 0.2, cap: float | None = None, growth: float | list[float] = 2.0, rerank: str | None = None, index: Index | None = None) -> DataFrame:
    """The k best shapes of each query: query_id, place, image_id, shape_id, copy_id, h, round, proven.

    Rows of a query that reached its cap unproven are its best so far; without any candidate it has none.
    rerank='continuous' orders the answers by the exact curve average instead.
    """
    found = search(base, queries, k, beta, cap, growth, index)
    stop = base.sparkSession.createDataFrame(found.stops, "query_id long, round int, proven boolean")
    top = first_k(per_shape(found.scored), k).join(F.broadcast(stop), "query_id")
    out = top.select("query_id", "place", "image_id", "shape_id", "copy_id", "h", "round", "proven")
    return rerank_exactly(base, out, queries) if rerank == "continuous" else out


def rerank_exactly(base: DataFrame, out: DataFrame, queries: list[Query]) -> DataFrame:
    """match rows ordered by the exact curve average, h_exact."""
    posed = base.join(F.broadcast(out.select("query_id", "shape_id", "copy_id").distinct()), ["shape_id", "copy_id"])
    qs = base.sparkSession.createDataFrame([(q.query_id, [dict(x=x, y=y) for x, y in q.pts], q.closed) for q in queries], f"query_id long, b_pts {g.POINTS}, b_closed boolean")
    pairs = posed.join(F.broadcast(qs), "query_id").select(F.col("shape_id").alias("a_id"), F.col("pts").alias("a_pts"), F.col("closed").alias("a_closed"), F.col("query_id").alias("b_id"), "b_pts", "b_closed")
    exact = m.continuous(pairs).select(F.col("a_id").alias("shape_id"), F.col("b_id").alias("query_id"), F.col("h").alias("h_exact"))
    place = W.partitionBy("query_id").orderBy("h_exact", "shape_id")
    return out.drop("place").join(exact, ["query_id", "shape_id"]).withColumn("place", F.row_number().over(place))


def best_match(base: DataFrame, queries: list[Query], **options) -> DataFrame:
    return match(base, queries, 1, **options)


def trace(base: DataFrame, queries: list[Query], k: int = 1, beta: float = 0.2, cap: float | None = None, growth: float | list[float] = 2.0, index: Index | None = None) -> DataFrame:
    """query_id, band, width, vertices, candidates, best, bound: what each round of each query saw, vertices and candidates so far."""
    rows = search(base, queries, k, beta, cap, growth, index).rounds
    return base.sparkSession.createDataFrame(rows, "query_id long, band int, width double, vertices long, candidates long, best double, bound double")


# -- one pass over everything, as a control ---------------------------------------------------


def ring_counts(rows: DataFrame) -> DataFrame:
    """query_id, shape_id, copy_id, n_vertices, band, cnt, sum_d of with_distances rows; bands beyond the cap are left out."""
    placed = rows.select(
        "query_id", "shape_id", "copy_id", "n_vertices", F.size("widths").alias("r"),
        F.explode(F.transform("d", lambda d: F.struct(F.size(F.filter("widths", lambda w: w + SLACK < d)).alias("band"), d.alias("d")))).alias("v"),
    )
    return placed.where("v.band < r").groupBy("query_id", "shape_id", "copy_id", "n_vertices", F.col("v.band").alias("band")).agg(F.count(F.lit(1)).alias("cnt"), F.sum("v.d").alias("sum_d"))


def per_band(rows: DataFrame, beta: float) -> DataFrame:
    """rows with steps: for every width, the covered count, and as a candidate its average or else its lower bound."""
    inside = lambda w: F.filter("d", lambda x: x <= w + SLACK)
    need = F.col("n_vertices") * (1 - beta) - 1e-9

    def step(w: Column, i: Column) -> Column:
        near = inside(w)
        c = F.size(near)
        bound = (g.total(near) + (F.col("n_vertices") - c) * w) / F.col("n_vertices")
        return F.struct(i.alias("band"), w.alias("width"), c.alias("cnt"), ((c >= need) & (c > 0)).alias("is_candidate"), bound.alias("bound"))

    return rows.withColumn("h", m.mean(F.col("d"))).withColumn("steps", F.transform("widths", step))


def decide(stepped: DataFrame, k: int = 1) -> DataFrame:
    """query_id, round, proven: the first band whose k-th best candidate shape beats every other copy's bound."""
    each = stepped.select("query_id", "shape_id", "h", F.explode("steps").alias("s")).select("query_id", "shape_id", "h", "s.*")
    found = each.where("is_candidate").groupBy("query_id", "band", "shape_id").agg(F.min("h").alias("h"))
    kth = found.withColumn("place", F.row_number().over(W.partitionBy("query_id", "band").orderBy("h", "shape_id"))).where(F.col("place") == k).select("query_id", "band", F.col("h").alias("kth"))
    rest = each.groupBy("query_id", "band").agg(F.min(F.when(~F.col("is_candidate"), F.col("bound"))).alias("bound"))
    both = rest.join(kth, ["query_id", "band"], "left").withColumn("ok", F.coalesce((F.col("kth") <= F.col("bound")) | (F.col("bound").isNull() & F.col("kth").isNotNull()), F.lit(False)))
    last = F.max("band")
    return both.groupBy("query_id").agg(F.min(F.when(F.col("ok"), F.col("band"))).alias("done"), last.alias("last")).select(
        "query_id", F.coalesce("done", "last").alias("round"), F.col("done").isNotNull().alias("proven")
    )


def match_scan(base: DataFrame, queries: list[Query], k: int = 1, beta: float = 0.2, widths: list[float] = (0.0078125, 0.03125, 0.125, 0.5, 1.0)) -> DataFrame:
    """match in one plan without an index: all distances first, then the same stopping rule over all widths."""
    stepped = per_band(with_distances(base, queries, {q.query_id: list(widths) for q in queries}), beta)
    stepped = Scratch(base.sparkSession, "scan").save(stepped.select("query_id", "image_id", "shape_id", "copy_id", "h", "steps"))
    stop = decide(stepped, k)
    own = F.get(F.filter("steps", lambda s: s["band"] == F.col("round")), 0)
    found = stepped.join(F.broadcast(stop), "query_id").where(own["is_candidate"])
    top = first_k(per_shape(found), k).join(F.broadcast(stop), "query_id")
    return top.select("query_id", "place", "image_id", "shape_id", "copy_id", "h", "round", "proven")


def shape_similar(base: DataFrame, queries: list[Query], tau: float) -> DataFrame:
    """query_id, image_id, shape_id, copy_id, h of every shape whose best copy averages at most tau."""
    return per_shape(brute_force(base, queries).where(F.col("h") <= tau + SLACK))


def shape_similar_by_band(base: DataFrame, queries: list[Query], tau: float, beta: float = 0.2, index: Index | None = None) -> DataFrame:
    """The same through one ring: a copy that averages at most tau has at most beta of its vertices beyond tau / beta.

    Only copies that the envelope of that width covers so far, and whose bound allows tau, are scored.
    """
    if beta <= 0:
        return shape_similar(base, queries, tau)
    index, eps = index or build_index(base), tau / beta
    near = covered(ring_hits(index, queries, {q.query_id: -1.0 for q in queries}, {q.query_id: eps for q in queries}))
    bound = (F.col("sum_d") + (F.col("n_vertices") - F.col("cnt")) * eps) / F.col("n_vertices")
    return per_shape(score(base, near.where(_is_candidate(beta) & (bound <= tau + 1e-9)), queries).where(F.col("h") <= tau + SLACK))


def shape_similar_by_rows(base: DataFrame, queries: list[Query], tau: float, beta: float = 0.2) -> DataFrame:
    """The same in one pass over the copies, without an index or a shuffle of vertices: for query sets whose rings hold much of the base.

    A copy is scored where at least 1 - beta of its vertices lie in grid cells that the envelope of width tau / beta touches.
    """
    if beta <= 0 or not queries:
        return shape_similar(base, queries, tau)
    masks = [_ring_mask(q, -1.0, tau / beta) for q in queries]
    low = np.min([m[:2] for m in masks], axis=0)
    high = np.max([(m[0] + m[2].shape[0], m[1] + m[2].shape[1]) for m in masks], axis=0)
    wide, tall = (high - low).tolist()
    cells = []
    for x0, y0, mask in masks:
        gx, gy = np.nonzero(mask)
        cells.append((gx + x0 - low[0]) * tall + gy + y0 - low[1])
    told = [(q.query_id, np.array(q.segments, float), c) for q, c in zip(queries, cells)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        touched = np.zeros((len(told), wide * tall + 1), bool)  # the last cell is what no envelope touches
        for k, (_, _, c) in enumerate(told):
            touched[k, c] = True
        for b in batches:
            xy, off = kernel.points(b.column(3))
            at = np.clip(np.floor(xy * GRID), -EDGE * GRID, EDGE * GRID - 1).astype(np.int64) - low
            cell = np.where(((at >= 0) & (at < [wide, tall])).all(1), at[:, 0] * tall + at[:, 1], wide * tall)
            size = np.diff(off)
            for k, (q, segments, _) in enumerate(told):
                inside = np.concatenate([[0], np.cumsum(touched[k][cell])])
                rows = np.flatnonzero(inside[off[1:]] - inside[off[:-1]] >= size * (1 - beta) - 1e-9)
                own, ends = kernel.runs(off[rows], size[rows])
                h = kernel.row_means(kernel.to_sets(xy[own], segments, np.zeros(1, np.int64))[:, 0], ends)
                near = h <= tau + SLACK
                pick = pa.array(rows[near])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(pick), q)), *(b.column(c).take(pick) for c in range(3)), pa.array(h[near])], ["query_id", *KEYS, "h"])

    scored = base.where("n_vertices > 0").select(*KEYS, "pts").mapInArrow(run, f"query_id long, {_kinds(base, *KEYS)}, h double")
    return per_shape(scored)


def shape_similar_of(shapes: DataFrame, queries: list[Query], tau: float, alpha: float = 0.1) -> DataFrame:
    """query_id, image_id, shape_id, h of shape_similar over the base that normalise makes of shapes (a row a shape id), without writing that base.

    Copies are posed and scored where their shape is read, and only the best one leaves the task: nothing is shuffled.
    """
    ids, segments, first, _ = _packed(queries)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            xy, off = kernel.points(b.column(2))
            row, start, end, places, ends = copies_of(xy, off, alpha)
            best = np.full((b.num_rows, len(ids)), np.inf)
            for i, j in kernel.row_blocks(ends, max(1, kernel.BLOCK // len(ids))):
                own = ends[i : j + 1] - ends[i]
                pts = posed(xy, start[i:j], end[i:j], places[ends[i] : ends[j]], own)
                h = kernel.row_means(kernel.to_sets(pts, segments, first), own)
                live, lead = np.unique(row[i:j], return_index=True)
                best[live] = np.minimum(best[live], np.minimum.reduceat(h, lead))
            for k, q in enumerate(ids):
                pick = np.flatnonzero(best[:, k] <= tau + SLACK)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(pick), q)), *(b.column(c).take(pa.array(pick)) for c in range(2)), pa.array(best[pick, k])], ["query_id", "image_id", "shape_id", "h"])

    source = shapes.where("n_vertices >= 2").select("image_id", "shape_id", "pts")
    return (source if queries else source.limit(0)).mapInArrow(run, f"query_id long, {_kinds(shapes, 'image_id', 'shape_id')}, h double")


# -- range search by triangles ----------------------------------------------------------------


def ring_triangles(q: Query, inner: float, outer: float, join: str = "cap") -> list[tuple]:
    """Triangles that cover the ring between two envelopes of a query.

    Every edge has a strip on either side from inner to outer.  What lies beyond an edge's ends is covered by
    join: 'cap', squares of the outer width; 'mitre', strips drawn out to where neighbours' outer lines
    meet (squares where they meet beyond twice the width, and at ends); 'round', fans of CAP_PARTS triangles around the vertex.
    """
    out, segments = [], q.segments
    ends = [(segments[i - 1] if i or (q.closed and len(q.pts) > 2) else None, s, segments[(i + 1) % len(segments)] if i + 1 < len(segments) or (q.closed and len(q.pts) > 2) else None) for i, s in enumerate(segments)]
    for before, (ax, ay, bx, by), after in ends:
        size = math.hypot(bx - ax, by - ay) or 1.0
        ux, uy = (bx - ax) / size, (by - ay) / size
        back = _reach(before, (ax, ay, bx, by), outer, join)
        ahead = _reach((bx, by, ax, ay), after and (after[2], after[3], after[0], after[1]), outer, join) if after else (outer if join != "round" else 0.0)
        cx, cy, dx, dy = ax - ux * back, ay - uy * back, bx + ux * ahead, by + uy * ahead
        for s in (1, -1):
            nx, ny = -uy * s, ux * s
            p = [(ax + nx * inner, ay + ny * inner), (bx + nx * inner, by + ny * inner), (bx + nx * outer, by + ny * outer), (ax + nx * outer, ay + ny * outer)]
            out += [(*p[0], *p[1], *p[2]), (*p[0], *p[2], *p[3])]
            for (ex, ey), (fx, fy), far in (((cx, cy), (ax, ay), back), ((dx, dy), (bx, by), ahead)):
                if far > 0:
                    c = [(ex, ey), (fx, fy), (fx + nx * outer, fy + ny * outer), (ex + nx * outer, ey + ny * outer)]
                    out += [(*c[0], *c[1], *c[2]), (*c[0], *c[2], *c[3])]
        if join == "round":
            out += _fan(ax, ay, outer) + _fan(bx, by, outer)
    return out


CAP_PARTS = 16


def _fan(x: float, y: float, radius: float) -> list[tuple]:
    """Triangles around a point that together cover its disc."""
    r = radius / math.cos(math.pi / CAP_PARTS)
    rim = [(x + r * math.cos(2 * math.pi * i / CAP_PARTS), y + r * math.sin(2 * math.pi * i / CAP_PARTS)) for i in range(CAP_PARTS + 1)]
    return [(x, y, *a, *b) for a, b in zip(rim[:-1], rim[1:])]


def _reach(before: tuple | None, own: tuple, outer: float, join: str) -> float:
    """How far a strip is drawn out past its start."""
    if join == "round":
        return 0.0
    if join == "cap" or before is None:
        return outer
    ax, ay, bx, by = before
    cx, cy, dx, dy = own
    u, v = math.atan2(by - ay, bx - ax), math.atan2(dy - cy, dx - cx)
    turn = abs((v - u + math.pi) % (2 * math.pi) - math.pi)
    far = outer * math.tan(turn / 2) if turn < math.pi - 1e-9 else math.inf
    return min(max(far, 0.0), 2 * outer)


def triangle_cells(triangles: list[tuple], grid: int = GRID) -> list[tuple[int, int, int]]:
    """(triangle, gx, gy) of every cell a triangle's box touches."""
    out = []
    for i, t in enumerate(triangles):
        xs, ys = t[0::2], t[1::2]
        for gx in range(math.floor(min(xs) * grid), math.floor(max(xs) * grid) + 1):
            for gy in range(math.floor(min(ys) * grid), math.floor(max(ys) * grid) + 1):
                out.append((i, gx, gy))
    return out


def triangle_report(vertices: DataFrame, triangles: list[tuple], grid: int = GRID) -> DataFrame:
    """Vertices inside any triangle, each once: cell equi-join, then three sign tests."""
    spark = vertices.sparkSession
    t = spark.createDataFrame([(i, *map(float, x)) for i, x in enumerate(triangles)], "t int, ax double, ay double, bx double, by double, cx double, cy double")
    cells = spark.createDataFrame(triangle_cells(triangles, grid), "t int, gx int, gy int").join(F.broadcast(t), "t")
    near = vertices.join(F.broadcast(cells), ["gx", "gy"])
    s = [g.cross(F.col(f"{p}x"), F.col(f"{p}y"), F.col(f"{r}x"), F.col(f"{r}y"), F.col("x"), F.col("y")) for p, r in ("ab", "bc", "ca")]
    inside = ((s[0] >= -1e-12) & (s[1] >= -1e-12) & (s[2] >= -1e-12)) | ((s[0] <= 1e-12) & (s[1] <= 1e-12) & (s[2] <= 1e-12))
    return near.where(inside).select(*vertices.columns).dropDuplicates(["shape_id", "copy_id", "vid"])


def triangle_count(vertices: DataFrame, triangles: list[tuple], grid: int = GRID) -> DataFrame:
    return triangle_report(vertices, triangles, grid).agg(F.count(F.lit(1)).alias("n"))


def envelope_members(vertices: DataFrame, q: Query, eps: float) -> DataFrame:
    """Vertices within eps of the query: one generated expression over its constant edges."""
    d = g.nearest_literal(F.col("x"), F.col("y"), q.segments)
    return vertices.where(d <= eps + SLACK)


def sweep(shapes: DataFrame, queries: list[Query], alphas: list[float], betas: list[float], cap: float = 1.0) -> DataFrame:
    """alpha, beta, query_id, shape_id, h, round, proven over a grid of both."""
    out = None
    for a in alphas:
        base = Scratch(shapes.sparkSession, "sweep").save(normalise(shapes, a))
        index = build_index(base)
        for b in betas:
            one = best_match(base, queries, beta=b, cap=cap, growth=4.0, index=index).select(F.lit(a).alias("alpha"), F.lit(b).alias("beta"), "query_id", "shape_id", "h", "round", "proven")
            out = one if out is None else out.unionByName(one)
    return out
