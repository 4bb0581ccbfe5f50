"""Distances of many points to many segments at once, in numpy over Arrow columns.

Interpreted lambdas over arrays cost a virtual call a vertex and edge; these kernels cost a few
passes over flat arrays a batch.  BLOCK bounds the elements of a temporary.  Distances take the
steps of the SQL twins (the foot on the segment first), for shapes at distance 0 are told apart by rounding.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

BLOCK = 1 << 20


def points(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(x y of all points, offsets of the rows) of a list<struct<x, y>> column; a null row is empty."""
    flat = col.flatten()
    size = np.asarray(col.value_lengths().fill_null(0), np.int64)
    xy = np.empty((len(flat), 2))
    for k, name in enumerate("xy"):
        xy[:, k] = flat.field(name).to_numpy(zero_copy_only=False)
    return xy, np.concatenate([[0], np.cumsum(size)])


def ring_edges(xy: np.ndarray, off: np.ndarray, closed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(ax ay bx by of every edge, offsets): consecutive points, last to first where closed, a lone point as an edge of length 0."""
    size = np.diff(off)
    extra = (closed & (size > 2)) | (size == 1)
    count = np.where(size == 0, 0, size - 1 + extra)
    ends = np.concatenate([[0], np.cumsum(count)])
    row = np.repeat(np.arange(len(size)), count)
    a = np.arange(ends[-1]) - ends[row] + off[row]
    b = np.where(a + 1 < off[row + 1], a + 1, off[row])
    return np.hstack([xy[a], xy[b]]), ends


def to_segments(xy: np.ndarray, segments: np.ndarray) -> np.ndarray:
    """Distance of every point to every segment: points x segments."""
    ax, ay, bx, by = segments.T
    dx, dy = bx - ax, by - ay
    length = dx * dx + dy * dy
    px, py = xy[:, :1], xy[:, 1:]
    wx, wy = px - ax, py - ay
    t = (wx * dx + wy * dy) / np.where(length > 0, length, 1.0)
    np.clip(t, 0.0, 1.0, out=t)
    np.multiply(t, dx, out=wx)
    wx += ax
    np.subtract(px, wx, out=wx)
    np.multiply(t, dy, out=wy)
    wy += ay
    np.subtract(py, wy, out=wy)
    wx *= wx
    wy *= wy
    wx += wy
    return np.sqrt(wx, out=wx)


def to_sets(xy: np.ndarray, segments: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Distance of every point to the nearest segment of each set: points x sets; starts are the sets' first segments."""
    out = np.empty((len(xy), len(starts)))
    step = max(1, BLOCK // max(len(segments), 1))
    for i in range(0, len(xy), step):
        out[i : i + step] = np.minimum.reduceat(to_segments(xy[i : i + step], segments), starts, axis=1)
    return out


def to_own(xy: np.ndarray, off: np.ndarray, segments: np.ndarray, seg_first: np.ndarray, seg_count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(distance, edge number) of every point to the nearest segment of its row's own run of segments; the smallest number on ties, nan without segments."""
    out, who = np.full(len(xy), np.nan), np.zeros(len(xy), np.int64)
    per = np.diff(off)
    cost = np.concatenate([[0], np.cumsum(per * seg_count)])
    i = 0
    while i < len(per):
        j = max(i + 1, int(np.searchsorted(cost, cost[i] + BLOCK, "right")) - 1)
        row = np.repeat(np.arange(i, j), per[i:j])
        live = seg_count[row] > 0
        row, at = row[live], np.arange(off[i], off[j])[live]
        k = seg_count[row]
        first = np.concatenate([[0], np.cumsum(k)])
        if len(k):
            p = np.repeat(at, k)
            s = np.arange(first[-1]) - np.repeat(first[:-1] - seg_first[row], k)
            (ax, ay, bx, by), (px, py) = segments[s].T, xy[p].T
            dx, dy = bx - ax, by - ay
            length = dx * dx + dy * dy
            t = np.clip(((px - ax) * dx + (py - ay) * dy) / np.where(length > 0, length, 1.0), 0.0, 1.0)
            ux, uy = px - (ax + t * dx), py - (ay + t * dy)
            d = np.sqrt(ux * ux + uy * uy)
            best = np.minimum.reduceat(d, first[:-1])
            hit = np.flatnonzero(d == np.repeat(best, k))
            _, lead = np.unique(np.searchsorted(first, hit, "right") - 1, return_index=True)
            out[at] = best
            who[at] = hit[lead] - first[:-1]
        i = j
    return out, who


def runs(first: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places, offsets): first, first + 1, ... count of them, for one row after another."""
    off = np.concatenate([[0], np.cumsum(count)])
    return np.arange(off[-1]) - np.repeat(off[:-1] - first, count), off


def row_blocks(off: np.ndarray, most: int) -> list[tuple[int, int]]:
    """Row ranges of at most that many points each; a longer row stands alone."""
    out, i, n = [], 0, len(off) - 1
    while i < n:
        j = min(n, max(i + 1, int(np.searchsorted(off, off[i] + most, "right")) - 1))
        out.append((i, j))
        i = j
    return out


def row_means(values: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Mean of each row's values; nan for a row without any."""
    size = np.diff(off)
    out = np.full((len(size), *values.shape[1:]), np.nan)
    live = size > 0
    if live.any():
        shape = (-1, *[1] * (values.ndim - 1))
        out[live] = np.add.reduceat(values, off[:-1][live]) / size[live].reshape(shape)
    return out


def lists(values: np.ndarray, off: np.ndarray) -> pa.ListArray:
    """list<double> rows from flat values and offsets."""
    return pa.ListArray.from_arrays(pa.array(off, pa.int32()), pa.array(values, pa.float64()))
