"""Selectivity: how many shapes are similar to a query falls as c over its significant vertices."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contour.operators.envelope import Query


def significant(q: Query) -> float:
    """Significant vertices of a query on the driver."""
    p, n = q.pts, len(q.pts)
    ring = q.closed and n > 2
    out = 0.0
    for i in range(n):
        sides = []
        for j in (i - 1, i + 1):
            sides.append(p[j % n] if ring or 0 <= j < n else None)
        sizes = [math.dist(p[i], s) if s else 0.0 for s in sides]
        angle = 0.0
        if all(sides) and all(sizes):
            dot = sum((s0 - c) * (s1 - c) for s0, s1, c in zip(sides[0], sides[1], p[i]))
            angle = math.acos(max(-1.0, min(1.0, dot / (sizes[0] * sizes[1]))))
        out += (math.pi - angle) * angle * 4 / math.pi**2 + sum(sizes) / 2
    return out / 2


@dataclass
class Selectivity:
    """The running constant c: the mean of result size times significant vertices, or a fading mean.

    Before anything is observed the whole set stands for c, which already orders queries by their vertices.
    """

    db_size: int
    fade: float | None = None
    c: float = 0.0
    seen: int = 0
    log: list = field(default_factory=list)

    def estimate(self, vs: float) -> float:
        return min((self.c if self.seen else float(self.db_size)) / vs, float(self.db_size) or math.inf) if vs else float(self.db_size)

    def update(self, vs: float, observed: int) -> None:
        self.log.append((vs, observed, self.estimate(vs)))
        self.seen += 1
        now = vs * observed
        share = 1 / self.seen if self.fade is None or self.seen == 1 else self.fade
        self.c += (now - self.c) * share


def fit(sizes: DataFrame) -> DataFrame:
    """c and the mean absolute residual of size = c / vs over rows of vs, size."""
    c = sizes.agg(F.avg(F.col("vs") * F.col("size")).alias("c"))
    with_c = sizes.withColumn("c", c.scalar())
    return with_c.agg(F.round(F.first("c"), 6).alias("c"), F.round(F.avg(F.abs(F.col("size") - F.col("c") / F.col("vs"))), 6).alias("residual"), F.count(F.lit(1)).alias("queries"))


def q_error(estimated: float, observed: float) -> float:
    a, b = max(estimated, 1.0), max(observed, 1.0)
    return max(a / b, b / a)
