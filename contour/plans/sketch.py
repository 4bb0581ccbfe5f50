"""From a drawn sketch to a query: simple polylines, their relations, and retrieval with fallback."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from contour.operators import hashing, topology
from contour.operators.envelope import Query, read_queries
from contour.operators.normalise import split_simple
from contour.plans.algebra import Node, Related, Similar
from contour.sources.adapters import SHAPES


@dataclass
class Sketch:
    """The simple polylines of a sketch as shapes of image 0, numbered from 1."""

    shapes: DataFrame
    queries: dict[str, Query]

    def as_tree(self) -> Node:
        """All parts similar, and every relation between them."""
        found = topology.relate(self.shapes).collect()  # a sketch's parts
        nodes: list[Node] = [Similar(name) for name in sorted(self.queries)]
        nodes += [Related(r["label"], f"s{r['src']}", f"s{r['dst']}") for r in sorted(found, key=lambda r: (r["src"], r["dst"])) if r["label"] == "contain" or r["src"] < r["dst"]]
        tree = nodes[0]
        for n in nodes[1:]:
            tree = tree & n
        return tree


def from_sketch(spark: SparkSession, polylines: list[tuple[list[tuple[float, float]], bool]], select: list[int] | None = None) -> Sketch:
    """A sketch from (points, closed) polylines; self-crossing ones are split.  select keeps parts by number."""
    parts = [p for pts, closed in polylines for p in split_simple(np.array(pts, float), closed)]
    rows = [(0, i, closed, len(p), [tuple(map(float, q)) for q in p]) for i, (p, closed) in enumerate(parts, 1) if len(p) > 1 and (select is None or i in select)]
    shapes = spark.createDataFrame(rows, SHAPES)
    return Sketch(shapes, {f"s{q.query_id}": q for q in read_queries(shapes)})


def retrieve(sketch: Sketch, base: DataFrame, hashed: DataFrame, family: hashing.Family, k: int = 3, cap: float | None = None) -> DataFrame:
    """The k best shapes of each part, by envelope where proven and else by hashing."""
    return hashing.cascade(base, hashed, list(sketch.queries.values()), family, k, cap=cap)
