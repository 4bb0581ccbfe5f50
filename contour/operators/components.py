"""Connected components of an edge table, without collecting nodes or edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from contour.scratch import Scratch


def connected_components(edges: DataFrame, src: str = "src", dst: str = "dst", scratch: Scratch | None = None, most_rounds: int = 60) -> DataFrame:
    """node, component: the smallest node each node is linked to, directly or not.

    Only nodes that have an edge are returned.  Each round takes the smallest label among a
    node's neighbours and then the label's own label, so long chains need few rounds; labels
    are written to the shared folder after each round.
    """
    scratch = scratch or Scratch(edges.sparkSession, "components")
    one = edges.select(F.col(src).alias("a"), F.col(dst).alias("b")).where(F.col("a").isNotNull() & F.col("b").isNotNull() & (F.col("a") != F.col("b")))
    both = scratch.save(one.unionByName(one.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    labels = scratch.save(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("component")))
    held = labels
    for _ in range(most_rounds):
        seen = labels.withColumnRenamed("node", "b")
        near = both.join(seen, "b").groupBy(F.col("a").alias("node")).agg(F.min("component").alias("near"))
        hooked = labels.join(near, "node").select("node", "component", F.least("component", "near").alias("low"))
        roots = labels.select(F.col("node").alias("low"), F.col("component").alias("jump"))
        nxt = scratch.save(
            hooked.join(roots, "low", "left").select("node", F.least("low", F.coalesce("jump", "low")).alias("component"), (F.least("low", F.coalesce("jump", "low")) != F.col("component")).alias("moved"))
        )
        changed = nxt.where("moved").limit(1).count()
        scratch.drop(held)
        labels, held = nxt.select("node", "component"), nxt
        if not changed:
            return labels
    raise RuntimeError(f"components did not settle in {most_rounds} rounds")
