"""Accuracy and cost measures over result tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def retrieval_scores(answers: DataFrame, truth: DataFrame, k: int | None = None) -> DataFrame:
    """asked, precision, recall, f1, mrr.  answers: query_id, item_id, place; truth: query_id, item_id."""
    got = answers if k is None else answers.where(F.col("place") <= k)
    good = truth.select("query_id", "item_id").distinct().withColumn("good", F.lit(1))
    hit = got.join(good, ["query_id", "item_id"], "left")
    per = hit.groupBy("query_id").agg(F.count(F.lit(1)).alias("returned"), F.coalesce(F.sum("good"), F.lit(0)).alias("right"), F.min(F.when(F.col("good") == 1, F.col("place"))).alias("first"))
    wanted = good.groupBy("query_id").agg(F.count(F.lit(1)).alias("wanted"))
    both = wanted.join(per, "query_id", "left").fillna(0, ["returned", "right"])
    total = both.agg(
        F.count(F.lit(1)).alias("asked"), F.avg(F.col("right") / F.nullif(F.col("returned"), F.lit(0))).alias("precision"),
        F.avg(F.col("right") / F.col("wanted")).alias("recall"), F.avg(F.coalesce(1 / F.col("first"), F.lit(0.0))).alias("mrr"),
    )
    f1 = 2 * F.col("precision") * F.col("recall") / F.nullif(F.col("precision") + F.col("recall"), F.lit(0.0))
    return total.select("asked", "precision", "recall", F.coalesce(f1, F.lit(0.0)).alias("f1"), "mrr")


def rank_of(scored: DataFrame, wanted: DataFrame) -> DataFrame:
    """query_id, item_id, rank: the place of wanted items in scored (query_id, item_id, h), by counting what is nearer."""
    mine = wanted.join(scored, ["query_id", "item_id"]).select("query_id", F.col("item_id").alias("w_id"), F.col("h").alias("w_h"))
    near = scored.join(F.broadcast(mine), "query_id").where((F.col("h") < F.col("w_h")) | ((F.col("h") == F.col("w_h")) & (F.col("item_id") <= F.col("w_id"))))
    return near.groupBy("query_id", F.col("w_id").alias("item_id")).agg(F.count(F.lit(1)).alias("rank"))


def growth_exponent(points: list[tuple[float, float]]) -> float:
    """Slope of log y over log x by least squares."""
    import math

    xs, ys = zip(*((math.log(x), math.log(y)) for x, y in points if x > 0 and y > 0))
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys)) / sum((x - mx) ** 2 for x in xs)
