"""Polylines from event streams, run to the end of what is there (availableNow)."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from contour.scratch import Scratch
from contour.sources import adapters as a


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a stream with a watermark on ts (cast from a zoneless timestamp)."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    folder, name = path.rsplit("/", 1)
    rows = spark.readStream.schema(schema).option("pathGlobFilter", name).option("maxFilesPerTrigger", 1).parquet(folder)
    return rows.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 day")


def _run(stream: DataFrame, mode: str = "append") -> DataFrame:
    """The finished stream's rows, through a parquet sink in the shared folder."""
    spark = stream.sparkSession
    at = f"{Scratch(spark, 'stream').root}-{uuid.uuid4().hex}"
    out, parts = f"{at}/out", []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/{number}")
        parts.append(f"{out}/{number}")

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).foreachBatch(keep).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(*parts) if parts else spark.createDataFrame([], stream.schema)


def daily_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """day, event_type, n, total per tumbling day; complete mode, so late days are not held back."""
    e = event_stream(spark, sf_dir)
    counted = e.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return _run(counted, "complete").select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n", "total")


def session_polylines(spark: SparkSession, sf_dir: str, gap: str = "6 hours") -> DataFrame:
    """user_id, start, n: event sessions as finished polylines' sizes."""
    e = event_stream(spark, sf_dir)
    found = e.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    done = _run(found, "complete")
    return done.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("started"), "n")


def match_stream(spark: SparkSession, sf_dir: str, on_batch) -> None:
    """Every batch's finished shapes to on_batch(shapes, number): stream-static matching by foreachBatch."""
    def run(batch: DataFrame, number: int) -> None:
        points = a.event_points(batch)
        on_batch(a.from_vertices(points.withColumn("vid", F.col("x"))), number)

    q = event_stream(spark, sf_dir).writeStream.option("checkpointLocation", f"{Scratch(spark, 'match').root}/state").trigger(availableNow=True).foreachBatch(run).start()
    q.awaitTermination()


def sliding_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """started, n of overlapping windows of two days, one a day."""
    e = event_stream(spark, sf_dir)
    counted = e.groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return _run(counted, "complete").select(F.date_format("w.start", "yyyy-MM-dd").alias("started"), "n")


CONSTANT = "event_type string, seen long, c double"


def adapted_constants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_type, seen, c: the running mean of value times k, kept a key in state across batches, as the selectivity
    constant is kept of significant vertices times result size."""

    def adapt(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen, c = state.get if state.exists else (0, 0.0)
        for frame in frames:
            n = len(frame)
            c = (c * seen + float(frame.term.sum())) / (seen + n)
            seen += n
        state.update((seen, c))
        yield pd.DataFrame({"event_type": [key[0]], "seen": [seen], "c": [c]})

    e = event_stream(spark, sf_dir).select("event_type", (F.col("value") * F.from_json("props", "k int")["k"]).alias("term")).where("term IS NOT NULL")
    out = e.groupBy("event_type").applyInPandasWithState(adapt, CONSTANT, "seen long, c double", "update", GroupStateTimeout.NoTimeout)
    rows = _run(out, "update")
    return rows.groupBy("event_type").agg(F.max("seen").alias("seen"), F.round(F.max_by("c", "seen"), 4).alias("c"))
