"""Reading and writing shapes: parquet, orc, json, and a text form for geometry."""

from __future__ import annotations

import re
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from contour.sources.adapters import SHAPES


def to_wkt(pts: Column, closed: Column) -> Column:
    """POLYGON ((x y, ...)) with the first point again, or LINESTRING (x y, ...)."""
    pair = lambda p: F.concat_ws(" ", p["x"].cast("string"), p["y"].cast("string"))
    line = F.array_join(F.transform(pts, pair), ", ")
    ring = F.array_join(F.transform(F.concat(pts, F.slice(pts, 1, 1)), pair), ", ")
    return F.when(closed, F.concat(F.lit("POLYGON (("), ring, F.lit("))"))).otherwise(F.concat(F.lit("LINESTRING ("), line, F.lit(")")))


def from_wkt(text: Column) -> Column:
    """struct<closed, pts> of such a text; null where it is neither form."""
    closed = text.startswith("POLYGON")
    inner = F.regexp_extract(text, r"^(?:POLYGON \(\(|LINESTRING \()([^()]*)\)", 1)
    pts = F.transform(F.split(inner, r",\s*"), lambda s: F.struct(F.split(s, " ")[0].try_cast("double").alias("x"), F.split(s, " ")[1].try_cast("double").alias("y")))
    return F.when(inner != "", F.struct(closed.alias("closed"), F.when(closed, F.slice(pts, F.lit(1), F.size(pts) - 1)).otherwise(pts).alias("pts")))


def read_shapes(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Shapes from parquet, orc or json in the fixed schema, or from wkt: lines of image_id, shape_id and geometry, tab-separated."""
    if fmt != "wkt":
        return spark.read.schema(SHAPES).format(fmt).load(path)
    raw = spark.read.option("sep", "\t").schema("image_id long, shape_id long, wkt string").csv(path)
    rows = raw.withColumn("g", from_wkt(F.col("wkt"))).where("g IS NOT NULL")
    return rows.select("image_id", "shape_id", F.col("g.closed").alias("closed"), F.size("g.pts").alias("n_vertices"), F.col("g.pts").alias("pts"))


def write_shapes(shapes: DataFrame, path: str, fmt: str = "parquet", *partition_by: str) -> None:
    if fmt == "wkt":
        shapes.select("image_id", "shape_id", to_wkt(F.col("pts"), F.col("closed")).alias("wkt")).write.mode("overwrite").option("sep", "\t").option("quote", "").csv(path)
        return
    writer = shapes.write.mode("overwrite").format(fmt)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


class _Chunk(InputPartition):
    def __init__(self, lines: list[str]):
        self.lines = lines


class WktReader(DataSourceReader):
    """Shapes given inline as options: ``data`` holds lines of image_id, shape_id, geometry."""

    def __init__(self, options: dict):
        self.lines = [x for x in options.get("data", "").split("\n") if x.strip()]
        self.parts = max(1, int(options.get("parts", "1")))

    def partitions(self) -> list[_Chunk]:
        return [_Chunk(self.lines[i :: self.parts]) for i in range(self.parts)]

    def read(self, partition: _Chunk) -> Iterator[tuple]:
        for line in partition.lines:
            image, shape, wkt = line.split("\t")
            closed = wkt.startswith("POLYGON")
            pts = [tuple(map(float, p.split())) for p in re.sub(r"^[A-Z]+ \(+|\)+$", "", wkt).split(",")]
            pts = pts[:-1] if closed else pts
            yield int(image), int(shape), closed, len(pts), pts


class WktSource(DataSource):
    """``spark.dataSource.register(WktSource)``, then ``spark.read.format("contour_wkt")``: small hand-written shape sets."""

    @classmethod
    def name(cls) -> str:
        return "contour_wkt"

    def schema(self):
        return SHAPES

    def reader(self, schema) -> WktReader:
        return WktReader(self.options)
