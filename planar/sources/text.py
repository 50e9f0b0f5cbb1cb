"""Points from delimited text with a declared schema, and geometries as WKT text."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from planar.frame import SpatialFrame
from planar.functions import geometry as g


def read_csv_points(spark: SparkSession, path: str, schema: str = "id long, x double, y double", header: bool = False) -> SpatialFrame:
    """Lines with an id and two coordinates; the schema is given, not guessed. Broken lines give null boxes."""
    return SpatialFrame.of(spark.read.schema(schema).option("header", header).csv(path), "point")


def read_wkt(spark: SparkSession, path: str, kind: str, schema: str = "id long, wkt string", sep: str = "\t") -> SpatialFrame:
    rows = spark.read.schema(schema).option("sep", sep).csv(path)
    return SpatialFrame.of(rows.withColumn("geometry", g.from_wkt(F.col("wkt"), kind)), kind, F.col("geometry"))


def write_wkt(frame: SpatialFrame, path: str, sep: str = "\t") -> None:
    """id and the box of each record as WKT."""
    frame.df.select(*frame.ids, g.to_wkt(F.col("mbr"), "box").alias("wkt")).write.mode("overwrite").option("sep", sep).csv(path)
