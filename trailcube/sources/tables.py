"""Readers and writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; times without zone are read as UTC and become instants, which watermarks
    ask for."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    for f in df.schema:
        if isinstance(f.dataType, T.TimestampNTZType):
            df = df.withColumn(f.name, F.convert_timezone(F.lit("UTC"), F.current_timezone(), F.col(f.name)).cast("timestamp"))
    return df


def read_external(spark: SparkSession, path: str, schema: str, fmt: str = "csv") -> DataFrame:
    """Nodes, arcs or trips of others, as CSV (with a header), JSON lines, ORC or Parquet, under a fixed schema."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)


def write_geojson(lines: DataFrame, path: str) -> None:
    """Line features, one JSON text a row: lines(id, points: array<struct<x, y>>) ordered along the line."""
    coords = F.transform("points", lambda p: F.array(p["x"], p["y"]))
    feature = F.struct(F.lit("Feature").alias("type"), F.struct(F.col("id")).alias("properties"), F.struct(F.lit("LineString").alias("type"), coords.alias("coordinates")).alias("geometry"))
    lines.select(F.to_json(feature).alias("value")).write.mode("overwrite").text(path)
