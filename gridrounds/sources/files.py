"""Edge lists from text, CSV, JSON lines and ORC, and sinks for them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "src long, dst long, w long"


def edge_list(spark: SparkSession, path: str, separator: str = r"\s+", comment: str = "#") -> DataFrame:
    """Lines of "src dst [w]"; comment lines and lines without two numbers are left out, a missing weight counts as 1."""
    parts = F.split(F.trim("value"), separator)
    rows = spark.read.text(path).filter(~F.col("value").startswith(comment)).select(F.try_element_at(parts, F.lit(1)).try_cast("long").alias("src"), F.try_element_at(parts, F.lit(2)).try_cast("long").alias("dst"), F.coalesce(F.try_element_at(parts, F.lit(3)).try_cast("long"), F.lit(1).cast("long")).alias("w"))
    return rows.filter("src is not null and dst is not null")


def read_edges(spark: SparkSession, path: str, kind: str) -> DataFrame:
    """Edges from a stored format: text, csv, json, orc or parquet."""
    if kind == "text":
        return edge_list(spark, path)
    reader = spark.read.schema(SCHEMA)
    return reader.option("header", True).csv(path) if kind == "csv" else getattr(reader, kind)(path)


def write_edges(edges: DataFrame, path: str, kind: str) -> None:
    if kind == "text":
        edges.select(F.concat_ws("\t", "src", "dst", "w").alias("value")).write.text(path)
    elif kind == "csv":
        edges.write.option("header", True).csv(path)
    else:
        getattr(edges.write, kind)(path)
