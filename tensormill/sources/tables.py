"""Reading tables and coordinate text files; writing coordinates."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FORMATS = ("parquet", "orc", "csv", "json", "text")


def read_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_any(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options: str) -> DataFrame:
    if kind not in FORMATS:
        raise ValueError(f"unknown format {kind}")
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def read_coordinates(spark: SparkSession, path: str, order: int) -> DataFrame:
    """Lines ``i j k ... value`` with indices from 1, by Spark's text reader from any store; lines with # are left out."""
    parts = F.split(F.trim("value"), r"\s+")
    lines = spark.read.text(path).filter(~F.col("value").startswith("#") & (F.trim("value") != ""))
    return lines.select(*((F.get(parts, F.lit(k)).cast("int") - 1).alias(f"i{k}") for k in range(order)), F.get(parts, F.lit(order)).cast("double").alias("y"))


def write_coordinates(tensor: DataFrame, path: str, order: int) -> None:
    tensor.select(F.concat_ws(" ", *((F.col(f"i{k}") + 1).cast("string") for k in range(order)), F.col("y").cast("string")).alias("value")).write.text(path)


def hashed_coordinates(spark: SparkSession, shape: list[int], rows: int) -> DataFrame:
    """(i0, ..., y): cells of a tensor of given shape by an integer hash that any engine can compute; repeated cells are collapsed."""
    coords = [F.pmod(F.pmod(F.col("id") * (7919 + 2 * k) + k * 104729, F.lit(1000003)), F.lit(n)).cast("int").alias(f"i{k}") for k, n in enumerate(shape)]
    return spark.range(rows).select(*coords, (1.0 + F.pmod(F.col("id"), F.lit(5))).alias("y")).groupBy(*(f"i{k}" for k in range(len(shape)))).agg(F.avg("y").alias("y"))
