"""Readers and writers: parquet tables, csv and json fixes, models."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from roadmatch import schema
from roadmatch.schema import validate_schema


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_fixes(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Fixes from parquet, csv (with a header) or json lines, under the declared schema."""
    reader = spark.read.schema(schema.FIXES)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def write_fixes(fixes: DataFrame, path: str, fmt: str = "parquet", buckets: int = 0) -> str:
    """Fixes to files; with buckets, in folders by trip_id modulo their number."""
    df = validate_schema(fixes, schema.FIXES)
    writer = df.selectExpr("*", f"pmod(trip_id, {buckets}) AS trip_bucket").write.partitionBy("trip_bucket") if buckets else df.write
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).mode("overwrite").save(path)
    return path


def save_model(segments: DataFrame, weights: DataFrame, path: str) -> str:
    """The learned pieces and their weights."""
    validate_schema(weights, schema.WEIGHTS).write.mode("overwrite").parquet(f"{path}/weights")
    segments.join(weights.select("seg_id"), "seg_id", "left_semi").write.mode("overwrite").parquet(f"{path}/segments")
    return path


def load_model(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    return spark.read.schema(schema.SEGMENTS).parquet(f"{path}/segments"), spark.read.schema(schema.WEIGHTS).parquet(f"{path}/weights")
