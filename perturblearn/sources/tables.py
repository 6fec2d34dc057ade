"""Readers for given tables and for users' own files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

RECORD = "rec_id string, x array<double>, label int"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def records_from_json(spark: SparkSession, path: str, schema: str = RECORD) -> DataFrame:
    """Records from JSON lines with a stated schema."""
    return spark.read.schema(schema).option("mode", "FAILFAST").json(path)


def records_from_csv(spark: SparkSession, path: str, features: list[str], label: str, key: str) -> DataFrame:
    """Records from CSV with a header; feature columns become one vector."""
    from pyspark.sql import functions as F

    schema = ", ".join([f"`{key}` string", *(f"`{f}` double" for f in features), f"`{label}` int"])
    raw = spark.read.schema(schema).option("header", True).option("mode", "FAILFAST").csv(path)
    return raw.select(F.col(key).alias("rec_id"), F.array(*features).alias("x"), F.col(label).alias("label"))


def stream_of(spark: SparkSession, path: str, schema, most_files: int = 1) -> DataFrame:
    """A stream over Parquet files as they arrive."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", most_files).parquet(path)
