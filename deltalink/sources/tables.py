"""Readers of the given tables and of listings in other formats, with declared schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

LISTING = "record_id long, gold_id long, name string, no string, street string, city string, phone string"
EVENT_PROPS = "k int"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def listings_csv(spark: SparkSession, path: str, schema: str = LISTING) -> DataFrame:
    return spark.read.schema(schema).option("header", "true").option("mode", "FAILFAST").csv(path)


def listings_json(spark: SparkSession, path: str, schema: str = LISTING) -> DataFrame:
    return spark.read.schema(schema).json(path)
