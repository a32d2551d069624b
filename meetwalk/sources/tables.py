"""Scans of the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from meetwalk.sources.schemas import TABLES, struct


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table under its declared schema; pruning and filters reach the Parquet scan."""
    return spark.read.schema(struct(TABLES[name])).parquet(f"{sf_dir}/{name}.parquet")
