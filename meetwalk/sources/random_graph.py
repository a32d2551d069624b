"""Synthetic random graphs for scale tests."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def random_graph(spark: SparkSession, n: int, degree: int, seed: int = 1) -> DataFrame:
    """n * degree hashed arcs, without repeats; the same for any number of partitions."""
    ids = spark.range(n * degree)
    end = lambda k: F.pmod(F.xxhash64("id", F.lit(seed), F.lit(k)), F.lit(n))
    return ids.select(end(0).alias("src"), end(1).alias("dst"), F.lit(1.0).alias("weight")).distinct()
