"""Repeated work among queries."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def duplicate_walks(walks: DataFrame, digits: int = 9) -> DataFrame:
    """(k, total, different): walk columns at each step, and how many differ. A column's digest is
    made of sums over its rows, so no column is gathered in one place."""
    column = walks.groupBy("seed", "k").agg(
        F.sum(F.xxhash64("node", F.round("mass", digits)).cast("decimal(38,0)")).alias("h1"),
        F.sum(F.xxhash64(F.lit(1), "node", F.round("mass", digits)).cast("decimal(38,0)")).alias("h2"),
        F.count("*").alias("n"),
    )
    return column.groupBy("k").agg(F.count("*").alias("total"), F.count_distinct("h1", "h2", "n").alias("different"))
