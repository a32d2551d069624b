"""Dense long ids without a global window."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meetwalk.session import durable


def dense_ids(keys: DataFrame, column: str = "key") -> DataFrame:
    """(column, node): ids from 0 in the order of the sorted distinct keys. Ranges are sorted, each
    is numbered by itself, and offsets come from the counts of ranges: a number each, not a row."""
    d = durable(keys.select(column).na.drop().distinct().repartitionByRange(column).sortWithinPartitions(column).withColumn("_part", F.spark_partition_id()))
    counts = d.groupBy("_part").count()
    offsets = counts.select("_part", F.coalesce(F.sum("count").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_offset"))
    local = F.row_number().over(Window.partitionBy("_part").orderBy(column))
    return d.withColumn("_at", local).join(F.broadcast(offsets), "_part").select(column, (F.col("_offset") + F.col("_at") - 1).alias("node"))  # offsets: a row a partition


def two_kinds(df: DataFrame, left: str, right: str) -> DataFrame:
    """Arcs between two kinds of ids: twice the id, and one more for the second kind."""
    return df.select((F.col(left) * 2).cast("long").alias("src"), (F.col(right) * 2 + 1).cast("long").alias("dst"))
