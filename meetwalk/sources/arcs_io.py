"""Files of arcs, scores and indexes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.sources.schemas import ARCS, SCORES, require_columns, struct


def _with_weight(df: DataFrame) -> DataFrame:
    return df.withColumn("weight", F.coalesce("weight", F.lit(1.0))).na.drop(subset=["src", "dst"])


def read_arc_text(spark: SparkSession, path: str, sep: str = "\t", comment: str = "#") -> DataFrame:
    """Arcs as public graph collections ship them: two or three columns, comment lines skipped."""
    return _with_weight(spark.read.schema(struct(ARCS)).option("sep", sep).option("comment", comment).option("mode", "PERMISSIVE").csv(path))


def read_arc_json(spark: SparkSession, path: str) -> DataFrame:
    return _with_weight(spark.read.schema(struct(ARCS)).json(path))


def read_arc_orc(spark: SparkSession, path: str) -> DataFrame:
    return require_columns(spark.read.orc(path), ARCS)


def read_matrix_text(spark: SparkSession, path: str, rows_are_src: bool = True) -> DataFrame:
    """Matrix-exchange coordinate text: '%' lines and the size line are skipped, numbers start at 1.
    The size line is the one with three numbers and no comment that comes first in its file."""
    rows = spark.read.text(path).filter(~F.col("value").startswith("%")).select(F.split(F.trim("value"), r"\s+").alias("f"), F.input_file_name().alias("file"), F.monotonically_increasing_id().alias("at"))
    size_line = rows.groupBy("file").agg(F.min("at").alias("at"))
    rows = rows.join(size_line, ["file", "at"], "left_anti").filter(F.size("f") >= 2)
    a, b = (F.element_at("f", k).cast("long") - 1 for k in ((1, 2) if rows_are_src else (2, 1)))
    return rows.select(a.alias("src"), b.alias("dst"), F.coalesce(F.expr("try_element_at(f, 3)").cast("double"), F.lit(1.0)).alias("weight"))


def write_arcs(arcs: DataFrame, target: str, buckets: int | None = None, by: str = "dst") -> None:
    """Arcs sorted for the product. With buckets, target is a table bucketed on the join key, so
    that later products do not move arcs; else it is a Parquet folder in ranges of the key."""
    if buckets:
        arcs.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).format("parquet").saveAsTable(target)
    else:
        arcs.repartitionByRange(by).sortWithinPartitions(by).write.mode("overwrite").parquet(target)


def write_scores(scores: DataFrame, path: str, shape: str = "long", buckets: int = 16) -> None:
    """Scores as rows ('long'), as a map from query to score a node ('wide'), or top-k rows as they are."""
    if shape == "wide":
        scores = scores.groupBy("node").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("query", "score")))).alias("scores"))
        scores.write.mode("overwrite").parquet(path)
        return
    scores.withColumn("bucket", F.pmod(F.xxhash64("query"), F.lit(buckets)).cast("int")).repartition("bucket").write.mode("overwrite").partitionBy("bucket").parquet(path)


def read_scores(spark: SparkSession, path: str) -> DataFrame:
    return require_columns(spark.read.parquet(path), SCORES)


def stream_arcs(spark: SparkSession, folder: str, per_trigger: int = 1) -> DataFrame:
    """Arcs that arrive as Parquet files in a folder."""
    return spark.readStream.schema(struct(ARCS)).option("maxFilesPerTrigger", per_trigger).parquet(folder)
