"""Connected components of an edge table by alternating large-star and small-star rounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetwalk.llm.common import durable


def _state(edges: DataFrame) -> tuple:
    r = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
    return r["n"], r["h"]


def _star(rows: DataFrame, small: bool) -> DataFrame:
    """Hangs rows (u, v) on the least member of u's neighbourhood. The minima are written out, so
    that the join deals both sides anew and Spark can split a hub's rows among tasks."""
    least = durable(rows.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")))
    hung = rows.filter("v < u" if small else "v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    if small:
        hung = hung.union(least.select("u", F.col("m").alias("v")))
    return hung.filter("u != v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(id, root) for every id that has an edge; root is the least id reachable. Null ends and
    loops are ignored, repeated edges count once, an empty table gives an empty one. Rounds grow
    with the logarithm of the longest path; nothing but a row count comes to the driver."""
    now = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).filter("u != v").distinct()
    now = durable(now)
    before = _state(now)
    for _ in range(max_rounds):
        if not before[0]:
            break
        both = now.union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = durable(_star(both, small=False))
        now = durable(_star(large, small=True))
        after = _state(now)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = now.select(F.col("u").alias("id"), F.col("v").alias("root"))
    return roots.union(now.select(F.col("v").alias("id"), F.col("v").alias("root")).distinct())
