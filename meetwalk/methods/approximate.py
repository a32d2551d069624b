"""Top-k by hashing, for indexes so large that a pass over all nodes for a query is too much."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meetwalk.methods.subspace import SubspaceIndex, _queries, top_k


def _signs(column: str, planes: np.ndarray):
    """The side of each hyperplane, as bits of a long; native expressions."""
    bits = [F.when(F.aggregate(F.zip_with(column, F.lit([float(x) for x in p]), lambda a, b: a * b), F.lit(0.0), lambda acc, x: acc + x) > 0, F.lit(1 << i)).otherwise(0).cast("long") for i, p in enumerate(planes)]
    return sum(bits[1:], bits[0])


def approx_top_k(idx: SubspaceIndex, queries: DataFrame | list[int], k: int = 10, bits: int = 4, tables: int = 8, seed: int = 3) -> DataFrame:
    """(query, rank, node, score) among the nodes that share a bucket with the query in some table.
    Scores are exact; what no bucket brings together is missed, so measure the recall. The index
    must be symmetric, for then scores are inner products of one table's rows."""
    if not idx.symmetric:
        raise ValueError("hashing needs the symmetric form of the index")
    rng = np.random.default_rng(seed)
    ids, right = _queries(idx, queries)
    spark = idx.factor.sparkSession
    asked = spark.createDataFrame([(int(i), [float(x) for x in r]) for i, r in zip(ids, right, strict=True)], "query long, q array<double>")
    planes = [rng.standard_normal((bits, idx.r)) for _ in range(tables)]
    codes = lambda c: F.posexplode(F.array(*[_signs(c, p) for p in planes])).alias("table", "code")
    left, ask = idx.factor.select("node", "b", codes("b")), asked.select("query", "q", codes("q"))
    near = left.join(F.broadcast(ask), ["table", "code"]).filter("node != query").dropDuplicates(["query", "node"])  # the given query set
    score = F.aggregate(F.zip_with("b", "q", lambda x, y: x * y), F.lit(0.0), lambda acc, x: acc + x)
    best = Window.partitionBy("query").orderBy(F.desc(F.round("score", 12)), "node")
    return near.select("query", "node", score.alias("score")).withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query", "rank", "node", "score")


def recall(idx: SubspaceIndex, queries: DataFrame | list[int], k: int = 10, **kw) -> float:
    """The share of the exact top k that hashing finds."""
    want = top_k(idx, queries, k).select("query", "node")
    got = approx_top_k(idx, queries, k, **kw).select("query", "node")
    return want.join(got, ["query", "node"], "left_semi").count() / max(1, want.count())
