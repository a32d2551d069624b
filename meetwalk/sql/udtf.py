"""Table functions for SQL: similarity search over an index that fits a worker, and walks.

Spark does not push a filter that stands outside a lateral call below it: put filters into the
subquery that feeds the call. For indexes too large for a worker, register a top-k table instead.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.methods.subspace import SubspaceIndex, top_k
from meetwalk.params import BudgetExceeded

#: Numbers that a worker may hold for similar_to.
WORKER_NUMBERS = 20_000_000


def register(spark: SparkSession, idx: SubspaceIndex, name: str = "similar_to") -> None:
    """similar_to(query, k) gives (node, score) rows; the index is sent to the workers once."""
    n = idx.factor.count()
    if (cells := float(n) * 2 * idx.r) > WORKER_NUMBERS:
        raise BudgetExceeded("a worker's index", cells, WORKER_NUMBERS)
    rows = idx.factor.orderBy("node").collect()
    ids = np.array([r["node"] for r in rows], np.int64)
    right = np.array([r["b"] for r in rows]).reshape(n, -1)
    left = right if idx.symmetric else np.array([r["f"] for r in rows]).reshape(n, -1)
    sent = spark.sparkContext.broadcast((ids, left * (1.0 if idx.symmetric else idx.params.c), right))

    class SimilarTo:
        def eval(self, query: int, k: int):
            ids, left, right = sent.value
            at = int(np.searchsorted(ids, query))
            if at >= len(ids) or ids[at] != query:
                return
            s = left @ right[at]
            s[at] = -np.inf
            for i in np.lexsort((ids, -np.round(s, 12)))[:k]:
                if np.isfinite(s[i]):
                    yield int(ids[i]), float(s[i])

    spark.udtf.register(name, F.udtf(SimilarTo, returnType="node: bigint, score: double"))


def register_walks(spark: SparkSession, adjacency: DataFrame, name: str = "walks_from") -> None:
    """walks_from(node, steps) gives (k, at, mass) of the backward walk over in-neighbour lists."""
    rows = adjacency.limit(1_000_001).collect()
    if len(rows) > 1_000_000:
        raise BudgetExceeded("a worker's neighbour lists", float(len(rows)), 1e6)
    sent = spark.sparkContext.broadcast({r["node"]: list(r["nbrs"]) for r in rows})

    class WalksFrom:
        def eval(self, node: int, steps: int):
            now = {node: 1.0}
            for k in range(steps + 1):
                for at in sorted(now):
                    yield k, at, now[at]
                after: dict[int, float] = {}
                for at, mass in now.items():
                    into = sent.value.get(at, [])
                    for x in into:
                        after[x] = after.get(x, 0.0) + mass / len(into)
                now = after

    spark.udtf.register(name, F.udtf(WalksFrom, returnType="k: int, at: bigint, mass: double"))


def register_scores(idx: SubspaceIndex, queries: DataFrame, k: int, view: str = "similar") -> None:
    """A view (query, rank, node, score), for indexes of any size."""
    top_k(idx, queries, k).createOrReplaceTempView(view)
