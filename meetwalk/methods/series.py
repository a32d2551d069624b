"""Walk vectors and the damped series of their products; the single-source sweep."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetwalk.graph.model import Transitions
from meetwalk.linalg.local import LocalArcs, local_arcs, sent_arcs
from meetwalk.params import MAX_CELLS, BudgetExceeded, UnknownNode, WalkParams
from meetwalk.session import durable

#: Steps between writing a walk out: the plan of a pass must not hold all passes before it.
CUT_EVERY = 4


def _seeds(t: Transitions, queries: DataFrame | list[int]) -> DataFrame:
    spark = t.nodes.sparkSession
    if isinstance(queries, list):
        queries = spark.createDataFrame([(int(q),) for q in queries], "query long")
    q = queries.select(F.col("query").cast("long").alias("query")).distinct()
    lost = [r["query"] for r in q.join(t.nodes, q["query"] == t.nodes["node"], "left_anti").limit(6).collect()]
    if lost:
        raise UnknownNode(f"queries are no nodes, among them {lost[:5]}")
    return q


def step_back(t: Transitions, rows: DataFrame, value: str, transpose: bool = False) -> DataFrame:
    """M, or its transpose, times sparse vectors in long form (query, node, value)."""
    arcs, key, out = (t.by_src, "src", "dst") if transpose else (t.by_dst, "dst", "src")
    moved = arcs.join(rows.withColumnRenamed("node", key), key)
    return moved.groupBy("query", F.col(out).alias("node")).agg(F.sum(F.col("p") * F.col(value)).alias(value))


def walks(t: Transitions, queries: DataFrame | list[int], steps: int) -> list[DataFrame]:
    """The walk vectors (query, node, mass) after 0 to steps steps, each written out."""
    now = _seeds(t, queries).select("query", F.col("query").alias("node"), F.lit(1.0).alias("mass"))
    out = [durable(now)]
    for _ in range(steps):
        out.append(durable(step_back(t, out[-1], "mass")))
    return out


def walk_vectors(t: Transitions, queries: DataFrame | list[int], steps: int) -> DataFrame:
    """(seed, k, node, mass)."""
    parts = [w.select(F.col("query").alias("seed"), F.lit(k).alias("k"), "node", "mass") for k, w in enumerate(walks(t, queries, steps))]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def pair_score(t: Transitions, a: int, b: int, c: float, steps: int) -> DataFrame:
    """(a, b, score): damped sum of the products of two walks."""
    w = walk_vectors(t, [a, b], steps)
    left, right = w.filter(F.col("seed") == a), w.filter(F.col("seed") == b).select("k", "node", F.col("mass").alias("other"))
    total = F.coalesce(F.sum(F.pow(F.lit(c), "k") * F.col("mass") * F.col("other")), F.lit(0.0))
    return left.join(right, ["k", "node"]).agg(total.alias("score")).select(F.lit(a).alias("a"), F.lit(b).alias("b"), "score")


def multi_source_series(t: Transitions, queries: DataFrame | list[int], c: float, steps: int, max_cells: float = MAX_CELLS) -> DataFrame:
    """The iterative method in its per-query form: every node's walk against every query's, term by
    term. Walks of all nodes are needed, so this grows with the square of the nodes, and is refused
    beyond max_cells."""
    n = t.nodes.count()
    if (cells := float(n) * n) > max_cells:
        raise BudgetExceeded("walks of all nodes", cells, max_cells)
    everyone = walk_vectors(t, t.nodes.select(F.col("node").alias("query")), steps)
    asked = _seeds(t, queries).withColumnRenamed("query", "seed")
    right = everyone.join(F.broadcast(asked), "seed").select(F.col("seed").alias("query"), "k", F.col("node").alias("at"), F.col("mass").alias("other"))  # the given query set
    left = everyone.select(F.col("seed").alias("node"), "k", F.col("node").alias("at"), "mass")
    return left.join(right, ["k", "at"]).groupBy("node", "query").agg(F.sum(F.pow(F.lit(c), "k") * F.col("mass") * F.col("other")).alias("score"))


def _backward(t: Transitions, forward: list[DataFrame], c: float) -> DataFrame:
    """Sum of c^k M'^k w_k by one accumulation from the last step to the first."""
    acc = forward[-1].withColumnRenamed("mass", "score")
    for i, w in enumerate(reversed(forward[:-1])):
        pushed = step_back(t, acc, "score", transpose=True).withColumn("score", F.col("score") * c)
        acc = pushed.unionByName(w.withColumnRenamed("mass", "score")).groupBy("query", "node").agg(F.sum("score").alias("score"))
        if i % CUT_EVERY == CUT_EVERY - 1:
            acc = durable(acc)
    return acc.select("node", "query", "score")


def _local_sweep(t: Transitions, arcs: LocalArcs, seeds: DataFrame, c: float, steps: int) -> DataFrame:
    """(node, query, score) of seeds (query, node): each task takes the arcs and walks queries of its
    own, a dense vector at a time. No walk leaves the part of the graph in which its seeds lie."""
    spark = t.nodes.sparkSession
    sent = sent_arcs(t, arcs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        whole = sent.value
        for batch in batches:
            asked = []
            for query, nodes in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                inside = np.unique(whole.part[np.searchsorted(whole.ids, nodes)])
                asked.append((int(inside[0]) if len(inside) == 1 else -1, query, np.array(nodes)))
            last, here = -1, whole
            for part, query, nodes in sorted(asked, key=lambda x: x[:2]):
                if part != last:
                    last, here = part, whole.within(part)
                s = here.series(here.seeds(nodes), c, steps)
                at = np.flatnonzero(s)
                yield pa.RecordBatch.from_arrays([pa.array(here.ids[at]), pa.array(np.full(len(at), query)), pa.array(s[at])], ["node", "query", "score"])

    rows = seeds.groupBy("query").agg(F.collect_list("node").alias("nodes"))
    return rows.repartition(spark.sparkContext.defaultParallelism).mapInArrow(run, "node long, query long, score double")


def sweep(t: Transitions, queries: DataFrame | list[int], c: float, steps: int, shared: bool = True, reuse: bool = True) -> DataFrame:
    """(node, query, score), zeros absent. shared=True walks all queries in the same passes;
    shared=False runs each query by itself; reuse=False also walks every term from its start again,
    which is the repetition that multi-source methods are to avoid. Shared walks of a graph whose arcs
    a task can hold run inside tasks."""
    if shared:
        if (arcs := local_arcs(t)) is not None:
            return _local_sweep(t, arcs, _seeds(t, queries).select("query", F.col("query").alias("node")), c, steps)
        return _backward(t, walks(t, queries, steps), c)
    out = None
    for r in sorted(x["query"] for x in _seeds(t, queries).collect()):  # one job a query is what this form means
        if reuse:
            part = _backward(t, walks(t, [r], steps), c)
        else:
            part = None
            for k in range(steps + 1):
                term = walks(t, [r], k)[-1].withColumnRenamed("mass", "score")
                for i in range(k):
                    term = step_back(t, term, "score", transpose=True)
                    if i % CUT_EVERY == CUT_EVERY - 1:
                        term = durable(term)
                term = durable(term.select("node", "query", (F.col("score") * c**k).alias("score")))
                part = term if part is None else part.unionByName(term)
            part = durable(part.groupBy("node", "query").agg(F.sum("score").alias("score")))
        out = part if out is None else out.unionByName(part)
    return out


def single_source(t: Transitions, q: int, c: float, steps: int) -> DataFrame:
    return sweep(t, [q], c, steps)


def exact_scores(t: Transitions, queries: DataFrame | list[int], c: float, tol: float = 1e-10) -> DataFrame:
    """Scores short of the true ones by at most tol: the terms left out are bounded by a geometric sum."""
    return sweep(t, queries, c, WalkParams(c=c).exact_steps(tol))


def exact_relevance(t: Transitions, queries: DataFrame | list[int], c: float, tol: float = 1e-10) -> DataFrame:
    """(node, score): exact scores of every node summed over a query set. Scores are linear in the
    start of a walk, so the whole set walks as one vector, whatever its size."""
    seeds = _seeds(t, queries)
    steps = WalkParams(c=c).exact_steps(tol / max(seeds.count(), 1))
    start = seeds.select(F.lit(0).cast("long").alias("query"), F.col("query").alias("node"))
    if (arcs := local_arcs(t)) is not None:
        total = _local_sweep(t, arcs, start, c, steps).select("node", "score")
    else:
        forward = [durable(start.withColumn("mass", F.lit(1.0)))]
        for _ in range(steps):
            forward.append(durable(step_back(t, forward[-1], "mass")))
        total = _backward(t, forward, c).select("node", "score")
    return t.nodes.select("node").join(total, "node", "left").select("node", F.coalesce("score", F.lit(0.0)).alias("score"))
