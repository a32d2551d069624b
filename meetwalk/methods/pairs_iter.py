"""All pairs by iterating the defining equation, and its relatives."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetwalk.graph.model import Transitions
from meetwalk.linalg.local import LocalArcs, local_arcs, sent_arcs
from meetwalk.linalg.tensor import stack_columns, tensor, unstack_columns
from meetwalk.params import MAX_CELLS, TASK_CELLS, BudgetExceeded
from meetwalk.session import durable


def propagate(t: Transitions, scores: DataFrame) -> DataFrame:
    """M' S M over pairs (node, query, score): both ends step to their out-neighbours."""
    one = t.by_src.select(F.col("src").alias("query"), F.col("dst").alias("q2"), "p")
    half = scores.join(one, "query").groupBy("node", "q2").agg(F.sum(F.col("score") * F.col("p")).alias("score"))
    other = t.by_src.select(F.col("src").alias("node"), F.col("dst").alias("n2"), "p")
    return half.join(other, "node").groupBy(F.col("n2").alias("node"), F.col("q2").alias("query")).agg(F.sum(F.col("score") * F.col("p")).alias("score"))


def identity(t: Transitions, value: float = 1.0) -> DataFrame:
    return t.nodes.select("node", F.col("node").alias("query"), F.lit(value).alias("score"))


def check_pairs(t: Transitions, max_cells: float) -> None:
    n = float(t.nodes.count())
    if n * n > max_cells:
        raise BudgetExceeded("all node pairs", n * n, max_cells)


def pairs_in_a_task(t: Transitions, solve: Callable[[LocalArcs], np.ndarray]) -> DataFrame | None:
    """(node, query, score), zeros absent, of a dense matrix that one task works out from the arcs; None where it
    would have more than TASK_CELLS cells: a join of all pairs with all arcs makes many rows for few cells."""
    if t.nodes.count() ** 2 > TASK_CELLS or (arcs := local_arcs(t)) is None:
        return None
    spark = t.nodes.sparkSession
    sent = sent_arcs(t, arcs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not sum(b.num_rows for b in batches):
            return
        ids = sent.value.ids
        s = solve(sent.value)
        for at in range(0, len(ids), 64):
            i, j = np.nonzero(s[at : at + 64])
            yield pa.RecordBatch.from_arrays([pa.array(ids[at + i]), pa.array(ids[j]), pa.array(s[at + i, j])], ["node", "query", "score"])

    return spark.range(0, 1, 1, 1).mapInArrow(run, "node long, query long, score double")


def fixed_point(t: Transitions, c: float, steps: int, start: float = 1.0, max_cells: float = MAX_CELLS) -> DataFrame:
    """(node, query, score) after some steps of S <- start * I + c M' S M, from S = start * I. Matrices that a
    task can hold are multiplied there, larger ones by joins."""
    check_pairs(t, max_cells)
    if (inside := pairs_in_a_task(t, lambda a: local_fixed_point(a, c, steps, start))) is not None:
        return inside
    s = durable(identity(t, start))
    for _ in range(steps):
        pushed = propagate(t, s).withColumn("score", F.col("score") * c)
        s = durable(pushed.unionByName(identity(t, start)).groupBy("node", "query").agg(F.sum("score").alias("score")))
    return s


def scaled_fixed_point(t: Transitions, c: float, steps: int, max_cells: float = MAX_CELLS) -> DataFrame:
    """The scaled score by its own equation, with (1 - c) on the diagonal."""
    return fixed_point(t, c, steps, 1 - c, max_cells)


def first_meeting(t: Transitions, c: float, steps: int, max_cells: float = MAX_CELLS) -> DataFrame:
    """The older measure, whose diagonal is held at 1: only first meetings count."""
    check_pairs(t, max_cells)
    s = durable(identity(t))
    for _ in range(steps):
        pushed = propagate(t, s).withColumn("score", F.col("score") * c).filter("node != query")
        s = durable(pushed.unionByName(identity(t)))
    return s


def exact_closed_form(m: np.ndarray, c: float, max_nodes: int = 40) -> np.ndarray:
    """All pairs by one linear system of n^2 unknowns: ground truth for tiny graphs."""
    n = len(m)
    if n > max_nodes:
        raise BudgetExceeded("the closed form", float(n) ** 4, float(max_nodes) ** 4)
    system = np.eye(n * n) - c * tensor(m, m).T
    return unstack_columns(np.linalg.solve(system, stack_columns(np.eye(n))), n)


def dense_fixed_point(m: np.ndarray, c: float, steps: int, start: float = 1.0) -> np.ndarray:
    s = start * np.eye(len(m))
    for _ in range(steps):
        s = m.T @ s
        s = s @ m
        s *= c
        s[np.diag_indices_from(s)] += start
    return s


def local_fixed_point(a: LocalArcs, c: float, steps: int, start: float = 1.0) -> np.ndarray:
    """The same from arcs: few ones are added along columns, twice a step, for S is symmetric."""
    n = len(a.ids)
    if len(a.into) * 40 > n * n:
        return dense_fixed_point(a.dense(), c, steps, start)
    s = start * np.eye(n)
    for _ in range(steps):
        s = a.times(np.asfortranarray(a.times(s, True).T), True)
        s *= c
        s[np.diag_indices_from(s)] += start
    return s
