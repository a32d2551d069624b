"""Arcs between all nodes that meet somewhere: their number is the square of those that meet, so no
pair is shuffled. A task takes the places where nodes meet and marks the partners of nodes of its own."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.params import WalkParams

#: Partners that leave a task in one row, and terms that are added at once.
ROW, TERMS = 32_768, 4_000_000


@dataclass(frozen=True)
class Meetings:
    """Node ids[i] has arcs to those in members[start[k]:stop[k]] for each k in since[i]:since[i + 1];
    members are places in ids. A node is no partner of its own."""

    ids: np.ndarray
    members: np.ndarray
    since: np.ndarray
    start: np.ndarray
    stop: np.ndarray

    def partners(self, i: int, mark: np.ndarray) -> np.ndarray:
        """Places of the partners of node i, in order; mark is scratch space of a flag a node."""
        mark[:] = False
        for a, b in zip(self.start[self.since[i] : self.since[i + 1]].tolist(), self.stop[self.since[i] : self.since[i + 1]].tolist(), strict=True):
            mark[self.members[a:b]] = True
        mark[i] = False
        return np.flatnonzero(mark)

    def most(self) -> int:
        """Partners of all nodes, those that meet several times counted as often."""
        return int((self.stop - self.start).sum())


def by_node(ids: np.ndarray, node: np.ndarray, members: np.ndarray, start: np.ndarray, stop: np.ndarray) -> Meetings:
    """From a slice of members a row, each with the place of its node."""
    order = np.argsort(node, kind="stable")
    since = np.concatenate(([0], np.cumsum(np.bincount(node, minlength=len(ids)))))
    return Meetings(ids, members, since, start[order], stop[order])


def arcs(spark: SparkSession, m: Meetings) -> DataFrame:
    """(src, dst, weight) of all of them, each once."""
    sent = spark.sparkContext.broadcast(m)  # at most LOCAL_ARCS members

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        mark = np.zeros(len(m.ids), bool)
        for batch in batches:
            for i in batch.column(0).to_pylist():
                dst = m.ids[m.partners(i, mark)]
                cuts = np.append(np.arange(0, len(dst), ROW), len(dst)).astype(np.int32)
                if len(dst):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(cuts) - 1, m.ids[i])), pa.ListArray.from_arrays(pa.array(cuts), pa.array(dst))], ["src", "dst"])

    tasks = max(1, min(len(m.ids), 8 * spark.sparkContext.defaultParallelism))
    found = spark.range(0, len(m.ids), 1, tasks).mapInArrow(run, "src long, dst array<long>")
    return found.select("src", F.explode("dst").alias("dst")).withColumn("weight", F.lit(1.0))


def relevance(spark: SparkSession, m: Meetings, seeds: np.ndarray, c: float, tol: float = 1e-10) -> DataFrame:
    """(node, score) of nodes with partners: exact scores summed over the seeds among them, who get no
    row. For meetings that are mutual, so that arcs lead both ways; one task holds 4 bytes an arc."""
    sent = spark.sparkContext.broadcast(m)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not sum(b.num_rows for b in batches):
            return
        m = sent.value
        mark = np.zeros(len(m.ids), bool)
        found = [m.partners(i, mark).astype(np.int32) for i in range(len(m.ids))]
        degree = np.array([len(x) for x in found])
        some = np.flatnonzero(degree)  # the others are no nodes of the graph
        if not len(some):
            return
        to, size, ids = np.concatenate([found[i] for i in some]), degree[some], m.ids[some]
        found.clear()
        to = (np.cumsum(degree > 0) - 1).astype(np.int32)[to]
        since = np.concatenate(([0], np.cumsum(size)))
        cuts = np.unique(np.append(np.searchsorted(since[:-1], np.arange(0, since[-1], TERMS)), len(some)))

        def total(x: np.ndarray) -> np.ndarray:
            return np.concatenate([np.add.reduceat(x[to[since[a] : since[b]]], since[a:b] - since[a]) for a, b in zip(cuts[:-1], cuts[1:], strict=True)])

        start = np.isin(ids, seeds).astype(float)
        forward = [start]
        for _ in range(WalkParams(c=c).exact_steps(tol / max(start.sum(), 1))):
            forward.append(total(forward[-1] / size))
        acc = forward.pop()
        while forward:
            acc = c * total(acc) / size + forward.pop()
        rest = start == 0
        yield pa.RecordBatch.from_arrays([pa.array(ids[rest]), pa.array(acc[rest])], ["node", "score"])

    return spark.range(0, 1, 1, 1).mapInArrow(run, "node long, score double")
