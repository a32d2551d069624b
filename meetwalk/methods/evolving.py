"""Single-source scores kept up to date while arcs come and go.

The walks of the seeds are kept. After a change, the difference between new and old walks is itself
a walk: it starts where changed columns meet the old walk, and moves by the new transitions. It is
empty far from the change, so only its rows are computed.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetwalk.graph.model import Transitions, WalkGraph, normalise
from meetwalk.methods.series import _backward, step_back, walks
from meetwalk.session import durable


@dataclass
class EvolvingState:
    graph: WalkGraph
    transitions: Transitions
    forward: list[DataFrame]
    c: float
    changed_share: float = 0.0


def start(g: WalkGraph, queries: DataFrame | list[int], c: float, steps: int) -> EvolvingState:
    t = Transitions.of(g)
    return EvolvingState(g, t, walks(t, queries, steps), c)


def evolve(state: EvolvingState, added: DataFrame | None = None, removed: DataFrame | None = None) -> EvolvingState:
    """The state after arcs (src, dst) were added and removed. Removing an arc that is not there and
    adding one that is change nothing."""
    arcs = state.graph.arcs
    if removed is not None:
        arcs = arcs.join(removed.select("src", "dst").distinct(), ["src", "dst"], "left_anti")
    if added is not None:
        new = added.select(F.col("src").cast("long"), F.col("dst").cast("long"), (F.col("weight") if "weight" in added.columns else F.lit(1.0)).cast("double").alias("weight"))
        arcs = arcs.unionByName(new).groupBy("src", "dst").agg(F.max("weight").alias("weight"))
    nodes = state.graph.nodes.union(arcs.select("src")).union(arcs.select("dst")).distinct()
    g = WalkGraph(durable(arcs), durable(nodes))
    before = state.transitions.by_dst.select("src", "dst", "p")
    after = durable(normalise(g.arcs))
    # changed cells of the transition matrix: new value less old
    cells = after.select("src", "dst", F.col("p").alias("new")).join(before.withColumnRenamed("p", "old"), ["src", "dst"], "full").na.fill(0.0, ["new", "old"])
    change = durable(cells.select("src", "dst", (F.col("new") - F.col("old")).alias("p")).filter("abs(p) > 1e-15"))
    t = Transitions(after.repartition("dst").persist(), after.repartition("src").persist(), g.nodes)
    delta = Transitions(change, change, g.nodes)
    forward, diff = [state.forward[0]], None
    for w in state.forward[:-1]:
        born = step_back(delta, w, "mass")
        diff = born if diff is None else step_back(t, diff, "mass").unionByName(born).groupBy("query", "node").agg(F.sum("mass").alias("mass"))
        diff = durable(diff.filter("mass != 0"))
        old = state.forward[len(forward)]
        forward.append(durable(old.unionByName(diff).groupBy("query", "node").agg(F.sum("mass").alias("mass")).filter("abs(mass) > 1e-18")))
    touched = change.select("dst").distinct().count()
    share = touched / max(1, after.select("dst").distinct().count())
    state.transitions.release()
    return EvolvingState(g, t, forward, state.c, share)


def evolve_query(state: EvolvingState) -> DataFrame:
    """(node, query, score) for the seeds."""
    return _backward(state.transitions, state.forward, state.c)
