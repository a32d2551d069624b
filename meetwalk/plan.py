"""Which method to use for a graph and a query set, and what it should cost."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from meetwalk.graph.model import Transitions, WalkGraph
from meetwalk.methods.series import sweep
from meetwalk.methods.subspace import build_index, multi_source
from meetwalk.params import DRIVER_NODES, WalkParams


@dataclass(frozen=True)
class Plan:
    method: str
    solver: str
    sweep_cost: float
    subspace_cost: float

    def explain(self) -> str:
        return f"{self.method} (solver {self.solver}): predicted sweep {self.sweep_cost:.3g}, subspace {self.subspace_cost:.3g} multiplications"


def choose(n: int, m: int, n_queries: int, p: WalkParams, steps: int | None = None) -> Plan:
    """The sweep where few queries cost less than a factorisation, else the subspace method; small
    graphs are factored on the driver."""
    steps = p.r if steps is None else steps
    swept = float(n_queries) * 2 * steps * m
    width = p.r + p.oversample
    factored = 2.0 * (p.power_passes + 2) * m * width + 4.0 * n * width * width + float(n) * p.r * n_queries
    solver = "driver" if n <= DRIVER_NODES else "block_power"
    return Plan("sweep" if swept < factored else "subspace", solver, swept, factored)


def similarity(g: WalkGraph, queries: DataFrame, p: WalkParams = WalkParams()) -> tuple[Plan, DataFrame]:
    """The chosen plan and its scores. A sweep runs as many steps as the accuracy asks for."""
    plan = choose(g.n, g.arcs.count(), queries.count(), p, p.exact_steps(p.eps))
    if plan.method == "sweep":
        return plan, sweep(Transitions.of(g), queries, p.c, p.exact_steps(p.eps))
    return plan, multi_source(build_index(g, p, plan.solver), queries)
