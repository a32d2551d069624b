"""Parameters, results and errors that all methods share."""

from __future__ import annotations

import math
from dataclasses import dataclass


class DivergentCoreError(ValueError):
    """The truncated step is too large for the damped series to have a sum."""


class RankTooHigh(ValueError):
    """A form that inverts the singular values has some that are zero."""


class BudgetExceeded(MemoryError):
    """A dense object would have more cells than allowed."""

    def __init__(self, what: str, cells: float, limit: float):
        super().__init__(f"{what} needs {cells:.3g} cells, {limit:.3g} are allowed")
        self.cells, self.limit = cells, limit


class UnknownNode(KeyError):
    """A query is not a node of the graph."""


#: Cells of a dense object that the tensor form and full answers may hold.
MAX_CELLS = 50_000_000
#: Nodes up to which a matrix is decomposed on the driver.
DRIVER_NODES = 3_000
#: Arcs up to which one process holds a graph; twice as many where all arcs into a node weigh the same, 8 bytes each.
LOCAL_ARCS = 8_000_000
#: Cells of a dense matrix up to which a single task makes products of all node pairs: 160 MB.
TASK_CELLS = 20_000_000
#: Arcs that a single task may hold, 4 bytes each: 480 MB.
TASK_ARCS = 120_000_000
#: Columns of a thin block that go through one aggregation, below Spark's limit for generated code.
BLOCK_COLUMNS = 64


@dataclass(frozen=True)
class WalkParams:
    """c: damping; r: rank, also the steps of iterative rivals; eps: accuracy of the core."""

    c: float = 0.6
    r: int = 5
    eps: float = 1e-5
    seed: int = 1
    oversample: int = 10
    power_passes: int = 2
    max_passes: int = 30
    tol: float = 1e-8

    def __post_init__(self):
        if not 0 < self.c < 1:
            raise ValueError("c must lie between 0 and 1")
        if self.r < 1:
            raise ValueError("r must be at least 1")
        if not 0 < self.eps < 1:
            raise ValueError("eps must lie between 0 and 1")

    def exact_steps(self, tol: float = 1e-10) -> int:
        """Terms of the series after which at most tol is missing: every term's walk product is at most 1."""
        return max(1, math.ceil(math.log(tol * (1 - self.c)) / math.log(self.c)))
