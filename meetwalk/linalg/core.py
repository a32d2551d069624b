"""The recursion inside the subspace: tiny matrices, on the driver.

With the step K (r by r) and damping c, the core G solves G = I + c K G K'. The sum of the series
exists only if c times the squared spectral radius of K is below 1; truncation can break that, so
it is measured rather than assumed.
"""

from __future__ import annotations

import math
import warnings
from dataclasses import dataclass

import numpy as np

from meetwalk.params import DivergentCoreError

MAX_TURNS = 64


@dataclass(frozen=True)
class CoreResult:
    value: np.ndarray
    turns: int
    last_increment: float
    radius: float

    def rows(self) -> list[tuple[int, int, float]]:
        return [(i, j, float(v)) for (i, j), v in np.ndenumerate(self.value)]


def squaring_steps(c: float, eps: float) -> int:
    """Turns after which doubling has covered enough terms: max(0, floor(log2(log_c eps)) + 1)."""
    return max(0, math.floor(math.log2(math.log(eps) / math.log(c))) + 1)


def spectral_radius(step: np.ndarray) -> float:
    return float(np.max(np.abs(np.linalg.eigvals(step)))) if step.size else 0.0


def _check(step: np.ndarray, c: float) -> float:
    radius = spectral_radius(step)
    if c * radius * radius >= 1:
        raise DivergentCoreError(f"c * radius^2 = {c * radius * radius:.4g}: the series has no sum")
    return radius


def solve_doubling(start: np.ndarray, step: np.ndarray, c: float, eps: float, extra_step: bool = True) -> CoreResult:
    """The sum of c^k step^k start step'^k by doubling: each turn adds as many terms as there are,
    squares the step and doubles the exponent of c. After the planned turns it goes on until the
    last increment is below eps."""
    radius = _check(step, c)
    total, power, damp = start.astype(float).copy(), step.astype(float), c
    planned = squaring_steps(c, eps) + int(extra_step)
    turns, last = 0, math.inf
    while turns < planned or (extra_step and last >= eps and turns < MAX_TURNS):
        more = damp * power @ total @ power.T
        total = total + more
        power, damp = power @ power, damp * damp
        turns, last = turns + 1, float(np.max(np.abs(more), initial=0.0))
    return CoreResult(total, turns, last if turns else 0.0, radius)


def core_squaring(step: np.ndarray, c: float, eps: float, extra_step: bool = True, on_divergence: str = "raise") -> CoreResult:
    """G by repeated squaring. extra_step=False makes the shorter of the two readings of the bound.
    on_divergence='kron_solve' solves the equation where its series has no sum, with a warning."""
    try:
        return solve_doubling(np.eye(len(step)), step, c, eps, extra_step)
    except DivergentCoreError:
        if on_divergence != "kron_solve":
            raise
        warnings.warn("the damped series diverges; the solution of the equation is no sum of walks", stacklevel=2)
        return CoreResult(core_kron_solve(step, c), 0, math.nan, spectral_radius(step))


def core_fixed_point(step: np.ndarray, c: float, eps: float, max_turns: int = 10_000) -> CoreResult:
    """G by iterating its equation, one term a turn."""
    radius = _check(step, c)
    eye = np.eye(len(step))
    now, last, turns = eye, math.inf, 0
    while last >= eps and turns < max_turns:
        new = eye + c * step @ now @ step.T
        last, now, turns = float(np.max(np.abs(new - now), initial=0.0)), new, turns + 1
    return CoreResult(now, turns, last, radius)


def core_kron_solve(step: np.ndarray, c: float) -> np.ndarray:
    """G by one linear system of r^2 unknowns."""
    r = len(step)
    return np.linalg.solve(np.eye(r * r) - c * np.kron(step, step), np.eye(r).ravel(order="F")).reshape(r, r, order="F")


def core_weight(d: np.ndarray, core: np.ndarray) -> np.ndarray:
    """The middle matrix W = D G D."""
    return d[:, None] * core * d[None, :]


def core_projected(yty: np.ndarray, ytb: np.ndarray, c: float, eps: float, extra_step: bool = True) -> CoreResult:
    """W itself, without inverting singular values: with Y = M B it solves W = Y'Y + c T W T', where
    T = Y'B. For any orthonormal B it belongs to the matrix M B B', converged or not."""
    return solve_doubling(yty, ytb, c, eps, extra_step)


def symmetric_root(w: np.ndarray) -> np.ndarray:
    """R with R R' = W, for the symmetric positive semidefinite W."""
    values, vectors = np.linalg.eigh((w + w.T) / 2)
    return vectors * np.sqrt(np.maximum(values, 0))[None, :]
