"""Rank-r decompositions M' = B D C' of the transposed transition matrix.

The outer factor of the scores is the left factor of M', not of M: the scores less the identity
lie in the row space of M.
"""

from __future__ import annotations

import warnings
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetwalk.graph.model import Transitions
from meetwalk.linalg.blocks import concat_columns, cross_gram, from_numpy, gram, names, spmm, times_small, width_of
from meetwalk.linalg.local import THREADS, LocalArcs, local_arcs
from meetwalk.params import DRIVER_NODES, WalkParams
from meetwalk.session import durable

#: Columns that a decomposition on the driver multiplies at once.
LOCAL_COLUMNS = 32


@dataclass
class Svd:
    """B, C: thin DataFrames of orthonormal columns; d: singular values; extra: values beyond r."""

    b: DataFrame
    d: np.ndarray
    c: DataFrame
    spectrum: np.ndarray
    passes: int = 0
    residual: float = 0.0

    @property
    def r(self) -> int:
        return len(self.d)

    def cut(self, r: int) -> Svd:
        """The leading r values and columns: the decomposition of that rank."""
        keep = lambda v: v.select("node", *names(min(r, self.r)))
        return Svd(keep(self.b), self.d[:r], keep(self.c), self.spectrum, self.passes, self.residual)

    @property
    def rel_gap(self) -> float:
        """The gap after the r-th value, relative to it; near 0 the subspace is not unique."""
        if self.r >= len(self.spectrum) or not self.d[-1]:
            return 1.0
        return float((self.d[-1] - self.spectrum[self.r]) / self.d[-1])


def dense_transition(t: Transitions, max_nodes: int = DRIVER_NODES) -> tuple[np.ndarray, np.ndarray]:
    """(ids, M) on the driver, for graphs of at most max_nodes nodes."""
    ids = np.array(sorted(r["node"] for r in t.nodes.limit(max_nodes + 1).collect()), np.int64)
    if len(ids) > max_nodes:
        raise ValueError(f"more than {max_nodes} nodes")
    m = np.zeros((len(ids), len(ids)))
    p = t.by_dst.toPandas()
    m[np.searchsorted(ids, p["src"]), np.searchsorted(ids, p["dst"])] = p["p"]
    return ids, m


def fix_signs(b: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The largest entry of each column of b becomes positive."""
    s = np.sign(b[np.argmax(np.abs(b), axis=0), np.arange(b.shape[1])])
    s[s == 0] = 1
    return b * s, c * s


def _column_signs(vecs: DataFrame) -> np.ndarray:
    r = width_of(vecs)
    row = vecs.agg(*[F.max_by(F.col(x), F.struct(F.abs(x), -F.col("node"))).alias(x) for x in names(r)]).first()
    return np.array([-1.0 if (row[x] or 0) < 0 else 1.0 for x in names(r)])


def start_block(nodes: DataFrame, width: int, seed: int) -> DataFrame:
    """Hashed normal noise, the same for any partitioning: two uniform hashes a cell."""
    uniform = lambda *k: (F.pmod(F.xxhash64("node", *[F.lit(x) for x in k]), F.lit(1 << 52)) + 1) / float((1 << 52) + 2)
    cells = [(F.sqrt(-2 * F.log(uniform(seed, i, 0))) * F.cos(2 * np.pi * uniform(seed, i, 1))).alias(f"x{i}") for i in range(width)]
    return nodes.select("node", *cells)


def orthonormalise(vecs: DataFrame, drop: float = 1e-12) -> DataFrame:
    """An orthonormal basis of the columns: Cholesky of the Gram matrix, twice for accuracy. Where
    the columns depend on one another, eigenvectors above a cut replace it, and fewer columns remain.
    The second round sees the first one's result as a map; only the last is written."""
    total = None
    for _ in range(2):
        g = gram(vecs if total is None else times_small(vecs, total))
        g = (g + g.T) / 2
        values = np.linalg.eigvalsh(g)
        if values[0] > 1e-10 * max(values[-1], 1e-300):
            change = np.linalg.inv(np.linalg.cholesky(g)).T
        else:
            values, vectors = np.linalg.eigh(g)
            keep = values > max(values[-1], 1e-300) * drop
            change = vectors[:, keep] / np.sqrt(values[keep])[None, :]
        total = change if total is None else total @ change
    return durable(times_small(vecs, total))


def _finish(t: Transitions, basis: DataFrame, r: int) -> Svd:
    """From an orthonormal basis Q of the range of M': the small problem Q'M' gives the rest."""
    back = durable(spmm(t, basis))  # M Q
    values, vectors = np.linalg.eigh(gram(back))
    order = np.argsort(values)[::-1]
    sigma = np.sqrt(np.maximum(values[order], 0))
    k = min(r, int((sigma > max(sigma[0], 1e-300) * 1e-10).sum()) or 1)
    turn = vectors[:, order[:k]]
    signs = _column_signs(times_small(basis, turn))
    b = durable(times_small(basis, turn * signs[None, :]))
    c = durable(times_small(back, turn * (signs / np.maximum(sigma[:k], 1e-300))[None, :]))
    return Svd(b, sigma[:k], c, sigma)


def svd_residual(t: Transitions, svd: Svd) -> float:
    """The largest norm of M' c_j - d_j b_j, in one pass."""
    r = svd.r
    moved = spmm(t, svd.c, transpose=True)
    theirs = svd.b.select("node", *[(F.col(f"x{i}") * float(svd.d[i])).alias(f"y{i}") for i in range(r)])
    both = moved.join(theirs, "node", "full").na.fill(0.0)
    row = both.agg(*[F.sqrt(F.sum((F.col(f"x{i}") - F.col(f"y{i}")) ** 2)).alias(f"x{i}") for i in range(r)]).first()
    return max(float(row[f"x{i}"] or 0) for i in range(r))


def _driver(t: Transitions, p: WalkParams) -> Svd:
    ids, m = dense_transition(t)
    b, s, ct = np.linalg.svd(m.T, full_matrices=False)
    k = min(p.r, max(1, int((s > max(s[0], 1e-300) * 1e-12).sum())))
    b, c = fix_signs(b[:, :k], ct[:k].T)
    spark = t.nodes.sparkSession
    return Svd(from_numpy(spark, ids, b), s[:k], from_numpy(spark, ids, c), s)


def _block(t: Transitions, p: WalkParams, krylov: bool, most: int = 8) -> Svd:
    """Subspace iteration: each pass multiplies a block by M and M'. The Krylov form keeps the blocks
    of up to most passes side by side, and then starts again from the best r columns: it isolates
    directions whose singular values lie close together, where the plain form is slow. Passes go on
    until the residual is small, for slow spectra tell nothing in advance about their number."""
    n = t.nodes.count()
    width = min(n, p.r + p.oversample)
    block = orthonormalise(durable(spmm(t, start_block(t.nodes, width, p.seed), transpose=True)))
    kept = block
    for passes in range(1, p.max_passes + 1):
        block = orthonormalise(durable(spmm(t, orthonormalise(durable(spmm(t, block))), transpose=True)))
        kept = orthonormalise(durable(concat_columns(kept, block))) if krylov else block
        full = width_of(kept) + width > min(n, most * width)
        if passes < p.power_passes and not full:
            continue
        out = _finish(t, kept, p.r)
        out.passes, out.residual = passes, svd_residual(t, out)
        if out.residual <= p.tol * max(out.d[0], 1e-300) or width_of(block) >= n:
            break
        if krylov and full:
            kept = out.b
    return out


def _turn(x: np.ndarray, small: np.ndarray) -> None:
    """x times a small matrix into the first columns of x, some rows at a time."""
    for at in range(0, len(x), 8192):
        x[at : at + 8192, : small.shape[1]] = x[at : at + 8192] @ small


def _local(t: Transitions, p: WalkParams, arcs: LocalArcs) -> Svd:
    """The Krylov form of _block over arcs that the driver holds. Blocks of up to LOCAL_COLUMNS columns are
    multiplied by M and M' and kept, with what M makes of them; when there is no room for three more
    than wanted, the best columns stay. Of M'M times the kept columns only what comes of the last block
    lies outside them, and this tells the residual. As many columns are multiplied as in max_passes of
    the whole width."""
    n = len(arcs.ids)
    width = min(n, p.r + p.oversample)
    step = min(width, LOCAL_COLUMNS)
    room = min(n, width + 3 * step)
    kept, back, held, done = np.empty((n, room)), np.empty((n, room)), 0, 0
    block = np.linalg.qr(arcs.times(np.random.default_rng(p.seed).standard_normal((n, step)), True, THREADS))[0]
    while True:
        new = block.shape[1]
        kept[:, held : held + new], back[:, held : held + new] = block, arcs.times(block, False, THREADS)
        held, done = held + new, done + new
        basis, moved = kept[:, :held], back[:, :held]
        values, vectors = np.linalg.eigh(moved.T @ moved)
        sigma, vectors = np.sqrt(np.maximum(values[::-1], 0)), vectors[:, ::-1]
        k = min(p.r, int((sigma > max(sigma[0], 1e-300) * 1e-10).sum()) or 1)
        ahead = arcs.times(moved[:, held - new :], True, THREADS)
        ahead -= basis @ (basis.T @ ahead)
        out = np.linalg.norm(ahead @ vectors[held - new :, :k], axis=0) / np.maximum(sigma[:k], 1e-300)
        if held >= n or (held >= width and (done >= p.max_passes * width or out.max() <= p.tol * max(sigma[0], 1e-300))):
            break
        for _ in range(2):
            ahead = np.linalg.qr(ahead)[0]
            ahead -= basis @ (basis.T @ ahead)
        block = np.linalg.qr(ahead)[0][:, : n - held]
        if held + block.shape[1] > room:
            _turn(basis, vectors[:, :width])
            _turn(moved, vectors[:, :width])
            held = width
    b, c = basis @ vectors[:, :k], moved @ vectors[:, :k] / np.maximum(sigma[:k], 1e-300)
    residual = float(np.linalg.norm(arcs.times(c, True, THREADS) - b * sigma[:k], axis=0).max())
    b, c = fix_signs(b, c)
    spark = t.nodes.sparkSession
    return Svd(from_numpy(spark, arcs.ids, b), sigma[:k], from_numpy(spark, arcs.ids, c), sigma, -(-done // width), residual)


def gram_lanczos(t: Transitions, r: int) -> np.ndarray:
    """Leading singular values by MLlib's solver, as a cross-check only: it holds vectors of n
    numbers on the driver and needs the RDD interface."""
    from pyspark.mllib.linalg import Vectors
    from pyspark.mllib.linalg.distributed import IndexedRow, IndexedRowMatrix

    ids = {r_["node"]: i for i, r_ in enumerate(t.nodes.orderBy("node").limit(DRIVER_NODES).collect())}
    n = len(ids)
    rows = t.by_dst.groupBy("dst").agg(F.sort_array(F.collect_list(F.struct("src", "p"))).alias("e"))
    data = rows.rdd.map(lambda x: IndexedRow(ids[x["dst"]], Vectors.sparse(n, sorted((ids[e["src"]], e["p"]) for e in x["e"]))))
    return np.array(IndexedRowMatrix(data, n, n).toRowMatrix().computeSVD(r).s)


def truncated_svd(t: Transitions, p: WalkParams, solver: str = "auto") -> Svd:
    """solver: 'driver' for small graphs, 'block_power' or 'block_krylov' for large ones; 'auto'
    chooses by the number of nodes, and between those sizes decomposes arcs that the driver holds by
    passes in numpy. A tie at r is reported, for then the answer is not unique."""
    arcs = None
    if solver == "auto":
        solver = "driver" if t.nodes.limit(DRIVER_NODES + 1).count() <= DRIVER_NODES else "block_power"
        arcs = local_arcs(t) if solver == "block_power" else None
    if arcs is not None:
        out = _local(t, p, arcs)
    else:
        out = _driver(t, p) if solver == "driver" else _block(t, p, solver == "block_krylov")
    if out.rel_gap < 1e-6:
        warnings.warn(f"singular values tie at rank {out.r}: the subspace is not unique", stacklevel=2)
    return out


__all__ = ["Svd", "cross_gram", "gram_lanczos", "orthonormalise", "truncated_svd"]
