"""The subspace method: factor once, solve a tiny recursion, answer any query set.

With M' = B D C', the scores of all nodes against the queries Q are I[:, Q] + c F B[Q, :]', where
F = B W and W comes from an r by r equation. Nothing that grows with the square of the nodes is
ever formed; a query reads the factor once and shuffles nothing.
"""

from __future__ import annotations

import json
import math
import warnings
from collections.abc import Iterator
from dataclasses import asdict, dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meetwalk.graph.model import Transitions, WalkGraph
from meetwalk.linalg.blocks import cross_gram, gram_and_cross, names, times_small
from meetwalk.linalg.core import CoreResult, core_fixed_point, core_kron_solve, core_projected, core_squaring, core_weight, spectral_radius, symmetric_root
from meetwalk.linalg.svd import Svd, truncated_svd
from meetwalk.params import MAX_CELLS, BudgetExceeded, UnknownNode, WalkParams
from meetwalk.session import durable

#: Queries, and rows of the factor, that are multiplied at once.
CHUNK, ROWS = 256, 4096


@dataclass
class SubspaceIndex:
    """factor: (node, b, f), arrays of r numbers, a row for every node. With the symmetric form f is
    absent and b holds E, for which the scores are inner products."""

    factor: DataFrame
    w: np.ndarray
    d: np.ndarray
    params: WalkParams
    symmetric: bool = False
    diagnostics: dict = field(default_factory=dict)

    @property
    def r(self) -> int:
        return len(self.w)


def subspace_step(svd: Svd) -> np.ndarray:
    """K = C'B D: one walk step, seen inside the subspace."""
    return cross_gram(svd.c, svd.b) * svd.d[None, :]


def solve_core(t: Transitions, svd: Svd, p: WalkParams, core: str = "projected", extra_step: bool = True) -> CoreResult:
    """W by the division-free form ('projected'), or as D G D with G by 'squaring', 'fixed_point'
    or 'kron_solve'."""
    if core == "projected":
        yty, ytb = gram_and_cross(times_small(svd.c, np.diag(svd.d)), svd.b)  # M B = C D
        return core_projected(yty, ytb, p.c, p.eps, extra_step)
    step = subspace_step(svd)
    if core == "kron_solve":
        return CoreResult(core_weight(svd.d, core_kron_solve(step, p.c)), 0, 0.0, spectral_radius(step))
    g = core_squaring(step, p.c, p.eps, extra_step) if core == "squaring" else core_fixed_point(step, p.c, p.eps)
    return CoreResult(core_weight(svd.d, g.value), g.turns, g.last_increment, g.radius)


def build_index(g: WalkGraph, p: WalkParams = WalkParams(), solver: str = "auto", core: str = "projected", symmetric: bool = False, t: Transitions | None = None, svd: Svd | None = None) -> SubspaceIndex:
    """Everything that does not depend on the queries."""
    own = t is None
    t = t or Transitions.of(g)
    svd = svd or truncated_svd(t, p, solver)
    solved = solve_core(t, svd, p, core)
    r = svd.r
    arrays = lambda df, name: df.select("node", F.array(*names(r)).alias(name))
    zeros = F.array(*[F.lit(0.0)] * r)
    if symmetric:
        rows = t.nodes.join(arrays(times_small(svd.b, math.sqrt(p.c) * symmetric_root(solved.value)), "b"), "node", "left").select("node", F.coalesce("b", zeros).alias("b"))
    else:
        both = arrays(svd.b, "b").join(arrays(times_small(svd.b, solved.value), "f"), "node")
        rows = t.nodes.join(both, "node", "left").select("node", F.coalesce("b", zeros).alias("b"), F.coalesce("f", zeros).alias("f"))
    notes = {"turns": solved.turns, "last_increment": solved.last_increment, "radius": solved.radius, "rel_gap": svd.rel_gap, "passes": svd.passes, "residual": svd.residual}
    out = SubspaceIndex(durable(rows), solved.value, svd.d, p, symmetric, notes)
    if own:
        t.release()
    return out


def diagnose(idx: SubspaceIndex) -> dict:
    """Radius of the step, damped radius (the series needs it below 1), gap, last increment, energy."""
    d = dict(idx.diagnostics)
    d["damped_radius"] = idx.params.c * d["radius"] ** 2
    d["energy"] = float((idx.d**2).sum())
    return d


def _queries(idx: SubspaceIndex, queries: DataFrame | list[int]) -> tuple[np.ndarray, np.ndarray]:
    """(ids, rows of the right factor) of the distinct queries, in order of id; |Q| * r numbers."""
    spark = idx.factor.sparkSession
    if isinstance(queries, list):
        queries = spark.createDataFrame([(int(q),) for q in queries], "query long")
    wanted = queries.select(F.col("query").cast("long").alias("node")).distinct()
    found = idx.factor.select("node", "b").join(F.broadcast(wanted), "node", "right").orderBy("node").collect()  # query sets are given by the user
    lost = [r["node"] for r in found if r["b"] is None]
    if lost:
        raise UnknownNode(f"{len(lost)} queries are no nodes, among them {lost[:5]}")
    return np.array([r["node"] for r in found], np.int64), np.array([r["b"] for r in found]).reshape(len(found), idx.r)


def _scorer(idx: SubspaceIndex, ids: np.ndarray, right: np.ndarray):
    """A function from a batch of the factor to its nodes and dense scores against the queries."""
    left, scale = ("b", 1.0) if idx.symmetric else ("f", idx.params.c)
    mult = scale * right.T

    def score(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        nodes = batch.column(batch.schema.get_field_index("node")).to_numpy()
        rows = batch.column(batch.schema.get_field_index(left)).flatten().to_numpy(zero_copy_only=False).reshape(len(nodes), -1)
        s = rows @ mult
        if not len(ids):
            return nodes, s
        at = np.searchsorted(ids, nodes)
        hit = np.flatnonzero((at < len(ids)) & (ids[np.minimum(at, len(ids) - 1)] == nodes))
        s[hit, at[hit]] += 1.0
        return nodes, s

    return score


def _chunks(idx: SubspaceIndex, ids: np.ndarray, right: np.ndarray, chunk: int = CHUNK) -> list[tuple]:
    """(ids, scorer) of runs of queries: a task holds ROWS times chunk scores at once, however many there are."""
    return [(ids[s : s + chunk], _scorer(idx, ids[s : s + chunk], right[s : s + chunk])) for s in range(0, len(ids), chunk)]


def multi_source(idx: SubspaceIndex, queries: DataFrame | list[int], chunk: int = CHUNK, max_cells: float | None = None) -> DataFrame:
    """(node, query, score) of every node against every distinct query: a map over the factor, in
    chunks of queries. With max_cells, an answer with more cells is refused; top_k is the way then."""
    ids, right = _queries(idx, queries)
    if max_cells is not None and (cells := float(len(ids)) * idx.factor.count()) > max_cells:
        raise BudgetExceeded("a full answer", cells, max_cells)
    chunks = _chunks(idx, ids, right, chunk)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, ROWS):
                for some, score in chunks:
                    nodes, m = score(batch.slice(at, ROWS))
                    yield pa.RecordBatch.from_arrays([pa.array(np.repeat(nodes, len(some))), pa.array(np.tile(some, len(nodes))), pa.array(m.ravel())], ["node", "query", "score"])

    return idx.factor.mapInArrow(run, "node long, query long, score double")


def query(idx: SubspaceIndex, q: int) -> DataFrame:
    """One source: the special case of a single query."""
    return multi_source(idx, [q])


def all_pairs(idx: SubspaceIndex, max_cells: float = MAX_CELLS) -> DataFrame:
    """Every node a query: refused beyond max_cells, for the answer is larger than the graph."""
    n = idx.factor.count()
    if float(n) * n > max_cells:
        raise BudgetExceeded("all pairs", float(n) * n, max_cells)
    return multi_source(idx, idx.factor.select(F.col("node").alias("query")))


def top_k(idx: SubspaceIndex, queries: DataFrame | list[int], k: int = 10, exclude_self: bool = True) -> DataFrame:
    """(query, rank, node, score), ties by node. Each task keeps its own k best a query, so the
    shuffle carries k rows a query and task, whatever the number of nodes."""
    ids, right = _queries(idx, queries)
    chunks = _chunks(idx, ids, right)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = [(np.empty((0, len(some)), np.int64), np.empty((0, len(some)))) for some, _ in chunks]
        for batch in batches:
            for at in range(0, batch.num_rows, ROWS):
                for c, (some, score) in enumerate(chunks):
                    nodes, s = score(batch.slice(at, ROWS))
                    if exclude_self:
                        s[nodes[:, None] == some[None, :]] = -np.inf
                    s = np.concatenate((best[c][1], s))
                    n = np.concatenate((best[c][0], np.broadcast_to(nodes[:, None], (len(nodes), len(some)))))
                    order = np.lexsort((n, -np.round(s, 12)), axis=0)[:k]
                    best[c] = np.take_along_axis(n, order, 0), np.take_along_axis(s, order, 0)
        for (some, _), (n, s) in zip(chunks, best, strict=True):
            good = np.isfinite(s)
            yield pa.RecordBatch.from_arrays([pa.array(np.broadcast_to(some[None, :], n.shape)[good]), pa.array(n[good]), pa.array(s[good])], ["query", "node", "score"])

    local = idx.factor.mapInArrow(run, "query long, node long, score double")
    best = Window.partitionBy("query").orderBy(F.desc(F.round("score", 12)), "node")
    return local.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query", "rank", "node", "score")


def relevance(idx: SubspaceIndex, queries: DataFrame | list[int], agg: str = "sum") -> DataFrame:
    """(node, score): scores over a query set. For sums and means the query rows are added first,
    so that one product a node is left."""
    ids, right = _queries(idx, queries)
    if agg in ("sum", "avg"):
        left, scale = ("b", 1.0) if idx.symmetric else ("f", idx.params.c)
        total = scale * right.sum(axis=0)
        dot = F.aggregate(F.zip_with(left, F.lit(total.tolist()), lambda a, b: a * b), F.lit(0.0), lambda acc, x: acc + x)
        here = idx.factor.sparkSession.createDataFrame([(int(i),) for i in ids], "q long")
        rows = idx.factor.join(F.broadcast(here), F.col("node") == F.col("q"), "left")  # the given query set
        score = dot + F.when(F.col("q").isNotNull(), 1.0).otherwise(0.0)
        return rows.select("node", (score / len(ids) if agg == "avg" else score).alias("score"))
    chunks = _chunks(idx, ids, right)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, ROWS):
                part = batch.slice(at, ROWS)
                most = np.max([score(part)[1].max(axis=1) for _, score in chunks], axis=0)
                yield pa.RecordBatch.from_arrays([part.column(part.schema.get_field_index("node")), pa.array(most)], ["node", "score"])

    return idx.factor.mapInArrow(run, "node long, score double")


def pair_scores(idx: SubspaceIndex, pairs: DataFrame) -> DataFrame:
    """(a, b, score) of given pairs: two joins, no dense block."""
    left, scale = ("b", 1.0) if idx.symmetric else ("f", idx.params.c)
    fa = idx.factor.select(F.col("node").alias("a"), F.col(left).alias("_l"))
    fb = idx.factor.select(F.col("b").alias("_r"), F.col("node").alias("b"))
    dot = F.aggregate(F.zip_with("_l", "_r", lambda x, y: x * y), F.lit(0.0), lambda acc, x: acc + x)
    return pairs.select("a", "b").join(fa, "a").join(fb, "b").select("a", "b", (F.when(F.col("a") == F.col("b"), 1.0).otherwise(0.0) + scale * dot).alias("score"))


def scale_scores(scores: DataFrame, c: float) -> DataFrame:
    """The scaled score: (1 - c) times the all-meetings score."""
    return scores.withColumn("score", F.col("score") * (1 - c))


def similarity(g: WalkGraph, queries: DataFrame | list[int], c: float = 0.6, r: int = 5, eps: float = 1e-5, solver: str = "auto") -> DataFrame:
    """From arcs to scores in one call."""
    return multi_source(build_index(g, WalkParams(c=c, r=r, eps=eps), solver), queries)


def save_index(idx: SubspaceIndex, path: str, fingerprint: str = "") -> None:
    """The factor in ranges of node, so that look-ups of queries skip most row groups, and a manifest."""
    spark = idx.factor.sparkSession
    idx.factor.repartitionByRange("node").sortWithinPartitions("node").write.mode("overwrite").parquet(f"{path}/factor")
    manifest = {"params": asdict(idx.params), "w": idx.w.tolist(), "d": idx.d.tolist(), "symmetric": idx.symmetric, "diagnostics": idx.diagnostics, "fingerprint": fingerprint}
    spark.createDataFrame([(json.dumps(manifest),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def load_index(spark: SparkSession, path: str, fingerprint: str | None = None) -> SubspaceIndex:
    m = json.loads(spark.read.text(f"{path}/manifest").first()["value"])
    if fingerprint is not None and m["fingerprint"] != fingerprint:
        warnings.warn("the index belongs to another state of the graph", stacklevel=2)
    factor = spark.read.schema("node LONG, b ARRAY<DOUBLE>" + ("" if m["symmetric"] else ", f ARRAY<DOUBLE>")).parquet(f"{path}/factor")
    return SubspaceIndex(factor, np.array(m["w"]), np.array(m["d"]), WalkParams(**m["params"]), m["symmetric"], m["diagnostics"])


def graph_fingerprint(g: WalkGraph) -> str:
    """A digest of the arcs that does not depend on their order."""
    r = g.arcs.agg(F.count("*").alias("m"), F.sum(F.xxhash64("src", "dst", "weight").cast("decimal(38,0)")).alias("h")).first()
    return f"{r['m']}:{r['h']}"


