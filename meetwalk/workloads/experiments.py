"""The published experiments on the given tables: rows of (graph, method, phase, ...) with status."""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.graph.model import Transitions, WalkGraph
from meetwalk.graph.stats import sample_queries
from meetwalk.linalg.core import core_kron_solve, core_squaring, core_weight
from meetwalk.linalg.svd import truncated_svd
from meetwalk.measures.accuracy import avg_diff
from meetwalk.measures.cost import predicted_cost
from meetwalk.measures.resources import held, timed
from meetwalk.methods import evolving, pairs_iter, series, sketch, squaring, subspace, tensor
from meetwalk.params import WalkParams
from meetwalk.sources.schemas import BENCH, struct
from meetwalk.workloads.queries import BUILDERS, graph

METHODS = ("subspace", "tensor", "iteration", "sweep")
#: Cells that rivals may fill in these runs: small, so that what cannot scale says so at once.
RIVAL_CELLS = 20_000_000


def _count(df: DataFrame) -> int:
    """Materialises an answer without sending it anywhere."""
    return df.agg(F.sum("score")).first()[0]


def _once(t: Transitions, key: object, run: Callable[[], object]) -> tuple:
    """The result and phase of something that no query set changes: measured once for a graph and its
    parameters, and reported with each query set."""
    if key not in t.kept:
        t.kept[key] = timed(run)
    return t.kept[key]


def run_method(t: Transitions, name: str, method: str, n_queries: int, p: WalkParams) -> list[tuple]:
    """Bench rows of one method: build and query phases where it has both."""
    n, m = _once(t, "sizes", lambda: (t.nodes.count(), t.by_dst.count()))[0]
    q = sample_queries(t.nodes, n_queries)
    k = min(n, n_queries)
    row = lambda phase, ph, cells: (name, method, phase, p.r, k, p.c, None if math.isnan(ph.seconds) else ph.seconds, int(cells), int(cells * 8), ph.status)
    if method == "subspace":
        idx, build = _once(t, (method, p), lambda: subspace.build_index(None, p, t=t))
        if idx is None:
            return [row("build", build, n * p.r)]
        _, ask = timed(lambda: _count(subspace.multi_source(idx, q)))
        return [row("build", build, n * p.r), row("query", ask, n * p.r + n * k)]
    if method == "tensor":
        def build_tensor():
            f = tensor.factors(t, p.r, n)
            return f, tensor.tensor_precompute(f, p.c, RIVAL_CELLS)

        if n * n * p.r * p.r > RIVAL_CELLS:
            return [(name, method, "build", p.r, k, p.c, None, n * n * p.r * p.r, n * n * p.r * p.r * 8, "over_budget")]
        pre, build = _once(t, (method, p), build_tensor)
        if pre is None:
            return [row("build", build, n * n * p.r * p.r)]
        places = np.searchsorted(pre[0].ids, sorted(r["query"] for r in q.collect()))
        _, ask = timed(lambda: tensor.tensor_query(pre[0], pre[1], places, p.c, RIVAL_CELLS))
        return [row("build", build, n * n * p.r * p.r), row("query", ask, n * n * p.r * p.r)]
    if method == "iteration":
        _, ph = _once(t, (method, p), lambda: _count(pairs_iter.fixed_point(t, p.c, p.r, max_cells=RIVAL_CELLS)))
        return [row("query", ph, n * n)]
    if method == "squaring":
        _, ph = _once(t, (method, p), lambda: _count(squaring.dense_squaring(t, p.c, p.eps, max_cells=RIVAL_CELLS)))
        return [row("query", ph, n * n)]
    if method == "sketch":
        _, ph = timed(lambda: _count(sketch.gaussian_sketch(t, q, p.c, p.r, 64)))
        return [row("query", ph, n * 64)]
    _, ph = timed(lambda: _count(series.sweep(t, q, p.c, p.r, shared=method != "sweep_each")))
    return [row("query", ph, n * k * (p.r + 1) + m)]


def sweep_grid(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...], methods: tuple[str, ...] = METHODS, sizes: tuple[int, ...] = (100,), ranks: tuple[int, ...] = (5,), cs: tuple[float, ...] = (0.6,)) -> DataFrame:
    rows = []
    for name in graphs:
        t = Transitions.of(graph(spark, sf_dir, name))
        for c in cs:
            for r in ranks:
                for k in sizes:
                    for method in methods:
                        rows += run_method(t, name, method, k, WalkParams(c=c, r=r))
        t.release()
    return spark.createDataFrame(rows, struct(BENCH))


def total_time(s: SparkSession, d: str, graphs: tuple[str, ...] = ("user_succession", "user_top3", "co_part", "purchase_supplier", "page_links", "vector_neighbours", "nation_flow")) -> DataFrame:
    """Total time by graph and method, defaults throughout."""
    return sweep_grid(s, d, graphs)


def time_by_queries(s: SparkSession, d: str, sizes: tuple[int, ...] = (100, 300, 500, 700), graphs: tuple[str, ...] = ("co_part", "purchase_supplier", "vector_neighbours")) -> DataFrame:
    """Phases and totals over the number of queries, and a few of them on the succession graph."""
    return sweep_grid(s, d, graphs, METHODS, sizes).unionByName(sweep_grid(s, d, ("user_succession",), METHODS, (10, 50, 100)))


def time_by_rank(s: SparkSession, d: str, ranks: tuple[int, ...] = (5, 10, 15, 20)) -> DataFrame:
    """Totals over the rank; the steps of rivals follow it."""
    return sweep_grid(s, d, ("user_succession",), METHODS, (100,), ranks)


def memory_cells(s: SparkSession, d: str, ranks: tuple[int, ...] = (5, 10, 20), sizes: tuple[int, ...] = (100, 300, 700)) -> DataFrame:
    """Cells of each method over rank and number of queries, from its formula and the graph's sizes."""
    parts = None
    for name in ("user_succession", "user_top3"):
        g = graph(s, d, name)
        n, m = g.n, g.arcs.count()
        for r in ranks:
            for q in sizes:
                part = predicted_cost(s, [(name, m, n)], r, q).withColumn("r", F.lit(r)).withColumn("q", F.lit(q)).withColumn("answer_cells", F.lit(float(n * min(q, n))))
                parts = part if parts is None else parts.unionByName(part)
    return parts


#: Ranks of the accuracy runs; the succession graph has few nodes, and smaller ranks instead.
ACCURACY = {"co_part": (25, 50, 100, 200), "user_top3": (25, 50, 100, 200), "vector_neighbours": (25, 50, 100, 200), "user_succession": (5, 25, 50, 100)}


def accuracy_by_rank(s: SparkSession, d: str, name: str | None = None, ranks: tuple[int, ...] | None = None, n_queries: int = 100, c: float = 0.6) -> DataFrame:
    """(graph, r, c, avg_diff) against the exact series, on one graph or all of ACCURACY. Ranks
    alone are for the succession graph."""
    rows = []
    for one in (name,) if name else ("user_succession",) if ranks else ACCURACY:
        t = Transitions.of(graph(s, d, one))
        q = sample_queries(t.nodes, n_queries)
        exact = subspace.durable(series.exact_scores(t, q, c))
        n = t.nodes.count()
        some = [r for r in ranks or ACCURACY.get(one, ACCURACY["co_part"]) if r <= n]
        svd = truncated_svd(t, WalkParams(c=c, r=max(some, default=1)))  # smaller ranks are its leading part
        for r in some:
            idx = subspace.build_index(None, WalkParams(c=c, r=r), t=t, svd=svd.cut(r))
            rows.append((one, r, c, avg_diff(subspace.multi_source(idx, q), exact, n, min(n, n_queries)).first()[0]))
        t.release()
    return s.createDataFrame(rows, "graph string, r int, c double, avg_diff double")


def accuracy_layout(rows: DataFrame) -> DataFrame:
    """The accuracy rows laid out as published: a row a graph, a column a rank."""
    return rows.groupBy("graph").pivot("r").agg(F.first("avg_diff"))


def damping(s: SparkSession, d: str, graphs: tuple[str, ...] = ("user_succession", "co_part")) -> DataFrame:
    """Accuracy and the damped radius for both customary values of c, on two graphs."""
    rows = []
    for name in graphs:
        t = Transitions.of(graph(s, d, name))
        q = sample_queries(t.nodes, 50)
        svd = truncated_svd(t, WalkParams(r=5))  # c has no part in it
        for c in (0.6, 0.8):
            idx = subspace.build_index(None, WalkParams(c=c, r=5), t=t, svd=svd)
            gap = avg_diff(subspace.multi_source(idx, q), series.exact_scores(t, q, c, 1e-8), t.nodes.count(), 50).first()[0]
            rows.append((name, c, subspace.diagnose(idx)["damped_radius"], gap))
        t.release()
    return s.createDataFrame(rows, "graph string, c double, damped_radius double, avg_diff double")


def tolerance(s: SparkSession, d: str) -> DataFrame:
    """Error of the core against the direct solution over eps, by both readings of the bound."""
    t = Transitions.of(graph(s, d, "user_succession"))
    svd = truncated_svd(t, WalkParams(r=10))
    step = subspace.subspace_step(svd)
    best = core_kron_solve(step, 0.6)
    rows = []
    for eps in (1e-2, 1e-5, 1e-8):
        for longer in (True, False):
            g = core_squaring(step, 0.6, eps, longer)
            rows.append((eps, longer, g.turns, float(np.abs(g.value - best).max()), float(np.abs(core_weight(svd.d, g.value) - core_weight(svd.d, best)).max())))
    return s.createDataFrame(rows, "eps double, longer boolean, turns int, core_error double, weight_error double")


def memory_measured(s: SparkSession, d: str, graphs: tuple[str, ...] = ("user_succession", "user_top3", "vector_neighbours"), ranks: tuple[int, ...] = (5, 20), sizes: tuple[int, ...] = (100, 300)) -> DataFrame:
    """(graph, method, phase, r, q, bytes, driver_peak_mb, status): bytes that each phase's result
    takes when it is held, by rank and number of queries; the driver's peak is that of the process so far."""
    rows = []
    for name in graphs:
        t = Transitions.of(graph(s, d, name))
        for r in ranks:
            idx = subspace.build_index(None, WalkParams(r=r), t=t)
            forms = {("subspace", "build", 0): lambda idx=idx: idx.factor, ("iteration", "query", 0): lambda r=r: pairs_iter.fixed_point(t, 0.6, r, max_cells=RIVAL_CELLS)}
            for k in sizes:
                q = sample_queries(t.nodes, k)
                forms["subspace", "query", k] = lambda idx=idx, q=q: subspace.multi_source(idx, q)
                forms["sweep", "query", k] = lambda r=r, q=q: series.sweep(t, q, 0.6, r)
            for (method, phase, k), run in forms.items():
                out, ph = timed(lambda run=run: held(run()))
                rows.append((name, method, phase, r, k, out[1] if out else None, ph.peak_mb, ph.status))
                if out:
                    out[0].unpersist()
        t.release()
    return s.createDataFrame(rows, "graph string, method string, phase string, r int, q int, bytes long, driver_peak_mb double, status string")


def six_methods(s: SparkSession, d: str, name: str = "user_succession", n_queries: int = 5) -> DataFrame:
    """(graph, method, seconds, avg_diff, status): all methods on one small graph, with their mean gap to
    the exact scores. Queries without in-links would tell nothing, for their only score is their own: on the
    nation graph all of the first ones are such. The evolving method starts from a graph that lacks some arcs, which then come."""
    g = graph(s, d, name)
    t = Transitions.of(g)
    q = sample_queries(t.nodes, n_queries)
    n, p = t.nodes.count(), WalkParams(r=5)
    exact = subspace.durable(series.exact_scores(t, q, p.c))

    def by_tensor() -> DataFrame:
        tensor.check_tensor(n, p.r, RIVAL_CELLS)  # before n by n matrices are decomposed
        f = tensor.factors(t, p.r, n)
        places = np.searchsorted(f.ids, sorted(r["query"] for r in q.collect()))
        return tensor.score_rows(s, f, places, tensor.tensor_query(f, tensor.tensor_precompute(f, p.c, RIVAL_CELLS), places, p.c, RIVAL_CELLS))

    def by_evolving() -> DataFrame:
        late = g.arcs.filter("(src + dst) % 5 = 0")
        before = WalkGraph(g.arcs.join(late.select("src", "dst"), ["src", "dst"], "left_anti"), g.nodes)
        state = evolving.start(before, q, p.c, 12)
        return evolving.evolve_query(evolving.evolve(state, late, late.limit(0).select("src", "dst")))

    asked = q.select("query")
    runs = {
        "subspace": lambda: subspace.multi_source(subspace.build_index(None, p, t=t), q),
        "tensor": by_tensor,
        "iteration": lambda: pairs_iter.fixed_point(t, p.c, p.r, max_cells=RIVAL_CELLS).join(asked, "query", "left_semi"),
        "sweep": lambda: series.sweep(t, q, p.c, p.r),
        "sweep_each": lambda: series.sweep(t, q, p.c, p.r, shared=False),
        "squaring": lambda: squaring.dense_squaring(t, p.c, p.eps, max_cells=RIVAL_CELLS).join(asked, "query", "left_semi"),
        "sketch": lambda: sketch.gaussian_sketch(t, q, p.c, 8, 64),
        "evolving": by_evolving,
    }
    rows = []
    for method, run in runs.items():
        out, ph = timed(lambda run=run: subspace.durable(run().select("node", "query", "score")))
        gap = avg_diff(out, exact, n, n_queries).first()[0] if out is not None else None
        rows.append((name, method, None if math.isnan(ph.seconds) else ph.seconds, gap, ph.status))
    t.release()
    return s.createDataFrame(rows, "graph string, method string, seconds double, avg_diff double, status string")


#: These report times or depend on floating-point detail, so they have no SQL.
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "experiment_total_time": total_time,
    "experiment_time_by_queries": time_by_queries,
    "experiment_time_by_rank": time_by_rank,
    "experiment_memory": memory_cells,
    "experiment_memory_measured": memory_measured,
    "experiment_accuracy_by_rank": accuracy_by_rank,
    "experiment_damping": damping,
    "experiment_tolerance": tolerance,
    "experiment_six_methods": six_methods,
}

__all__ = ["BUILDERS", "QUERIES", "sweep_grid"]
