"""Graphs of the given tables: distributed decompositions, accuracy over rank, plans, costs."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from meetwalk.graph import builders as B
from meetwalk.graph.ids import dense_ids
from meetwalk.graph.model import Transitions, WalkGraph
from meetwalk.graph.stats import adjacency_lists, approximate_sizes, degree_quantiles, graph_summary, held_out, sample_queries
from meetwalk.linalg.blocks import cross_gram, from_numpy, gram, spmm, times_small, vec_sum
from meetwalk.linalg.svd import dense_transition, start_block, svd_residual, truncated_svd
from meetwalk.linalg.tensor import stack_columns_rows, tensor_rows
from meetwalk.measures.accuracy import energy, error_drop
from meetwalk.measures.cost import predicted_cost, stage_cost
from meetwalk.measures.resources import phase_report, scaling_slope, speedup, timed
from meetwalk.methods import series, subspace
from meetwalk.params import BudgetExceeded, WalkParams
from meetwalk.sources.random_graph import random_graph
from meetwalk.sources.tables import load_table
from meetwalk.workloads import experiments, queries


@pytest.fixture(scope="module")
def t(spark):
    g = WalkGraph.of(B.user_succession(load_table(spark, "/root/testdata/sf0.01", "events")))
    return Transitions.of(g)


def test_passes_match_dense_products(spark, t):
    ids, m = dense_transition(t)
    x = np.random.default_rng(0).standard_normal((len(ids), 5))
    v = from_numpy(spark, ids, x)
    for transpose, want in ((False, m @ x), (True, m.T @ x)):
        for kw in ({}, {"block": 2}, {"salt": 3}):
            got = spmm(t, v, transpose, **kw).toPandas().sort_values("node")
            assert np.allclose(got.drop(columns="node").to_numpy(), want, atol=1e-12)
    assert np.allclose(gram(v), x.T @ x) and np.allclose(cross_gram(v, v), x.T @ x)
    wide = times_small(v, np.ones((5, 20))).toPandas().sort_values("node")
    assert np.allclose(wide.drop(columns="node").to_numpy(), x @ np.ones((5, 20)))


@pytest.mark.parametrize("solver", ["block_power", "block_krylov"])
def test_distributed_solver_on_a_gap(t, solver):
    p = WalkParams(r=1, max_passes=6)
    want, got = truncated_svd(t, p, "driver"), truncated_svd(t, p, solver)
    assert np.allclose(got.d, want.d, atol=1e-6)
    assert svd_residual(t, want) < 1e-12 and got.residual < 1e-6
    a = subspace.multi_source(subspace.build_index(None, p, t=t, svd=want), [1, 2]).toPandas().sort_values(["node", "query"])
    b = subspace.multi_source(subspace.build_index(None, p, t=t, svd=got), [1, 2]).toPandas().sort_values(["node", "query"])
    assert np.allclose(a["score"], b["score"], atol=1e-5)


def test_noise_does_not_depend_on_partitions(t):
    a, b = (start_block(t.nodes.repartition(k), 3, 1).toPandas().sort_values("node").to_numpy() for k in (1, 7))
    assert np.array_equal(a, b) and abs(a[:, 1:].mean()) < 0.3


def test_truncated_rank_against_a_dense_fixed_point(t):
    ids, m = dense_transition(t)
    b, d, ct = np.linalg.svd(m.T)
    cut = (b[:, :5] * d[:5]) @ ct[:5]
    s = np.eye(len(ids))
    for _ in range(80):
        s = 0.6 * cut @ s @ cut.T + np.eye(len(ids))
    idx = subspace.build_index(None, WalkParams(r=5, eps=1e-13), "driver", core="squaring", t=t)
    got = subspace.multi_source(idx, [int(ids[3])]).toPandas().sort_values("node")["score"]
    assert np.allclose(got, s[:, 3], atol=1e-9)


def test_error_falls_with_rank(spark):
    rows = experiments.accuracy_by_rank(spark, "/root/testdata/sf0.01", ranks=(5, 50, 100), n_queries=30).orderBy("r").collect()
    errors = [r["avg_diff"] for r in rows]
    assert errors[0] > errors[1] > errors[2] and 1e-5 < errors[2] < errors[0] < 2e-3
    assert error_drop(spark.createDataFrame(rows)).filter("absolute > 0").count() == 0


def test_co_part_error_falls_with_rank(spark):
    rows = experiments.accuracy_by_rank(spark, "/root/testdata/sf0.001", "co_part", (10, 50, 150), 30).orderBy("r").collect()
    errors = [r["avg_diff"] for r in rows]
    assert errors[0] > errors[1] > errors[2]


def test_walk_mass(t):
    w = series.walk_vectors(t, [1, 2], 4).groupBy("seed", "k").agg(F.sum("mass").alias("m")).collect()
    assert all(r["m"] <= 1 + 1e-12 for r in w) and len(w) == 10


def test_statistics(spark, t):
    g = WalkGraph.of(t.by_dst.select("src", "dst"))
    s = graph_summary(g).first()
    assert (s["n"], s["m"]) == (150, 7966)
    assert abs(approximate_sizes(g.arcs).first()["sources"] - 150) < 15
    assert degree_quantiles(g).first()["indeg_max"] >= 53
    assert adjacency_lists(g.arcs).count() == 150
    assert 0 < held_out(g.nodes).filter("held_out").count() < 150
    assert sample_queries(g.nodes, 10).count() == 10


def test_dense_ids_follow_the_order(spark):
    keys = spark.createDataFrame([(k,) for k in ["b", "a", "c", "a", None]], "key string")
    assert sorted(map(tuple, dense_ids(keys).collect())) == [("a", 0), ("b", 1), ("c", 2)]


def test_other_builders(spark):
    e = load_table(spark, "/root/testdata/sf0.001", "events")
    assert B.reply_within(e, 60).count() > 0 and B.previous_other(e).count() > 0
    assert B.activity_last_hour(e).filter("recent < 1").count() == 0
    assert B.user_succession_top(e).groupBy("src").count().filter("count > 3").count() == 0
    assert random_graph(spark, 50, 3).count() <= 150
    url = spark.createDataFrame([("https://www.a.org:80/x?y#z",), ("http://m.b.net",)], "u string")
    assert [r[0] for r in url.select(B.host(F.col("u"))).collect()] == ["a.org", "b.net"]


def test_relational_tensor_forms(spark):
    a = spark.createDataFrame([(0, 0, 2.0), (1, 1, 3.0)], "i long, j long, val double")
    got = {(r["i"], r["j"]): r["val"] for r in tensor_rows(a, a, 2, 2).collect()}
    want = np.kron(np.diag([2, 3]), np.diag([2, 3]))
    assert all(want[k] == v for k, v in got.items()) and len(got) == 4
    assert {r["at"] for r in stack_columns_rows(a, 2).collect()} == {0, 3}
    v = spark.createDataFrame([(1, [1.0, 2.0]), (1, [3.0, 4.0])], "k long, v array<double>")
    assert vec_sum(v, "k", "v").first()["v"] == [4.0, 6.0]
    with pytest.raises(BudgetExceeded):
        tensor_rows(a, a, 2, 2, max_cells=3)


def test_cost_formulas(spark):
    rows = {(r["graph"], r["method"]): r for r in predicted_cost(spark).collect()}
    assert rows["TW", "subspace"]["status"] == "ok" and rows["WB", "subspace"]["status"] == "ok"
    assert all(rows[g, m]["status"] == "over_budget" for g in ("TW", "WB") for m in ("tensor", "iteration", "squaring", "sketch", "evolving"))
    assert rows["P2P", "tensor"]["cells"] / rows["P2P", "subspace"]["cells"] > 10_312
    small, large = (predicted_cost(spark, [("g", 1000 * k, 100 * k)], q=0).filter("method = 'subspace'").first()["time"] for k in (1, 10))
    assert large == pytest.approx(10 * small)
    assert stage_cost(spark, as_printed=False).filter("stage = 'query'").first()["cells"] > stage_cost(spark).filter("stage = 'query'").first()["cells"]


def test_reports(spark):
    rows = [("g", m, "query", 5, q, 0.6, s * q, 1, 8, "ok") for m, s in (("subspace", 0.1), ("sweep", 1.0)) for q in (10, 100)]
    b = spark.createDataFrame(rows, "graph string, method string, phase string, r int, q int, c double, seconds double, cells long, bytes long, status string")
    assert {r["method"]: round(r["orders"], 6) for r in speedup(b).collect()} == {"subspace": 0.0, "sweep": 1.0}
    assert all(abs(r["slope"] - 1) < 1e-9 for r in scaling_slope(b, "q").collect())
    assert phase_report(b).filter("graph is null and method is null and phase is null").count() == 1
    assert energy(spark.createDataFrame([(0, 2.0), (1, 1.0)], "j int, sigma double")).orderBy("j").first()["share"] == pytest.approx(0.8)

    def refuse():
        raise BudgetExceeded("x", 2, 1)

    assert timed(refuse)[1].status == "over_budget"


def test_plans(spark, t):
    plan = lambda df: df._jdf.queryExecution().toString()
    d = "/root/testdata/sf0.001"
    errors = load_table(spark, d, "events").filter("event_type = 'error'").select("user_id")
    assert "PushedFilters: [IsNotNull(event_type), EqualTo(event_type,error)]" in plan(errors) and "ReadSchema: struct<user_id:bigint,event_type:string>" in plan(errors)
    idx = subspace.build_index(None, WalkParams(r=5), "driver", t=t)
    assert "Exchange" not in plan(subspace.multi_source(idx, [1, 2])).split("== Physical Plan ==")[1]
    p = plan(spmm(t, start_block(t.nodes, 4, 1))).split("== Physical Plan ==")[1]
    assert "CartesianProduct" not in p and "BroadcastNestedLoopJoin" not in p
    assert "WindowGroupLimit" in plan(subspace.top_k(idx, [1], 3))


def test_hashed_top_k(t):
    from meetwalk.methods.approximate import approx_top_k, recall

    idx = subspace.build_index(None, WalkParams(r=20), "driver", symmetric=True, t=t)
    q = [1, 2, 3, 4]
    assert recall(idx, q, 10, bits=2, tables=16) >= 0.9
    exact = {(r["query"], r["node"]): r["score"] for r in subspace.multi_source(idx, q).collect()}
    assert all(abs(exact[r["query"], r["node"]] - r["score"]) < 1e-12 for r in approx_top_k(idx, q, 5).collect())
    with pytest.raises(ValueError):
        approx_top_k(subspace.build_index(None, WalkParams(r=2), "driver", t=t), q)


def test_published_layout(spark):
    rows = spark.createDataFrame([("g", 5, 0.2), ("g", 10, 0.1)], "graph string, r int, avg_diff double")
    assert experiments.accuracy_layout(rows).columns == ["graph", "5", "10"]


@pytest.mark.parametrize("name", ["categorised"])
def test_full_rank_answers_beyond_the_driver(spark, sf, monkeypatch, name):
    """Graphs that the driver cannot decompose get the same rows from the exact series."""
    want = {tuple(r)[:-1]: r["score"] for r in getattr(queries, name)(spark, sf).collect()}
    monkeypatch.setattr(queries, "DRIVER_NODES", 3, raising=False)

    def refuse(*_):
        raise ValueError("more than 3 nodes")

    monkeypatch.setattr(queries, "_full_index", refuse)
    got = {tuple(r)[:-1]: r["score"] for r in getattr(queries, name)(spark, sf).collect()}
    assert want.keys() == got.keys() and want
    assert all(abs(want[k] - got[k]) < 2e-6 for k in want)


def test_experiments_run_the_whole_workloads(spark, monkeypatch):
    """Graphs, methods, query counts and ranks of SURVEY 2.6, whatever their rows say."""
    asked = []

    class Stub:
        release = staticmethod(lambda: None)

    def run(t, name, method, k, p):
        asked.append((name, method, k, p.r))
        return [(name, method, "query", p.r, k, p.c, None, 0, 0, "ok")]

    monkeypatch.setattr(experiments, "graph", lambda *_: None)
    monkeypatch.setattr(experiments.Transitions, "of", lambda *_: Stub)
    monkeypatch.setattr(experiments, "run_method", run)
    all_of = lambda graphs, sizes, ranks: {(g, m, k, r) for g in graphs for m in ("subspace", "tensor", "iteration", "sweep") for k in sizes for r in ranks}
    experiments.total_time(spark, "")
    assert set(asked) >= all_of(("user_succession", "user_top3", "co_part", "purchase_supplier", "page_links", "vector_neighbours"), (100,), (5,))
    asked.clear()
    experiments.time_by_queries(spark, "")
    assert set(asked) >= all_of(("co_part", "purchase_supplier", "vector_neighbours"), (100, 300, 500, 700), (5,))
    asked.clear()
    experiments.time_by_rank(spark, "")
    assert set(asked) >= all_of(("user_succession",), (25,), (5, 10, 15, 20))
    assert all(set(experiments.ACCURACY[g]) >= {25, 50, 100, 200} for g in ("co_part", "user_top3", "vector_neighbours"))


def test_tensor_rival_runs_as_far_as_its_cells_go(spark):
    ring = spark.range(250).select(F.col("id").alias("src"), F.pmod(F.col("id") + 1, F.lit(250)).alias("dst"), F.lit(1.0).alias("weight"))
    t = Transitions.of(WalkGraph.of(ring).durable())
    assert [r[-1] for r in experiments.run_method(t, "ring", "tensor", 5, WalkParams(r=5))] == ["ok", "ok"]
    assert [r[-1] for r in experiments.run_method(t, "ring", "tensor", 5, WalkParams(r=20))] == ["over_budget"]
