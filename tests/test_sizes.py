"""Graphs beyond what the driver decomposes densely: the same rows by other ways."""

import numpy as np
import pytest

from meetwalk.graph import builders
from meetwalk.graph.model import Transitions, WalkGraph
from meetwalk.linalg import local, svd
from meetwalk.methods import pairs_iter, series, squaring, subspace
from meetwalk.params import WalkParams
from meetwalk.workloads import checks, experiments, queries


@pytest.fixture
def large(monkeypatch):
    """Every graph counts as too large for a dense decomposition on the driver."""

    def refuse(*_):
        raise ValueError("more than 3 nodes")

    def switch():
        monkeypatch.setattr(queries, "DRIVER_NODES", 3)
        monkeypatch.setattr(svd, "DRIVER_NODES", 3)
        monkeypatch.setattr(svd, "dense_transition", refuse)
        monkeypatch.setattr(experiments.tensor, "dense_transition", refuse)

    return switch


def keyed(df):
    return {tuple(r)[:-1]: r[-1] for r in df.collect()}


def same(want, got, tol=2e-6):
    assert want.keys() == got.keys() and want
    assert all(abs(want[k] - got[k]) <= tol for k in want)


def test_rank_one_beyond_the_driver(spark, sf, large):
    want = keyed(queries.rank_one(spark, sf))
    large()
    same(want, keyed(queries.rank_one(spark, sf)))


def test_health_beyond_the_driver(spark, sf, large):
    want = checks.health(spark, sf).first()
    large()
    assert np.allclose(want, checks.health(spark, sf).first(), atol=2e-6)


def test_tolerance_beyond_the_driver(spark, sf, large):
    want = experiments.tolerance(spark, sf).collect()
    large()
    got = experiments.tolerance(spark, sf).collect()
    assert [tuple(r)[:3] for r in want] == [tuple(r)[:3] for r in got]
    assert np.allclose([tuple(r)[4] for r in want], [tuple(r)[4] for r in got], atol=1e-6)


def test_local_decomposition_has_the_leading_values(spark, sf, monkeypatch):
    t = Transitions.of(queries.graph(spark, "/root/testdata/sf0.01", "user_succession"))
    want = svd.truncated_svd(t, WalkParams(r=5), "driver")
    monkeypatch.setattr(svd, "DRIVER_NODES", 3)
    got = svd.truncated_svd(t, WalkParams(r=5))
    assert np.allclose(want.d, got.d, atol=1e-9) and got.passes
    few = [keyed(subspace.multi_source(subspace.build_index(None, WalkParams(r=5), t=t, svd=x), [1, 2])) for x in (want, got)]
    same(*few)


def test_sweep_inside_tasks_equals_the_joins(spark, sf, monkeypatch):
    t = Transitions.of(queries.graph(spark, sf, "user_succession"))
    q = queries._sample(t, 6)
    inside, few = keyed(series.sweep(t, q, 0.6, 8)), keyed(series.exact_relevance(t, q, 0.6, 1e-6))
    assert t.kept["local"] is not None
    monkeypatch.setattr(local, "LOCAL_ARCS", 3)
    t.kept.clear()
    same(inside, keyed(series.sweep(t, q, 0.6, 8)), 1e-12)
    assert t.kept["local"] is None
    same(few, keyed(series.exact_relevance(t, q, 0.6, 1e-6)), 1e-12)


def test_exact_scores_take_few_jobs(spark, sf):
    """About 47 passes forward and back are no jobs of their own."""
    t = Transitions.of(queries.graph(spark, sf, "user_succession"))
    q = queries._sample(t, 6)
    spark.sparkContext.setJobGroup("exact", "exact")
    series.exact_scores(t, q, 0.6).collect()
    jobs = spark.sparkContext.statusTracker().getJobIdsForGroup("exact")
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert len(jobs) < 40


def test_full_rank_by_blocks_beyond_the_driver(spark, sf, large, monkeypatch):
    want = keyed(checks.QUERIES["block_power_succession_full"](spark, sf))
    large()
    monkeypatch.setattr(svd, "_block", lambda *_: 1 / 0)
    same(want, keyed(checks.QUERIES["block_power_succession_full"](spark, sf)))


@pytest.mark.parametrize("name", ["squaring_turns", "shared_in_neighbours", "duplicate_walks_toy", "ladder_vector_only", "core_forms", "ladder_toy", "published_error", "predicted_cost", "published_datasets", "stage_cost", "predicted_speedup", "predicted_slope"])
def test_reads_given_tables(spark, sf, monkeypatch, name):
    read = []

    def recorder(module):
        plain = module.load_table
        monkeypatch.setattr(module, "load_table", lambda s, d, table: read.append(table) or plain(s, d, table))

    recorder(queries)
    recorder(checks)
    assert {**queries.QUERIES, **checks.QUERIES}[name](spark, sf).count() > 0
    assert read


@pytest.mark.parametrize("name", ["arcs_reply_within", "arcs_shared_lines"])
def test_pairs_that_meet_are_not_shuffled(spark, sf, monkeypatch, name):
    got = queries.QUERIES[name](spark, sf)
    assert "Join" not in got._jdf.queryExecution().toString() and "Exchange" not in got._jdf.queryExecution().toString()
    monkeypatch.setattr(builders, "LOCAL_ARCS", 0)
    want = queries.QUERIES[name](spark, sf)
    assert sorted(got.collect()) == sorted(want.collect()) and want.count()


def test_categorised_without_its_arcs(spark, monkeypatch):
    d = "/root/testdata/sf0.01"
    want = keyed(queries.categorised(spark, d))
    monkeypatch.setattr(queries, "DRIVER_NODES", 3)
    monkeypatch.setattr(queries, "graph", lambda *_: 1 / 0)
    same(want, keyed(queries.categorised(spark, d)))


def test_all_pairs_inside_a_task_equal_the_joins(spark, sf, monkeypatch):
    """A join of all pairs with all arcs has many rows for each cell; none is planned (F7, F9, F12)."""
    t = Transitions.of(queries.graph(spark, sf, "user_succession"))
    runs = [lambda: pairs_iter.fixed_point(t, 0.6, 4), lambda: pairs_iter.scaled_fixed_point(t, 0.6, 3), lambda: squaring.dense_squaring(t, 0.6, turns=2)]
    inside = [run() for run in runs]
    assert not any("Join" in df._jdf.queryExecution().toString() for df in inside)
    inside = [keyed(df) for df in inside]
    monkeypatch.setattr(pairs_iter, "TASK_CELLS", 3)
    for want, run in zip(inside, runs, strict=True):
        same(keyed(run()), want, 1e-12)


def test_tensor_form_is_refused_before_it_decomposes(spark, sf, monkeypatch):
    """All rows of the comparison (F8), without an n by n decomposition that its cells rule out."""
    monkeypatch.setattr(experiments, "RIVAL_CELLS", 1_000)
    monkeypatch.setattr(experiments.tensor, "factors", lambda *_: (_ for _ in ()).throw(AssertionError("decomposed")))
    rows = {r["method"]: r["status"] for r in experiments.six_methods(spark, sf).collect()}
    assert rows["tensor"] == "over_budget" and len(rows) == 8


def test_what_no_query_changes_is_measured_once(spark, sf, monkeypatch):
    """index and all-pairs scores belong to a graph and rank, the rows to each number of queries."""
    built, real = [], subspace.build_index
    monkeypatch.setattr(subspace, "build_index", lambda *a, **k: built.append(1) or real(*a, **k))
    rows = experiments.sweep_grid(spark, sf, ("user_succession",), ("subspace", "iteration"), (3, 5), (2, 3)).collect()
    assert len(built) == 2 and len(rows) == 12 and {r["status"] for r in rows} == {"ok"}
    assert all(r["seconds"] > 0 for r in rows)


def test_smaller_ranks_come_from_one_decomposition(spark, sf, large, monkeypatch):
    """a graph is decomposed once, and beyond the driver's size leading parts equal the dense ones."""
    want = keyed(experiments.accuracy_by_rank(spark, sf, ranks=(2, 4), n_queries=5))
    calls, real = [], experiments.truncated_svd
    monkeypatch.setattr(experiments, "truncated_svd", lambda *a: calls.append(1) or real(*a))
    large()
    same(want, keyed(experiments.accuracy_by_rank(spark, sf, ranks=(2, 4), n_queries=5)), 1e-9)
    assert calls == [1]


def test_arcs_held_once_with_even_or_own_weights(spark):
    """Products both ways, and parts that no arc joins, against dense matrices (F6)."""
    rows = [(a + k, b + k, w) for k in (0, 100) for a, b, w in ((0, 1, 1.0), (2, 1, 3.0), (1, 0, 1.0), (3, 4, 1.0), (4, 3, 1.0), (0, 2, 2.0), (5, 5, 1.0))]
    for weights in (False, True):
        arcs = spark.createDataFrame(rows, "src long, dst long, weight double")
        t = Transitions.of(WalkGraph.of(arcs if weights else arcs.drop("weight")).durable())
        a = local.local_arcs(t)
        ids, m = svd.dense_transition(t)
        assert (a.even is None) == weights and np.array_equal(a.ids, ids) and np.allclose(a.dense(), m)
        x = np.random.default_rng(0).random((len(ids), 3))
        assert np.allclose(a.times(x), m @ x) and np.allclose(a.times(x, True, 2), m.T @ x)
        assert len(np.unique(local.parts(a))) == 6
        scores = keyed(series.exact_scores(t, [1, 103], 0.6))
        exact = pairs_iter.dense_fixed_point(m, 0.6, 47)
        assert all(abs(exact[list(ids).index(n), list(ids).index(q)] - s) < 1e-9 for (n, q), s in scores.items())
        assert {n for n, q in scores if q == 1} <= {0, 1, 2} and {n for n, q in scores if q == 103} <= {103, 104}
