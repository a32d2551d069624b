"""The six-node worked example on Spark: golden values, all methods, degenerate cases."""

import numpy as np
import pytest

from meetwalk.graph.builders import toy_talk
from meetwalk.graph.model import Transitions, WalkGraph, normalise, normalise_by_window
from meetwalk.graph.stats import common_in_neighbours, dangling
from meetwalk.linalg.svd import dense_transition, gram_lanczos, truncated_svd
from meetwalk.measures.accuracy import avg_diff, lossless_gap, max_diff
from meetwalk.measures.duplicates import duplicate_walks
from meetwalk.methods import evolving, pairs_iter, series, sketch, squaring, subspace, tensor
from meetwalk.params import BudgetExceeded, UnknownNode, WalkParams
from meetwalk.plan import choose

from tests.conftest import dense

B3 = [0.1585, 1.4853, 0.1585, 0.4853, 0.4755, 0.1585]
B_EXACT = [0.1620, 1.5269, 0.1620, 0.4602, 0.4859, 0.1620]


@pytest.fixture(scope="module")
def t(spark):
    return Transitions.of(WalkGraph.of(toy_talk(spark)))


@pytest.fixture(scope="module")
def exact(t):
    return dense(series.exact_scores(t, list(range(6)), 0.6), 6)


def index(t, **kw):
    return subspace.build_index(None, WalkParams(**{"r": 3, **kw}), "driver", t=t)


@pytest.mark.parametrize("core", ["projected", "squaring", "fixed_point", "kron_solve"])
def test_worked_example(t, core):
    idx = subspace.build_index(None, WalkParams(r=3), "driver", core=core, t=t)
    s = dense(subspace.multi_source(idx, [1, 3]), 6)
    assert np.allclose(s[:, 1], B3, atol=6e-5)
    assert np.allclose(s[:, 3], np.array(B3)[[0, 3, 2, 1, 4, 5]], atol=6e-5)
    assert np.allclose(idx.d, [1.7321, 0.8747, 0.5389], atol=6e-5)


def test_core_diagonal(t):
    from meetwalk.linalg.core import core_squaring

    k = subspace.subspace_step(truncated_svd(t, WalkParams(r=3), "driver"))
    assert np.allclose(np.diag(core_squaring(k, 0.6, 1e-5).value), [1.4853, 3.4384, 1.3020], atol=6e-5)


def test_exact_by_four_routes(t, exact):
    _, m = dense_transition(t)
    assert np.allclose(exact[:, 1], B_EXACT, atol=6e-5)
    for other in (pairs_iter.exact_closed_form(m, 0.6), dense(pairs_iter.fixed_point(t, 0.6, 45), 6), dense(squaring.dense_squaring(t, 0.6, turns=6), 6), dense(subspace.multi_source(index(t, r=6, eps=1e-13), list(range(6))), 6)):
        assert np.abs(other - exact).max() < 1e-9
    assert abs(np.abs(dense(subspace.multi_source(index(t), list(range(6))), 6) - exact).max() - 0.0415) < 1e-4


def test_literal_orientation_fails(t, exact):
    f = tensor.factors(t, 4)
    wrong = tensor.literal_reading(f, np.arange(6), 0.6)
    assert np.abs(wrong - exact).max() > 0.4
    assert np.allclose(wrong[[0, 2, 3, 4, 5], 1], 0, atol=1e-12)


def test_ladder_rungs_agree(t, exact):
    f = tensor.factors(t, 4)
    q = np.array([1, 3])
    for rung in range(6):
        assert np.abs(tensor.ladder(f, q, 0.6, rung) - exact[:, q]).max() < 1e-9
    assert np.abs(tensor.ladder(f, q, 0.6, 3, vector_only=True) - exact[:, q]).max() < 1e-9
    with pytest.raises(ValueError):
        tensor.ladder(tensor.factors(t, 6), q, 0.6, 0)
    with pytest.raises(BudgetExceeded):
        tensor.ladder(f, q, 0.6, 0, max_cells=100)


def test_lossless_against_tensor_form(spark, t):
    f = tensor.factors(t, 3)
    q = np.array([1, 3])
    base = tensor.score_rows(spark, f, q, tensor.ladder(f, q, 0.6, 0))
    assert lossless_gap(subspace.multi_source(index(t, eps=1e-12), [1, 3]), base).first()["lossless"]


def test_symmetric_form_chunks_and_duplicates_in_the_query_set(t):
    a = dense(subspace.multi_source(index(t), [3, 1, 1]), 6)
    idx = subspace.build_index(None, WalkParams(r=3), "driver", symmetric=True, t=t)
    assert np.allclose(dense(subspace.multi_source(idx, [1, 3], chunk=1), 6), a, atol=1e-12)
    assert subspace.multi_source(idx, [1, 1]).count() == 6


def test_query_variants(spark, t):
    idx = index(t)
    s = dense(subspace.all_pairs(idx), 6)
    assert np.allclose(dense(subspace.query(idx, 4), 6)[:, 4], s[:, 4])
    for agg, f in (("sum", np.sum), ("avg", np.mean), ("max", np.max)):
        got = {r["node"]: r["score"] for r in subspace.relevance(idx, [1, 3], agg).collect()}
        assert np.allclose([got[i] for i in range(6)], f(s[:, [1, 3]], axis=1))
    pairs = spark.createDataFrame([(0, 2), (4, 4)], "a long, b long")
    assert {(r["a"], r["b"]): round(r["score"], 9) for r in subspace.pair_scores(idx, pairs).collect()} == {(0, 2): round(s[0, 2], 9), (4, 4): round(s[4, 4], 9)}
    best = subspace.top_k(idx, [1], 2).orderBy("rank").collect()
    assert [r["node"] for r in best] == [3, 4]
    with pytest.raises(UnknownNode):
        subspace.multi_source(idx, [1, 99])
    with pytest.raises(UnknownNode):
        series.sweep(t, [1, 99], 0.6, 3)
    with pytest.raises(BudgetExceeded):
        subspace.all_pairs(idx, max_cells=10)
    assert subspace.multi_source(idx, []).count() == 0


def test_index_survives_storage(spark, t, tmp_path):
    idx = index(t)
    subspace.save_index(idx, str(tmp_path), "v1")
    again = subspace.load_index(spark, str(tmp_path), "v1")
    assert np.allclose(dense(subspace.multi_source(again, [1]), 6), dense(subspace.multi_source(idx, [1]), 6))
    with pytest.warns(UserWarning):
        subspace.load_index(spark, str(tmp_path), "v2")


def test_baselines_agree(t):
    want = dense(series.sweep(t, [1, 3], 0.6, 6), 6)
    for other in (series.sweep(t, [1, 3], 0.6, 6, shared=False), series.sweep(t, [1, 3], 0.6, 6, shared=False, reuse=False), series.multi_source_series(t, [1, 3], 0.6, 6)):
        assert np.allclose(dense(other, 6), want, atol=1e-12)
    assert np.allclose(dense(pairs_iter.fixed_point(t, 0.6, 6), 6)[:, [1, 3]], want[:, [1, 3]], atol=1e-12)
    assert abs(series.pair_score(t, 1, 3, 0.6, 6).first()["score"] - want[1, 3]) < 1e-12


def test_scaled_and_first_meeting(t):
    s = dense(pairs_iter.fixed_point(t, 0.6, 6), 6)
    scaled = dense(pairs_iter.scaled_fixed_point(t, 0.6, 6), 6)
    assert np.allclose(scaled, 0.4 * s, atol=1e-12)
    first = dense(pairs_iter.first_meeting(t, 0.6, 6), 6)
    assert np.allclose(np.diag(first), 1) and np.abs(first - scaled).max() > 0.1


def test_sketch_is_unbiased_within_noise(t):
    steps, samples = 12, 2048
    want = dense(series.sweep(t, [1, 3], 0.6, steps), 6)[:, [1, 3]]
    got = dense(sketch.gaussian_sketch(t, [1, 3], 0.6, steps, samples, block=64), 6)[:, [1, 3]]
    # a product of two normals with variances up to 2.5 each, averaged over the samples
    assert np.abs(got - want).max() < 4 * 2.5 * np.sqrt(2 / samples)


def test_evolving_equals_rebuild(spark, t):
    g = WalkGraph.of(toy_talk(spark))
    state = evolving.start(g, [1, 3], 0.6, 10)
    added = spark.createDataFrame([(1, 4), (2, 0), (0, 1)], "src long, dst long")
    state = evolving.evolve(state, added, spark.createDataFrame([(0, 1), (5, 0)], "src long, dst long"))
    fresh = dense(series.sweep(Transitions.of(state.graph), [1, 3], 0.6, 10), 6)
    assert np.allclose(dense(evolving.evolve_query(state), 6), fresh, atol=1e-12)
    assert 0 < state.changed_share <= 1


def test_duplicate_walks(spark, t):
    got = {r["k"]: (r["total"], r["different"]) for r in duplicate_walks(series.walk_vectors(t, [1, 3], 5)).collect()}
    assert got[0] == (2, 2) and got[1] == (2, 2) and all(got[k] == (2, 1) for k in range(2, 6))
    assert {r["node"] for r in common_in_neighbours(toy_talk(spark), 1, 3).collect()} == {0, 4}


def test_accuracy_counts_absent_pairs_as_zero(spark):
    a = spark.createDataFrame([(0, 0, 1.0), (1, 0, 0.5)], "node long, query long, score double")
    b = spark.createDataFrame([(0, 0, 0.5), (2, 0, 0.25)], "node long, query long, score double")
    assert avg_diff(a, b, 4, 1).first()[0] == pytest.approx((0.5 + 0.5 + 0.25) / 4)
    assert max_diff(a, b).first()[0] == 0.5


def test_graph_options(spark):
    arcs = spark.createDataFrame([(0, 1), (0, 1), (1, 1), (2, None), (1, 0)], "src long, dst long")
    g = WalkGraph.of(arcs)
    assert g.arcs.count() == 3 and g.n == 2
    assert WalkGraph.of(arcs, drop_loops=True).arcs.count() == 2
    assert WalkGraph.of(arcs, sum_weights=True).arcs.filter("src = 0 and dst = 1").first()["weight"] == 2.0
    assert WalkGraph.of(arcs, symmetrise=True).arcs.count() == 3
    a, b = (sorted(map(tuple, f(g.arcs).collect())) for f in (normalise, normalise_by_window))
    assert a == b
    isolated = WalkGraph.of(arcs, spark.createDataFrame([(0,), (1,), (7,)], "node long"))
    assert [r["node"] for r in dangling(isolated).collect()] == [7]
    idx = subspace.build_index(isolated, WalkParams(r=2))
    assert {r["node"]: r["score"] for r in subspace.query(idx, 7).collect()} == {0: 0.0, 1: 0.0, 7: 1.0}


def test_two_components_do_not_meet(spark):
    arcs = spark.createDataFrame([(0, 1), (1, 0), (2, 3), (3, 2)], "src long, dst long")
    idx = subspace.build_index(WalkGraph.of(arcs), WalkParams(r=4))
    s = dense(subspace.all_pairs(idx), 4)
    assert np.allclose(s[:2, 2:], 0, atol=1e-12) and (np.diag(s) > 1).all()


def test_relabelling_changes_nothing(spark, exact):
    arcs = toy_talk(spark).selectExpr("(src * 7 + 3) % 11 AS src", "(dst * 7 + 3) % 11 AS dst", "weight")
    idx = subspace.build_index(WalkGraph.of(arcs), WalkParams(r=6, eps=1e-13))
    new = [(i * 7 + 3) % 11 for i in range(6)]
    s = dense(subspace.all_pairs(idx), 11)
    assert np.allclose(s[np.ix_(new, new)], exact, atol=1e-9)


def test_planner():
    assert choose(10**6, 10**7, 1, WalkParams()).method == "sweep"
    p = choose(10**6, 10**7, 1000, WalkParams())
    assert p.method == "subspace" and p.solver == "block_power" and "subspace" in p.explain()
    assert choose(100, 1000, 50, WalkParams(), 60).solver == "driver"


def test_library_solver_agrees(t):
    assert np.allclose(gram_lanczos(t, 3), [1.7321, 0.8747, 0.5389], atol=1e-4)
