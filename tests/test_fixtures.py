"""Worked examples with known numbers, for every strategy."""

import math

import numpy as np
import pytest

from mixspark.driver import StopRule, fit, one_iteration
from mixspark.params import Guards, MixtureParams

ALL = ("wide", "wide_per_cluster", "wide_cross", "tall", "tall_join", "hybrid", "hybrid_parallel", "fused_sql", "fused_arrow")
FEW = ("wide", "tall", "hybrid", "fused_sql", "fused_arrow")


def frame(spark, rows):
    p = len(rows[0])
    return spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(rows)], "pid long, " + ", ".join(f"f{v + 1} double" for v in range(p)))


@pytest.mark.parametrize("strategy", ALL)
def test_one_step_in_one_dimension(spark, strategy):
    step = one_iteration(frame(spark, [[1], [2], [9], [10]]), MixtureParams([[2], [8]], [4], [0.5, 0.5]), strategy)
    np.testing.assert_allclose(step.params.means.ravel(), [1.509542852017274, 9.449036160379679], rtol=1e-9)
    np.testing.assert_allclose(step.params.variances, [0.4915404261706534], rtol=1e-9)
    np.testing.assert_allclose(step.params.weights, [0.4973914590015826, 0.5026085409984173], rtol=1e-9)
    assert step.llh == pytest.approx(-9.954379530698839, rel=1e-9)


@pytest.mark.parametrize("strategy", FEW)
def test_three_steps_raise_the_likelihood(spark, strategy):
    r = fit(frame(spark, [[1], [2], [9], [10]]), 2, init=MixtureParams([[2], [8]], [4], [0.5, 0.5]), strategy=strategy, stop=StopRule(-1, 3))
    np.testing.assert_allclose(r.params.means.ravel(), [1.5, 9.5], atol=1e-6)
    np.testing.assert_allclose(r.params.variances, [0.25], atol=1e-6)
    np.testing.assert_allclose([s[1] for s in r.steps], [-9.954379530698839, -6.050654732875839, -5.675754132818691], rtol=1e-9)
    assert r.reason == "max_iter"


@pytest.mark.parametrize("strategy", FEW)
def test_vanishing_densities_use_inverse_distance(spark, strategy):
    from mixspark.driver import STRATEGIES

    s = STRATEGIES[strategy]()
    points, params = frame(spark, [[0], [100], [200]]), MixtureParams([[0], [10]], [1], [0.5, 0.5])
    state = s.prepare(points)
    step = s.iteration(state, params, Guards())
    assert (step.n_underflow, step.n_llh) == (2, 1)
    assert step.llh == pytest.approx(-1.612085713764618, rel=1e-9)
    members = s.estep(state, params, Guards())
    first = {"tall": "CASE WHEN j = 1 THEN x END", "fused_sql": "x[0]", "fused_arrow": "x[0]"}.get(strategy, "x1")
    got = [r[1] for r in members.selectExpr("pid", f"{first} AS x").filter("x is not null").orderBy("pid").collect()]
    np.testing.assert_allclose(got, [1.0, 0.4475138121546961, 0.4743758212877793], rtol=1e-9)
    s.release(state)


@pytest.mark.parametrize("strategy", FEW)
def test_logsumexp_never_vanishes(spark, strategy):
    step = one_iteration(frame(spark, [[0], [100], [200]]), MixtureParams([[0], [10]], [1], [0.5, 0.5]), strategy, Guards(underflow="logsumexp"))
    assert step.n_underflow == 0 and math.isfinite(step.llh)


@pytest.mark.parametrize("strategy", FEW)
@pytest.mark.parametrize(("nulls", "llh"), [("skip", -6.5789195433976), ("unit", -7.455200328916954), ("skip_rescale", None)])
def test_zero_variance(spark, strategy, nulls, llh):
    points = frame(spark, [[0, 0], [1, 0], [0, 1], [1, 1]])
    r = fit(points, 2, init=MixtureParams([[0.5, 0], [0.5, 1]], [0.25, 1e-4], [0.5, 0.5]), strategy=strategy, stop=StopRule(-1, 2), guards=Guards(nulls=nulls))
    assert r.steps[0][1] == pytest.approx(9.069172478314982, rel=1e-9)
    assert r.steps[1][4] == 1
    if llh is not None:
        assert r.steps[1][1] == pytest.approx(llh, rel=1e-9)
    else:
        assert r.steps[1][1] == pytest.approx(-6.5789195433976 + 2 * math.log(2 * math.pi), rel=1e-9)


@pytest.mark.parametrize("strategy", FEW)
def test_one_cluster_gives_mean_and_variance(spark, strategy):
    step = one_iteration(frame(spark, [[1, 2], [3, 4], [5, 9]]), MixtureParams([[0, 0]], [1, 1], [1]), strategy)
    np.testing.assert_allclose(step.params.means, [[3, 5]], rtol=1e-12)
    np.testing.assert_allclose(step.params.variances, [8 / 3, 26 / 3], rtol=1e-12)
    assert step.llh == pytest.approx(-73.51363119922803, rel=1e-9)


@pytest.mark.parametrize("strategy", FEW)
def test_two_dimensions_with_unequal_variances(spark, strategy):
    step = one_iteration(frame(spark, [[0, 0], [1, 1], [4, 4], [5, 6]]), MixtureParams([[0, 0], [5, 5]], [1, 2], [0.5, 0.5]), strategy)
    np.testing.assert_allclose(step.params.means, [[0.5000195138199908, 0.500019514115256], [4.499980472972933, 4.999980471026767]], rtol=1e-9)
    np.testing.assert_allclose(step.params.variances, [0.2500780813130688, 0.6250878465680092], rtol=1e-9)
    assert step.llh == pytest.approx(-13.260365326786271, rel=1e-9)


@pytest.mark.parametrize("strategy", FEW)
def test_empty_cluster(spark, strategy):
    points, start = frame(spark, [[0], [1], [2]]), MixtureParams([[1], [50]], [1], [1, 0])
    step = one_iteration(points, start, strategy)
    np.testing.assert_allclose(step.params.means.ravel(), [1, 50])
    np.testing.assert_allclose(step.params.variances, [2 / 3])
    assert step.llh == pytest.approx(-3.756815599614018, rel=1e-9) and step.n_empty == 1
    assert one_iteration(points, start, strategy, Guards(empty="drop")).params.k == 1
    assert abs(one_iteration(points, start, strategy, Guards(empty="reseed")).params.means[1, 0]) < 10


@pytest.mark.parametrize("strategy", FEW)
def test_large_offset_keeps_variances(spark, strategy):
    o = 1e8
    step = one_iteration(frame(spark, [[o + 1], [o + 2], [o + 9], [o + 10]]), MixtureParams([[o + 2], [o + 8]], [4], [0.5, 0.5]), strategy)
    np.testing.assert_allclose(step.params.variances, [0.4915404261706534], atol=1e-6)


def test_log_determinant_of_many_small_variances():
    p = MixtureParams(np.zeros((1, 100)), np.full(100, 1e-4), [1])
    assert p.log_det()[0] == pytest.approx(100 * math.log(1e-4))


@pytest.mark.parametrize("strategy", ("wide", "tall", "fused_sql"))
def test_equal_centres_tie_to_the_lower_label(spark, strategy):
    from mixspark.operators.score import assign

    points, params = frame(spark, [[0], [3]]), MixtureParams([[1], [1]], [1], [0.5, 0.5])
    step = one_iteration(points, params, strategy)
    np.testing.assert_allclose(step.params.weights, [0.5, 0.5])
    assert {(r["cluster"], r["prob"]) for r in assign(points, params).collect()} == {(1, 0.5)}
