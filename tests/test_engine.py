"""Invariants, plans, variants, baselines, streams and the registered queries against their SQL."""

import itertools
import math
from dataclasses import replace

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from mixspark import init
from mixspark.baselines import agglomerate, cf_summaries, compressed_em, density_regions, grid_subspace, hyperplane_grid, local_em, medoid_search, mllib_kmeans, projected
from mixspark.baselines.mixtures import buffered_em, buffered_rows, numpy_step, squeeze
from mixspark.driver import StopRule, fit, kmeans
from mixspark.functions import measures
from mixspark.functions.udfs import GridInit, UnpackModel, register_sql, weighted_mean
from mixspark.operators import hybrid, score, tall, wide
from mixspark.operators.relational import gaps
from mixspark.params import Guards, MixtureParams
from mixspark.plans import cost, sqlgen
from mixspark.queries import ORACLES, QUERIES
from mixspark.sources import features, gen, layouts
from mixspark.sources.io import load
from mixspark.streaming import streams

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
FAST = ("basket_features", "event_points", "customer_rfm", "point_layout_roundtrip", "gen_points", "dist_hybrid", "member_invdist", "member_tall_join", "mstep_pooled", "em_hybrid_t3", "em_generated_sql_t3", "em_full_t2", "kmeans_hard_t3", "null_unit", "null_floor", "em_marginal_t3", "em_tied_full_t2", "basket_fit_k9", "choose_k_bic", "density_regions_baskets", "dense_subspaces", "separating_planes", "narrow_variables", "micro_clusters", "em_generated_wide_t2", "em_generated_tall_t2", "hard_labels", "cluster_cube_segment", "event_asof_model", "event_interval_pairs", "event_session", "cost_scan_table", "event_gap_lag", "doc_shape_features", "dist_join_merge", "dist_join_shuffle_replicate_nl", "orders_customers_full", "customers_with_orders_semi", "measured_scans", "buffered_totals")


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", FAST)
def test_query_equals_its_sql(spark, sf, con, name):
    df = QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted((tuple(r[c] for c in cols) for r in df.collect()), key=repr)
    found = con.execute(ORACLES[name])
    at = [[d[0] for d in found.description].index(c) for c in cols]
    assert got == sorted((tuple(r[i] for i in at) for r in found.fetchall()), key=repr)


@pytest.fixture(scope="module")
def baskets(spark, sf):
    df = layouts.numbered(features.baskets(spark, sf)).persist()
    df.count()
    return df


def test_strategies_agree_with_numpy(spark, baskets):
    start = init.grid(baskets, 3)
    y = baskets.select("f1", "f2", "f3", "f4", "f5", "f6").toPandas().to_numpy()
    expected = start
    for _ in range(3):
        expected = numpy_step(y, expected)[0]
    for s in ("wide", "tall", "hybrid", "fused_sql", "fused_arrow"):
        got = fit(baskets, 3, strategy=s, init=start, stop=StopRule(-1, 3)).params
        np.testing.assert_allclose(got.means, expected.means, rtol=1e-9)
        np.testing.assert_allclose(got.variances, expected.variances, rtol=1e-9)


def test_invariants(spark, baskets):
    r = fit(baskets, 3, strategy="fused_sql", stop=StopRule(-1, 4))
    assert measures.trace_is_monotone(r.steps)
    assert r.params.weights.sum() == pytest.approx(1)
    s = init.statistics(baskets)
    np.testing.assert_allclose(r.params.weights @ r.params.means, s["mean"], rtol=1e-9)
    between = r.params.weights @ (r.params.means - s["mean"]) ** 2
    np.testing.assert_allclose(r.params.variances + between, s["var"], rtol=1e-9)
    sums = score.soft_scores(baskets, r.params).select(F.expr("aggregate(x, 0D, (a, b) -> a + b)").alias("s")).agg(F.min("s"), F.max("s")).first()
    assert sums[0] == pytest.approx(1) and sums[1] == pytest.approx(1)


def test_diag_full_and_fixed(spark, baskets):
    z = features.standardize(baskets)
    assert fit(z, 2, covariance="diag", strategy="fused_sql", stop=StopRule(-1, 2)).params.variances.shape == (2, 6)
    full = fit(z, 2, covariance="full", stop=StopRule(-1, 2)).params
    assert full.variances.shape == (2, 6, 6)
    np.testing.assert_allclose(full.variances, np.swapaxes(full.variances, 1, 2))
    soft = kmeans(z, 2, assign="soft", stop=StopRule(-1, 2)).params
    np.testing.assert_allclose(soft.variances, 1)
    with pytest.raises(ValueError):
        fit(z, 2, covariance="full", strategy="wide")


def test_frozen_clusters_keep_their_variances(spark):
    """Clusters that still moved a little when they were frozen: variances as without freezing, not inflated by that last move."""
    rng = np.random.default_rng(4)
    y = np.concatenate([rng.normal(0, 1, 4000), rng.normal(12, 1, 4000)])
    pts = spark.createDataFrame([(i, float(v)) for i, v in enumerate(y)], "pid long, f1 double").persist()
    start = MixtureParams(np.array([[0.45], [12.45]]), np.array([[1.0], [1.0]]), np.array([0.5, 0.5]), "diag")
    free = fit(pts, 2, init=start, covariance="diag", stop=StopRule(-1.0, 6)).params
    frozen = fit(pts, 2, init=start, covariance="diag", stop=StopRule(-1.0, 6), freeze_tol=0.5).params
    assert np.allclose(frozen.means, free.means, atol=0.02) and np.allclose(frozen.variances, free.variances, atol=0.02)
    tied = replace(start, variances=np.array([1.0]), covariance="tied")
    assert np.allclose(fit(pts, 2, init=tied, stop=StopRule(-1.0, 6), freeze_tol=0.5).params.variances, fit(pts, 2, init=tied, stop=StopRule(-1.0, 6)).params.variances, atol=0.02)
    pts.unpersist()


def test_missing_dimensions_are_integrated_out(spark):
    rng = np.random.default_rng(5)
    y = np.where(rng.random((3000, 1)) < 0.5, rng.normal(0, 1, (3000, 3)), rng.normal(6, 1, (3000, 3)))
    holes = np.where(rng.random(y.shape) < 0.3, np.nan, y)
    pts = spark.createDataFrame([(i, *(None if np.isnan(v) else float(v) for v in r)) for i, r in enumerate(holes)], "pid long, f1 double, f2 double, f3 double")
    start = MixtureParams(np.array([[1.0] * 3, [5.0] * 3]), np.ones(3), np.array([0.5, 0.5]))
    with pytest.raises(ValueError, match="finite"):
        fit(pts, 2, init=start)
    got = fit(pts, 2, init=start, guards=Guards(missing="marginal"), stop=StopRule(-1.0, 8))
    assert np.allclose(got.params.means, [[0] * 3, [6] * 3], atol=0.12) and np.allclose(got.params.variances, 1, atol=0.1) and measures.trace_is_monotone(got.steps)
    whole = spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(y)], "pid long, f1 double, f2 double, f3 double")
    a, b = (fit(whole, 2, init=start, guards=Guards(missing=m), stop=StopRule(-1.0, 3)).params for m in ("reject", "marginal"))
    assert np.allclose(a.means, b.means) and np.allclose(a.variances, b.variances)
    with pytest.raises(ValueError, match="fused_arrow"):
        fit(pts, 2, init=start, strategy="hybrid", guards=Guards(missing="marginal"))


def test_the_variance_floor_is_a_share_of_all_points_variance():
    p = MixtureParams(np.array([[0.0, 5.0], [100.0, 5.0]]), np.array([0.0, 0.0]), np.array([0.5, 0.5]))
    assert p.guarded(Guards(nulls="floor", floor=1e-3))[0].tolist() == [[2.5, 1e-3], [2.5, 1e-3]]


def test_numbered_rows_follow_their_order(spark):
    df = spark.range(1000).select(((F.col("id") * 7919) % 1000).alias("x")).repartition(7)
    assert [(r["pid"], r["x"]) for r in features.assign_point_id(df, ["x"]).orderBy("pid").collect()] == [(i + 1, i) for i in range(1000)]


def test_freeze_resume_and_undefined_likelihood(spark, baskets, tmp_path):
    z = features.standardize(baskets)
    assert fit(z, 3, freeze_tol=0.5, stop=StopRule(-1, 4)).params.iteration == 4
    path = str(tmp_path / "model")
    fit(z, 3, stop=StopRule(-1, 2), checkpoint=path)
    resumed = fit(z, 3, stop=StopRule(-1, 4), checkpoint=path)
    assert len(resumed.steps) == 2
    np.testing.assert_allclose(resumed.params.means, fit(z, 3, stop=StopRule(-1, 4)).params.means, rtol=1e-9)
    raw = fit(baskets, 3, init=init.random_mean(baskets, 3, seed=2), strategy="fused_sql", stop=StopRule(1e-3, 1))
    assert raw.reason in ("llh_undefined", "max_iter")


def test_layouts_validation_and_imputation(spark):
    df = spark.createDataFrame([(1, 1.0, None), (2, float("nan"), 4.0)], "pid long, f1 double, f2 double")
    assert [tuple(r) for r in features.impute(df).orderBy("pid").collect()] == [(1, 1.0, 0.0), (2, 0.0, 4.0)]
    assert [tuple(r) for r in features.impute(df, "mean").orderBy("pid").collect()] == [(1, 1.0, 4.0), (2, 1.0, 4.0)]
    with pytest.raises(ValueError):
        layouts.validate_points(df, full=True)
    with pytest.raises(ValueError):
        layouts.validate_points(spark.createDataFrame([(1, 1.0), (1, 2.0)], "pid long, f1 double"), full=True)
    with pytest.raises(ValueError):
        fit(spark.createDataFrame([(1, 1.0)], "pid long, f1 double"), 2)
    assert [r["pid"] for r in features.assign_point_id(df.drop("pid"), ["f1", "f2"]).orderBy("pid").collect()] == [1, 2]


def test_recovery_of_a_generated_mixture(spark):
    g = gen.mixture(spark, 4000, 3, 3, seed=5)
    assert 0.14 < g.filter("truth = -1").count() / g.count() < 0.2
    r = fit(g.drop("truth"), 3, init="best_of")
    assert measures.recovery(r.params, gen.true_means(3, 3))["mean_error"] < 3
    table = measures.contingency(score.assign(g.drop("truth"), r.params), g.filter("truth > 0"), "cluster", "truth")
    assert measures.partition_scores(table)["ari"] > 0.9
    assert gen.mixture(spark, 1000, 2, 2, noise_mode="replace").count() == 1000


def test_plans_stay_relational(spark, baskets, tmp_path):
    baskets.write.parquet(str(tmp_path / "points"))
    baskets = spark.read.parquet(str(tmp_path / "points"))
    p0 = init.grid(baskets, 3)
    t = layouts.wide_to_tall(baskets)
    for df in (wide.estep(baskets, p0), tall.memberships(tall.densities(tall.distances(t, p0), p0), p0), hybrid.distances(t, p0), score.assign(baskets, p0)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert not any(w in plan for w in ("Python", "Arrow", "InPandas"))
    assert "Exchange" not in wide.estep(baskets, p0)._jdf.queryExecution().executedPlan().toString()
    by_id = layouts.wide_to_tall(baskets.repartition(4, "pid"))
    assert hybrid.distances(by_id, p0)._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") == 1


def test_scan_reads_only_what_is_needed(spark, sf):
    plan = features.baskets(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "l_shipdate" not in plan and "o_totalprice" not in plan


def test_baselines(spark, baskets):
    z = features.standardize(baskets).persist()
    start = init.from_sample(z, 3)
    full = fit(z, 3, init=start, stop=StopRule(-1, 3)).params
    np.testing.assert_allclose(local_em(z, start, 3).means, full.means, rtol=1e-9)
    llh = lambda m: measures.loglik(score.soft_scores(z, m, Guards(underflow="logsumexp")))[0]
    assert llh(compressed_em(z, start, 3)) > llh(start) - abs(llh(start)) * 0.01
    assert mllib_kmeans(z, 3).count() == 3
    assert cf_summaries(z, 1.0).agg(F.sum("n")).first()[0] == z.count()
    assert medoid_search(z, 3, sample=80, tries=20).count() == 3
    assert density_regions(z, 0.5, 3).select("region").distinct().count() >= 1
    assert grid_subspace(z, 5, 0.05).count() > 0
    assert projected(z, score.assign(z, full)).groupBy("cluster").count().count() <= 3
    assert hyperplane_grid(z).columns == ["name", "cut", "depth"]
    merged = agglomerate(full, 2)
    assert merged.k == 2 and merged.weights.sum() == pytest.approx(1)
    with pytest.raises(ValueError):
        local_em(z, start, 1, most_rows=10)


def test_local_em_takes_all_points_in_bounded_blocks(spark):
    """More points than one block, in each form of covariance; and more than the two million that were once refused."""
    y = np.random.default_rng(6).normal(0, 3, (1000, 2))
    points = spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(y)], "pid long, f1 double, f2 double")
    for covariance, variances in (("tied", np.ones(2)), ("diag", np.ones((2, 2))), ("full", np.tile(np.eye(2), (2, 1, 1)))):
        start = MixtureParams(np.array([[-1.0, 0.0], [1.0, 0.0]]), variances, np.array([0.5, 0.5]), covariance)
        expected = numpy_step(y, numpy_step(y, start)[0])[0]
        got = local_em(points, start, 2, block_rows=64)
        assert got.n == 1000 and got.iteration == expected.iteration
        for c in ("means", "variances", "weights"):
            np.testing.assert_allclose(getattr(got, c), getattr(expected, c), rtol=1e-9, atol=1e-12)
    many = spark.range(2_000_001).select(F.col("id").alias("pid"), (F.col("id") % 3).cast("double").alias("f1"))
    got = local_em(many, MixtureParams(np.array([[0.5]]), np.ones(1), np.ones(1)), 1)
    assert got.n == 2_000_001 and got.means[0, 0] == pytest.approx(1) and got.variances[0] == pytest.approx(2 / 3)


def test_compressed_em_counts_every_point_in_however_few_cells(spark):
    y = np.random.default_rng(4).normal(0, 30, (300, 6))
    points = spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(y)], "pid long, " + ", ".join(f"f{v + 1} double" for v in range(6)))
    start = MixtureParams(np.zeros((1, 6)), np.ones(6), np.ones(1))
    for most in (150, 3, 1):
        got = compressed_em(points, start, 1, most_rows=most)
        assert got.n == 300
        np.testing.assert_allclose(got.means[0], y.mean(axis=0), rtol=1e-9, atol=1e-9)
        np.testing.assert_allclose(got.row_variances()[0], y.var(axis=0), rtol=1e-9)


def test_generated_points_stand_for_the_orders_of_the_table(spark, sf):
    keys = [r[0] for r in load(spark, sf, "orders").select("o_orderkey").collect()]
    got = QUERIES["gen_points"](spark, sf).collect()
    assert sorted(r["pid"] for r in got) == sorted(keys)
    first = {r["pid"]: r for r in gen.mixture(spark, 1000, 2, 3).collect()}
    both = [r for r in got if r["pid"] in first]
    assert both and all(r["truth"] == first[r["pid"]]["truth"] and r["f1"] == pytest.approx(first[r["pid"]]["f1"], rel=1e-8) for r in both)


@pytest.mark.parametrize("name", ["cost_rows_table", "cost_scan_table", "cost_text_table"])
def test_costs_are_those_of_point_sets_in_the_tables(spark, sf, name):
    df = QUERIES[name](spark, sf)
    read = {f.rsplit("/", 1)[1] for f in df.inputFiles()}
    assert {"lineitem.parquet", "part.parquet", "orders.parquet", "customer.parquet", "embeddings.parquet"} <= read
    counts = {(r["points"], r["n"], r["p"]) for r in df.collect()}
    made = {"baskets": features.baskets, "lines": features.line_points, "customers": features.customer_points}
    assert counts == {(n, f(spark, sf).count(), len(features.feature_names(f(spark, sf)))) for n, f in made.items()} | {("embeddings", load(spark, sf, "embeddings").count(), 64)}


def test_cost_model():
    assert cost.scans("hybrid", 9) == {"n": 21, "pn": 1, "kn": 0, "kpn": 0}
    assert cost.minimum_scans() == 4 and cost.statement_chars("horizontal", 50, 100) == 50_000
    assert cost.temp_rows("vertical", 10, 2, 3) == 60
    assert cost.choose_strategy(1000, 5, 5, engine="relational")[0] == "wide"
    assert cost.choose_strategy(10**6, 100, 50, engine="relational")[0] == "hybrid"
    assert cost.choose_strategy(10**12, 100, 50, engine="relational")[0] == "wide_split"
    assert cost.LIMITS.warnings(10, 200, 200)
    assert cost.fit_slope([1, 2, 3], [2, 4, 6])[0] == pytest.approx(2)
    text = {s.name: s.text for s in sqlgen.statements("wide", 50, 100)}["distances"]
    assert 50_000 < len(text) < 500_000
    assert len(sqlgen.statements("hybrid", 3, 2)) == 6


def test_measures_and_reports(spark, baskets):
    assert measures.bic(-10.0, 2, 1, 100) == pytest.approx(20 + 4 * math.log(100))
    same = spark.createDataFrame([(1, 1, 5), (2, 2, 5)], "a int, b int, n int")
    assert measures.partition_scores(same) == pytest.approx({"ari": 1, "purity": 1, "nmi": 1})
    m = init.grid(baskets, 2)
    assert score.shares(spark, m).agg(F.max("cum")).first()[0] == pytest.approx(1)
    assert score.profile(spark, m).count() == 12
    assert score.unscored(baskets, score.assign(baskets.limit(10), m)).count() == baskets.count() - 10
    errors = measures.sample_error(baskets, m, (0.05, 0.5))
    assert errors[0][1] > errors[1][1]


def test_functions(spark):
    register_sql(spark)
    assert spark.sql("SELECT mix_normal_pdf(0D, 0D, 1D)").first()[0] == pytest.approx(1 / math.sqrt(2 * math.pi))
    df = spark.createDataFrame([(1.0, 2.0), (3.0, 6.0)], "x double, f double")
    assert df.agg(weighted_mean("x", "f")).first()[0] == pytest.approx(5.0)
    assert [r[1] for r in GridInit(F.lit(0.0), F.lit(10.0), F.lit(2)).collect()] == [2.5, 7.5]
    m = MixtureParams([[1, 2]], [1, 1], [1])
    assert UnpackModel(F.lit(m.to_json())).count() == 2
    assert MixtureParams.from_json(m.to_json()).means.tolist() == [[1, 2]]


def _drain(stream, spark, name, mode="append"):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return spark.table(name)


def test_streams(spark, sf, baskets, tmp_path):
    pts = str(tmp_path / "points")
    baskets.repartition(4).write.parquet(pts)
    model = init.grid(baskets, 3)
    live = _drain(streams.score(streams.read(spark, pts, baskets.schema), model), spark, "scored")
    assert live.exceptAll(score.assign(baskets, model)).isEmpty() and live.count() == baskets.count()

    online = streams.StepwiseFit(spark, str(tmp_path / "online"), model)
    online(baskets, 0)
    after = online.model
    online(baskets, 0)  # delivered again
    assert online.model is after
    assert streams.StepwiseFit(spark, str(tmp_path / "online"), model).last == 0
    assert after.weights.sum() == pytest.approx(1) and (after.variances >= 0).all()

    folder = str(tmp_path / "events")
    events = load(spark, sf, "events")
    events.coalesce(1).write.parquet(folder)
    source = lambda: streams.read(spark, folder, events.schema)
    assert _drain(streams.user_windows(source()), spark, "tumbling", "complete").agg(F.sum("n")).first()[0] == events.count()
    assert _drain(streams.user_windows(source(), "session"), spark, "session").count() > 0
    assert _drain(streams.user_gap(source()), spark, "gap", "append").count() == events.count()
    assert _drain(streams.distinct_events(source()), spark, "distinct").count() == events.count()
    assert _drain(streams.followed_by(source().filter("event_type = 'click'"), source()), spark, "pairs").columns == ["first_id", "second_id", "t1", "t2"]
    values = source().select(F.col("event_id").alias("pid"), "ts", "value")
    assert _drain(streams.drift(values, MixtureParams([[50.0], [200.0]], [400.0], [0.5, 0.5])), spark, "drift", "complete").count() > 0


def test_density_regions_reach_along_long_chains(spark):
    """A chain of a hundred cells in three variables is one region, and a lone cell another."""
    rows = [(i * 10 + r, float(i if i < 50 else 49), float(0 if i < 50 else i - 49), 0.5) for i in range(100) for r in range(3)] + [(9000 + r, 500.0, 500.0, 0.5) for r in range(3)] + [(9999, 800.0, 0.0, 0.0)]
    got = density_regions(spark.createDataFrame(rows, "pid long, a double, b double, c double"), 1.0, 3)
    assert sorted(r["count"] for r in got.groupBy("region").count().collect()) == [1, 100]


def test_dense_subspaces_by_brute_force(spark):
    rng = np.random.default_rng(6)
    y = np.round(rng.random((400, 4)) ** 2, 3)
    got = {(tuple(r["variables"]), tuple(r["cell"])): r["n"] for r in grid_subspace(spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(y)], "pid long, a double, b double, c double, d double"), 4, 0.08).collect()}
    lo, width, true = y.min(axis=0), (y.max(axis=0) - y.min(axis=0)) / 4, {}
    cells = np.minimum(np.floor((y - lo) / width), 3).astype(int)
    for size in range(1, 5):
        for dims in itertools.combinations(range(4), size):
            for c, n in zip(*np.unique(cells[:, dims], axis=0, return_counts=True), strict=True):
                if n >= 0.08 * 400:
                    true[dims, tuple(map(int, c))] = int(n)
    assert got == true and max(len(d) for d, _ in true) > 1


def test_statements_of_every_strategy_are_their_own():
    texts = {s: [x.text for x in sqlgen.statements(s, 2, 3)] for s in ("wide", "tall", "hybrid")}
    assert len(texts["tall"]) == 7 and texts["wide"][0] != texts["hybrid"][0] and "GROUP BY j, v" in texts["tall"][-1] and "c2_3" in texts["wide"][0]


def test_gaps_do_not_depend_on_the_slices(spark):
    rows = [(i, i % 7 or None, f"2024-01-{1 + i * 13 % 27:02d} {i % 24:02d}:00:00" if i % 11 else None) for i in range(300)]
    events = spark.createDataFrame(rows, "ident int, who int, at string").selectExpr("ident", "who", "CAST(at AS timestamp_ntz) AS ts")
    whole = sorted(gaps(events, "who", "ts", "ident", 10**9).collect())
    assert len(whole) == 300 and sum(r.gap > 0 for r in whole) > 200
    for seconds in (3600, 86_400, 10**6):
        assert sorted(gaps(events, "who", "ts", "ident", seconds).collect()) == whole
    assert gaps(events.limit(0), "who", "ts", "ident").count() == 0


def test_buffers_are_bounded_and_keep_every_point(spark):
    points = gen.mixture(spark, 30_000, 3, 4, seed=3).drop("truth").repartition(6)
    start = init.grid(points, 4)
    rows = buffered_rows(points, start, buffer_rows=400, most_rows=1000).toPandas()
    assert len(rows) <= 1000 and rows["n"].sum() == points.count()
    y, mean, var = points.select("f1", "f2", "f3").toPandas().to_numpy(), np.stack(rows["mean"]), np.stack(rows["var"])
    centre = rows["n"].to_numpy() @ mean / rows["n"].sum()
    np.testing.assert_allclose(centre, y.mean(axis=0), rtol=1e-9)
    np.testing.assert_allclose(rows["n"].to_numpy() @ (var + (mean - centre) ** 2) / rows["n"].sum(), y.var(axis=0), rtol=1e-9)
    llh = lambda m: measures.loglik(score.soft_scores(points, m, Guards(underflow="logsumexp")))[0]
    full = fit(points, 4, init=start, stop=StopRule(-1, 8)).params
    assert llh(buffered_em(points, start, 8, buffer_rows=400, most_rows=1000)) > llh(full) - 0.02 * abs(llh(full))
    with pytest.raises(ValueError, match="buffer"):
        buffered_rows(points, start, buffer_rows=8)


def test_squeeze_fits_however_far_points_lie(spark):
    rng = np.random.default_rng(1)
    y = rng.normal(size=(2000, 2)) * 10.0 ** rng.integers(0, 12, size=(2000, 1))
    model = MixtureParams(np.array([[0.0, 0.0], [5.0, 5.0]]), np.ones(2), np.array([0.5, 0.5]))
    n, mean, var = squeeze(np.ones(2000), y, np.zeros_like(y), model, 50, 0.99, Guards(underflow="logsumexp"))
    assert len(n) <= 50 and n.sum() == 2000 and (var >= 0).all()
    np.testing.assert_allclose(n @ mean, y.sum(axis=0), rtol=1e-6)


def test_document_shapes_of_awkward_texts(spark, tmp_path):
    rows = [(1, "", "en"), (2, "a!\nb\na!\n", "de"), (3, "?" * 5000, None)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(str(tmp_path / "documents.parquet"))
    got = {r.pid: r for r in features.document_points(spark, str(tmp_path)).collect()}
    assert (got[1].word_length, got[1].repeated_lines, got[1].punctuation) == (0, 0, 0)
    assert (got[2].word_length, got[2].repeated_lines, got[2].breaks) == (5 / 3, 0.25, 3)
    assert (got[3].word_length, got[3].punctuation) == (5000, 1)
