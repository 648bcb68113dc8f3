"""Registered queries of the mixture engine, and the SQL that each is held against.

P0 is the grid start; k is 3 unless said otherwise. Doubles are rounded to 9 significant digits (memberships to 9 decimals) by
expressions that are the same on both sides.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import init
from .baselines import background, compressed_em, local_em, mllib_gmm, sample_only
from .baselines.mixtures import buffered_em, buffered_rows, mllib_kmeans
from .driver import StopRule, fit, kmeans, one_iteration
from .functions import measures
from .functions.density import log_weights
from .functions.numbers import significant, significant_sql
from .operators import hybrid, score, tall, wide
from .operators.relational import as_of, gaps, interval_pairs, sessions, windows
from .params import Guards, MixtureParams
from .plans import cost, oracle, sqlgen
from .plans.measured import measure
from .sources import features, gen
from .sources.io import load
from .session import cut
from .sources.layouts import numbered, packed_to_wide, tall_to_wide, wide_to_packed, wide_to_tall

K, P = 3, 6
S9, S = significant_sql, significant
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    """Register a query under its function's name, with its SQL if SQL can express it."""

    def register(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return register


def _points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return numbered(features.baskets(spark, sf_dir))


def _fit(spark, sf_dir, strategy: str, steps: int, *, points=None, guards=Guards(), k: int = K, start: MixtureParams | None = None, **options) -> MixtureParams:
    """Parameters after a number of iterations from P0. The points are kept while the iterations run."""
    points = (points if points is not None else _points(spark, sf_dir)).persist()
    try:
        return fit(points, k, strategy=strategy, init=start or init.grid(points, k, options.get("covariance", "tied")), stop=StopRule(-1.0, steps), guards=guards, **options).params
    finally:
        points.unpersist()


def _table(spark: SparkSession, params: MixtureParams) -> DataFrame:
    return params.as_tall(spark).select("j", "v", S("mean"), S("var"), S("weight"))


def _rounded_table(spark: SparkSession, params: MixtureParams) -> DataFrame:
    return params.as_tall(spark).select("j", "v", (F.round("mean", 7) + 0.0).alias("mean"), (F.round("var", 7) + 0.0).alias("var"), F.round("weight", 8).alias("weight"))


def _p0(points: DataFrame) -> MixtureParams:
    return init.grid(points, K)


def _long(frame: DataFrame, prefix: str, name: str, k: int = K) -> DataFrame:
    return frame.select("pid", F.posexplode(F.array(*[f"{prefix}{j}" for j in range(1, k + 1)])).alias("j0", name)).select("pid", (F.col("j0") + 1).cast("int").alias("j"), name)


# --- point sets -----------------------------------------------------------------------------------------------------------

_B = oracle.baskets()


def _rounded(frame: DataFrame) -> DataFrame:
    return frame.select("pid", *[S(c) for c in frame.columns if c != "pid"])


@query(f"WITH {_B} SELECT pid, {', '.join(f'{S9(f"f{i + 1}")} AS {c}' for i, c in enumerate(features.BASKET))} FROM wide")
def basket_features(spark, sf_dir):
    return _rounded(features.baskets(spark, sf_dir))


@query(f"WITH {oracle.baskets(how='LEFT')} SELECT pid, {', '.join(f'{S9(f"f{i + 1}")} AS {c}' for i, c in enumerate(features.BASKET))} FROM wide")
def basket_missing_left(spark, sf_dir):
    return _rounded(features.baskets_all(spark, sf_dir))


_LINES = """SELECT l_orderkey * 1000 + row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_shipdate) AS pid,
  l_quantity AS quantity, l_extendedprice AS extendedprice, l_discount AS discount, l_tax AS tax, CAST(l_linenumber AS DOUBLE) AS linenumber, CAST(dayofyear(l_shipdate) AS DOUBLE) AS ship_day,
  CAST(isodow(l_shipdate) AS DOUBLE) AS ship_weekday, CAST(p_size AS DOUBLE) AS p_size, p_retailprice, o_totalprice FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey"""


@query(_LINES)
def lineitem_points(spark, sf_dir):
    return features.line_points(spark, sf_dir)


_EVENTS = """SELECT event_id AS pid, CAST(hour(ts) AS DOUBLE) AS hour, value, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS k, CAST(count(*) OVER (PARTITION BY user_id) AS DOUBLE) AS user_events,
  coalesce(date_diff('microsecond', lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id), ts), 0) / 1e6 AS gap FROM events"""


@query(_EVENTS)
def event_points(spark, sf_dir):
    return features.event_points(spark, sf_dir)


_CUSTOMERS = """SELECT c_custkey AS pid, CAST(coalesce(date_diff('day', latest, last), 0) AS DOUBLE) AS recency, coalesce(frequency, 0) AS frequency, coalesce(money, 0) AS money, c_acctbal AS acctbal
  FROM customer LEFT JOIN (SELECT o_custkey, max(o_orderdate) AS latest, CAST(count(*) AS DOUBLE) AS frequency, sum(o_totalprice) AS money FROM orders GROUP BY o_custkey) ON c_custkey = o_custkey, (SELECT max(o_orderdate) AS last FROM orders)"""


@query(f"SELECT pid, recency, frequency, {S9('money')} AS money, acctbal FROM ({_CUSTOMERS})")
def customer_rfm(spark, sf_dir):
    return features.customer_points(spark, sf_dir).select("pid", "recency", "frequency", S("money"), "acctbal")


_COUNT = "len(regexp_extract_all(text, '{}'))"


_PUNCTUATION = "[!-/:-@\\[-`{-~]"
_DOCUMENTS = f"""SELECT doc_id AS pid, CAST(length(text) AS DOUBLE) AS chars, CAST({_COUNT.format('[^ \\n\\t\\r]+')} AS DOUBLE) AS words, d, c, b, CAST(breaks AS DOUBLE) AS breaks, u,
  (length(text) - {_COUNT.format('[ \\n\\t\\r]')}) / greatest({_COUNT.format('[^ \\n\\t\\r]+')}, 1)::DOUBLE AS wl, 1 - len(list_distinct(string_split(text, chr(10)))) / len(string_split(text, chr(10)))::DOUBLE AS rl, {', '.join(f"CASE WHEN lang = '{x}' THEN 1.0 ELSE 0.0 END AS lang_{x}" for x in ('de', 'en', 'es', 'fr'))}
  FROM (SELECT *, {_COUNT.format('[0-9]')} / greatest(length(text), 1)::DOUBLE AS d, {_COUNT.format('[A-Z]')} / greatest(length(text), 1)::DOUBLE AS c, {_COUNT.format('[ \\n\\t\\r]')} / greatest(length(text), 1)::DOUBLE AS b, {_COUNT.format(_PUNCTUATION)} / greatest(length(text), 1)::DOUBLE AS u, {_COUNT.format('\\n')} AS breaks FROM documents)"""


@query(f"SELECT pid, chars, words, {', '.join(f'{S9(x)} AS {n}' for n, x in (('digits', 'd'), ('capitals', 'c'), ('blanks', 'b'), ('punctuation', 'u'), ('word_length', 'wl'), ('repeated_lines', 'rl')))}, breaks, lang_de, lang_en, lang_es, lang_fr FROM ({_DOCUMENTS})")
def doc_shape_features(spark, sf_dir):
    return _rounded(features.document_points(spark, sf_dir))


@query(f"WITH {_B} SELECT pid, {', '.join(f'{S9(f"f{v}")} AS f{v}' for v in range(1, 7))} FROM wide")
def point_layout_roundtrip(spark, sf_dir):
    return _rounded(packed_to_wide(wide_to_packed(tall_to_wide(wide_to_tall(_points(spark, sf_dir)), P)), P))


_SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")


@query(f"SELECT c_custkey AS pid, {', '.join(f'''CASE WHEN c_mktsegment = '{x}' THEN 1.0 ELSE 0.0 END AS seg_{x.lower()}''' for x in _SEGMENTS)} FROM customer")
def one_hot_segments(spark, sf_dir):
    c = load(spark, sf_dir, "customer")
    return c.select(F.col("c_custkey").alias("pid"), *[x.alias(f"seg_{n.lower()}") for n, x in zip(_SEGMENTS, features.one_hot(F.col("c_mktsegment"), _SEGMENTS, ""), strict=True)])


@query(f"WITH {oracle.standardized(_B, P)} SELECT pid, {', '.join(f'round(f{v}, 8) + 0.0 AS z{v}' for v in range(1, 7))} FROM wide")
def standardized_baskets(spark, sf_dir):
    z = features.standardize(_points(spark, sf_dir))
    return z.select("pid", *[(F.round(f"f{v}", 8) + 0.0).alias(f"z{v}") for v in range(1, 7)])


@query(f"WITH {_B}, {oracle.tall(P)} SELECT CAST(v AS INT) AS v, count(*) AS n, {S9('mean')} AS mean, {S9('var')} AS var, {S9('lo')} AS lo, {S9('hi')} AS hi FROM (SELECT v, avg(val) AS mean, var_pop(val) AS var, min(val) AS lo, max(val) AS hi, count(*) AS c FROM tall GROUP BY v) s JOIN tall USING (v) GROUP BY v, mean, var, lo, hi")
def sum_stats(spark, sf_dir):
    t = wide_to_tall(_points(spark, sf_dir))
    return t.groupBy("v").agg(F.count("*").alias("n"), F.avg("val").alias("mean"), F.var_pop("val").alias("var"), F.min("val").alias("lo"), F.max("val").alias("hi")).select("v", "n", S("mean"), S("var"), S("lo"), S("hi"))


@query(oracle.gen_points("SELECT o_orderkey AS pid FROM orders", 2, 3, 0.2, 1))
def gen_points(spark, sf_dir):
    """A point of a generated mixture for every order."""
    g = gen.mixture_of(load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("pid")), 2, 3, noise=0.2, seed=1)
    return g.select("pid", S("f1"), S("f2"), "truth")


# --- start, distances, densities, memberships ---------------------------------------------------------------------------------


@query(f"WITH {_B}, {oracle.tall(P)}, {oracle.grid(K)} SELECT c0.j, CAST(c0.v AS INT) AS v, {S9('mean')} AS mean, {S9('var')} AS var, {S9('weight')} AS weight FROM c0 JOIN r0 ON c0.j = r0.j AND c0.v = r0.v JOIN w0 ON c0.j = w0.j")
def init_grid_params(spark, sf_dir):
    return _table(spark, _p0(_points(spark, sf_dir)))


@query(f"{oracle.chain(_B, P, K, 0, last_e=True)} SELECT {S9('log_det')} AS log_det, {S9('norm')} AS log_norm FROM n1 WHERE j = 1")
def log_det_params(spark, sf_dir):
    p = _p0(_points(spark, sf_dir))
    return spark.createDataFrame([(float(p.log_det()[0]), float(p.log_norm()[0]))], "log_det double, log_norm double").select(S("log_det"), S("log_norm"))


_E1 = oracle.chain(_B, P, K, 0, last_e=True)
_DIST = f"{_E1} SELECT pid, CAST(j AS INT) AS j, {S9('d')} AS d FROM d1"
_DENS = f"{_E1} SELECT pid, CAST(j AS INT) AS j, {S9('log_g')} AS log_g FROM g1"
_MEMB = f"{_E1} SELECT pid, CAST(j AS INT) AS j, round(x, 9) + 0.0 AS x FROM x1"


@query(_DIST)
def dist_wide(spark, sf_dir):
    pts = _points(spark, sf_dir)
    return _long(wide.distances(pts, _p0(pts)), "d", "d").select("pid", "j", S("d"))


@query(_DIST)
def dist_wide_cross(spark, sf_dir):
    pts = _points(spark, sf_dir)
    return _long(wide.distances(pts, _p0(pts), bind="cross"), "d", "d").select("pid", "j", S("d"))


@query(_DIST)
def dist_wide_split(spark, sf_dir):
    pts = _points(spark, sf_dir)
    return _long(wide.distances(pts, _p0(pts), split=2), "d", "d").select("pid", "j", S("d"))


@query(_DIST)
def dist_tall(spark, sf_dir):
    pts = _points(spark, sf_dir)
    return tall.distances(wide_to_tall(pts), _p0(pts)).select("pid", "j", S("d"))


@query(_DIST)
def dist_hybrid(spark, sf_dir):
    pts = _points(spark, sf_dir)
    return _long(hybrid.distances(wide_to_tall(pts), _p0(pts)), "d", "d").select("pid", "j", S("d"))


@query(_DIST)
def dist_generated_sql(spark, sf_dir):
    """The distance statement of the hybrid strategy as generated text, run by spark.sql."""
    pts = _points(spark, sf_dir)
    return _long(sqlgen.run_distances(wide_to_tall(pts), _p0(pts)), "d", "d").select("pid", "j", S("d"))


@query(_DENS)
def density_wide(spark, sf_dir):
    pts = _points(spark, sf_dir)
    p0 = _p0(pts)
    logs = wide.distances(pts, p0).select("pid", *[(F.lit(a) - F.col(f"d{j + 1}") / 2).alias(f"l{j + 1}") for j, a in enumerate(log_weights(p0, Guards()))])
    return _long(logs, "l", "log_g").select("pid", "j", S("log_g"))


@query(_DENS)
def density_tall(spark, sf_dir):
    pts = _points(spark, sf_dir)
    p0 = _p0(pts)
    return tall.densities(tall.distances(wide_to_tall(pts), p0), p0).select("pid", "j", S("log_g"))


def _x9(frame: DataFrame) -> DataFrame:
    return frame.select("pid", "j", (F.round("x", 9) + 0.0).alias("x"))


@query(_MEMB)
def member_wide(spark, sf_dir):
    pts = _points(spark, sf_dir)
    return _x9(_long(wide.estep(pts, _p0(pts)), "x", "x"))


def _tall_members(spark, sf_dir, mode, guards=Guards()):
    pts = _points(spark, sf_dir)
    p0 = _p0(pts)
    return tall.memberships(tall.densities(tall.distances(wide_to_tall(pts), p0, guards), p0, guards), p0, guards, mode)


@query(_MEMB)
def member_tall_join(spark, sf_dir):
    return _x9(_tall_members(spark, sf_dir, "join"))


@query(_MEMB)
def member_tall_window(spark, sf_dir):
    return _x9(_tall_members(spark, sf_dir, "window"))


@query(_MEMB)
def member_hybrid(spark, sf_dir):
    pts = _points(spark, sf_dir)
    p0 = _p0(pts)
    dens = hybrid.densities(hybrid.distances(wide_to_tall(pts), p0), p0)
    return _x9(_long(hybrid.memberships(dens, p0), "x", "x"))


@query(_MEMB)
def member_fused_sql(spark, sf_dir):
    pts = _points(spark, sf_dir)
    return _x9(score.memberships(pts, _p0(pts)))


@query(_MEMB)
def member_logsumexp(spark, sf_dir):
    pts = _points(spark, sf_dir)
    return _x9(_long(wide.estep(pts, _p0(pts), Guards(underflow="logsumexp")), "x", "x"))


@query(f"WITH {_B}, {oracle.tall(P)}, {oracle.grid(K, unit_variance=True)}, {oracle.estep(1, P)} SELECT pid, CAST(j AS INT) AS j, round(x, 9) + 0.0 AS x FROM x1")
def member_invdist(spark, sf_dir):
    pts = _points(spark, sf_dir)
    return _x9(_long(wide.estep(pts, replace(_p0(pts), variances=np.ones(P))), "x", "x"))


_LLH = f"{_E1} SELECT {S9('llh')} AS llh, n_llh, n_underflow FROM (SELECT sum(log_density) AS llh, count(log_density) AS n_llh, count(*) - count(log_density) AS n_underflow FROM x1 WHERE j = 1)"


@query(_LLH)
def loglik_step(spark, sf_dir):
    pts = _points(spark, sf_dir)
    r = wide.estep(pts, _p0(pts)).agg(F.sum("log_density").alias("llh"), F.count("log_density").alias("n_llh"), (F.count("*") - F.count("log_density")).alias("n_underflow"))
    return r.select(S("llh"), "n_llh", "n_underflow")


# --- M step -------------------------------------------------------------------------------------------------------------------

_M1 = oracle.chain(_B, P, K, 1)


@query(f"{_M1} SELECT CAST(j AS INT) AS j, CAST(v AS INT) AS v, {S9('mean')} AS mean FROM c1")
def mstep_means(spark, sf_dir):
    return tall.update_means(wide_to_tall(_points(spark, sf_dir)), _tall_members(spark, sf_dir, "window")).select("j", "v", S("mean"))


@query(f"{_M1} SELECT CAST(j AS INT) AS j, {S9('weight')} AS weight FROM w1")
def mstep_weights(spark, sf_dir):
    w = tall.update_weights(_tall_members(spark, sf_dir, "window"))
    return w.select("j", (F.col("s0") / F.sum("s0").over(Window.partitionBy())).alias("weight")).select("j", S("weight"))


def _scatter(spark, sf_dir):
    t, x = wide_to_tall(_points(spark, sf_dir)), _tall_members(spark, sf_dir, "window")
    return tall.update_variances(t, x, tall.update_means(t, x))


@query(f"{_M1} SELECT CAST(j AS INT) AS j, CAST(v AS INT) AS v, {S9('scatter')} AS scatter FROM s1")
def mstep_scatter(spark, sf_dir):
    return _scatter(spark, sf_dir).select("j", "v", S("scatter"))


@query(f"{_M1} SELECT CAST(v AS INT) AS v, {S9('var')} AS var FROM r1 WHERE j = 1")
def mstep_pooled(spark, sf_dir):
    n = _points(spark, sf_dir).count()
    return _scatter(spark, sf_dir).groupBy("v").agg((F.sum("scatter") / n).alias("var")).select("v", S("var"))


# --- fits ---------------------------------------------------------------------------------------------------------------------

_T3 = oracle.params_sql(_B, P, K, 3)


def _t3(strategy: str):
    def run(spark, sf_dir):
        return _table(spark, _fit(spark, sf_dir, strategy, 3))

    run.__name__ = f"em_{strategy}_t3"
    run.__doc__ = f"Three iterations of the {strategy} strategy."
    return query(_T3)(run)


em_wide_t3, em_tall_t3, em_hybrid_t3, em_fused_sql_t3, em_fused_arrow_t3 = map(_t3, ("wide", "tall", "hybrid", "fused_sql", "fused_arrow"))
for _s in ("wide_per_cluster", "tall_join", "hybrid_parallel", "hybrid_sequential"):
    _t3(_s)


@query(_T3)
def em_generated_sql_t3(spark, sf_dir):
    """Three iterations of the hybrid strategy by generated statements alone."""
    pts = _points(spark, sf_dir).persist()
    try:
        return _table(spark, sqlgen.fit(pts, init.grid(pts, K), 3))
    finally:
        pts.unpersist()


def _generated(strategy: str):
    def run(spark, sf_dir):
        pts = _points(spark, sf_dir).persist()
        try:
            return _table(spark, sqlgen.fit(pts, init.grid(pts, K), 2, strategy=strategy))
        finally:
            pts.unpersist()

    run.__name__, run.__doc__ = f"em_generated_{strategy}_t2", f"Two iterations of the {strategy} strategy by generated statements alone."
    return query(oracle.params_sql(_B, P, K, 2))(run)


for _s in ("wide", "tall"):
    _generated(_s)


@query(oracle.params_sql(_B, P, K, 2, covariance="diag"))
def em_diag_t2(spark, sf_dir):
    return _table(spark, _fit(spark, sf_dir, "fused_sql", 2, covariance="diag"))


_B2 = oracle.sliced(_B, ["f2", "f5"])


@query(f"""WITH {_B2}, {oracle.tall(2)}, {oracle.grid(K)}, k0 AS (SELECT a.j, a.v AS v1, b.v AS v2, CASE WHEN a.v = b.v THEN a.var ELSE 0 END AS cov FROM r0 a JOIN r0 b ON a.j = b.j),
{oracle.full_step(1)}, {oracle.full_step(2)}
SELECT CAST(c.j AS INT) AS j, CAST(c.v AS INT) AS v, {S9('mean')} AS mean, {S9('cov')} AS var, {S9('weight')} AS weight FROM c2 c JOIN k2 k ON c.j = k.j AND c.v = k.v1 AND c.v = k.v2 JOIN w2 w ON w.j = c.j""")
def em_full_t2(spark, sf_dir):
    pts = _points(spark, sf_dir).select("pid", F.col("f2").alias("f1"), F.col("f5").alias("f2"))
    return _table(spark, _fit(spark, sf_dir, "fused_arrow", 2, points=pts, covariance="full"))


@query(f"""WITH {_B2}, {oracle.tall(2)}, {oracle.grid(K)}, k0 AS (SELECT a.j, a.v AS v1, b.v AS v2, CASE WHEN a.v = b.v THEN a.var ELSE 0 END AS cov FROM r0 a JOIN r0 b ON a.j = b.j),
{oracle.full_step(1, tied=True)}, {oracle.full_step(2, tied=True)}
SELECT CAST(c.j AS INT) AS j, CAST(c.v AS INT) AS v, {S9('mean')} AS mean, {S9('cov')} AS var, {S9('weight')} AS weight FROM c2 c JOIN k2 k ON c.j = k.j AND c.v = k.v1 AND c.v = k.v2 JOIN w2 w ON w.j = c.j""")
def em_tied_full_t2(spark, sf_dir):
    """Two iterations with a full covariance shared by all clusters."""
    pts = _points(spark, sf_dir).select("pid", F.col("f2").alias("f1"), F.col("f5").alias("f2"))
    return _table(spark, _fit(spark, sf_dir, "fused_arrow", 2, points=pts, covariance="tied_full"))


_Z = oracle.standardized(_B, P)


def _llh_sql(name: str, chain: str, step: int) -> str:
    return f"SELECT * FROM ({chain} SELECT '{name}' AS name, {S9('llh')} AS value FROM (SELECT sum(log_density) AS llh FROM x{step} WHERE j = 1))"


@query(" UNION ALL ".join(_llh_sql(c, oracle.chain(_Z, P, K, 3, covariance=c, last_e=True), 4) for c in ("diag", "tied")))
def pooled_against_own_variances(spark, sf_dir):
    """Ablation: the likelihood after three iterations with variances shared by all clusters and with each cluster's own."""
    z, rows = features.standardize(_points(spark, sf_dir)).persist(), []
    for covariance in ("diag", "tied"):
        rows.append((covariance, float(fit(z, K, strategy="fused_arrow", init=init.grid(z, K, covariance), stop=StopRule(-1.0, 4), covariance=covariance).llh)))
    z.unpersist()
    return _summary(spark, rows).select("name", S("value"))


_START = np.random.default_rng(1).random((K, P))
_RANDOM = oracle.grid(K, unit_variance=True).replace("c0 AS MATERIALIZED", "cg AS MATERIALIZED") + f""", c0 AS MATERIALIZED (SELECT j, u.v, m * u AS mean FROM (SELECT v, avg(val) AS m FROM tall GROUP BY v) a
  JOIN (VALUES {', '.join(f"({j + 1}, {v + 1}, CAST('{float(_START[j, v])!r}' AS DOUBLE))" for j in range(K) for v in range(P))}) u(j, v, u) ON a.v = u.v)"""


@query(f"WITH {_B}, {oracle.tall(P)}, {_RANDOM}, {oracle.estep(1, P)}, {oracle.mstep(1)}, {oracle.estep(2, P)}, {oracle.mstep(2)} SELECT CAST(c.j AS INT) AS j, CAST(c.v AS INT) AS v, {S9('mean')} AS mean, {S9('var')} AS var, {S9('weight')} AS weight FROM c2 c JOIN r2 r ON c.j = r.j AND c.v = r.v JOIN w2 w ON c.j = w.j")
def classical_em_t2(spark, sf_dir):
    """The classical baseline: all points from the start, random means about the overall one and unit variances; two iterations."""
    pts = _points(spark, sf_dir)
    return _table(spark, _fit(spark, sf_dir, "fused_sql", 2, points=pts, start=init.random_mean(pts, K, seed=1)))


_KMEANS = f"SELECT CAST(j AS INT) AS j, CAST(v AS INT) AS v, round(mean, 8) + 0.0 AS mean FROM c3"


def _kmeans(spark, sf_dir, assign: str) -> MixtureParams:
    z = features.standardize(_points(spark, sf_dir).persist()).persist()
    try:
        return kmeans(z, K, assign=assign, stop=StopRule(-1.0, 3)).params
    finally:
        z.unpersist()


def _centres(spark, params: MixtureParams) -> DataFrame:
    return params.as_tall(spark).select("j", "v", (F.round("mean", 8) + 0.0).alias("mean"))


@query(f"{oracle.chain(_Z, P, K, 3, fixed=('weights', 'variances'), unit_variance=True)} {_KMEANS}")
def kmeans_soft_t3(spark, sf_dir):
    return _centres(spark, _kmeans(spark, sf_dir, "soft"))


@query(f"WITH {_Z}, {oracle.tall(P)}, {oracle.grid(K)}, {oracle.hard_step(1)}, {oracle.hard_step(2)}, {oracle.hard_step(3)} {_KMEANS}")
def kmeans_hard_t3(spark, sf_dir):
    return _centres(spark, _kmeans(spark, sf_dir, "hard"))


_NH = oracle.baskets("hour(o_orderdate)")


def _null(mode: str):
    sql = f"""{oracle.chain(_NH, P, K, 2, nulls=mode)}, ll AS (SELECT sum(log_density) AS llh FROM x2 WHERE j = 1)
SELECT CAST(c.j AS INT) AS j, CAST(c.v AS INT) AS v, {S9('mean')} AS mean, {S9('var')} AS var, {S9('weight')} AS weight, {S9('llh')} AS llh FROM c2 c JOIN r2 r ON c.j = r.j AND c.v = r.v JOIN w2 w ON c.j = w.j, ll"""

    def run(spark, sf_dir):
        pts = numbered(features.baskets_null_hour(spark, sf_dir)).persist()
        r = fit(pts, K, strategy="fused_sql", init=init.grid(pts, K), stop=StopRule(-1.0, 2), guards=Guards(nulls=mode))
        pts.unpersist()
        return r.params.as_tall(spark).withColumn("llh", F.lit(float(r.llh))).select("j", "v", S("mean"), S("var"), S("weight"), S("llh"))

    run.__name__ = {"skip": "null_skip", "unit": "null_unit", "skip_rescale": "null_rescale", "floor": "null_floor"}[mode]
    run.__doc__ = f"Two iterations with a constant variable under the guard {mode}."
    return query(sql)(run)


for _m in ("skip", "unit", "skip_rescale", "floor"):
    _null(_m)


_HOLES = f"{_Z.replace('wide AS MATERIALIZED', 'sound AS MATERIALIZED')}, wide AS MATERIALIZED (SELECT pid, {', '.join(f'CASE WHEN (pid + {v}) % 11 <> 0 THEN f{v} END AS f{v}' for v in range(1, 7))} FROM sound)"


@query(f"WITH {_HOLES}, {oracle.tall(P)}, {oracle.grid(K)}, {oracle.marginal_step(1)}, {oracle.marginal_step(2)}, {oracle.marginal_step(3)} {oracle.rounded_params(3)}")
def em_marginal_t3(spark, sf_dir):
    """Three iterations over points with missing dimensions, which are integrated out."""
    z = features.standardize(_points(spark, sf_dir))
    holes = z.select("pid", *[F.when((F.col("pid") + v) % 11 != 0, F.col(f"f{v}")).alias(f"f{v}") for v in range(1, 7)])
    return _rounded_table(spark, _fit(spark, sf_dir, "fused_arrow", 3, points=holes, guards=Guards(missing="marginal")))


# --- scores and reports -----------------------------------------------------------------------------------------------------------


def _kept(spark, sf_dir) -> DataFrame:
    """The points written once to the shared folder: the fit and the scoring after it scan these files."""
    return cut(_points(spark, sf_dir))


def _model(spark, sf_dir, steps: int, points=None) -> MixtureParams:
    return replace(_fit(spark, sf_dir, "fused_sql", steps, points=points), names=features.BASKET)


def _labels_sql(t: int) -> str:
    return f"(SELECT pid, CAST(j AS INT) AS cluster, x AS prob FROM (SELECT pid, j, x, row_number() OVER (PARTITION BY pid ORDER BY x DESC, j) AS place FROM x{t + 1}) WHERE place = 1)"


_L1, _L3 = oracle.chain(_B, P, K, 1, last_e=True), oracle.chain(_B, P, K, 3, last_e=True)


@query(f"{_L1} SELECT pid, cluster, round(prob, 9) AS prob FROM {_labels_sql(1)}")
def hard_labels(spark, sf_dir):
    pts = _kept(spark, sf_dir)
    return score.assign(pts, _model(spark, sf_dir, 1, pts)).withColumn("prob", F.round("prob", 9))


@query(f"{_L1} SELECT pid, CAST(j AS INT) AS j, round(x, 9) + 0.0 AS x FROM x2")
def soft_long(spark, sf_dir):
    return _x9(score.memberships(pts := _kept(spark, sf_dir), _model(spark, sf_dir, 1, pts)))


@query(f"{oracle.chain(_B, P, K, 3)} SELECT CAST(c.j AS INT) AS j, CASE c.v {' '.join(f"WHEN {i + 1} THEN '{n}'" for i, n in enumerate(features.BASKET))} END AS name, {S9('mean')} AS mean, {S9('std')} AS std FROM c3 c JOIN (SELECT j, v, sqrt(var) AS std FROM r3) r ON c.j = r.j AND c.v = r.v")
def cluster_profile(spark, sf_dir):
    return score.profile(spark, _model(spark, sf_dir, 3)).select("j", "name", S("mean"), S("std"))


@query(f"{oracle.chain(_B, P, K, 3)} SELECT CAST(j AS INT) AS j, {S9('weight')} AS weight, CAST(place AS INT) AS rank, {S9('cum')} AS cum FROM (SELECT j, weight, row_number() OVER o AS place, sum(weight) OVER (ORDER BY weight DESC, j ROWS UNBOUNDED PRECEDING) AS cum FROM w3 WINDOW o AS (ORDER BY weight DESC, j))")
def cluster_shares_cum(spark, sf_dir):
    return score.shares(spark, _model(spark, sf_dir, 3)).select("j", S("weight"), "rank", S("cum"))


@query(f"""{_L3} SELECT cluster, c_mktsegment AS segment, r_name AS region, CAST(grouping(cluster) * 4 + grouping(c_mktsegment) * 2 + grouping(r_name) AS BIGINT) AS gid, count(*) AS n
FROM {_labels_sql(3)} JOIN orders ON pid = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (cluster, c_mktsegment, r_name)""")
def cluster_cube_segment(spark, sf_dir):
    labels = score.assign(pts := _kept(spark, sf_dir), _model(spark, sf_dir, 3, pts))
    o, c = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", F.col("c_mktsegment").alias("segment"))
    n, r = load(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey"), load(spark, sf_dir, "region").select("r_regionkey", F.col("r_name").alias("region"))
    j = labels.join(o, F.col("pid") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return j.cube("cluster", "segment", "region").agg(F.grouping_id().alias("gid"), F.count("*").alias("n"))


@query(f"{_L3}, l AS (SELECT pid, j, d, min(d) OVER (PARTITION BY pid) AS least, row_number() OVER (PARTITION BY pid ORDER BY x DESC, j) AS place FROM x4) SELECT pid, CAST(j AS INT) AS cluster, {S9('d')} AS distance, {S9('least')} AS least FROM l WHERE place = 1 ORDER BY l.least DESC, pid LIMIT 10")
def top_outliers(spark, sf_dir):
    return score.outliers(pts := _kept(spark, sf_dir), _model(spark, sf_dir, 3, pts)).select("pid", "cluster", S("distance"), S("least"))


@query(f"{_L3}, l AS (SELECT pid, j, d, row_number() OVER (PARTITION BY pid ORDER BY x DESC, j) AS place FROM x4), m AS (SELECT pid, j, d, row_number() OVER (PARTITION BY j ORDER BY d, pid) AS near FROM l WHERE place = 1) SELECT CAST(j AS INT) AS cluster, CAST(near AS INT) AS rank, pid, {S9('d')} AS distance FROM m WHERE near <= 3")
def typical_points(spark, sf_dir):
    return score.typical(pts := _kept(spark, sf_dir), _model(spark, sf_dir, 3, pts)).select("cluster", "rank", "pid", S("distance"))


@query(f"{_L3} SELECT pid, cluster FROM (SELECT pid, CAST(j AS INT) AS cluster FROM (SELECT pid, j, row_number() OVER (PARTITION BY pid ORDER BY x DESC, j) AS place FROM x2) WHERE place = 1) EXCEPT SELECT pid, cluster FROM {_labels_sql(3)}")
def label_moves_except(spark, sf_dir):
    pts = _kept(spark, sf_dir)
    labels = lambda t: score.assign(pts, _model(spark, sf_dir, t, pts)).select("pid", "cluster")
    return labels(1).exceptAll(labels(3))


@query(f"{_L3} SELECT cluster AS a, o_orderpriority AS b, count(*) AS n FROM {_labels_sql(3)} JOIN orders ON pid = o_orderkey GROUP BY ALL")
def ari_contingency(spark, sf_dir):
    labels = score.assign(pts := _kept(spark, sf_dir), _model(spark, sf_dir, 3, pts))
    return measures.contingency(labels, load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("pid"), "o_orderpriority"), "cluster", "o_orderpriority")


# --- surrounding operators ------------------------------------------------------------------------------------------------------------


@query("SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def orders_without_lines_anti(spark, sf_dir):
    return load(spark, sf_dir, "orders").select("o_orderkey").join(load(spark, sf_dir, "lineitem").select("l_orderkey"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti")


@query("SELECT event_id, coalesce(date_diff('microsecond', lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id), ts), 0) / 1e6 AS gap FROM events")
def event_gap_lag(spark, sf_dir):
    return gaps(load(spark, sf_dir, "events"), "user_id", "ts", "event_id")


_VERSIONS = "(SELECT CAST(range AS INT) AS version, lo + to_seconds(CAST(range * span / 10 AS BIGINT)) AS since FROM range(10), (SELECT min(ts) AS lo, CAST(date_diff('second', min(ts), max(ts)) AS BIGINT) AS span FROM events))"


@query(f"SELECT event_id, version FROM events ASOF JOIN {_VERSIONS} v ON ts >= since")
def event_asof_model(spark, sf_dir):
    """The model version in force at each event: ten versions, spread evenly over the time of the events."""
    e = load(spark, sf_dir, "events").select("event_id", "ts")
    bounds = e.agg(F.min("ts").alias("lo"), F.timestamp_diff("SECOND", F.min("ts"), F.max("ts")).alias("span"))
    versions = bounds.select(F.explode(F.sequence(F.lit(0), F.lit(9))).alias("version"), "lo", "span").select("version", F.timestamp_add("SECOND", F.expr("CAST(floor(version * span / 10 + 0.5) AS INT)"), F.col("lo")).alias("since"))
    return as_of(e, versions, "ts", "since", ["version"]).select("event_id", "version")


@query("SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE AND a.event_id <> b.event_id AND (b.ts > a.ts OR b.event_id > a.event_id)")
def event_interval_pairs(spark, sf_dir):
    return interval_pairs(load(spark, sf_dir, "events"), "user_id", "ts", "event_id", 1800)


@query(f"SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS start, CAST(epoch(date_trunc('hour', ts)) AS BIGINT) + 3600 AS stop, count(*) AS n, {S9('sum(value)')} AS total FROM events GROUP BY date_trunc('hour', ts)")
def event_tumbling(spark, sf_dir):
    return windows(load(spark, sf_dir, "events"), "1 hour").select("start", "stop", "n", S("total"))


@query(f"SELECT start, start + 3600 AS stop, n, {S9('total')} AS total FROM (SELECT w - o AS start, count(*) AS n, sum(value) AS total FROM (SELECT CAST(floor(epoch(ts) / 1800) * 1800 AS BIGINT) AS w, value FROM events), (VALUES (0), (1800)) AS s(o) GROUP BY w - o)")
def event_sliding(spark, sf_dir):
    return windows(load(spark, sf_dir, "events"), "1 hour", "30 minutes").select("start", "stop", "n", S("total"))


@query(f"""SELECT user_id, epoch_us(min(ts)) AS start_us, epoch_us(max(ts)) + 1800000000 AS stop_us, count(*) AS n, {S9('sum(value)')} AS total FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s
  FROM (SELECT *, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s""")
def event_session(spark, sf_dir):
    return sessions(load(spark, sf_dir, "events"), "user_id", "30 minutes").select("user_id", "start_us", "stop_us", "n", S("total"))


_COUNTED = "count(*) AS n, count(o_orderkey) AS n_orders, count(c_custkey) AS n_customers, round(sum(c_acctbal), 2) AS balance"


def _join_kind(how: str, sql: str, doc: str):
    def f(spark, sf_dir):
        c = load(spark, sf_dir, "customer").select("c_custkey", "c_acctbal", "c_nationkey").filter("c_acctbal > 0")
        o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").filter("o_orderkey % 3 <> 0")
        return o.join(c, F.col("o_custkey") == F.col("c_custkey"), how).agg(F.count("*").alias("n"), F.count("o_orderkey").alias("n_orders"), F.count("c_custkey").alias("n_customers"), F.round(F.sum("c_acctbal"), 2).alias("balance"))

    f.__name__, f.__doc__ = f"orders_customers_{how}", doc
    return query(f"SELECT {_COUNTED} FROM (SELECT o_orderkey, o_custkey FROM orders WHERE o_orderkey % 3 <> 0) {sql} JOIN (SELECT c_custkey, c_acctbal FROM customer WHERE c_acctbal > 0) ON o_custkey = c_custkey")(f)


_join_kind("inner", "INNER", "Two of three orders with customers in credit.")
_join_kind("right", "RIGHT", "Customers in credit, with or without such orders.")
_join_kind("full", "FULL", "Either side, matched or not.")


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def customers_with_orders_semi(spark, sf_dir):
    """Customers that have an order: no row is repeated by its orders."""
    return load(spark, sf_dir, "customer").select("c_custkey").join(load(spark, sf_dir, "orders").select("o_custkey"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


def _distance_by(hint: str):
    def f(spark, sf_dir):
        pts = _points(spark, sf_dir)
        return tall.distances(wide_to_tall(pts), _p0(pts), hint=hint).select("pid", "j", S("d"))

    f.__name__, f.__doc__ = f"dist_join_{hint.lower()}", f"Distances by the tall layout, the join with the parameters forced to {hint}."
    return query(_DIST)(f)


for _hint in ("BROADCAST", "MERGE", "SHUFFLE_HASH", "SHUFFLE_REPLICATE_NL"):
    _distance_by(_hint)


# --- cost model -----------------------------------------------------------------------------------------------------------------------

#: Point sets of the given tables: their variables, the points and, in SQL, their number.
_SIZED = {
    "baskets": (6, features.baskets, "SELECT count(*) FROM wide"), "lines": (10, features.line_points, f"SELECT count(*) FROM ({_LINES})"),
    "customers": (4, features.customer_points, f"SELECT count(*) FROM ({_CUSTOMERS})"), "embeddings": (64, features.embedding_points, "SELECT count(*) FROM embeddings"),
}
_CLUSTERS = (9, 50)


def _cost_sql(rows: dict[str, str]) -> str:
    sizes = " UNION ALL ".join(f"SELECT '{points}' AS points, ({n}) AS n, {p} AS p" for points, (p, _, n) in _SIZED.items())
    grid = f"grid AS MATERIALIZED (SELECT points, n, p, k FROM ({sizes}) CROSS JOIN (VALUES {', '.join(f'({k})' for k in _CLUSTERS)}) AS t(k))"
    return f"WITH {_B}, {grid} " + " UNION ALL ".join(f"SELECT points, '{s}' AS strategy, CAST(n AS BIGINT) AS n, CAST(p AS INT) AS p, CAST(k AS INT) AS k, CAST({x} AS BIGINT) AS value FROM grid" for s, x in rows.items())


def _cost_table(spark, sf_dir, f) -> DataFrame:
    """What f(strategy, n, p, k) gives for the point sets of the given tables; n is counted in them."""
    out = None
    for name, (p, points, _) in _SIZED.items():
        rows = [F.struct(F.lit(s).alias("strategy"), F.lit(k).alias("k"), F.lit(f(s, F.col("n"), p, k)).cast("long").alias("value")) for s in cost.STRATEGIES for k in _CLUSTERS]
        one = points(spark, sf_dir).agg(F.count("*").alias("n")).select(F.lit(name).alias("points"), "n", F.lit(p).alias("p"), F.inline(F.array(*rows)))
        out = one if out is None else out.union(one)
    return out.select("points", "strategy", "n", "p", "k", "value")


@query(_cost_sql({"horizontal": "2 * k + 4", "vertical": "13", "hybrid": "2 * k + 4", "fused": "1"}))
def cost_scan_table(spark, sf_dir):
    return _cost_table(spark, sf_dir, lambda s, n, p, k: sum(cost.scans(s, k).values()))


@query(_cost_sql({"horizontal": "n", "vertical": "CAST(k AS BIGINT) * p * n", "hybrid": "CAST(p AS BIGINT) * n", "fused": "0"}))
def cost_rows_table(spark, sf_dir):
    return _cost_table(spark, sf_dir, lambda s, n, p, k: cost.temp_rows(s, n, p, k))


@query(_cost_sql({"horizontal": "10 * k * p", "vertical": "200", "hybrid": "20 * k", "fused": "10 * k * p"}))
def cost_text_table(spark, sf_dir):
    return _cost_table(spark, sf_dir, lambda s, n, p, k: cost.statement_chars(s, k, p))


@query(f"WITH {_B} SELECT strategy, passes, passes * (SELECT count(*) FROM wide) AS rows FROM (VALUES ('wide', 2), ('fused_sql', 1), ('fused_arrow', 1)) AS t(strategy, passes)")
def measured_scans(spark, sf_dir):
    """Scans of the points, and rows they put out, as counted in the executed plans of an iteration."""
    pts = _points(spark, sf_dir).persist()
    p0 = _p0(pts)
    found = [(s, measure(spark, lambda s=s: one_iteration(pts, p0, s))) for s in ("wide", "fused_sql", "fused_arrow")]
    pts.unpersist()
    return spark.createDataFrame([(s, m.scans(), m.scanned()) for s, m in found], "strategy string, passes int, rows long")


@query()
def measured_costs(spark, sf_dir):
    """Scans, rows scanned a point, seconds, and bytes shuffled, spilled and held, of an iteration by each strategy."""
    pts = _points(spark, sf_dir).persist()
    n, p0 = pts.count(), _p0(pts)
    found = [(s, measure(spark, lambda s=s: one_iteration(pts, p0, s))) for s in ("wide", "tall", "tall_join", "hybrid", "fused_sql", "fused_arrow")]
    pts.unpersist()
    rows = [(s, m.scans(), m.scanned() / max(n, 1), m.seconds, m.shuffle_bytes, m.spill_bytes, m.peak_memory) for s, m in found]
    return spark.createDataFrame(rows, "strategy string, scans int, rows_a_point double, seconds double, shuffle_bytes long, spill_bytes long, peak_memory long")


# --- whole fits: invariants are tested instead of values ---------------------------------------------------------------------------------


def _summary(spark, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, "name string, value double")


def _whole_fit(spark, points: DataFrame, k: int, iterations: int, *, names=None, standard: bool = True, **options) -> DataFrame:
    """Shares and profile of a fit from a sample start: j, v, name, mean, var, weight, llh."""
    points = (features.standardize(points) if standard else points).persist()
    r = fit(points, k, init=options.pop("init", "sample"), stop=StopRule(1e-3, iterations), **options)
    points.unpersist()
    names = spark.createDataFrame([(i + 1, n) for i, n in enumerate(r.params.names)], "v int, name string")
    return r.params.as_tall(spark).join(F.broadcast(names), "v").withColumn("llh", F.lit(float(r.llh) if r.llh is not None else None).cast("double"))


def _checked_fit(name: str, doc: str, select: str, columns: list[str], k: int, steps: int, build, standard: bool = True):
    """Register a fit from the grid start over fixed steps with its SQL chain, and the same from a sample start, rows only."""
    base, p = oracle.points_from(select, columns), len(columns)
    base = oracle.standardized(base, p) if standard else base

    def run(spark, sf_dir):
        pts = build(spark, sf_dir)
        pts = features.standardize(numbered(pts).persist()) if standard else pts
        return _rounded_table(spark, _fit(spark, sf_dir, "fused_arrow", steps, points=pts, k=k))

    def sampled(spark, sf_dir):
        return _whole_fit(spark, build(spark, sf_dir), k, 5, standard=standard)

    run.__name__, run.__doc__ = name, f"{doc} {steps} iterations from the grid start."
    sampled.__name__, sampled.__doc__ = f"{name}_sample", f"{doc} Up to five iterations from a sample start."
    query(f"{oracle.chain(base, p, k, steps)} {oracle.rounded_params(steps)}")(run)
    query()(sampled)
    return run


_BASKET_SQL = f"WITH {_B.replace('wide AS MATERIALIZED', 'orig AS MATERIALIZED')} SELECT * FROM orig"
basket_fit_k9 = _checked_fit("basket_fit_k9", "The retail workload: six variables, nine clusters.", _BASKET_SQL, [f"f{v}" for v in range(1, 7)], 9, 5, features.baskets)
lineitem_fit_k10 = _checked_fit("lineitem_fit_k10", "Order lines: ten variables, ten clusters.", _LINES, ["quantity", "extendedprice", "discount", "tax", "linenumber", "ship_day", "ship_weekday", "p_size", "p_retailprice", "o_totalprice"], 10, 2, features.line_points)
_checked_fit("event_fit_k5", "Events: five variables, five clusters.", _EVENTS, ["hour", "value", "k", "user_events", "gap"], 5, 3, features.event_points)
_checked_fit("customer_fit_k5", "Customers: four variables, five clusters.", _CUSTOMERS, ["recency", "frequency", "money", "acctbal"], 5, 3, features.customer_points)
_checked_fit("doc_fit_k6", "Shapes of documents: thirteen variables, six clusters.", _DOCUMENTS, ["chars", "words", "d", "c", "b", "breaks", "u", "wl", "rl", *(f"lang_{x}" for x in ("de", "en", "es", "fr"))], 6, 3, features.document_points)


def _mixed(spark, sf_dir):
    c = load(spark, sf_dir, "customer")
    return c.select(F.col("c_custkey").alias("pid"), F.col("c_acctbal").alias("acctbal"), *features.one_hot(F.col("c_mktsegment"), _SEGMENTS, "seg_"))


_checked_fit("mixed_fit_k4", "Customers by balance and the 0/1 columns of their segment: categorical variables by expansion.",
    f"SELECT c_custkey AS pid, c_acctbal, {', '.join(f"CASE WHEN c_mktsegment = '{x}' THEN 1.0 ELSE 0.0 END AS seg_{x}" for x in _SEGMENTS)} FROM customer", ["c_acctbal", *(f"seg_{x}" for x in _SEGMENTS)], 4, 3, _mixed)
_checked_fit("embedding_fit_k10", "Vectors of 64 components, ten clusters.", f"SELECT vec_id AS pid, {', '.join(f'embedding[{v}] AS e{v}' for v in range(1, 65))} FROM embeddings", [f"e{v}" for v in range(1, 65)], 10, 2, features.embedding_points, standard=False)


@query()
def basket_scores(spark, sf_dir):
    """Cluster and membership of every basket after the retail fit from a sample start."""
    pts = features.standardize(features.baskets(spark, sf_dir)).persist()
    model = fit(pts, 9, init="sample", stop=StopRule(1e-3, 5)).params
    pts.unpersist()
    return score.assign(pts, model)


@query()
def basket_full_k3(spark, sf_dir):
    """Full shared covariance, five iterations."""
    return _whole_fit(spark, features.baskets(spark, sf_dir), 3, 5, covariance="tied_full", init="grid")


@query()
def basket_freeze_k5(spark, sf_dir):
    """Clusters whose means settle are no longer updated."""
    return _whole_fit(spark, features.baskets(spark, sf_dir), 5, 10, freeze_tol=0.01)


@query()
def doc_purity(spark, sf_dir):
    """Clusters of documents by shape against the quality label."""
    pts = features.standardize(features.document_points(spark, sf_dir)).persist()
    labels = score.assign(pts, fit(pts, 6, init="sample", stop=StopRule(1e-3, 5)).params)
    known = load(spark, sf_dir, "labels").select(F.col("doc_id").alias("pid"), "quality")
    out = _summary(spark, sorted(measures.partition_scores(measures.contingency(labels, known, "cluster", "quality")).items()))
    pts.unpersist()
    return out


@query()
def gen_recovery(spark, sf_dir):
    """A generated mixture with 20 % noise: how well means and memberships come back."""
    g = gen.mixture(spark, 10_000, 4, 4, seed=3).persist()
    r = fit(g.drop("truth"), 4, init="best_of", stop=StopRule(1e-3, 10))
    table = measures.contingency(score.assign(g.drop("truth"), r.params), g.filter("truth > 0"), "cluster", "truth")
    found = measures.partition_scores(table) | measures.recovery(r.params, gen.true_means(4, 4))
    g.unpersist()
    return _summary(spark, sorted(found.items()))


@query()
def gen_noise_ablation(spark, sf_dir):
    """Mean error at 0, 20 and 40 % noise."""
    rows = []
    for noise in (0.0, 0.2, 0.4):
        g = gen.mixture(spark, 4000, 4, 4, noise=noise, seed=3).drop("truth").persist()
        rows.append((f"mean_error_{noise:.1f}", measures.recovery(fit(g, 4, init="best_of").params, gen.true_means(4, 4))["mean_error"]))
        g.unpersist()
    return _summary(spark, rows)


@query()
def init_compare(spark, sf_dir):
    """Log-likelihood after ten iterations by start: random about the mean, grid, one sample, best of four samples."""
    pts = features.standardize(features.baskets(spark, sf_dir)).persist()
    rows = []
    for name in ("random", "grid", "sample", "best_of"):
        r = fit(pts, 5, init=name, stop=StopRule(1e-3, 10))
        rows += [(f"{name}_llh", r.llh), (f"{name}_iterations", float(len(r.steps)))]
    pts.unpersist()
    return _summary(spark, rows)


@query()
def baseline_compare(spark, sf_dir):
    """Log-likelihood of the full fit, both compressing fits, the sample-only fit and the local fit from the same start."""
    pts = features.standardize(features.baskets(spark, sf_dir)).persist()
    start = init.from_sample(numbered(pts), 5)
    found = {
        "full": fit(pts, 5, init=start, stop=StopRule(-1.0, 5)).params, "compressed": compressed_em(pts, start, iterations=5), "buffered": buffered_em(pts, start, iterations=5), "sample_only": sample_only(pts, 5, 0.1), "local": local_em(pts, start, iterations=5),
    }
    rows = [(name, measures.loglik(score.soft_scores(pts, m, Guards(underflow="logsumexp")))[0]) for name, m in found.items()]
    pts.unpersist()
    return _summary(spark, rows)


@query(f"WITH {_B}, {oracle.tall(P)} SELECT CAST(v AS INT) AS v, CAST(count(*) AS DOUBLE) AS n, {S9('avg(val)')} AS mean, {S9('var_pop(val)')} AS var FROM tall GROUP BY v")
def buffered_totals(spark, sf_dir):
    """Counts, means and variances of all points from the rows that bounded buffers leave of them: none may be lost on the way."""
    pts = _points(spark, sf_dir)
    rows = buffered_rows(pts, _p0(pts), buffer_rows=1000, most_rows=2000)
    by_variable = rows.select("n", F.posexplode(F.arrays_zip("mean", "var")).alias("v0", "row")).select((F.col("v0") + 1).cast("int").alias("v"), "n", "row.mean", "row.var")
    means = by_variable.groupBy("v").agg(F.sum("n").alias("total"), (F.sum(F.col("n") * F.col("mean")) / F.sum("n")).alias("centre"))
    gap = F.col("mean") - F.col("centre")
    spread = by_variable.join(F.broadcast(means), "v").groupBy("v", "total", "centre").agg((F.sum(F.col("n") * (F.col("var") + gap * gap)) / F.col("total")).alias("spread"))
    return spread.select("v", F.col("total").alias("n"), S("centre").alias("mean"), S("spread").alias("var"))


@query()
def mllib_mixture(spark, sf_dir):
    return mllib_gmm(features.standardize(features.baskets(spark, sf_dir)), K)


def _bic_sql() -> str:
    parts = []
    for k in range(2, 6):
        m = measures.n_parameters(k, P)
        llh = f"{oracle.chain(_Z, P, k, 2, last_e=True)} SELECT sum(log_density) AS llh, count(*) AS n FROM x3 WHERE j = 1"
        parts.append(f"SELECT 'bic_{k}' AS name, {S9(f'(-2 * llh + {m} * ln(n))')} AS value FROM ({llh})")
        parts.append(f"SELECT 'aic_{k}' AS name, {S9(f'(-2 * llh + 2 * {m})')} AS value FROM ({llh})")
    return " UNION ALL ".join(parts)


@query(_bic_sql())
def choose_k_bic(spark, sf_dir):
    """BIC and AIC for 2 to 5 clusters after two iterations from the grid start."""
    pts = features.standardize(_points(spark, sf_dir).persist()).persist()
    n, rows = pts.count(), []
    for k in range(2, 6):
        llh = fit(pts, k, init="grid", stop=StopRule(-1.0, 3)).llh
        rows += [(f"bic_{k}", float(measures.bic(llh, k, P, n))), (f"aic_{k}", float(measures.aic(llh, k, P)))]
    pts.unpersist()
    return _summary(spark, rows).select("name", S("value"))


_SHAPE = "pow(avg(pow(val - m, 2)), {})"


@query(f"""{_L1}, lab AS (SELECT cluster, v, val, avg(val) OVER (PARTITION BY cluster, v) AS m FROM tall JOIN {_labels_sql(1)} USING (pid))
SELECT cluster, 'f' || v AS name, round(avg(pow(val - m, 3)) / {_SHAPE.format(1.5)}, 6) + 0.0 AS skewness, round(avg(pow(val - m, 4)) / {_SHAPE.format(2)} - 3, 6) + 0.0 AS kurtosis FROM lab GROUP BY cluster, v""")
def normality(spark, sf_dir):
    """Skewness and kurtosis of each variable by cluster."""
    pts = _kept(spark, sf_dir)
    found = measures.shape(pts.join(score.assign(pts, _model(spark, sf_dir, 1, pts)).select("pid", "cluster"), "pid"), "cluster")
    return found.select("cluster", "name", (F.round("skewness", 6) + 0.0).alias("skewness"), (F.round("kurtosis", 6) + 0.0).alias("kurtosis"))


@query()
def mllib_kmeans_k3(spark, sf_dir):
    """MLlib's K-means on the standardized baskets."""
    return mllib_kmeans(features.standardize(features.baskets(spark, sf_dir)), K)


# --- background clusterers --------------------------------------------------------------------------------------------------------------

_CELL = ", ".join(f"CAST(floor(f{v} / 1.5) AS BIGINT) AS g{v - 1}" for v in range(1, 7))
_FACES = " OR ".join(f"({' AND '.join(f'a.g{w} = b.g{w}' for w in range(6) if w != v)} AND abs(a.g{v} - b.g{v}) = 1)" for v in range(6))


@query(f"""WITH RECURSIVE {_Z}, cells AS MATERIALIZED (SELECT g0, g1, g2, g3, g4, g5, count(*) AS n, [g0, g1, g2, g3, g4, g5] AS cell FROM (SELECT {_CELL} FROM wide) GROUP BY ALL HAVING count(*) >= 5),
touch AS MATERIALIZED (SELECT a.cell AS x, b.cell AS y FROM cells a JOIN cells b ON {_FACES}),
reach AS (SELECT cell, cell AS seen FROM cells UNION SELECT reach.cell, y FROM reach JOIN touch ON seen = x)
SELECT g0, g1, g2, g3, g4, g5, n, array_to_string(min(seen), ',') AS region FROM cells JOIN reach USING (cell) GROUP BY ALL""")
def density_regions_baskets(spark, sf_dir):
    """Density-based regions of the standardized baskets over all six variables."""
    z = features.standardize(_points(spark, sf_dir))
    return background.density_regions(z, 1.5, 5).withColumn("region", F.concat_ws(",", F.col("region").cast("array<string>")))


_BINS = ", ".join(f"CAST(least(floor((f{v} - min(f{v}) OVER ()) / greatest((max(f{v}) OVER () - min(f{v}) OVER ()) / 10, 1e-300)), 9) AS BIGINT) AS b{v - 1}" for v in range(1, 7))


@query(f"""WITH {_B}, binned AS (SELECT {_BINS} FROM wide), cubed AS (SELECT b0, b1, b2, b3, b4, b5, {', '.join(f'grouping(b{v}) AS h{v}' for v in range(6))}, count(*) AS n FROM binned GROUP BY CUBE (b0, b1, b2, b3, b4, b5))
SELECT concat_ws(',', {', '.join(f"CASE WHEN h{v} = 0 THEN '{v}' END" for v in range(6))}) AS variables, concat_ws(',', {', '.join(f'CASE WHEN h{v} = 0 THEN b{v} END' for v in range(6))}) AS cell, n
FROM cubed WHERE h0 + h1 + h2 + h3 + h4 + h5 < 6 AND n >= 0.1 * (SELECT count(*) FROM wide)""")
def dense_subspaces(spark, sf_dir):
    """Dense cells of all subspaces of the basket variables, bottom up."""
    text = lambda c: F.concat_ws(",", F.col(c).cast("array<string>")).alias(c)
    return background.grid_subspace(_points(spark, sf_dir)).select(text("variables"), text("cell"), "n")


@query(f"""WITH {_B}, {oracle.tall(P)}, span AS (SELECT v, min(val) AS lo, (max(val) - min(val)) / 20 AS w FROM tall GROUP BY v HAVING max(val) > min(val)),
counts AS (SELECT t.v, CAST(least(floor((val - lo) / w), 19) AS BIGINT) AS b, count(*) AS n FROM tall t JOIN span s ON t.v = s.v GROUP BY ALL),
filled AS (SELECT s.v, lo, w, r.b, coalesce(n, 0) AS n FROM span s CROSS JOIN (SELECT unnest(range(20)) AS b) r LEFT JOIN counts c ON c.v = s.v AND c.b = r.b),
deep AS (SELECT *, least(max(n) OVER (PARTITION BY v ORDER BY b ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), max(n) OVER (PARTITION BY v ORDER BY b ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING)) - n AS depth FROM filled),
placed AS (SELECT *, row_number() OVER (PARTITION BY v ORDER BY depth DESC, b) AS place FROM deep WHERE b BETWEEN 1 AND 18)
SELECT 'f' || v AS name, {S9('(lo + (b + 0.5) * w)')} AS cut, depth FROM placed WHERE place = 1 AND depth > 0""")
def separating_planes(spark, sf_dir):
    """Where axis-parallel planes separate the basket variables best."""
    return background.hyperplane_grid(_points(spark, sf_dir)).select("name", S("cut"), "depth")


@query(f"""{oracle.chain(_B, P, K, 1, last_e=True)}, spreads AS (SELECT cluster, 'f' || v AS name, stddev_pop(val) AS spread FROM tall JOIN {_labels_sql(1)} USING (pid) GROUP BY ALL)
SELECT cluster, name, {S9('spread')} AS spread, CAST(place AS INT) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY cluster ORDER BY spread, name) AS place FROM spreads) WHERE place <= 2""")
def narrow_variables(spark, sf_dir):
    """Projected clustering: the two variables in which each cluster is narrowest."""
    pts = _kept(spark, sf_dir)
    labels = score.assign(pts, _model(spark, sf_dir, 1, pts)).select("pid", "cluster")
    return background.projected(pts, labels).select("cluster", "name", S("spread"), "rank")


_SIDE = 2 * 1.0 / P**0.5


@query(f"WITH {_Z} SELECT n, {', '.join(f'round(m{v}, 7) + 0.0 AS m{v}, round(s{v}, 7) + 0.0 AS s{v}' for v in range(1, 7))} FROM (SELECT count(*) AS n, {', '.join(f'avg(f{v}) AS m{v}, var_pop(f{v}) AS s{v}' for v in range(1, 7))} FROM wide GROUP BY {', '.join(f'floor(f{v} / {_SIDE!r})' for v in range(1, 7))})")
def micro_clusters(spark, sf_dir):
    """Micro-cluster summaries of the standardized baskets within a radius of one deviation."""
    c = background.cf_summaries(features.standardize(_points(spark, sf_dir)), 1.0)
    cell = lambda name, of, v: (F.round(F.get(of, F.lit(v - 1)), 7) + 0.0).alias(f"{name}{v}")
    return c.select("n", *[cell(x, of, v) for v in range(1, 7) for x, of in (("m", "mean"), ("s", "spread"))])


@query()
def medoids(spark, sf_dir):
    """Three medoids of the standardized baskets by random swaps on a sample."""
    return background.medoid_search(features.standardize(_points(spark, sf_dir)), 3)


@query()
def merged_clusters(spark, sf_dir):
    """Nine clusters of the baskets merged to three, the closest first."""
    pts = features.standardize(_points(spark, sf_dir).persist()).persist()
    model = fit(pts, 9, init="grid", stop=StopRule(-1.0, 3)).params
    pts.unpersist()
    return _rounded_table(spark, background.agglomerate(model, 3))
