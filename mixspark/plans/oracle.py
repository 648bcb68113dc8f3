"""The same quantities in plain SQL for DuckDB, as unrolled chains of common table expressions in the tall form."""

from __future__ import annotations

from ..functions.numbers import significant_sql
from ..sources.gen import columns_sql

TWO_PI = 6.283185307179586

BASKETS = """lines AS (SELECT l_orderkey, sum(l_extendedprice) AS sales, sum(l_extendedprice * l_discount) AS discount, sum(l_quantity * p_retailprice) AS cost,
  CAST(count(DISTINCT l_partkey) AS DOUBLE) AS products, CAST(count(DISTINCT p_type) AS DOUBLE) AS categories
  FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey),
wide AS MATERIALIZED (SELECT o_orderkey AS pid, CAST({first} AS DOUBLE) AS f1, coalesce(sales, 0) AS f2, coalesce(discount, 0) AS f3, coalesce(cost, 0) AS f4, coalesce(products, 0) AS f5, coalesce(categories, 0) AS f6
  FROM orders {how} JOIN lines ON o_orderkey = l_orderkey)"""


def baskets(first: str = "isodow(o_orderdate)", how: str = "") -> str:
    return BASKETS.format(first=first, how=how)


def sliced(base: str, columns: list[str]) -> str:
    """A point set from chosen columns of another."""
    return f"{base.replace('wide AS MATERIALIZED', 'every AS MATERIALIZED')}, wide AS MATERIALIZED (SELECT pid, {', '.join(f'{c} AS f{i + 1}' for i, c in enumerate(columns))} FROM every)"


def standardized(base: str, p: int) -> str:
    z = ", ".join(f"coalesce((f{v} - avg(f{v}) OVER ()) / nullif(stddev_pop(f{v}) OVER (), 0), 0) AS f{v}" for v in range(1, p + 1))
    return f"{base.replace('wide AS MATERIALIZED', 'every AS MATERIALIZED')}, wide AS MATERIALIZED (SELECT pid, {z} FROM every)"


def tall(p: int) -> str:
    return "tall AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT pid, {v} AS v, f{v} AS val FROM wide" for v in range(1, p + 1)) + "), num AS MATERIALIZED (SELECT count(*) AS n FROM wide)"


def grid(k: int, unit_variance: bool = False) -> str:
    """c0, r0, w0: the deterministic start."""
    return f"""st AS MATERIALIZED (SELECT v, min(val) AS lo, max(val) AS hi, var_pop(val) AS var FROM tall GROUP BY v),
ks AS (SELECT CAST(unnest(range(1, {k + 1})) AS INT) AS j),
c0 AS MATERIALIZED (SELECT j, v, lo + (j - 0.5) / {k} * (hi - lo) AS mean FROM st, ks),
r0 AS MATERIALIZED (SELECT j, v, {'1.0' if unit_variance else 'var'} AS var FROM st, ks),
w0 AS MATERIALIZED (SELECT j, 1.0 / {k} AS weight FROM ks)"""


def estep(t: int, p: int, nulls: str = "skip") -> str:
    """d<t>, g<t>, x<t> from the parameters of iteration t - 1."""
    b = t - 1
    var = "CASE WHEN var = 0 THEN 1 ELSE var END" if nulls == "unit" else "var"
    dims = "count(*) FILTER (var > 0)" if nulls == "skip_rescale" else str(p)
    floors = f"""o{t} AS (SELECT c.v, sum(weight * mean) AS m FROM c{b} c JOIN w{b} w ON c.j = w.j GROUP BY c.v),
u{t} AS (SELECT c.v, sum(weight * (var + (mean - m) * (mean - m))) AS total FROM c{b} c JOIN w{b} w ON c.j = w.j JOIN r{b} r ON r.j = c.j AND r.v = c.v JOIN o{t} o ON o.v = c.v GROUP BY c.v),
v{t} AS MATERIALIZED (SELECT r.j, r.v, greatest(var, 1e-6 * CASE WHEN total > 0 THEN total ELSE 1 END) AS var FROM r{b} r JOIN u{t} u ON r.v = u.v),
"""
    return (floors if nulls == "floor" else f"v{t} AS MATERIALIZED (SELECT j, v, {var} AS var FROM r{b}),\n") + f"""\
n{t} AS MATERIALIZED (SELECT j, -0.5 * ({dims} * ln({TWO_PI}) + coalesce(sum(CASE WHEN var > 0 THEN ln(var) END), 0)) AS norm, coalesce(sum(CASE WHEN var > 0 THEN ln(var) END), 0) AS log_det FROM v{t} GROUP BY j),
d{t} AS MATERIALIZED (SELECT y.pid, c.j, sum(CASE WHEN var > 0 THEN (val - mean) * (val - mean) / var ELSE 0 END) AS d FROM tall y JOIN c{b} c ON y.v = c.v JOIN v{t} r ON r.v = c.v AND r.j = c.j GROUP BY y.pid, c.j),
g{t} AS MATERIALIZED (SELECT pid, d.j, d, ln(nullif(weight, 0)) + norm - d / 2 AS log_g, weight * exp(norm - d / 2) AS g FROM d{t} d JOIN n{t} n ON d.j = n.j JOIN w{b} w ON d.j = w.j),
x{t} AS MATERIALIZED (SELECT pid, j, d, log_g, total, CASE WHEN total > 0 THEN ln(total) END AS log_density, CASE WHEN total > 0 THEN g / total WHEN zeros > 0 THEN CASE WHEN d = 0 THEN 1.0 / zeros ELSE 0 END ELSE (1 / nullif(d, 0)) / inverse END AS x
  FROM (SELECT *, sum(g) OVER q AS total, sum(CASE WHEN d = 0 THEN 1 ELSE 0 END) OVER q AS zeros, sum(1 / nullif(d, 0)) OVER q AS inverse FROM g{t} WINDOW q AS (PARTITION BY pid)))"""


def mstep(t: int, covariance: str = "tied", fixed: tuple[str, ...] = ()) -> str:
    """c<t>, s<t> (scatter), r<t>, w<t> from the memberships of iteration t."""
    pooled = "SELECT j, v, sum(scatter) OVER (PARTITION BY v) / n AS var FROM s{t}, num" if covariance == "tied" else "SELECT s.j, v, scatter / s0 AS var FROM s{t} s JOIN z{t} z ON s.j = z.j"
    return f"""z{t} AS MATERIALIZED (SELECT j, sum(x) AS s0 FROM x{t} GROUP BY j),
c{t} AS MATERIALIZED (SELECT x.j, v, sum(x * val) / sum(x) AS mean FROM x{t} x JOIN tall y ON x.pid = y.pid GROUP BY x.j, v),
s{t} AS MATERIALIZED (SELECT x.j, y.v, sum(x * (val - mean) * (val - mean)) AS scatter FROM x{t} x JOIN tall y ON x.pid = y.pid JOIN c{t} c ON c.j = x.j AND c.v = y.v GROUP BY x.j, y.v),
r{t} AS MATERIALIZED ({f'SELECT * FROM r{t - 1}' if 'variances' in fixed else pooled.format(t=t)}),
w{t} AS MATERIALIZED ({f'SELECT * FROM w{t - 1}' if 'weights' in fixed else f'SELECT j, s0 / sum(s0) OVER () AS weight FROM z{t}'})"""


def marginal_step(t: int) -> str:
    """One iteration over tall rows whose val may be null: such dimensions are integrated out, and stand at the old mean with the
    old variance in the next parameters."""
    b = t - 1
    return f"""d{t} AS MATERIALIZED (SELECT y.pid, c.j, coalesce(sum((val - mean) * (val - mean) / var), 0) AS d, -0.5 * (count(val) * ln({TWO_PI}) + coalesce(sum(CASE WHEN val IS NOT NULL THEN ln(var) END), 0)) AS norm
  FROM tall y JOIN c{b} c ON y.v = c.v JOIN r{b} r ON r.v = c.v AND r.j = c.j GROUP BY y.pid, c.j),
g{t} AS MATERIALIZED (SELECT pid, d.j, weight * exp(norm - d / 2) AS g FROM d{t} d JOIN w{b} w ON d.j = w.j),
x{t} AS MATERIALIZED (SELECT pid, j, g / sum(g) OVER (PARTITION BY pid) AS x FROM g{t}),
z{t} AS MATERIALIZED (SELECT j, sum(x) AS s0 FROM x{t} GROUP BY j),
c{t} AS MATERIALIZED (SELECT x.j, y.v, sum(x * coalesce(val, mean)) / sum(x) AS mean FROM x{t} x JOIN tall y ON x.pid = y.pid JOIN c{b} c ON c.j = x.j AND c.v = y.v GROUP BY x.j, y.v),
s{t} AS MATERIALIZED (SELECT x.j, y.v, sum(x * CASE WHEN val IS NULL THEN var + (o.mean - c.mean) * (o.mean - c.mean) ELSE (val - c.mean) * (val - c.mean) END) AS scatter
  FROM x{t} x JOIN tall y ON x.pid = y.pid JOIN c{t} c ON c.j = x.j AND c.v = y.v JOIN c{b} o ON o.j = x.j AND o.v = y.v JOIN r{b} r ON r.j = x.j AND r.v = y.v GROUP BY x.j, y.v),
r{t} AS MATERIALIZED (SELECT j, v, sum(scatter) OVER (PARTITION BY v) / n AS var FROM s{t}, num),
w{t} AS MATERIALIZED (SELECT j, s0 / sum(s0) OVER () AS weight FROM z{t})"""


def hard_step(t: int) -> str:
    """Nearest-mean assignment and the next means."""
    b = t - 1
    return f"""d{t} AS MATERIALIZED (SELECT y.pid, c.j, sum((val - mean) * (val - mean)) AS d FROM tall y JOIN c{b} c ON y.v = c.v GROUP BY y.pid, c.j),
a{t} AS MATERIALIZED (SELECT pid, j FROM (SELECT pid, j, row_number() OVER (PARTITION BY pid ORDER BY d, j) AS place FROM d{t}) WHERE place = 1),
c{t} AS MATERIALIZED (SELECT o.j, o.v, coalesce(m.mean, o.mean) AS mean FROM c{b} o LEFT JOIN (SELECT j, v, avg(val) AS mean FROM a{t} a JOIN tall y ON a.pid = y.pid GROUP BY j, v) m ON o.j = m.j AND o.v = m.v)"""


def full_step(t: int, tied: bool = False) -> str:
    """One iteration with full covariances in two dimensions, own or shared ones: k<t>(j, v1, v2, cov)."""
    b = t - 1
    return f"""q{t} AS MATERIALIZED (SELECT j, max(cov) FILTER (v1 = 1 AND v2 = 1) AS a, max(cov) FILTER (v1 = 1 AND v2 = 2) AS b, max(cov) FILTER (v1 = 2 AND v2 = 2) AS c FROM k{b} GROUP BY j),
m{t} AS MATERIALIZED (SELECT j, max(mean) FILTER (v = 1) AS m1, max(mean) FILTER (v = 2) AS m2 FROM c{b} GROUP BY j),
g{t} AS MATERIALIZED (SELECT pid, q.j, weight * exp(-ln({TWO_PI}) - 0.5 * ln(a * c - b * b) - ((f1 - m1) * (f1 - m1) * c - 2 * (f1 - m1) * (f2 - m2) * b + (f2 - m2) * (f2 - m2) * a) / (a * c - b * b) / 2) AS g
  FROM wide, q{t} q JOIN m{t} m ON q.j = m.j JOIN w{b} w ON w.j = q.j),
x{t} AS MATERIALIZED (SELECT pid, j, g / sum(g) OVER (PARTITION BY pid) AS x FROM g{t}),
z{t} AS MATERIALIZED (SELECT j, sum(x) AS s0 FROM x{t} GROUP BY j),
c{t} AS MATERIALIZED (SELECT x.j, v, sum(x * val) / sum(x) AS mean FROM x{t} x JOIN tall y ON x.pid = y.pid GROUP BY x.j, v),
{'e' if tied else 'k'}{t} AS MATERIALIZED (SELECT x.j, y.v AS v1, u.v AS v2, sum(x * (y.val - c.mean) * (u.val - e.mean)) / sum(x) AS cov FROM x{t} x JOIN tall y ON x.pid = y.pid JOIN tall u ON u.pid = y.pid JOIN c{t} c ON c.j = x.j AND c.v = y.v JOIN c{t} e ON e.j = x.j AND e.v = u.v GROUP BY x.j, y.v, u.v),
{f"k{t} AS MATERIALIZED (SELECT e.j, v1, v2, sum(cov * s0) OVER (PARTITION BY v1, v2) / n AS cov FROM e{t} e JOIN z{t} z ON e.j = z.j, num)," if tied else ""}
w{t} AS MATERIALIZED (SELECT j, s0 / sum(s0) OVER () AS weight FROM z{t})"""


def chain(base: str, p: int, k: int, steps: int, *, last_e: bool = False, nulls: str = "skip", covariance: str = "tied", fixed: tuple[str, ...] = (), unit_variance: bool = False) -> str:
    """WITH clause of `steps` iterations from the grid start; last_e adds the E step that follows."""
    parts = [base, tall(p), grid(k, unit_variance)]
    for t in range(1, steps + 1):
        parts += [estep(t, p, nulls), mstep(t, covariance, fixed)]
    if last_e:
        parts.append(estep(steps + 1, p, nulls))
    return "WITH " + ",\n".join(parts)


def points_from(select: str, columns: list[str]) -> str:
    """A point set from any SELECT with a pid."""
    return f"wide AS MATERIALIZED (SELECT pid, {', '.join(f'CAST({c} AS DOUBLE) AS f{i + 1}' for i, c in enumerate(columns))} FROM ({select}))"


def rounded_params(steps: int) -> str:
    """Parameters after the steps, for standardized points, whose means may lie at 0."""
    return f"""SELECT CAST(c.j AS INT) AS j, CAST(c.v AS INT) AS v, round(mean, 7) + 0.0 AS mean, round(var, 7) + 0.0 AS var, round(weight, 8) AS weight
FROM c{steps} c JOIN r{steps} r ON c.j = r.j AND c.v = r.v JOIN w{steps} w ON c.j = w.j"""


def params_sql(base: str, p: int, k: int, steps: int, **options) -> str:
    return f"""{chain(base, p, k, steps, **options)}
SELECT CAST(c.j AS INT) AS j, CAST(c.v AS INT) AS v, {significant_sql('mean')} AS mean, {significant_sql('var')} AS var, {significant_sql('weight')} AS weight
FROM c{steps} c JOIN r{steps} r ON c.j = r.j AND c.v = r.v JOIN w{steps} w ON c.j = w.j"""


def gen_points(ids: str, p: int, k: int, noise: float, seed: int) -> str:
    truth, *features = columns_sql(p, k, noise, seed)
    inner = ", ".join(f"{x} AS f{v + 1}" for v, x in enumerate(features))
    rounded = ", ".join(f"{significant_sql(f'f{v + 1}')} AS f{v + 1}" for v in range(p))
    return f"SELECT pid, {rounded}, truth FROM (SELECT pid, {inner}, truth FROM (SELECT pid, CAST({truth} AS INT) AS truth FROM ({ids})))"
