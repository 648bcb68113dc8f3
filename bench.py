"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS], and time by dimensions, clusters, points and join method: prints one
JSON line. `--scaling` adds the longer studies of every strategy."""

from __future__ import annotations

import json
import os
import statistics
import sys
import time

from mixspark.session import local

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
#: Checked fits and one query of each strategy; each is timed once after a warm-up of the session.
HEADLINE = ("basket_features", "em_wide_t3", "em_tall_t3", "em_hybrid_t3", "em_fused_sql_t3", "em_fused_arrow_t3", "em_diag_t2", "kmeans_hard_t3", "hard_labels", "basket_fit_k9", "lineitem_fit_k10", "event_session", "event_asof_model")


def timed(f) -> float:
    t = time.time()
    f()
    return time.time() - t


def per_iteration(points, k: int, strategy: str, p: int, reps: int = 3) -> float:
    """Median seconds of an iteration after a warm-up; parameters change each time, as they do in a fit."""
    from mixspark import init
    from mixspark.driver import STRATEGIES
    from mixspark.params import Guards

    s = STRATEGIES[strategy]()
    params = init.grid(points, k)
    state = s.prepare(points)
    times = []
    for _ in range(reps + 1):
        t = time.time()
        params = s.iteration(state, params, Guards(underflow="logsumexp")).params
        times.append(time.time() - t)
    s.release(state)
    return statistics.median(times[1:])


def curves(spark) -> dict:
    """Seconds an iteration of the default strategy by p (to 100), k (to 50), n, and on the given tables, with the straight line's
    R squared; and of the distance join by join method, the nested loop among them."""
    from pyspark.sql import functions as F

    from mixspark import init
    from mixspark.plans.cost import fit_slope
    from mixspark.sources import features, gen
    from mixspark.sources.layouts import wide_to_packed, wide_to_tall

    out = {}
    cases = {"p": [(10_000, p, 20) for p in (5, 10, 20, 50, 100)], "k": [(10_000, 20, k) for k in (2, 5, 10, 20, 50)], "n": [(n, 10, 10) for n in (10_000, 50_000, 250_000, 1_000_000)]}
    for at, (name, sizes) in enumerate({"n": cases["n"], "p": cases["p"], "k": cases["k"]}.items()):
        ts = []
        for n, p, k in sizes:
            g = wide_to_packed(gen.mixture(spark, n, p, k).drop("truth")).repartition(CPUS).persist()
            g.count()
            ts.append(round(per_iteration(g, k, "fused_arrow", p), 3))
            g.unpersist()
        xs = [c[at] for c in sizes]
        out[name] = {"x": xs, "sec": ts, "r2": round(fit_slope(xs, ts)[2], 3)}
    lines = features.line_points(spark, SF).persist()
    n = lines.count()
    t = per_iteration(lines, 10, "fused_arrow", 10)
    out["lineitem"] = {"n": n, "p": 10, "k": 10, "sec": round(t, 3), "terms_per_s": round(n * 100 / t)}
    lines.unpersist()
    slices = []
    for p in (8, 16, 32, 64):
        e = features.embedding_points(spark, SF, p).persist()
        e.count()
        slices.append(round(per_iteration(e, 10, "fused_arrow", p), 3))
        e.unpersist()
    out["embeddings"] = {"p": [8, 16, 32, 64], "sec": slices}
    g = gen.mixture(spark, 10_000, 10, 10).drop("truth")
    params, tall = init.grid(g, 10).as_tall(spark), wide_to_tall(g).persist()
    tall.count()
    term = F.sum((F.col("val") - F.col("mean")) * (F.col("val") - F.col("mean")) / F.col("var"))
    for hint in ("MERGE", "SHUFFLE_HASH", "BROADCAST", "SHUFFLE_REPLICATE_NL"):
        run = lambda hint=hint: tall.join(params.hint(hint), "v").groupBy("pid", "j").agg(term.alias("d")).agg(F.sum("d")).collect()
        out[f"distance_join_{hint.lower()}"] = {"sec": round(min(timed(run), timed(run)), 3)}
    tall.unpersist()
    return out


def scaling(spark) -> dict:
    """The synthetic study: seconds an iteration by dimensions, clusters and points, with the straight line's R squared."""
    from mixspark.driver import StopRule, fit
    from mixspark.plans.cost import fit_slope
    from mixspark.sources import features, gen
    from mixspark.sources.layouts import numbered

    out = {}
    for strategy in ("fused_arrow", "fused_sql", "hybrid"):
        for name, cases in {
            "p": [(10_000, p, 20) for p in (5, 10, 20, 50, 100)],
            "k": [(10_000, 20, k) for k in (2, 5, 10, 20, 50)],
            "n": [(n, 10, 10) for n in (10_000, 50_000, 250_000, 1_000_000)],
        }.items():
            if strategy == "hybrid" and name == "n":
                cases = cases[:3]
            ts = []
            for n, p, k in cases:
                g = gen.mixture(spark, n, p, k).drop("truth").repartition(CPUS).persist()
                g.count()
                ts.append(round(per_iteration(g, k, strategy, p), 3))
                g.unpersist()
            xs = [c[{"n": 0, "p": 1, "k": 2}[name]] for c in cases]
            out[f"{strategy}_{name}"] = {"x": xs, "sec": ts, "r2": round(fit_slope(xs, ts)[2], 3)}
    pts = numbered(features.baskets(spark, SF)).persist()
    n = pts.count()
    for strategy in ("wide", "tall", "hybrid", "hybrid_sequential", "hybrid_parallel", "fused_sql", "fused_arrow"):
        t = per_iteration(pts, 9, strategy, 6)
        out[f"retail_{strategy}"] = {"sec": round(t, 3), "points_per_s": round(n / t), "terms_per_s": round(n * 54 / t)}
    big = gen.mixture(spark, 1_545_075, 6, 9, noise_mode="replace").drop("truth").repartition(CPUS).persist()
    big.count()
    out["published_size"] = {"n": 1_545_075, "p": 6, "k": 9, "sec_5_iterations": round(timed(lambda: fit(big, 9, stop=StopRule(-1.0, 5))), 1)}
    big.unpersist()
    from pyspark.sql import functions as F

    from mixspark import init
    from mixspark.operators import hybrid
    from mixspark.sources.layouts import wide_to_tall

    params = init.grid(pts, 9)
    dist = hybrid.distances(wide_to_tall(pts), params).persist()
    dist.count()
    for hint in ("MERGE", "SHUFFLE_HASH", "BROADCAST"):
        out[f"join_{hint.lower()}"] = {"sec": round(timed(lambda hint=hint: pts.join(dist.hint(hint), "pid").agg(F.sum(F.col("f2") * F.col("d1"))).collect()), 3)}
    return out


def main() -> None:
    spark = local(CPUS, CPUS, "16g")
    spark.sparkContext.setLogLevel("ERROR")
    from mixspark.queries import QUERIES

    QUERIES["sum_stats"](spark, SF).collect()
    seconds = {}
    for name in HEADLINE:
        seconds[name] = round(timed(lambda name=name: QUERIES[name](spark, SF).write.format("noop").mode("overwrite").save()), 3)
    line = {"metric": "headline queries, total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF.rsplit("sf", 1)[-1]}
    line["curves"] = curves(spark)
    if "--scaling" in sys.argv:
        line["scaling"] = scaling(spark)
    print(json.dumps(line))


if __name__ == "__main__":
    main()
