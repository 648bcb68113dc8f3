"""Structured Streaming: scoring with a frozen model, stepwise fitting, windowed features, gaps, drift.

Event time columns are cast to timestamps with zone for watermarks. Sinks that must be exactly-once are keyed by batch id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.fused import moments
from ..operators.score import assign, soft_scores
from ..operators.updates import from_moments
from ..params import Guards, MixtureParams
from ..session import find_package
from ..sources.features import feature_names


def read(spark: SparkSession, path: str, schema, files_per_trigger: int | None = None) -> DataFrame:
    """A Parquet folder as a stream."""
    find_package(spark)
    r = spark.readStream.schema(schema)
    return (r.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else r).parquet(path)


def score(points: DataFrame, model: MixtureParams, guards: Guards = Guards()) -> DataFrame:
    """pid, cluster, prob of streamed points: a stateless projection, the same plan as in batch."""
    return assign(points, model, guards)


class StepwiseFit:
    """Online EM: each micro-batch's moments are added to decayed ones, and the model follows from both.

    State is (model, sufficient statistics, last batch id), kept as a versioned model table; a batch that is delivered again
    after a failure is recognised by its id and changes nothing.
    """

    def __init__(self, spark: SparkSession, path: str, start: MixtureParams, decay: float = 0.9, guards: Guards = Guards(), weight: float = 100.0):
        self.spark, self.path, self.guards, self.decay = spark, path, guards, decay
        self.model = start
        self.s0 = start.weights * weight
        self.second = np.array(start.row_variances()) * self.s0[:, None]
        self.last = -1
        saved = self._load()
        if saved:
            self.model, self.s0, self.second, self.last = saved

    def _load(self):
        try:
            row = self.spark.read.parquet(self.path).orderBy(F.desc("batch")).first()
        except Exception as e:
            if "PATH_NOT_FOUND" in str(e) or "UNABLE_TO_INFER_SCHEMA" in str(e):
                return None
            raise
        if row is None:
            return None
        k = len(row["s0"])
        return MixtureParams.from_json(row["model"]), np.array(row["s0"]), np.array(row["second"]).reshape(k, -1), row["batch"]

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        """The function for foreachBatch."""
        if batch_id <= self.last:
            return
        names, model, guards = feature_names(batch), self.model, self.guards

        def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for pdf in parts:
                s0, s1, s2, _, _, n = moments(pdf[names].to_numpy(float), None, model, guards)
                yield pd.DataFrame({"s": [np.concatenate([s0, s1.ravel(), s2.ravel(), [n]]).tolist()]})

        sums = batch.mapInPandas(run, "s array<double>").select(F.posexplode("s")).groupBy("pos").agg(F.sum("col").alias("x")).collect()
        if not sums:
            return
        flat = np.zeros(len(sums))
        for r in sums:
            flat[r["pos"]] = r["x"]
        k, p = model.k, model.p
        s0, s1, s2 = flat[:k], flat[k : k + k * p].reshape(k, p), flat[k + k * p : -1].reshape(k, p)
        old0, old2 = self.decay * self.s0, self.decay * self.second
        total = old0 + s0
        self.model = from_moments(model, total, s1, old2 + s2, int(round(total.sum())) or 1, guards)
        d = s1 / np.where(total > 0, total, 1)[:, None]
        self.s0, self.second, self.last = total, np.maximum(old2 + s2 - total[:, None] * d * d, 0), batch_id
        row = (batch_id, self.model.to_json(), [float(v) for v in self.s0], [float(v) for v in self.second.ravel()])
        self.spark.createDataFrame([row], "batch long, model string, s0 array<double>, second array<double>").coalesce(1).write.mode("append").parquet(self.path)


def user_windows(events: DataFrame, kind: str = "tumbling", size: str = "1 hour", slide: str = "30 minutes", gap: str = "30 minutes", late: str = "10 minutes", by: str | None = "user_id") -> DataFrame:
    """n and total by window (and user): tumbling, sliding or session. Rows later than the watermark are dropped and counted by Spark."""
    e = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)
    w = {"tumbling": lambda: F.window("at", size), "sliding": lambda: F.window("at", size, slide), "session": lambda: F.session_window("at", gap)}[kind]()
    return e.groupBy(w.alias("w"), *([by] if by else [])).agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), F.col("w.end").alias("stop"), *([by] if by else []), "n", "total")


def user_gap(events: DataFrame) -> DataFrame:
    """event_id, user_id, gap: seconds since the user's event before, with the last time of each user as state."""
    e = events.select("event_id", "user_id", F.col("ts").cast("timestamp").alias("at"))

    def follow(key, frames, state):
        last = state.get[0] if state.exists else None
        out = []
        for pdf in frames:
            for ident, at in sorted(zip(pdf["event_id"], pdf["at"], strict=True), key=lambda r: (r[1], r[0])):
                now = at.value / 1e9
                out.append((ident, key[0], 0.0 if last is None else now - last))
                last = now if last is None else max(last, now)
        state.update((last,))
        yield pd.DataFrame(out, columns=["event_id", "user_id", "gap"])

    return e.groupBy("user_id").applyInPandasWithState(follow, "event_id long, user_id long, gap double", "last double", "append", "NoTimeout")


def distinct_events(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Events without repeated ids within the watermark."""
    return events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late).dropDuplicatesWithinWatermark(["event_id"])


def with_users(events: DataFrame, users: DataFrame, key: str = "user_id") -> DataFrame:
    """Stream-static join."""
    return events.join(users, key, "left")


def followed_by(first: DataFrame, second: DataFrame, within: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """Pairs of two streams (user_id, event_id, ts) where the second event follows the first of the same user in time."""
    a = first.select(F.col("user_id").alias("u1"), F.col("event_id").alias("first_id"), F.col("ts").cast("timestamp").alias("t1")).withWatermark("t1", late)
    b = second.select(F.col("user_id").alias("u2"), F.col("event_id").alias("second_id"), F.col("ts").cast("timestamp").alias("t2")).withWatermark("t2", late)
    return a.join(b, F.expr(f"u1 = u2 AND t2 > t1 AND t2 <= t1 + INTERVAL {within}")).select("first_id", "second_id", "t1", "t2")


def drift(points: DataFrame, model: MixtureParams, ts: str = "ts", size: str = "1 hour", late: str = "10 minutes", guards: Guards = Guards(underflow="logsumexp")) -> DataFrame:
    """start, n, mean_log_density by window: a falling mean means the model no longer fits."""
    kept = points.select("pid", F.col(ts).cast("timestamp").alias("at"), F.struct(*[c for c in points.columns if c not in ("pid", ts)]).alias("all"))
    flat = kept.select("pid", "at", F.array(*[F.col(f"all.{c}").cast("double") for c in points.columns if c not in ("pid", ts)]).alias("f"))
    from ..operators.fused import resp_sql

    d, g, _ = resp_sql(model, guards)
    ll = "array_max(g) + ln(aggregate(g, CAST(0 AS DOUBLE), (s, u) -> s + exp(u - array_max(g))))"
    scored = flat.selectExpr("at", "f", f"{d} AS d").selectExpr("at", f"{g} AS g").selectExpr("at", f"{ll} AS log_density")
    return scored.withWatermark("at", late).groupBy(F.window("at", size).alias("w")).agg(F.count("*").alias("n"), F.avg("log_density").alias("mean_log_density")).select(F.col("w.start").alias("start"), "n", "mean_log_density")


__all__ = ["StepwiseFit", "distinct_events", "drift", "followed_by", "read", "score", "soft_scores", "user_gap", "user_windows", "with_users"]
