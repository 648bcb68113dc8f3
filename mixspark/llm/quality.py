"""Quality scores by Bradley-Terry pairwise ranking.

Preference pairs set a labelled good text against a bad one; weights are learned by logistic loss on the difference of their
features, so only the order of scores matters. A threshold at a quantile of the sample's scores (the one that parts the sample's
labels best) then places the decision, and scores are mapped to 0..1 so that it lies at `cut`.

Features are shape measures of the whole text, computed on executors; ids, languages, sources and labels are no inputs. At most
`sample` labelled documents (smallest id hashes) are learned from, and at most `pairs` of their pairs; every row is scored.

Null texts are empty texts, which are scored by their features like any other. Rows with null labels or ids are not learned
from; without two classes every score is `cut`. Rows that repeat an id are each scored by their own text; of their features the
least (as arrays) are learned from, and of their labels the largest. Null ids are not held out. Extra columns are left alone.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let_go, slices
from .linear import logistic, sigmoid

_KIND = np.full(256, 6, np.uint8)  # 0 lower, 1 upper, 2 digit, 3 space, 4 sentence marks, 5 other ASCII symbols, 6 beyond ASCII
for _b in range(128):
    _c = chr(_b)
    _KIND[_b] = 0 if _c.islower() else 1 if _c.isupper() else 2 if _c.isdigit() else 3 if _c.isspace() else 4 if _c in ".,;:'-?()\"" else 5

FEATURES = ("log_words", "lower", "upper", "digit", "space", "marks", "symbols", "beyond", "bangs", "bars", "unique", "repeats", "word_length", "symbol_words", "upper_words", "line_repeats", "top_word")


def features(text: str | None) -> list[float]:
    """Shape of one text; shares are damped by a logarithm so that a small share of junk already shows."""
    raw = (text or "").encode()
    if not raw:
        return [0.0] * len(FEATURES)
    n = len(raw)
    kinds = np.bincount(_KIND[np.frombuffer(raw, np.uint8)], minlength=7) / n
    w = text.split()
    m = max(1, len(w))
    seen: dict[str, int] = {}
    for x in w:
        seen[x] = seen.get(x, 0) + 1
    repeats = sum(map(str.__eq__, w, w[1:])) / m
    lines = text.split("\n")
    share = lambda f: sum(c for x, c in seen.items() if f(x)) / m
    damped = lambda s: float(np.log1p(50 * s))
    return [
        float(np.log1p(len(w))), *(damped(k) for k in kinds), damped(raw.count(b"!") / n), damped(raw.count(b"|") / n),
        len(seen) / m, damped(repeats), n / m / 10, damped(share(lambda x: not x[-1].isalnum() and x[-1] not in ".,;:!?'\")")),
        damped(share(str.isupper)), damped(1 - len(set(lines)) / len(lines)), damped(max(seen.values(), default=0) / m),
    ]


@dataclass(frozen=True)
class Ranker:
    center: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    threshold: float
    cut: float

    def raw(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.center) / self.scale, -8, 8) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        return sigmoid(self.raw(x) - self.threshold + np.log(self.cut / (1 - self.cut)))


def fit(x: np.ndarray, y: np.ndarray, *, pairs: int = 60_000, cut: float = 0.3, seed: int = 3) -> Ranker:
    d = len(FEATURES)
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    if not len(good) or not len(bad):
        return Ranker(np.zeros(d), np.ones(d), np.zeros(d), 0.0, cut)
    center, scale = x.mean(axis=0), np.maximum(x.std(axis=0), 1e-6)
    z, rng = np.clip((x - center) / scale, -8, 8), np.random.default_rng(seed)
    many = min(pairs, len(good) * len(bad))
    difference = z[rng.choice(good, many)] - z[rng.choice(bad, many)]
    sign = np.where(np.arange(many) % 2, 1.0, -1.0)
    weights = logistic(difference * sign[:, None], (sign > 0).astype(float), ridge=many / 2000, intercept=False)
    raw = z @ weights
    order = np.argsort(raw)
    # of all quantiles the one that parts the labels best: good above, bad below
    right = np.concatenate(([0], np.cumsum(np.where(y[order] == 0, 1, -1))))
    q = int(np.argmax(right))
    edge = raw[order]
    threshold = edge[0] - 1 if q == 0 else edge[-1] + 1 if q == len(edge) else (edge[q - 1] + edge[q]) / 2
    return Ranker(center, scale, weights, float(threshold), cut)


def _vectors(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    def run(batches):
        for b in slices(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([features(t) for t in b.column(1).to_pylist()], pa.list_(pa.float64()))], names=["id", "x"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "id long, x array<double>")


def held_out(id_col: str = "doc_id") -> Column:
    """Whether a row's label is kept out of learning: crc32 of the id's decimal text leaves 0 by 5."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, *, sample: int = 12_000, cut: float = 0.3, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> Ranker:
    """Fit on at most `sample` labelled documents that aren't held out."""
    known = labels.filter(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & ~held_out(id_col)).groupBy(F.col(id_col).cast("long").alias("id")).agg(F.max(label_col).alias("y"))
    chosen = F.broadcast(known.orderBy(F.xxhash64("id"), "id").limit(sample))
    texts = docs.join(chosen.select(F.col("id").alias(id_col)), id_col, "left_semi")
    once = _vectors(texts, id_col, text_col).groupBy("id").agg(F.min("x").alias("x"))  # at most `sample` rows, however often an id repeats
    rows = sorted(once.join(chosen, "id").collect(), key=lambda r: r["id"])
    return fit(np.array([r["x"] for r in rows]).reshape(len(rows), len(FEATURES)), np.array([int(r["y"] > 0) for r in rows], int), cut=cut)


def scores(docs: DataFrame, ranker: Ranker, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, held_out, score (0 to 1), predicted (1 if score >= the ranker's cut) for every row."""

    def run(batches):
        let_go()
        for b in slices(batches):
            s = ranker.score(np.array([features(t) for t in b.column(1).to_pylist()]).reshape(-1, len(FEATURES)))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(s, pa.float64()), pa.array((s >= ranker.cut).astype(np.int32), pa.int32())], names=[id_col, "held_out", "score", "predicted"])

    src = docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text"), held_out(id_col).alias("held_out"))
    return src.mapInArrow(run, f"`{id_col}` {dict(src.dtypes)[id_col]}, held_out boolean, score double, predicted int")
