"""Toxicity by a classifier chain.

Categories are predicted one after the other; each linear model reads word features and the probabilities of the categories
before it. While fitting, those probabilities are out of fold, so later models learn from what they will meet. The last
category, `toxic`, is the decision. The categories before it are learned: toxic labelled texts are parted into `groups` kinds by
which telling features they share (seeded clustering by direction), whatever their language, and each kind, largest first, is
one category. No word is given beforehand.

Features are words and beginnings of words. A word counts 1, a beginning the logarithm of one more than the number of distinct
words of the text that share it. Features enter if their log-odds between toxic and other labelled texts stand `z` standard
errors above zero.

Models are learned from at most `sample` labelled documents (those with the smallest id hashes). Near copies among them, equal
texts too, would make folds leak: of the texts that share their least or greatest 3-word shingle hash with a text of smaller
id, none is learned from. Texts stay on executors; the driver gets each learned text's two hashes and its counts of the chosen
features, and fits there. Scoring covers every whole text in one narrow pass.

Null and empty texts have no words and are not rejected unless the intercept says so. Rows with null labels or ids are not
learned from; without labelled rows, or with one class only, nothing is rejected. Rows that repeat an id are each scored by
their own text; of their texts the least (as strings) is learned from, and of their labels the largest. Extra columns are kept
or left alone.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, let_go, slices
from .linear import logistic, predict
from .minhash import shingle_set

WORD = re.compile(r"[^\W\d_]+")

#: Lengths of word beginnings that are features beside whole words: inflected and compounded forms share them.
HEADS = (5, 6)
FOLDS, RIDGE = 5, 0.3
#: Terms that a task counts before it sends their counts on (results do not change).
HELD_TERMS = 50_000


def words(text: str | None) -> set[str]:
    return set(WORD.findall((text or "").lower()))


def bag(text: str | None) -> dict[str, float]:
    """Words (1 each), and beginnings marked by a star with the damped number of distinct words that share them."""
    found = words(text)
    heads = Counter(x[:n] + "*" for x in found for n in HEADS if len(x) > n)
    return dict.fromkeys(found, 1.0) | {h: math.log2(1 + c) for h, c in heads.items()}


@dataclass(frozen=True)
class Chain:
    categories: tuple[str, ...]
    vocabulary: tuple[str, ...]
    weights: tuple[np.ndarray, ...]

    def features(self, texts: list[str | None]) -> np.ndarray:
        number = {w: i for i, w in enumerate(self.vocabulary)}
        x = np.zeros((len(texts), len(number)))
        for r, t in enumerate(texts):
            found = bag(t)
            for w in number.keys() & found.keys():
                x[r, number[w]] = found[w]
        return x

    def probabilities(self, texts: list[str | None]) -> np.ndarray:
        """n x categories, each column fed to the models after it."""
        x = self.features(texts)
        for w in self.weights:
            x = np.hstack([x, predict(x, w)[:, None]])
        return x[:, len(self.vocabulary) :]


def kinds(x: np.ndarray, groups: int, rounds: int = 20) -> np.ndarray:
    """A group from 0 on for each row, largest first, by the direction of its features; -1 for rows without any.

    Centres begin with the row nearest to the mean direction, then the rows farthest from those chosen; ties go to the first row.
    """
    out = np.full(len(x), -1)
    some = np.flatnonzero((x != 0).any(axis=1))
    if not len(some) or groups < 1:
        return out
    z = x[some] / np.linalg.norm(x[some], axis=1, keepdims=True)
    chosen = [int((z @ z.mean(axis=0)).argmax())]
    while len(chosen) < groups:
        nearest = (z @ z[chosen].T).max(axis=1)
        if nearest.min() > 1 - 1e-12:
            break
        chosen.append(int(nearest.argmin()))
    centres = z[chosen]
    for _ in range(rounds):
        label = (z @ centres.T).argmax(axis=1)
        sums = np.stack([z[label == g].sum(axis=0) if (label == g).any() else centres[g] for g in range(len(centres))])
        centres = sums / np.linalg.norm(sums, axis=1, keepdims=True)
    label = (z @ centres.T).argmax(axis=1)
    order = sorted(range(len(centres)), key=lambda g: (-(label == g).sum(), np.flatnonzero(label == g)[:1].tolist()))
    out[some] = np.argsort(order)[label]
    return out


def fit_chain(x: np.ndarray, y: np.ndarray, fold: np.ndarray, vocabulary: tuple[str, ...], *, groups: int = 3) -> Chain:
    """A chain over the learned kinds and toxic; x holds the texts' features, fold the fold of each."""
    kind = np.full(len(y), -1)
    if len(y):
        kind[y == 1] = kinds(x[y == 1], groups)
    labels = {f"kind_{g + 1}": (kind == g).astype(float) for g in range(groups)} | {"toxic": y.astype(float)}
    if not len(y) or y.min() == y.max():
        return Chain(tuple(labels), (), tuple(np.append(np.zeros(k), -12.0) for k in range(len(labels))))
    weights = []
    for target in labels.values():
        out = np.zeros(len(y))
        for k in range(FOLDS):
            out[fold == k] = predict(x[fold == k], logistic(x[fold != k], target[fold != k], ridge=RIDGE))
        weights.append(logistic(x, target, ridge=RIDGE))
        x = np.hstack([x, out[:, None]])
    return Chain(tuple(labels), vocabulary, tuple(weights))


def apart(ends: list[tuple[int, int]]) -> np.ndarray:
    """Which texts to learn from: not those that share one of their two hashes with a text before."""
    seen: set[int] = set()
    keep = np.zeros(len(ends), bool)
    for i, pair in enumerate(ends):
        keep[i] = not seen & set(pair)
        seen |= set(pair)
    return keep


def significant(counts: DataFrame, ones: int, zeros: int, *, z: float = 4.0, least: int = 4, most: int = 256) -> tuple[str, ...]:
    """Of terms with their number of toxic (n1) and other texts (n0), those whose log-odds stand out, most telling first."""
    a, b, c, d = F.col("n1") + 0.5, ones - F.col("n1") + 0.5, F.col("n0") + 0.5, zeros - F.col("n0") + 0.5
    score = F.log(a * d / (b * c)) / F.sqrt(1 / a + 1 / b + 1 / c + 1 / d)
    telling = counts.filter(F.col("n1") >= least).withColumn("score", score).filter(F.col("score") >= z)
    return tuple(r["term"] for r in telling.orderBy(F.desc("score"), "term").limit(most).collect())


def train(docs: DataFrame, labels: DataFrame, *, sample: int = 8000, groups: int = 3, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> Chain:
    """Fit on at most `sample` labelled documents."""
    known = labels.filter(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("id")).agg((F.max(label_col) > 0).cast("int").alias("y"))
    chosen = known.orderBy(F.xxhash64("id"), "id").limit(sample)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).join(F.broadcast(chosen), "id")
    texts = cut(rows.groupBy("id").agg(F.min("text").alias("text"), F.max("y").alias("y")))
    kind = dict(texts.dtypes)["id"]

    def hashed(batches):
        let_go()
        for b in slices(batches):
            sets = [shingle_set(t, 3) for t in b.column(1).to_pylist()]
            low, high = ([int(s[k]) - (1 << 63) if len(s) else 0 for s in sets] for k in (0, -1))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(low, pa.int64()), pa.array(high, pa.int64())], names=["id", "y", "low", "high"])

    ends = sorted(texts.mapInArrow(hashed, f"id {kind}, y int, low long, high long").collect(), key=lambda r: r["id"])
    keep = apart([(r["low"], r["high"]) for r in ends])
    learned = {r["id"]: r["y"] for r, k in zip(ends, keep, strict=True) if k}
    ones = sum(learned.values())

    def counted(batches):
        n = {0: Counter(), 1: Counter()}

        def held():
            terms = list(n[0].keys() | n[1].keys())
            for at in range(0, len(terms), 10_000):
                part = terms[at : at + 10_000]
                yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), pa.array([n[1][t] for t in part], pa.int64()), pa.array([n[0][t] for t in part], pa.int64())], names=["term", "n1", "n0"])
            n[0].clear(), n[1].clear()

        for b in slices(batches):
            for i, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if i in learned:
                    n[learned[i]].update(bag(t).keys())
                    if len(n[0]) + len(n[1]) > HELD_TERMS:
                        yield from held()
        yield from held()

    counts = texts.mapInArrow(counted, "term string, n1 long, n0 long").groupBy("term").agg(F.sum("n1").alias("n1"), F.sum("n0").alias("n0"))
    vocabulary = significant(counts, ones, len(learned) - ones)
    reader = Chain((), vocabulary, ())

    def described(batches):
        for b in slices(batches):
            at = [k for k, i in enumerate(b.column(0).to_pylist()) if i in learned]
            own = [b.column(1)[k].as_py() for k in at]
            x = reader.features(own)
            some = [np.flatnonzero(r) for r in x]
            fold = [xxhash.xxh3_64_intdigest(t or "") % FOLDS for t in own]
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at, pa.int64())), pa.array(fold, pa.int32()), pa.array(some, pa.list_(pa.int32())), pa.array([r[s] for r, s in zip(x, some, strict=True)], pa.list_(pa.float64()))], names=["id", "fold", "at", "value"])

    found = sorted(texts.mapInArrow(described, f"id {kind}, fold int, at array<int>, value array<double>").collect(), key=lambda r: r["id"])
    x = np.zeros((len(found), len(vocabulary)))
    for row, r in zip(x, found, strict=True):
        row[r["at"]] = r["value"]
    return fit_chain(x, np.array([learned[r["id"]] for r in found], int), np.array([r["fold"] for r in found], int), vocabulary, groups=groups)


def scores(docs: DataFrame, chain: Chain, *, threshold: float = 0.5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, p_<category> for each, and toxic (last probability >= threshold) for every row."""
    names = [f"p_{c}" for c in chain.categories]

    def run(batches):
        let_go()
        for b in slices(batches):
            p = chain.probabilities(b.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c) for c in p.T), pa.array(p[:, -1] >= threshold)], names=[id_col, *names, "toxic"])

    src = docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text"))
    return src.mapInArrow(run, f"`{id_col}` {dict(src.dtypes)[id_col]}, {', '.join(f'{n} double' for n in names)}, toxic boolean")


def drop_toxic(docs: DataFrame, chain: Chain, *, threshold: float = 0.5, text_col: str = "text") -> DataFrame:
    """The rows that are not rejected, with all columns, in the same narrow pass that scores them."""
    at = docs.columns.index(text_col)

    def run(batches):
        let_go()
        for b in slices(batches):
            p = chain.probabilities(b.column(at).to_pylist())
            yield b.filter(pa.array(p[:, -1] < threshold))

    return docs.mapInArrow(run, docs.schema)
