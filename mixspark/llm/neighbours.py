"""Approximate nearest neighbours by multi-index hashing over learned rotated binary codes.

Fit (on a bounded sample of vectors): `rotations` orthogonal matrices are learned so that centred, rotated coordinates sit
close to their signs; the signs of all are the code. The sample also gives the spread of Hamming distances about what an angle
lets expect, so that a score can be turned into the radius within which the wanted share of the rows of that score or a better
one lies.

Radius: it is each query's own. The k-th best score of the query within the sample bounds its k-th best score in the whole
table from below; the radius that belongs to this bound is where the search begins, and it shrinks as better rows are found.

Search: rows are dealt once over tasks and stay there with their codes; queries come to them in blocks of bounded size. A task
indexes each 16-bit substring of its codes by value, a shard of bounded size at a time. By the pigeonhole principle a code
within radius m * s + a of the query's has a substring within s in one of the first a + 1 tables or within s - 1 in another;
probing these buckets retrieves every code within the radius. Where the probes would reach more entries than the shard has
rows, as they do for wide radii, its codes are compared one after the other, which retrieves the same ones. Retrieved codes are
filtered by full distance and ranked by the inner product of the original vectors in double precision. Tasks keep the best k of
each query, and these meet in the last step. Queries with fewer than k rows so far are searched again without a radius.

Vectors that are null, zero or hold null or non-finite components take no part, nor do those whose length isn't the most
common one (of equally common lengths the larger). Null ids take no part. Rows that repeat an id are distinct candidates with
the same id, of which the one with the least vector asks; a query is not its own candidate. Ties go to the smaller id.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

#: Queries compared at once with so many rows of a shard: what is worked on stays within the processor's caches.
QUERY_STEP, ROW_STEP = 64, 4096


@dataclass(frozen=True)
class Index:
    """center (d), rotation (d x bits) and the deviations that a radius reaches beyond the distance an angle lets expect."""

    center: np.ndarray
    rotation: np.ndarray
    reach: float

    @property
    def bits(self) -> int:
        return self.rotation.shape[1]

    @property
    def tables(self) -> int:
        return self.bits // 16

    def codes(self, x: np.ndarray) -> np.ndarray:
        """n x m substrings of 16 bits."""
        bits = (x - self.center) @ self.rotation > 0
        return np.packbits(bits, axis=1, bitorder="little").view(np.uint16)

    def radius(self, score: np.ndarray, length: np.ndarray, longest: float) -> np.ndarray:
        """Hamming radius for rows of at least this score, from the query's length and the longest row; all bits without a bound."""
        with np.errstate(invalid="ignore", divide="ignore"):
            cosine = np.where(score > 0, score / (length * longest), -1.0)
        expected, spread = self.expected(cosine)
        return np.where(cosine > 0, np.clip(np.floor(expected + self.reach * spread), 0, self.bits), self.bits).astype(np.int64)

    def expected(self, cosine: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Mean and deviation of the Hamming distance at an angle, as if bits were independent."""
        p = np.arccos(np.clip(cosine, -1, 1)) / np.pi
        return self.bits * p, np.sqrt(np.maximum(self.bits * p * (1 - p), 1e-9))


def distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count(a ^ b).sum(axis=-1, dtype=np.int32)


def kth_best(scores: np.ndarray, k: int) -> np.ndarray:
    """The k-th largest of each row; minus infinity where there are fewer."""
    if scores.shape[1] < k:
        return np.full(len(scores), -np.inf)
    return np.partition(scores, -k, axis=1)[:, -k]


def fit(x: np.ndarray, *, rotations: int = 4, recall: float = 0.95, k: int = 20, rounds: int = 30, seed: int = 5) -> Index:
    """Learn the codes from a sample (n x d); without enough vectors the radius takes in every code."""
    d = x.shape[1] if x.ndim == 2 else 1
    center = x.mean(axis=0) if len(x) else np.zeros(d)
    padded = -(-d // 16) * 16
    y, parts, rng = x - center if len(x) else np.zeros((0, d)), [], np.random.default_rng(seed)
    for _ in range(rotations):
        r = np.linalg.qr(rng.standard_normal((padded, padded)))[0][:d]
        for _ in range(rounds if len(x) >= d else 0):  # alternate between signs and the rotation nearest to them
            u, _, vt = np.linalg.svd(y.T @ np.sign(y @ r), full_matrices=False)
            r = u @ vt
        parts.append(r)
    index = Index(center, np.hstack(parts), np.inf)
    if len(x) <= 2 * k:
        return index
    probe = x[: min(512, len(x))]
    codes, lengths = index.codes(x), np.linalg.norm(x, axis=1)
    scores = probe @ x.T
    scores[np.arange(len(probe)), np.arange(len(probe))] = -np.inf
    near = np.argpartition(-scores, k - 1, axis=1)[:, :k]
    with np.errstate(invalid="ignore", divide="ignore"):
        expected, spread = index.expected(kth_best(scores, k) / (lengths[: len(probe)] * lengths.max()))
    beyond = (distances(codes[: len(probe), None, :], codes[near]) - expected[:, None]) / spread[:, None]
    return Index(center, index.rotation, float(np.quantile(beyond, recall)))


class Shard:
    """The multi-index of some rows, in memory."""

    def __init__(self, index: Index, ids: np.ndarray, x: np.ndarray):
        self.index, self.ids, self.x = index, ids, x
        self.codes = index.codes(x)
        self._tables: list | None = None
        masks = np.arange(65536, dtype=np.uint16)
        weight = np.bitwise_count(masks)
        self.masks = masks[np.argsort(weight, kind="stable")]
        self.upto = np.concatenate(([0], np.cumsum(np.bincount(weight, minlength=17))))  # masks of under s bits

    @property
    def tables(self) -> list:
        """For each substring its occupied buckets: rows by value, values, and where each value's rows begin and end."""
        if self._tables is None:
            self._tables = []
            for c in self.codes.T:
                rows = np.argsort(c, kind="stable")
                values, first = np.unique(c[rows], return_index=True)
                self._tables.append((rows, values, np.append(first, len(rows))))
        return self._tables

    def reaches(self, radius: int) -> list[int]:
        """Number of masks to probe in each table, so that every code within the radius is met."""
        s, a = divmod(int(radius), self.index.tables)
        return [int(self.upto[min(17, s + 1 if i <= a else s)]) for i in range(self.index.tables)]

    def probed(self, code: np.ndarray, radius: int) -> np.ndarray:
        """Rows with codes within the radius, by probing."""
        seen = np.zeros(len(self.ids), bool)
        for (order, values, first), value, n_masks in zip(self.tables, code, self.reaches(radius), strict=True):
            wanted = self.masks[:n_masks] ^ value
            at = np.searchsorted(values, wanted)
            hit = at[(at < len(values)) & (values[np.minimum(at, len(values) - 1)] == wanted)]
            start, n = first[hit], first[hit + 1] - first[hit]
            place = np.repeat(start - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum())
            seen[order[place]] = True
        rows = np.flatnonzero(seen)
        return rows[distances(self.codes[rows], code) <= radius]

    def scanned(self, codes: np.ndarray, radius: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Pairs (query, row) with codes within the radius, by comparing all codes."""
        mine, theirs = _wide(self.codes), _wide(codes)
        found = [(np.empty(0, np.int64), np.empty(0, np.int64))]
        for at in range(0, len(mine), ROW_STEP):
            part = mine[at : at + ROW_STEP]
            apart = np.zeros((len(theirs), len(part)), np.uint16)
            for w in range(mine.shape[1]):
                apart += np.bitwise_count(theirs[:, w, None] ^ part[None, :, w])
            q, r = np.nonzero(apart <= radius[:, None])
            found.append((q, r + at))
        return np.concatenate([f[0] for f in found]), np.concatenate([f[1] for f in found])

    def retrieve(self, codes: np.ndarray, radius: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Pairs (query, row) with codes within each query's radius."""
        cost = {r: sum(self.reaches(r)) for r in set(radius.tolist())}  # masks to probe; of the entries of a table, a 65536th each
        probe = np.array([cost[r] * max(1.0, len(self.ids) / 65536) < len(self.ids) for r in radius.tolist()], bool)
        scan = np.flatnonzero(~probe)
        q, r = self.scanned(codes[scan], radius[scan])
        qs, rs = [scan[q]], [r]
        for i in np.flatnonzero(probe):
            rows = self.probed(codes[i], int(radius[i]))
            qs.append(np.full(len(rows), i)), rs.append(rows)
        return np.concatenate(qs), np.concatenate(rs)


def _wide(codes: np.ndarray) -> np.ndarray:
    """Substrings joined to 64-bit words."""
    return np.ascontiguousarray(np.pad(codes, ((0, 0), (0, -codes.shape[1] % 4)))).view(np.uint64)


class Best:
    """The best k rows of each query of a block so far."""

    def __init__(self, n: int, k: int):
        self.ids, self.scores, self.k = np.full((n, k), np.iinfo(np.int64).max), np.full((n, k), -np.inf), k

    def add(self, q: np.ndarray, ids: np.ndarray, scores: np.ndarray) -> None:
        keep = scores >= self.scores[q, -1]
        q, ids, scores = q[keep], ids[keep], scores[keep]
        touched = np.unique(q)
        if not len(touched):
            return
        every_q = np.concatenate([np.repeat(touched, self.k), q])
        every_id, every_score = np.concatenate([self.ids[touched].ravel(), ids]), np.concatenate([self.scores[touched].ravel(), scores])
        order = np.lexsort((every_id, -every_score, every_q))
        every_q, every_id, every_score = every_q[order], every_id[order], every_score[order]
        first = np.searchsorted(every_q, touched)
        take = (first[:, None] + np.arange(self.k)[None]).ravel()
        self.ids[touched], self.scores[touched] = every_id[take].reshape(-1, self.k), every_score[take].reshape(-1, self.k)


@dataclass(frozen=True)
class Block:
    """Queries of a block: ids, vectors and the score that their k-th best row reaches at least."""

    ids: np.ndarray
    x: np.ndarray
    bound: np.ndarray


def search(index: Index, block: Block, shards, k: int) -> Best:
    """The best k rows that the shards (ids, vectors) hold for each query of the block within its radius."""
    best, lengths = Best(len(block.ids), k), np.linalg.norm(block.x, axis=1)
    codes = index.codes(block.x) if len(block.ids) else np.zeros((0, index.tables), np.uint16)
    for ids, x in shards:
        shard, longest = Shard(index, ids, x), float(np.linalg.norm(x, axis=1).max())
        for at in range(0, len(block.ids), QUERY_STEP):
            part = slice(at, at + QUERY_STEP)
            radius = index.radius(np.maximum(block.bound[part], best.scores[part, -1]), lengths[part], longest)
            q, r = shard.retrieve(codes[part], radius)
            other = ids[r] != block.ids[part][q]
            q, r = q[other], r[other]
            score = (x[r] * block.x[part][q]).sum(axis=1)  # one sum a row: equal vectors get equal scores
            best.add(q + at, ids[r], score)
    return best


def _usable(v: Column) -> Column:
    ok = F.forall(v, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < float("inf")))
    return v.isNotNull() & F.coalesce(ok, F.lit(False)) & F.exists(v, lambda e: e != 0)


def _matrix(lists: pa.Array, d: int) -> np.ndarray:
    return np.asarray(lists.flatten().to_numpy(zero_copy_only=False), float).reshape(-1, d)


def _collected(df: DataFrame, d: int) -> tuple[pa.Table, np.ndarray]:
    t = df.toArrow()
    return t, _matrix(t.column("v").combine_chunks(), d)


def nearest(vectors: DataFrame, is_query: Column, k: int = 20, *, id_col: str = "vec_id", vector_col: str = "embedding", sample: int = 8192, shard_rows: int = 16384, block: int = 32768, recall: float = 0.95) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: the k nearest found for every row that is_query holds for, among all other rows.

    The sample that codes and radii are learned from is the `sample` rows with the smallest id hashes; every row is indexed.
    About `block` queries are broadcast at a time; the rows themselves are dealt over the tasks once.
    """
    spark = vectors.sparkSession
    usable = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("v"), F.coalesce(is_query, F.lit(False)).alias("q")).filter(F.col("id").isNotNull() & _usable(F.col("v")))
    lengths = usable.groupBy(F.size("v").alias("d")).agg(F.count("*").alias("c"), F.count_if("q").alias("q")).orderBy(F.desc("c"), F.desc("d")).first()
    if lengths is None or not lengths["q"]:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    d, n = lengths["d"], lengths["c"]
    tasks = max(-(-n // (4 * shard_rows)), min(2 * spark.sparkContext.defaultParallelism, -(-n // 1024)))
    rows = cut(usable.filter(F.size("v") == d).repartition(tasks))
    learned = _collected(rows.select("v").orderBy(F.xxhash64("id"), "id", "v").limit(sample), d)[1]
    index = fit(learned, recall=recall, k=k)
    # a query's own row may be in the sample: of k + 1 rows at least k are others
    bound_by = spark.sparkContext.broadcast(learned)

    def bounded(batches):
        for b in batches:
            x = _matrix(b.column(1), d)
            parts = [kth_best(x[i : i + 512] @ bound_by.value.T, k + 1) for i in range(0, len(x), 512)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(np.concatenate(parts) if parts else [], pa.float64())], names=["id", "v", "bound"])

    kind = dict(rows.dtypes)["v"]
    asked = rows.filter("q").groupBy("id").agg(F.min("v").alias("v")).mapInArrow(bounded, f"id long, v {kind}, bound double")
    blocks = -(-lengths["q"] // block)
    asked = cut(asked.withColumn("block", F.pmod(F.xxhash64(F.lit("block"), "id"), F.lit(blocks))))

    def searched(queries: DataFrame, without_radius: bool = False) -> DataFrame:
        t, x = _collected(queries.select("id", "v", "bound"), d)
        bound = np.full(len(x), -np.inf) if without_radius else t.column("bound").to_numpy()
        sent = spark.sparkContext.broadcast(Block(t.column("id").to_numpy(), x, bound))

        def run(batches):
            def shards():
                held, size = [], 0
                for b in batches:
                    held.append(b)
                    size += b.num_rows
                    if size >= shard_rows:
                        yield joined(held)
                        held, size = [], 0
                if size:
                    yield joined(held)

            def joined(held):
                return np.concatenate([b.column(0).to_numpy() for b in held]), np.concatenate([_matrix(b.column(1), d) for b in held])

            asking = sent.value
            best = search(index, asking, shards(), k)
            there = best.scores > -np.inf
            for at in range(0, len(asking.ids), 4096):
                part = slice(at, at + 4096)
                q, _ = np.nonzero(there[part])
                yield pa.RecordBatch.from_arrays([pa.array(asking.ids[part][q]), pa.array(best.ids[part][there[part]]), pa.array(best.scores[part][there[part]])], names=["query_id", "vec_id", "score"])

        found = cut(rows.select("id", "v").mapInArrow(run, "query_id long, vec_id long, score double"))
        sent.unpersist()
        return found

    found = None
    for b in range(blocks):
        more = searched(asked.filter(F.col("block") == b))
        found = more if found is None else found.union(more)
    enough = found.groupBy("query_id").agg(F.count("*").alias("c")).filter(F.col("c") >= min(k, n - 1))
    short = cut(asked.join(enough, asked["id"] == enough["query_id"], "left_anti"))
    if not short.isEmpty():
        found = found.join(short.select(F.col("id").alias("query_id")), "query_id", "left_anti")
        for b in [r["block"] for r in short.select("block").distinct().collect()]:
            found = found.union(searched(short.filter(F.col("block") == b), without_radius=True))
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
