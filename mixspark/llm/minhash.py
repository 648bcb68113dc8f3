"""Near-duplicate detection with b-bit MinHash.

One pass hashes each text's word shingles and takes `bands * rows` minima. Groups of `rows` whole minima make band keys; of
every minimum only the low `bits` bits stay, packed into longs. Documents with equal shingle sets form one class at once
(pre-aggregated by a digest of the set), and classes are what is compared:

1. Stars. In each band bucket every class is a candidate link to one center: the class that shares most with others (the sum of
   its buckets' sizes), as the text that copies were made from does. Packed signatures give the collision-corrected similarity by
   bit counts, and each class's best candidates are confirmed on full sets: one row a member, never all pairs of a bucket.
2. Stars again among what a bucket still holds outside its largest component.
3. Rest. Buckets that still hold several components are searched to the end, only between components, as links inside one
   can't change the result. Against a large component a class is compared with all of its members in blocks of bounded size,
   with intersections of whole blocks as one matrix product and one link a class as outcome. Classes of small components are
   paired inside the bucket join, under the same bit-count test, and confirmed on full sets.

So each candidate pair that could join two components is checked, however large a bucket is. A link is missed only if none of
the bands collide (under 1e-6 at the threshold with the default parameters) or the estimate errs by over five deviations.

Words are the runs of characters other than space, tab, newline, vertical tab, form feed and return, with A-Z lowered. Empty or
null texts have no shingles and no links. Rows with a null id take no part: component null, kept. Rows that repeat an id are
one document: each gets the same component. Other columns are left alone.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, cut_narrow, join_few, let_go, slices
from .components import components

_MIX1, _MIX2, _FOLD = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53), np.uint64(0x9E3779B97F4A7C15)


@dataclass(frozen=True)
class Params:
    """width: words of a shingle; a link needs 100 * intersection >= percent * union; rows minima a band; bits kept of each."""

    width: int = 2
    percent: int = 80
    bands: int = 36
    rows: int = 5
    bits: int = 2
    slack: float = 0.18  # about five standard deviations of the estimate
    seed: int = 11

    @property
    def hashes(self) -> int:
        return self.bands * self.rows


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * _MIX1
    x = (x ^ (x >> np.uint64(33))) * _MIX2
    return x ^ (x >> np.uint64(33))


def shingle_set(text: str | None, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of a text's shingles; fewer words than width make one shingle."""
    words = (text or "").encode().lower().split()
    if not words:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
    n = max(1, len(h) - width + 1)
    s = np.full(n, min(width, len(h)), np.uint64)
    for k in range(min(width, len(h))):
        s = s * _FOLD + h[k : k + n]
    return np.unique(_mix(s))


class Signer:
    def __init__(self, p: Params):
        rng = np.random.default_rng(p.seed)
        self.p = p
        self.a = (rng.integers(0, 1 << 32, p.hashes, dtype=np.uint64).astype(np.uint32) | np.uint32(1))[:, None]
        self.b = rng.integers(0, 1 << 32, p.hashes, dtype=np.uint64).astype(np.uint32)[:, None]
        self.per_long = 64 // p.bits
        self.shifts = (np.arange(self.per_long) * p.bits).astype(np.uint64)

    def minima(self, s: np.ndarray) -> np.ndarray:
        x = (s >> np.uint64(32)).astype(np.uint32)
        out = np.full(self.p.hashes, 0xFFFFFFFF, np.uint32)
        for i in range(0, len(x), 1024):
            out = np.minimum(out, (self.a * x[i : i + 1024] + self.b).min(axis=1))
        return out

    def keys(self, m: np.ndarray) -> np.ndarray:
        rows = m.reshape(self.p.bands, self.p.rows).astype(np.uint64)
        key = np.arange(self.p.bands, dtype=np.uint64)
        for k in range(self.p.rows):
            key = _mix(key * _FOLD + rows[:, k])
        return key.view(np.int64)

    def packed(self, m: np.ndarray) -> np.ndarray:
        low = (m & np.uint32((1 << self.p.bits) - 1)).astype(np.uint64)
        low = np.pad(low, (0, -len(low) % self.per_long)).reshape(-1, self.per_long)
        return np.bitwise_or.reduce(low << self.shifts, axis=1).view(np.int64)


def signatures(docs: DataFrame, p: Params, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n (set size), set_key (digest of the set, null if empty), keys (band keys), sig (packed low bits)."""

    def run(batches):
        let_go()
        signer = Signer(p)
        for b in slices(batches):
            n, digest, keys, sig = [], [], [], []
            for t in b.column(1).to_pylist():
                s = shingle_set(t, p.width)
                n.append(len(s))
                if len(s):
                    m = signer.minima(s)
                    digest.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest()), keys.append(signer.keys(m)), sig.append(signer.packed(m))
                else:
                    digest.append(None), keys.append(None), sig.append(None)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array(keys, pa.list_(pa.int64())), pa.array(sig, pa.list_(pa.int64()))], names=["id", "n", "set_key", "keys", "sig"])

    src = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    return src.mapInArrow(run, "id long, n long, set_key binary, keys array<long>, sig array<long>")


def estimate(a: Column, b: Column, p: Params) -> Column:
    """Similarity from two packed signatures: share of equal b-bit values, less what chance alone makes equal."""
    mask, words = sum(1 << (p.bits * i) for i in range(64 // p.bits)), -(-p.hashes * p.bits // 64)
    signed = mask - (1 << 64) if mask >> 63 else mask
    differ = None
    for w in range(words):
        x = F.get(a, F.lit(w)).bitwiseXOR(F.get(b, F.lit(w)))
        folded = x
        for k in range(1, p.bits):
            folded = folded.bitwiseOR(F.shiftrightunsigned(x, k))
        count = F.bit_count(folded.bitwiseAND(F.lit(signed)))
        differ = count if differ is None else differ + count
    chance = 2.0**-p.bits
    return (1 - differ / F.lit(float(p.hashes)) - chance) / (1 - chance)


def _passes(p: Params) -> Column:
    """What a candidate pair of columns (n, sig) and (n2, sig2) must show before its sets are compared."""
    return (F.least("n", "n2") * 100 >= F.greatest("n", "n2") * p.percent) & (estimate(F.col("sig"), F.col("sig2"), p) >= p.percent / 100 - p.slack)


def _sets(ids: DataFrame, docs: DataFrame, p: Params, id_col: str, text_col: str) -> DataFrame:
    """id, set (packed sorted hashes) of the given distinct ids; other texts are filtered out before hashing."""

    def hashed(batches):
        for b in slices(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([shingle_set(t, p.width).tobytes() for t in b.column(1).to_pylist()], pa.binary())], names=["id", "set"])

    src = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    found = join_few(src, ids, "id", salts=1).mapInArrow(hashed, "id long, set binary")
    return cut(found.groupBy("id").agg(F.min("set").alias("set")))  # rows that repeat an id: the same one everywhere


def confirm(pairs: DataFrame, docs: DataFrame, p: Params, id_col: str, text_col: str) -> DataFrame:
    """The pairs (a, b) whose full shingle sets reach the threshold."""
    sets = _sets(pairs.select(F.explode(F.array("a", "b")).alias("id")).distinct(), docs, p, id_col, text_col)

    def compared(batches):
        for b in slices(batches):
            keep = []
            for s, t in zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True):
                x, y = np.frombuffer(s, np.uint64), np.frombuffer(t, np.uint64)
                both = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(100 * both >= p.percent * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    with_b = pairs.join(sets.select(F.col("id").alias("b"), F.col("set").alias("set_b")), "b")
    with_both = with_b.join(sets.select(F.col("id").alias("a"), F.col("set").alias("set_a")), "a")
    return with_both.select("a", "b", "set_a", "set_b").mapInArrow(compared, "a long, b long")


def intersections(xs: list[np.ndarray], ys: list[np.ndarray]) -> np.ndarray:
    """Intersection sizes of all pairs of two lists of sorted distinct hashes, by matrix products over slices of the common hashes."""
    out = np.zeros((len(xs), len(ys)), np.float32)
    common = np.intersect1d(np.unique(np.concatenate(xs)), np.unique(np.concatenate(ys)), assume_unique=True)
    for i in range(0, len(common), 4096):
        part = common[i : i + 4096]

        def marks(sets, part=part):
            m = np.zeros((len(sets), len(part)), np.float32)
            for r, s in enumerate(sets):
                m[r, np.searchsorted(part, np.intersect1d(part, s, assume_unique=True))] = 1
            return m

        out += marks(xs) @ marks(ys).T
    return out


#: Members from which a component is compared in blocks, and the bounds of a block: classes and bytes of sets on either side.
LARGE, BLOCK, BLOCK_BYTES = 64, 512, 8 << 20


def against_components(units: DataFrame, members: DataFrame, sets: DataFrame, p: Params) -> DataFrame:
    """Links (a, b) between classes and the large components they may belong to.

    units (id, root): classes to compare with a component; members (id, root): the components' classes. Both sides are dealt to
    blocks, each pair of blocks meets in one group, and a class reports at most one link from each.
    """
    u, m = units.join(sets, "id"), members.join(sets, "id")
    size = lambda frame, name: frame.groupBy("root").agg(F.greatest(F.ceil(F.count("*") / BLOCK), F.ceil(F.sum(F.length("set")) / BLOCK_BYTES)).alias(name))
    parts = size(u, "us").join(size(m, "ms"), "root")  # one row a component, so a component with most rows is no hot key below
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    own = lambda n: F.pmod(F.xxhash64("id"), F.col(n))
    parts = cut_narrow(parts)
    both = join_few(u, parts, "root").select("root", own("us").alias("ub"), every("ms").alias("mb"), "id", "set", F.lit(True).alias("asks"))
    both = both.union(join_few(m, parts, "root").select("root", every("us").alias("ub"), own("ms").alias("mb"), "id", "set", F.lit(False).alias("asks")))

    def compare(t: pa.Table) -> pa.Table:
        ids, asks = t.column("id").to_numpy(), t.column("asks").to_numpy()
        held = [np.frombuffer(s, np.uint64) for s in t.column("set").to_pylist()]
        xi, yi = np.flatnonzero(asks), np.flatnonzero(~asks)
        a, b = [], []
        if len(xi) and len(yi):
            xs, ys = [held[i] for i in xi], [held[i] for i in yi]
            both = intersections(xs, ys)
            union = np.array([len(s) for s in xs])[:, None] + np.array([len(s) for s in ys])[None] - both
            linked = 100 * both >= p.percent * union
            for r in np.flatnonzero(linked.any(axis=1)):
                a.append(ids[xi[r]]), b.append(ids[yi[int(linked[r].argmax())]])
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    # dealt by block, not by component alone, so that the blocks of a large component spread over tasks
    return both.repartition("root", "ub", "mb").groupBy("root", "ub", "mb").applyInArrow(compare, "a long, b long")


def _stars(members: DataFrame, described: DataFrame, p: Params) -> DataFrame:
    """Candidate links (a, b): for each class of members (key, id, fame) its two most similar bucket centers."""
    centers = members.groupBy("key").agg(F.max(F.struct("fame", (-F.col("id")).alias("minus"))).alias("m"), F.count("*").alias("c")).filter("c > 1").select("key", (-F.col("m.minus")).alias("center"))
    star = members.join(centers, "key").filter("id <> center").select("id", "center").distinct()
    star = star.join(described, "id").join(described.select(F.col("id").alias("center"), F.col("n").alias("n2"), F.col("sig").alias("sig2")), "center").filter(_passes(p))
    best = star.groupBy("id").agg(F.max(F.struct(estimate(F.col("sig"), F.col("sig2"), p).alias("s"), "center")).alias("m"), F.min(F.struct((-estimate(F.col("sig"), F.col("sig2"), p)).alias("s"), "center")).alias("o"))
    both = best.select(F.explode(F.array("m.center", "o.center")).alias("center"), "id")
    return both.select(F.least("id", "center").alias("a"), F.greatest("id", "center").alias("b")).distinct()


def _rooted(members: DataFrame, links: DataFrame) -> tuple[DataFrame, DataFrame]:
    """members with the root of their component, and the components found (node, root)."""
    found = cut_narrow(components(links))
    return members.join(found.withColumnRenamed("node", "id"), "id", "left").withColumn("root", F.coalesce("root", "id")), found


def _open(members: DataFrame) -> DataFrame:
    """The members of buckets that hold several components, with the bucket's largest one as main."""
    sizes = members.groupBy("key", "root").agg(F.count("*").alias("c"))
    mixed = sizes.groupBy("key").agg(F.max_by("root", F.struct("c", "root")).alias("main"), F.count("*").alias("parts")).filter("parts > 1").select("key", "main")
    return members.join(mixed, "key")


def classes(docs: DataFrame, p: Params, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame, DataFrame]:
    """The signed rows (id, n, set_key), the classes of equal sets (set_key, id, root) and confirmed links (a, b) between classes
    that span the components."""
    signed = cut(signatures(docs, p, id_col, text_col))
    reps = signed.filter("set_key is not null and id is not null").groupBy("set_key").agg(F.min("id").alias("id"), F.first("n").alias("n"), F.first("keys").alias("keys"), F.first("sig").alias("sig"))
    reps = cut(reps)
    described = reps.select("id", "n", "sig")
    banded = reps.select("id", F.explode("keys").alias("key"))
    buckets = banded.groupBy("key").agg(F.count("*").alias("c")).filter("c > 1")
    members = cut(banded.join(buckets, "key"))
    fame = members.groupBy("id").agg(F.sum("c").alias("fame"))
    members = cut(members.select("key", "id").join(fame, "id"))

    links = cut_narrow(confirm(cut_narrow(_stars(members, described, p)), docs, p, id_col, text_col))
    now, _ = _rooted(members, links)
    outside = cut_narrow(_open(now).filter("root <> main").select("key", "id", "fame"))
    links = cut_narrow(links.union(confirm(cut_narrow(_stars(outside, described, p)), docs, p, id_col, text_col)))

    now, found = _rooted(members, links)
    rest = cut_narrow(_open(now).select("key", "id", "root", "main"))
    large = cut_narrow(found.groupBy("root").agg(F.count("*").alias("c")).filter(F.col("c") >= LARGE).select("root"))
    whole = join_few(found, large, "root").select(F.col("node").alias("id"), "root")
    in_bucket = join_few(rest, large, "root").select("key", "root").distinct()
    # all classes of a bucket but those of a large main, which every other class asks; a small main has to ask the large ones itself
    asking = join_few(rest, large.select(F.col("root").alias("main"), F.lit(True).alias("big")), "main", "left").filter("root <> main or big is null")
    units = cut_narrow(asking.select("key", "id", F.col("root").alias("own")).join(in_bucket, "key").filter("root <> own").select("id", "root").distinct())
    targets = cut_narrow(join_few(whole, units.select("root").distinct(), "root"))
    sets = _sets(units.select("id").union(targets.select("id")).distinct(), docs, p, id_col, text_col)
    blocked = cut_narrow(against_components(units, targets, sets, p))

    keyed = reps.select("id", "n", "sig", "keys")
    few = join_few(rest, large.withColumn("big", F.lit(True)), "root", "left").filter("big is null").select("key", "id", "root")
    # a bucket with many classes left is dealt over several tasks: one side by block, the other repeated for each block
    blocks = few.groupBy("key").agg(F.ceil(F.count("*") / BLOCK).alias("blocks")).filter("blocks > 1")
    few = join_few(few, blocks, "key", "left").withColumn("blocks", F.coalesce("blocks", F.lit(1).cast("long")))
    small = cut(few.join(keyed, "id"))
    left = small.select("key", F.pmod(F.xxhash64("id"), F.col("blocks")).alias("block"), "id", "root", "n", "sig", "keys")
    right = small.select("key", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("block2"), F.col("id").alias("id2"), F.col("root").alias("root2"), F.col("n").alias("n2"), F.col("sig").alias("sig2"), F.col("keys").alias("keys2"))
    once = F.element_at(F.filter(F.zip_with("keys", "keys2", lambda a, b: F.when(a == b, a)), lambda k: k.isNotNull()), 1) == left.key  # in the first bucket they share
    across = left.join(right, (left.key == right.key) & (F.col("block") == F.col("block2")) & (F.col("id") < F.col("id2")) & (F.col("root") != F.col("root2")) & _passes(p) & once)
    pairs = cut_narrow(across.select(F.col("id").alias("a"), F.col("id2").alias("b")))
    every = cut_narrow(links.union(blocked).union(confirm(pairs, docs, p, id_col, text_col)))
    joined = reps.select("set_key", "id").join(components(every).withColumnRenamed("node", "id"), "id", "left").select("set_key", "id", F.coalesce("root", "id").alias("root"))
    return signed.select("id", "n", "set_key"), joined, every


def near_duplicates(docs: DataFrame, p: Params = Params(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_shingles, component_id (smallest id reachable over links), kept (whether it is that one) for every row."""
    signed, joined, _ = classes(docs, p, id_col, text_col)
    out = signed.join(joined.select("set_key", "root"), "set_key", "left")
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.when(F.col("id").isNotNull(), F.coalesce("root", "id")).alias("component_id"), (F.col("id").isNull() | (F.col("id") == F.coalesce("root", "id"))).alias("kept"))


def keep_one(docs: DataFrame, p: Params = Params(width=5), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs whose document is the smallest of its component, all columns as they are."""
    kept = near_duplicates(docs.select(id_col, text_col), p, id_col, text_col).filter("kept").select(id_col).distinct()
    return docs.join(kept, docs[id_col].cast("long").eqNullSafe(kept[id_col]), "left_semi")
