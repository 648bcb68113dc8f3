"""Every operator against brute force, the reference libraries or exact round trips, with awkward rows."""

import base64
import hashlib
import itertools
import json
import random
import re
import time
import zlib

import brute
import numpy as np
from mixspark import _tokenizer_assets as P
import pytest
import tiktoken
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from mixspark.llm import byte_bpe, common, components, decontamination, minhash, neighbours, quality, secrets, sharding, token_counts, tool_calls, toxicity

JSON, RANKS = P.path("byte_bpe_50k.json"), P.path("byte_bpe_50k.tiktoken")
AWKWARD = [None, "", " ", "a", "don't we've", "  two  blanks \n\n", "<|endoftext|> inside <|endoftext|>", "ünï çödé 中文 🙂🙂", "x" * 3000, "ab " * 2000, "same text again", "same text again", "\x1c\x85  odd spaces", "123 4567 ½²"]


def docs(spark, texts, **more):
    return spark.createDataFrame([(i, t, "junk", float(i)) for i, t in enumerate(texts)], "doc_id long, text string, n_tokens string, shard double")


@pytest.fixture(scope="module")
def hf():
    t = Tokenizer.from_file(JSON)
    return lambda s: len(t.encode(s, add_special_tokens=False).ids)


@pytest.fixture(scope="module")
def tik():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def noise(seed, n, alphabet="abcdeETHing the'stvelrd  \n\t123!?.,-éß中🙂\x1c\x85　½'"):
    r = random.Random(seed)
    return ["".join(r.choice(alphabet) for _ in range(r.randint(0, 40))) for _ in range(n)]


def test_token_counts(spark, hf):
    texts = AWKWARD + noise(1, 300)
    got = {r["doc_id"]: r for r in token_counts.token_counts(docs(spark, texts), JSON, limit=20).collect()}
    for i, t in enumerate(texts):
        n = hf(t or "")
        assert (got[i]["n_tokens"], got[i]["n_bytes"], got[i]["over_limit"]) == (n, len((t or "").encode()), n > 20)
    assert token_counts.token_counts(docs(spark, AWKWARD).limit(0), JSON).count() == 0


def test_every_prefix_count_and_truncation(spark, hf):
    c = token_counts.counter(JSON)
    for t in noise(2, 80) + ["we've  \n x", "a <|endoftext|>b", "<|endoftext|><|endoftext|>"]:
        assert c.at_prefixes(t) == [hf(t[:k]) for k in range(len(t) + 1)]
    for t in noise(3, 40, "abc '"):
        pieces = c.prefix_table(t.encode())
        assert pieces == [len(c.merged(t.encode()[:k])) for k in range(len(t.encode()) + 1)]
    text = "the quick brown fox jumps over"
    row = spark.createDataFrame([(text,)], "t string").select(token_counts.truncate_to_budget(JSON, F.col("t"), 3), token_counts.prefix_counts(JSON, F.col("t"))).first()
    assert hf(row[0]) <= 3 and row[1][-1] == hf(text)
    texts = [*noise(22, 40), *AWKWARD[:8]]
    stored = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "id long, t string").withColumn("counts", token_counts.prefix_counts(JSON, F.col("t")))
    cuts = stored.select("id", *[token_counts.truncate(F.col("t"), F.col("counts"), b).alias(f"b{b}") for b in (-1, 0, 1, 5, 1000)]).collect()
    for r in cuts:
        t = texts[r["id"]]
        for b in (-1, 0, 1, 5, 1000):
            assert r[f"b{b}"] == (None if t is None else t[: max((k for k in range(len(t) + 1) if hf(t[:k]) <= b), default=0)])


def test_prefix_tables_of_long_runs_and_pieces(hf):
    c = token_counts.counter(JSON)
    for t in (" " * 6000 + "x", "a" + "\n " * 3000, "ab" * 4000, "é" * 3000, "\u3000" * 500 + "y"):
        begin = time.perf_counter()
        got = c.at_prefixes(t)
        assert time.perf_counter() - begin < 3
        assert len(got) == len(t) + 1 and all(got[k] == hf(t[:k]) for k in [*range(0, len(t), 499), len(t)])


def test_memories_hold_no_long_pieces():
    bpe = byte_bpe.ByteBPE(RANKS, P.PATTERN)
    bpe.round_trip("short " + "q" * 100_000)
    assert all(len(p) <= token_counts.LONGEST_REMEMBERED for p in bpe.written)


def test_byte_bpe(spark, tik):
    texts = AWKWARD + noise(4, 300) + ["ab" * 20_000]
    got = {r["doc_id"]: r for r in byte_bpe.round_trip(docs(spark, texts), RANKS, pattern=P.PATTERN).collect()}
    for i, t in enumerate(texts):
        ids = tik.encode_ordinary(t or "")
        assert got[i]["n_tokens"] == len(ids)
        assert got[i]["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert got[i]["decoded_sha256"] == hashlib.sha256((t or "").encode()).hexdigest()
    encoded = byte_bpe.encode(docs(spark, texts), RANKS)
    back = {r["doc_id"]: r["text"] for r in byte_bpe.decode(encoded, RANKS).collect()}
    assert all(back[i] == (t or "") for i, t in enumerate(texts))


def test_byte_bpe_lower_ranks_that_appear_late(tmp_path):
    """A vocabulary in which a merge makes a pair of lower rank than its own, which then goes first."""
    tokens = [bytes([b]) for b in range(256)] + [b"abc", b"ab", b"aab", b"bc"]
    path = tmp_path / "ranks"
    path.write_bytes(b"\n".join(base64.b64encode(t) + b" %d" % i for i, t in enumerate(tokens)))
    own, ref = byte_bpe.ByteBPE(str(path)), tiktoken.Encoding("x", pat_str=P.PATTERN, mergeable_ranks={t: i for i, t in enumerate(tokens)}, special_tokens={})
    for n in range(1, 9):
        for s in itertools.product("abc", repeat=n):
            assert own.encode_piece("".join(s).encode()) == ref.encode_ordinary("".join(s))


def test_pieces_of_many_texts_share_one_queue_and_stay_apart(tik, tmp_path):
    """Also with ranks in which a longer token goes before its parts, so that the rest of one piece waits while others go on."""
    bpe = byte_bpe.ByteBPE(RANKS, P.PATTERN)
    rng = random.Random(5)
    words = ["".join(rng.choice("abehinst\u00e9\u4e2d") for _ in range(rng.randint(1, 25))) for _ in range(3000)]
    assert bpe.encode_pieces([w.encode() for w in words] + [b""]) == [tik.encode_ordinary(w) for w in words] + [[]]
    texts = [" ".join(rng.choices(words, k=40)) + "q" * rng.choice((0, 60)) for _ in range(200)] + [""]
    got = list(bpe.round_trips(texts))
    assert [(ids.decode().split(), back.decode()) for ids, back in got] == [(list(map(str, tik.encode_ordinary(t))), t) for t in texts]
    assert not any(bpe.words)
    letters = "abc"
    for seed in range(20):
        rng = random.Random(seed)
        tokens = list({"".join(rng.choice(letters) for _ in range(rng.randint(2, 4))).encode() for _ in range(12)})
        rng.shuffle(tokens)
        tokens = [bytes([b]) for b in range(256)] + tokens
        path = tmp_path / f"{seed}.tiktoken"
        path.write_bytes(b"".join(base64.b64encode(t) + b" %d\n" % i for i, t in enumerate(tokens)))
        own, ref = byte_bpe.ByteBPE(str(path)), tiktoken.Encoding("x", pat_str=P.PATTERN, mergeable_ranks={t: i for i, t in enumerate(tokens)}, special_tokens={})
        words = ["".join(rng.choice(letters) for _ in range(rng.randint(1, 40))) for _ in range(200)]
        assert own.encode_pieces([w.encode() for w in words]) == [ref.encode_ordinary(w) for w in words]


def brute_spans(text, rules):
    raw, out = text.encode(), []
    for k, r in enumerate(rules):
        for m in re.finditer(r.pattern, raw):
            if m.end(r.group) - m.start(r.group) >= r.least:
                out.append((len(raw[: m.start()].decode()), k, len(raw[: m.end()].decode())))
    return sorted(out)


def test_secrets(spark):
    r = random.Random(5)
    parts = ["password", "PassWd", "secret", "token ", "api_key", "APIKEY", '="', "=", '"', ": ", "AKIA", "ABCDEFGH01234567", "0123456789abcdef", "deadbeefé", "é", "\n", " ", "ſecret", "abc.def/", "ghp_" + "a" * 36, "-----BEGIN RSA PRIVATE KEY-----", "xoxb-1234567890", "eyJabcdefgh0.eyJabcdefgh0.abcdefgh0"]
    texts = AWKWARD + ["".join(r.choice(parts) for _ in range(r.randint(0, 14))) for _ in range(500)]
    rules = secrets.BASE + secrets.ADDED
    got = {x["doc_id"]: x for x in secrets.secret_digest(docs(spark, texts)).collect()}
    for i, t in enumerate(texts):
        spans = brute_spans(t or "", rules)
        write = lambda s: ",".join(f"{rules[k].kind}:{a}:{b}" for a, k, b in s)
        assert got[i]["spans"] == write(spans)
        assert got[i]["base_sha256"] == hashlib.sha256(write([s for s in spans if s[1] < 3]).encode()).hexdigest()
        assert [got[i]["n_assign"], got[i]["n_access"], got[i]["n_hex"]] == [sum(s[1] == k for s in spans) for k in range(3)]
    assert secrets.trigram_query(b"[0-9a-f]+") is None
    assert secrets.trigram_query(b"AKIA[A-Z0-9]+") == [frozenset({frozenset({b"aki", b"kia"})})]
    clean = {x["doc_id"]: x["text"] for x in secrets.redact(docs(spark, texts)).collect()}
    assert clean[0] is None and all(clean[i] == t for i, t in enumerate(texts) if t is not None and not brute_spans(t, rules))
    assert not any("ghp_" + "a" * 36 in (t or "") for t in clean.values())


def brute_components(texts, width, percent=80):
    sets = [frozenset(minhash.shingle_set(t, width).tolist()) for t in texts]
    root = list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, j in itertools.combinations(range(len(texts)), 2):
        both = len(sets[i] & sets[j])
        if sets[i] and sets[j] and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
            a, b = sorted((find(i), find(j)))
            root[b] = a
    return [len(s) for s in sets], [find(i) for i in range(len(texts))]


@pytest.mark.parametrize("width", [2, 5])
def test_near_duplicates(spark, width, monkeypatch):
    monkeypatch.setattr(minhash, "LARGE", 8)
    monkeypatch.setattr(minhash, "BLOCK", 4)
    r = random.Random(6)
    words = [f"w{i}" for i in range(300)]
    base = [r.choice(words) for _ in range(80)]
    texts = list(AWKWARD) + ["one", "ONE", "one two", "One\ttwo"]
    for changes in [0, 0, 1, 2, 3, 4, 5, 6, 8] * 7:
        copy = list(base)
        for _ in range(changes):
            copy[r.randrange(len(copy))] = r.choice(words)
        texts.append(" ".join(copy))
    texts += [" ".join(r.choice(words) for _ in range(r.randint(1, 60))) for _ in range(40)]
    size, root = brute_components(texts, width)
    got = {x["doc_id"]: x for x in minhash.near_duplicates(docs(spark, texts), minhash.Params(width=width)).collect()}
    assert [(got[i]["n_shingles"], got[i]["component_id"], got[i]["kept"]) for i in range(len(texts))] == [(size[i], root[i], root[i] == i) for i in range(len(texts))]
    kept = minhash.keep_one(docs(spark, texts), minhash.Params(width=width))
    assert sorted(x["doc_id"] for x in kept.collect()) == [i for i in range(len(texts)) if root[i] == i] and kept.columns == docs(spark, texts).columns
    assert minhash.near_duplicates(docs(spark, texts).limit(0)).count() == 0


def test_estimate_is_unbiased(spark):
    p, r = minhash.Params(), random.Random(7)
    signer = minhash.Signer(p)
    a = list(range(400))
    pairs = [(" ".join(map(str, a)), " ".join(map(str, a[:keep] + [r.randrange(10**6, 10**7) for _ in range(400 - keep)]))) for keep in (100, 300, 380)]
    rows = []
    for x, y in pairs:
        s, t = minhash.shingle_set(x, 1), minhash.shingle_set(y, 1)
        rows.append((signer.packed(signer.minima(s)).tolist(), signer.packed(signer.minima(t)).tolist(), len(np.intersect1d(s, t)) / len(np.union1d(s, t))))
    for got, true in spark.createDataFrame(rows, "a array<long>, b array<long>, j double").select(minhash.estimate(F.col("a"), F.col("b"), p), "j").collect():
        assert abs(got - true) < 0.15


@pytest.mark.parametrize("few", [1_000_000, 0])
def test_components(spark, monkeypatch, few):
    monkeypatch.setattr(common, "FEW", few)
    monkeypatch.setattr(components, "HEAVY", 6)
    r = random.Random(8)
    edges = [(i, i + 1) for i in range(0, 40)] + [(100, x) for x in range(101, 160)] + [(r.randrange(200, 260), r.randrange(200, 260)) for _ in range(30)] + [(5, 5)]
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        if a != b:
            x, y = sorted((find(a), find(b)))
            root[y] = x
    got = {x["node"]: x["root"] for x in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: find(x) for x in root}
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_neighbours(spark):
    rng = np.random.default_rng(9)
    x = rng.standard_normal((600, 32)).astype(np.float32)
    x[10] = x[11]
    rows = [(i, [float(v) for v in x[i]]) for i in range(600)] + [(600, None), (601, [0.0] * 32), (602, [float("nan")] + [1.0] * 31), (603, [None] + [1.0] * 31), (604, [1.0] * 5), (None, [1.0] * 32)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = neighbours.nearest(df, F.col("vec_id") % 20 == 0, 20, shard_rows=250, block=16).collect()
    full, hits, n = x.astype(float), 0, 0
    by: dict = {}
    for g in got:
        by.setdefault(g["query_id"], []).append((g["rank"], g["vec_id"], g["score"]))
    assert set(by) == set(range(0, 600, 20))
    for q, found in by.items():
        found.sort()
        scores = full @ full[q]
        scores[q] = -np.inf
        true = set(np.lexsort((np.arange(600), -scores))[:20].tolist())
        hits, n = hits + len(true & {v for _, v, _ in found}), n + 20
        assert [f[0] for f in found] == list(range(1, 21)) and q not in {f[1] for f in found}
        assert all(abs(s - full[v] @ full[q]) < 1e-9 for _, v, s in found)
        assert [(-s, v) for _, v, s in found] == sorted((-s, v) for _, v, s in found)
    assert hits / n >= 0.9
    few = neighbours.nearest(df.filter("vec_id < 5"), F.col("vec_id") == 0, 20)
    assert few.count() == 4
    assert neighbours.nearest(df.limit(0), F.col("vec_id") == 0).count() == 0


def test_multi_index_retrieves_every_code_within_the_radius():
    rng = np.random.default_rng(10)
    x = rng.standard_normal((500, 16))
    index = neighbours.fit(x, rotations=2)
    shard = neighbours.Shard(index, np.arange(500), x)
    codes = index.codes(x[::50])
    for radius in (0, 1, 3, 8, 14, 32):
        true = [np.flatnonzero(neighbours.distances(shard.codes, c) <= radius).tolist() for c in codes]
        assert [shard.probed(c, radius).tolist() for c in codes] == true
        for q, r in (shard.scanned(codes, np.full(len(codes), radius)), shard.retrieve(codes, np.full(len(codes), radius))):
            assert [sorted(r[q == i].tolist()) for i in range(len(codes))] == true


def test_probes_prune_where_neighbours_are_close():
    """Clustered vectors: radii are small, so buckets are probed, and few rows are met."""
    rng = np.random.default_rng(31)
    centres = rng.standard_normal((400, 32)) * 4
    x = np.repeat(centres, 10, axis=0) + rng.standard_normal((4000, 32)) * 0.02
    index = neighbours.fit(x, rotations=1, k=5)
    shard, codes = neighbours.Shard(index, np.arange(4000), x), index.codes(x[::100])
    q, r = shard.retrieve(codes, np.full(len(codes), 2))
    assert shard._tables is not None and len(r) < 0.02 * len(codes) * len(x)
    assert all(np.isin(np.flatnonzero(neighbours.distances(shard.codes, c) <= 2), r[q == i]).all() for i, c in enumerate(codes))


def brute_neighbours(rows, k):
    """query: [(vec_id, score)] by plain double-precision sums."""
    ids, x = [r[0] for r in rows], np.array([r[1] for r in rows], float)
    out = {}
    for i, q in zip(ids, x, strict=True):
        if i % 20 == 0:
            s = (x * q).sum(axis=1)
            order = [j for j in np.lexsort((ids, -s)) if ids[j] != i][:k]
            out[i] = [(ids[j], s[j]) for j in order]
    return out


@pytest.mark.parametrize("folder", ["sf0.01", "sf0.1"])
def test_recall_on_the_embeddings_table(spark, folder):
    rows = [(r["vec_id"], r["embedding"]) for r in spark.read.parquet(f"/root/testdata/{folder}/embeddings.parquet").collect()]
    true = brute_neighbours(rows, 20)
    got: dict = {}
    for r in neighbours.nearest(spark.read.parquet(f"/root/testdata/{folder}/embeddings.parquet"), F.col("vec_id") % 20 == 0, 20).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    assert set(got) == set(true) and all(len(v) == 20 for v in got.values())
    hits = sum(len({v for v, _ in true[q]} & {v for _, v, _ in found}) for q, found in got.items())
    assert hits / (20 * len(true)) >= 0.93
    scores = {q: dict(brute) for q, brute in true.items()}
    assert all(s == scores[q][v] for q, found in got.items() for _, v, s in found if v in scores[q])


def test_neighbours_odd_tables(spark):
    """Ties, repeated ids, few rows, several blocks, a very common vector, clashing extra columns and vectors of other lengths."""
    rows = [(i, [1.0, 0.0, 0.0] if i % 3 else [0.5, float(i), 1.0]) for i in range(1, 120)] + [(20, [1.0, 0.0, 0.0])] * 2 + [(40, [9.0]), (41, [])]
    df = spark.createDataFrame([(i, v, -1, "x") for i, v in rows], "vec_id long, embedding array<double>, rank int, score string")
    got = neighbours.nearest(df, F.col("vec_id") % 20 == 0, 7, shard_rows=16, block=2)
    assert got.columns == ["query_id", "rank", "vec_id", "score"]
    kept = [r for r in rows if len(r[1]) == 3]
    for q in (20, 40, 60, 80, 100):
        asking = min(v for i, v in kept if i == q)
        true = sorted((-(a[0] * asking[0] + a[1] * asking[1] + a[2] * asking[2]), i) for i, a in kept if i != q)[:7]
        found = [(-r["score"], r["vec_id"]) for r in got.filter(F.col("query_id") == q).orderBy("rank").collect()]
        assert found == true, q
    assert neighbours.nearest(df.limit(0), F.col("vec_id") == 0).count() == 0
    assert neighbours.nearest(df.filter("vec_id = 60"), F.col("vec_id") == 60).count() == 0


def toxic_rows(n=600, seed=11):
    """Texts of invented words; a sixth are toxic, of two kinds that share no word."""
    r = random.Random(seed)
    vocabulary = [a + b + c for a in "bdfgk" for b in ("ala", "emo", "iru", "oto") for c in ("n", "rs", "ts", "ld", "mp", "x", "q", "v", "z", "st")]
    rows, labels = [], []
    for i in range(n):
        toxic = i % 6 == 0
        t = [r.choice(vocabulary) for _ in range(40)]
        for _ in range(3 if toxic else 0):
            t[r.randrange(40)] = r.choice(["idiot", "stupid", "Moron", "worthless"] if i % 12 else ["grobschimpf" + r.choice(["en", "er", "t"]), "pfuibah"])
        rows.append((i, " ".join(t)))
        labels.append((i, int(toxic)))
    return rows, labels


def test_toxicity(spark):
    rows, labels = toxic_rows(900)
    d = spark.createDataFrame([(i, t, 0.5, "x") for i, t in rows] + [(900, None, None, None), (901, "", 1.0, ""), (None, "idiot", 1.0, "")], "doc_id long, text string, p_toxic double, toxic string").repartition(3)
    chain = toxicity.train(d, spark.createDataFrame([(i, y if i < 600 else None) for i, y in labels] + [(None, 1), (5, 0), (901, 0)], "doc_id long, toxic int"))
    assert chain.categories == ("kind_1", "kind_2", "kind_3", "toxic") and {"idiot", "pfuibah"} <= set(chain.vocabulary) and len(chain.weights[-1]) == len(chain.vocabulary) + 4
    got = {x["doc_id"]: x for x in toxicity.scores(d, chain).collect()}
    assert np.mean([got[i]["toxic"] == (i % 6 == 0) for i in range(600, 900)]) > 0.98 and not any(got[i]["toxic"] for i in range(902) if i % 6 or i == 900)
    kept = toxicity.drop_toxic(d, chain)
    assert kept.count() == 903 - sum(x["toxic"] for x in got.values()) and kept.columns == d.columns
    probabilities = brute.toxicity_chain(dict(rows) | {901: ""}, {i: y for i, y in labels if i < 600} | {901: 0})
    for i, t in [*rows, (900, None), (901, ""), (None, "idiot")]:
        assert [got[i][f"p_{c}"] for c in chain.categories] == pytest.approx(probabilities(t), abs=1e-9)
    nothing = toxicity.train(d, spark.createDataFrame([], "doc_id long, toxic int"))
    assert toxicity.drop_toxic(d, nothing).count() == 903
    one_class = toxicity.train(d, spark.createDataFrame([(1, 1), (2, 1)], "doc_id long, toxic int"))
    assert toxicity.drop_toxic(d, one_class).count() == 903
    assert toxicity.scores(d.limit(0), chain).count() == 0 and not toxicity.train(d.limit(0), spark.createDataFrame(labels, "doc_id long, toxic int")).vocabulary


def test_toxicity_of_repeated_ids_and_very_long_texts(spark):
    rows, labels = toxic_rows(900)
    again = [*rows, *rows[:30], (12, "zzz last text"), (900, "harmless " * 200_000 + "idiot pfuibah"), (901, "harmless " * 200_000)]
    first = toxicity.train(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int"))
    d = spark.createDataFrame(again, "doc_id long, text string").repartition(5)
    chain = toxicity.train(d, spark.createDataFrame(labels + [(12, 0)], "doc_id long, toxic int"))
    assert chain.vocabulary == first.vocabulary and all(np.allclose(a, b, atol=1e-9) for a, b in zip(chain.weights, first.weights, strict=True))
    got = toxicity.scores(d, chain).collect()
    assert len(got) == len(again)
    p = {x["doc_id"]: x["p_toxic"] for x in got if x["doc_id"] >= 900}
    assert p[900] > p[901]


def test_earlier_categories_change_the_last_model(spark):
    """On the given labels: the chain's held-out loss differs from that of the last model alone, and it finds all four languages."""
    d = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    chosen = labels.groupBy("doc_id").agg(F.max("toxic").alias("y")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(2000).select("doc_id")
    held = labels.join(chosen, "doc_id", "left_anti").groupBy("doc_id").agg(F.max("toxic").alias("y")).join(d.select("doc_id", "lang"), "doc_id")
    loss = {}
    for groups in (0, 3):
        r = toxicity.scores(d, toxicity.train(d, labels, sample=2000, groups=groups)).join(held, "doc_id").toPandas()
        p = r["p_toxic"].clip(1e-9, 1 - 1e-9)
        loss[groups] = float(-(r["y"] * np.log(p) + (1 - r["y"]) * np.log(1 - p)).mean())
        hit = r["p_toxic"] >= 0.5
        assert hit[r["y"] == 0].mean() < 0.01 and all(hit[(r["y"] == 1) & (r["lang"] == lang)].mean() > 0.8 for lang in ("de", "en", "es", "fr"))
    assert loss[3] < loss[0] - 0.0003


def test_sharding(spark):
    r = random.Random(12)
    rows = [(i, f"text {i % 90}" if i % 7 else None, None if i % 50 == 0 else "hot" if i % 3 == 0 else f"s{i % 5}") for i in range(1000)] + [(5, "text 5", "hot")] * 3
    d = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(5)
    out = sharding.interleaved_shards(d, 24, per_bucket=64).collect()
    assert len(out) == len(rows) and r
    by: dict = {}
    for x in out:
        by.setdefault(x["shard"], []).append(x)
    counts = [len(v) for v in by.values()]
    assert len(by) == 24 and max(counts) - min(counts) <= 1
    for v in by.values():
        assert sorted(x["slot"] for x in v) == list(range(len(v)))
    text = {i: t for i, t, _ in rows}
    assert all(x["size"] == len((text[x["doc_id"]] or "").encode()) + 8 and x["text_crc32"] == zlib.crc32((text[x["doc_id"]] or "").encode()) for x in out)
    source = {i: s for i, _, s in rows}
    share = sum(s == "hot" for *_, s in rows) / len(rows)
    assert all(abs(sum(source[x["doc_id"]] == "hot" for x in v) - share * len(v)) <= 2 for v in by.values())
    again = sharding.interleaved_shards(d.repartition(3), 24, per_bucket=64)
    assert {(x["doc_id"], x["shard"], x["slot"]) for x in out if x["doc_id"] != 5} == {(x["doc_id"], x["shard"], x["slot"]) for x in again.collect() if x["doc_id"] != 5}
    assert sharding.interleaved_shards(d.limit(0)).count() == 0 and sharding.interleaved_shards(d.limit(3)).count() == 3


def test_quality(spark):
    r = random.Random(13)
    rows, labels = [], []
    for i in range(500):
        w = ["".join(r.choice("abcdefgh") for _ in range(r.randint(2, 8))) for _ in range(60)]
        bad = i % 5 == 0
        rows.append((i, " ".join(x.upper() + "!!" for x in w) if bad else " ".join(w).capitalize() + "."))
        labels.append((i, int(not bad)))
    d = spark.createDataFrame(rows + [(500, None), (501, ""), (502, "!")], "doc_id long, text string")
    ranker = quality.train(d, spark.createDataFrame(labels, "doc_id long, quality int"))
    got = {x["doc_id"]: x for x in quality.scores(d, ranker).collect()}
    assert all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) and 0 <= got[i]["score"] <= 1 and got[i]["predicted"] == int(got[i]["score"] >= 0.3) for i in got)
    held = [i for i in range(500) if got[i]["held_out"]]
    assert np.mean([got[i]["predicted"] == labels[i][1] for i in held]) > 0.95
    blank = quality.train(d, spark.createDataFrame([], "doc_id long, quality int"))
    assert all(x["score"] == pytest.approx(0.3) for x in quality.scores(d, blank).collect())


def test_decontamination(spark):
    item = "If Maria buys 12 apples for 3 dollars each and later sells 5 of them to Peter for 4 dollars each then how much money does Maria have left"
    same = "Some words before. " + item.upper().lower().replace("maria", "Maria").replace("peter", "Peter") + " and after."
    changed = item.replace("Maria", "Julia").replace("Peter", "Oscar").replace("12", "40").replace(" 3 ", " 7 ").replace(" 5 ", " 9 ")
    inconsistent = item.replace("does Maria", "does Robert").replace("Maria buys", "Julia buys")
    short = "what is love"
    texts = [None, "", "clean text about nothing at all in particular here", same, changed, "x " * 30 + item, "so what is love now", inconsistent, " ".join(item.split()[:9])]
    bench = spark.createDataFrame([(1, item), (2, short), (3, None), (4, "")], "item_id long, text string")
    hits = {(r["doc_id"], r["item_id"]): r for r in decontamination.contaminated(docs(spark, texts), bench).collect()}
    assert set(hits) == {(3, 1), (4, 1), (5, 1), (6, 2)}
    assert hits[4, 1]["substituted"] >= 3 and hits[5, 1]["substituted"] == 0
    kept = decontamination.drop_contaminated(docs(spark, texts), bench)
    assert sorted(r["doc_id"] for r in kept.collect()) == [0, 1, 2, 7, 8] and kept.columns == docs(spark, texts).columns
    assert decontamination.contaminated(docs(spark, texts), bench.limit(0)).count() == 0
    wide = decontamination.contaminated(docs(spark, texts), bench, broadcast_rows=0)
    assert {(r["doc_id"], r["item_id"]) for r in wide.collect()} == set(hits)


def test_tool_calls(spark):
    tool = tool_calls.Tool("add", (tool_calls.Field("a", "number"), tool_calls.Field("b", "number"), tool_calls.Field("note", "string", False)))
    calls = spark.createDataFrame(
        [
            (1, 1, "x", "add", '{"b": 2.50, "a": 1}', []), (1, 2, "y", "add", '{"a": "1", "c": {"z": 1, "y": [2, 1]}}', ["x"]), (1, 3, "z", "mul", "{}", ["y"]), (1, 4, "q", "add", "not json", None),
            (2, 5, "a", "add", '{"a":1,"b":2}', ["b"]), (2, 6, "b", "add", '{"a":1,"b":2}', ["c"]), (2, 7, "c", "add", '{"a":1,"b":2}', None),
            (3, 1, "m", "add", None, ["n"]), (3, 2, "n", "add", '{"a":1,"b":2}', ["m"]), (None, 1, None, None, None, None), (4, 1, "d", "add", '{"a":1,"b":2}', None), (4, 2, "d", "add", '{"a":1,"b":2}', None),
        ], tool_calls.CALLS,
    )
    results = spark.createDataFrame([(1, 9, "x", "3.5"), (1, 10, "y", "e1"), (1, 11, "y", "e2"), (2, 9, "lost", None), (4, 3, "d", "r")], tool_calls.RESULTS)
    rows = tool_calls.link(calls, results, (tool,)).collect()
    by = {(r["conv_id"], r["call_id"], r["turn"]): r for r in rows}
    assert len(rows) == 13
    x = by[1, "x", 1]
    assert (x["status"], x["valid"], x["arguments"], x["result_turn"]) == ("linked", True, '{"a":1,"b":2.5}', 9)
    assert json.loads(x["json"]) == {"arguments": {"a": 1, "b": 2.5}, "content": "3.5", "id": "x", "name": "add", "status": "linked"}
    y = by[1, "y", 2]
    assert y["status"] == "ambiguous" and y["errors"] == ["type:a", "missing:b", "unknown:c"] and y["arguments"] == '{"a":"1","c":{"y":[2,1],"z":1}}' and json.loads(y["json"])["content"] == "e1"
    assert by[1, "z", 3]["errors"] == ["unknown tool:mul"] and by[1, "q", 4]["errors"] == ["not an object"] and by[1, "q", 4]["arguments"] is None
    assert [by[2, c, t]["position"] for c, t in (("c", 7), ("b", 6), ("a", 5))] == [0, 1, 2]
    assert by[3, "m", 1]["position"] is None and by[3, "n", 2]["position"] is None
    assert by[4, "d", 1]["status"] == "repeated" and by[2, "lost", None]["status"] == "orphan_result"
    messages = spark.createDataFrame([(1, 0, "user", 'say "hi"\n'), (1, 1, "assistant", "hi"), (1, 2, "user", None), (2, 0, "assistant", '{"tool_calls":[{"id":"t","name":"add","arguments":"{}","after":[]}]}'), (2, 1, "tool", '{"tool_call_id":"t","content":"ok"}'), (None, None, None, None)], "conv_id long, turn long, role string, text string")
    c, r = tool_calls.exchanges(messages)
    m, n = tool_calls.parse_messages(messages)
    assert (c.count(), r.count(), m.count(), n.count()) == (2, 2, 1, 1)
    linked = {x["call_id"]: x for x in tool_calls.link(c.unionByName(m), r.unionByName(n), (tool_calls.REPLY,)).collect()}
    assert linked["1:0"]["status"] == "linked" and linked["1:2"]["status"] == "orphan_call" and linked["t"]["status"] == "linked"
    assert json.loads(linked["1:0"]["arguments"]) == {"prompt": 'say "hi"\n', "turn": 0}


def test_quality_features_look_at_every_word_of_a_long_text():
    for n, junk in ((1000, range(1, 41, 2)), (40_000, range(1, 90))):
        words = ["plain"] * n
        for i in junk:
            words[i] = "JUNK#"
        got = dict(zip(quality.FEATURES, quality.features(" ".join(words)), strict=True))
        share = len(junk) / n
        assert got["symbol_words"] == got["upper_words"] == pytest.approx(np.log1p(50 * share))


def test_decontamination_judges_each_occurrence(spark):
    item = "If Maria buys 12 apples for 3 dollars each and later sells 5 of them to Peter for 4 dollars each then how much money does Maria have left"
    changed = item.replace("Maria", "Julia").replace("Peter", "Oscar").replace("12", "40").replace(" 3 ", " 7 ").replace(" 5 ", " 9 ")
    chance = "money does Robert have left " * 2 + " ".join(item.split()[-8:]).replace("Maria", "Robert")
    longer = item.replace("each and later", "each at the market and later")
    inconsistent = item.replace("does Maria", "does Robert").replace("Maria buys", "Julia buys")
    texts = [item + ". " + changed, changed + ". " + changed.replace("Julia", "Anna").replace("40", "50"), item + " and so on. " * 300 + chance, longer + ". " + changed, inconsistent, inconsistent + ". " + inconsistent.replace("Robert", "Hugo")]
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    hits = {r["doc_id"]: r for r in decontamination.contaminated(docs(spark, texts), bench).collect()}
    assert set(hits) == {0, 1, 2, 3}
    assert hits[0]["coverage"] == 1 and hits[0]["substituted"] == 0 and hits[1]["substituted"] >= 3 and hits[2]["substituted"] == 0
    kept = decontamination.drop_contaminated(docs(spark, texts), bench)
    assert sorted(r["doc_id"] for r in kept.collect()) == [4, 5]


def test_a_small_main_component_is_compared_with_a_large_one(spark, monkeypatch):
    monkeypatch.setattr(minhash, "LARGE", 12)
    words = [f"w{i}" for i in range(100)]
    chain = [[f"c{i}" if i < 5 * k else w for i, w in enumerate(words)] for k in range(16)]  # each links to the next one
    lone = [f"m{i}" if 90 <= i < 99 else w for i, w in enumerate(words)]  # links to the first of the chain only
    small = [lone[:99] + [f"last{k}"] for k in range(10)]
    texts = [" ".join(w) for w in chain + small]
    inside = [(k, k + 1) for k in range(15)] + [(16, k) for k in range(17, 26)]  # the stars find the two components, but no link between them
    monkeypatch.setattr(minhash, "_stars", lambda *_: spark.createDataFrame(inside, "a long, b long"))
    _, root = brute_components(texts, 1)
    assert set(root) == {0}
    got = {r["doc_id"]: r["component_id"] for r in minhash.near_duplicates(docs(spark, texts), minhash.Params(width=1)).collect()}
    assert got == dict(enumerate(root))


def test_messages_without_conversation_or_turn_are_orphans(spark):
    messages = spark.createDataFrame([(None, 0, "user", "a"), (None, 1, "assistant", "b"), (1, None, "user", "c"), (1, None, "assistant", "d"), (1, 0, "user", "e"), (1, 1, "assistant", "f")], "conv_id long, turn long, role string, text string")
    rows = tool_calls.link(*tool_calls.exchanges(messages), (tool_calls.REPLY,)).collect()
    assert sorted((r["call_id"] or "", r["status"]) for r in rows) == [("", "orphan_call")] * 2 + [("", "orphan_result")] * 2 + [("1:0", "linked")]


def random_expression(r, depth=0):
    """A random expression over a few letters and a function that draws a text which it matches."""
    kind = r.choice("lllcnqrsgba" if depth < 3 else "llc")
    if kind == "l":
        word = "".join(r.choice("abcK1é") for _ in range(r.randint(1, 5))).encode()
        return re.escape(word), lambda: word
    if kind == "c":
        letters = r.sample("abcdefgK", r.randint(1, 7))
        return f"[{''.join(letters)}]".encode(), lambda: r.choice(letters).encode()
    if kind == "n":
        return rb"[^ab]", lambda: r.choice([b"x", b"K", b"7"])
    if kind == "b":
        return rb"(?=a|.|\s|$)", lambda: b""
    if kind == "a":
        return rb"(?:)", lambda: b""
    parts = [random_expression(r, depth + 1) for _ in range(r.randint(1, 3))]
    if kind == "g":
        return b"(?:" + b"|".join(p for p, _ in parts) + b")", lambda: r.choice(parts)[1]()
    inner, draw = b"".join(p for p, _ in parts), lambda: b"".join(d() for _, d in parts)
    if kind == "s":
        return b"(" + inner + b")", draw
    least, most = r.choice([(0, 1), (0, 2), (1, 3), (2, 2), (2, 4), (1, 1)])
    lazy = b"?" if kind == "q" else b""
    return b"(?:" + inner + b"){%d,%d}" % (least, most) + lazy, lambda: b"".join(draw() for _ in range(r.randint(least, most)))


def test_trigram_queries_hold_for_every_match_of_random_expressions():
    r, used = random.Random(21), 0
    for _ in range(600):
        parts = [random_expression(r) for _ in range(r.randint(1, 4))]
        pattern = r.choice([b"", b"(?i)"]) + b"".join(p for p, _ in parts)
        scanner = secrets.Scanner((secrets.Rule("any", pattern),))
        texts = [b"xx " + b"".join(d() for _, d in parts) + b" yy" for _ in range(12)]
        texts = [t for t in texts if re.search(pattern, t)]
        query = scanner.queries[0]
        if not query or not texts:
            continue
        used += 1
        offsets = np.cumsum([0, *map(len, texts)])
        found = scanner.candidates(query, scanner.postings(np.frombuffer(b"".join(texts), np.uint8), offsets))
        assert found.tolist() == list(range(len(texts))), pattern
    assert used > 150


def test_trigrams_never_reach_over_classes_and_repeats(spark):
    assert secrets.trigram_query(rb"abc([0-9]+)def") == [frozenset({frozenset({b"abc"})}), frozenset({frozenset({b"def"})})]
    assert secrets.trigram_query(rb"foo(?:[a-z]+|bar)baz") == [frozenset({frozenset({b"foo"})}), frozenset({frozenset({b"baz"})})]
    rules = (secrets.Rule("one", rb"abc([0-9]+)def"), secrets.Rule("two", rb"foo(?:[a-z]+|bar)baz"))
    got = [r["spans"] for r in secrets.secret_spans(docs(spark, ["abc123def", "x foobarbaz", "fooqqbaz abcdef"]), rules=rules).orderBy("doc_id").collect()]
    assert [[s["kind"] for s in spans] for spans in got] == [["one"], ["two"], ["two"]]


def test_quality_equals_brute_force_and_predicts_held_out_labels(spark):
    d, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    texts = {r["doc_id"]: r["text"] for r in d.collect()}
    known = {r["doc_id"]: r["quality"] for r in labels.collect()}
    held = lambda i: zlib.crc32(str(i).encode()) % 5 == 0
    scorer = brute.quality_scorer(texts, {i: y for i, y in known.items() if not held(i)})
    got = {r["doc_id"]: r for r in quality.scores(d, quality.train(d, labels)).collect()}
    for i, t in texts.items():
        assert got[i]["score"] == pytest.approx(scorer(t), abs=1e-9) and got[i]["held_out"] == held(i)
    out = [i for i in known if held(i)]
    assert np.mean([got[i]["predicted"] == known[i] for i in out]) > 0.97
    bad, good = [got[i]["score"] for i in out if not known[i]], [got[i]["score"] for i in out if known[i]]
    assert np.mean([a < b for a in bad for b in good]) > 0.97


def test_quality_of_odd_rows(spark):
    """Repeated ids, null ids, clashing extra columns, very long texts and empty tables."""
    r = random.Random(14)
    rows = [(i, " ".join(r.choice(["some", "plain", "words", "here"]) for _ in range(30)) + ("!! || $$ " * 6 if i % 4 == 0 else ".")) for i in range(200)]
    labels = spark.createDataFrame([(i, int(i % 4 > 0)) for i in range(200)] + [(None, 1), (7, None)], "doc_id long, quality int")
    first = quality.train(spark.createDataFrame(rows, "doc_id long, text string"), labels)
    d = spark.createDataFrame([(i, t, "x", 2.0, None) for i, t in [*rows, *rows[:50], *rows[:50], (None, "a b"), (900, "word " * 300_000), (901, None)]], "doc_id long, text string, predicted string, score double, x string")
    again = quality.train(d.repartition(4), labels)
    assert np.allclose(first.weights, again.weights, atol=1e-12) and first.threshold == pytest.approx(again.threshold, abs=1e-12)
    got = quality.scores(d, again).collect()
    assert len(got) == 303 and all(0 <= x["score"] <= 1 for x in got) and [x["held_out"] for x in got if x["doc_id"] is None] == [False]
    assert quality.scores(d.limit(0), again).count() == 0 and quality.train(d.limit(0), labels).threshold == 0


def test_near_duplicates_of_odd_rows(spark, monkeypatch):
    """Null and repeated ids, very long texts, clashing extra columns; tables of components too large to broadcast are salted."""
    monkeypatch.setattr(common, "FEW", 0)
    monkeypatch.setattr(minhash, "LARGE", 5)
    r = random.Random(15)
    base = [f"w{r.randrange(5000)}" for _ in range(150_000)]
    near = [*base[:149_000], *(f"v{i}" for i in range(1000))]
    short = "one two three four five six seven eight nine ten eleven twelve"
    rows = [(1, " ".join(base)), (2, " ".join(near)), (3, short), (3, short), (4, short.upper()), (None, short), (None, None), (5, ""), (6, None), (7, short + " thirteen")]
    rows += [(10 + i, short + f" thirteen x{i}") for i in range(8)]
    d = spark.createDataFrame([(i, t, "a", True, 0) for i, t in rows], "doc_id long, text string, id string, kept boolean, n_shingles int").repartition(4)
    got = minhash.near_duplicates(d, minhash.Params(width=2)).collect()
    _, root = brute_components([t for i, t in rows if i is not None], 2)
    ids = [i for i, _ in rows if i is not None]
    expected = {i: min(j for j, other in zip(ids, root, strict=True) if other == own) for i, own in zip(ids, root, strict=True)}
    assert len(got) == len(rows) and {x["doc_id"]: x["component_id"] for x in got if x["doc_id"] is not None} == expected
    assert all(x["component_id"] is None and x["kept"] for x in got if x["doc_id"] is None)
    kept = minhash.keep_one(d, minhash.Params(width=2))
    assert kept.columns == d.columns and sorted(x["doc_id"] for x in kept.collect() if x["doc_id"] is not None) == sorted(i for i in ids if expected[i] == i)


def test_long_chains_and_graphs_of_calls_are_levelled(spark):
    """Random graphs, chains of hundreds of calls, cycles and what hangs on them, against plain longest paths."""
    r, calls, deps = random.Random(16), [], {}
    for conv in range(6):
        n = 300 if conv == 0 else 25
        for i in range(n):
            if conv == 0:
                after = [f"c{i + 1}"] if i + 1 < n else []
            elif conv == 5:
                after = [f"c{(i + 1) % 5}"] if i < 5 else [f"c{i - 5}"] if i < 10 else []
            else:
                after = [f"c{j}" for j in r.sample(range(i + 1, n), min(r.choice([0, 1, 1, 2, 3]), n - i - 1))]
                if conv == 4 and i == n - 1:
                    after = ["c3"]
            deps[conv, f"c{i}"] = after
            calls.append((conv, i, f"c{i}", "t", "{}", after))
    memo: dict = {}

    def level(conv, c, path=()):
        if c in path:
            return None
        if (conv, c) not in memo:
            below = [level(conv, d, (*path, c)) for d in deps[conv, c]]
            found = None if None in below else max([b + 1 for b in below], default=0)
            if found is None and path:
                return None
            memo[conv, c] = found
        return memo[conv, c]

    import sys

    sys.setrecursionlimit(5000)
    rows = tool_calls.link(spark.createDataFrame(calls, tool_calls.CALLS), spark.createDataFrame([], tool_calls.RESULTS), ()).collect()
    assert len(rows) == len(calls) and {x["ordered_by"] for x in rows} == {"level"}
    for x in rows:
        assert x["position"] == level(x["conv_id"], x["call_id"]), x
