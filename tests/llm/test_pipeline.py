"""The pipeline against a brute-force version that shares no operator with it, and its odd inputs."""

import base64
import hashlib
import os

import brute
import corpus_pipeline
import duckdb
from mixspark import _tokenizer_assets as P
import pytest
import tiktoken
from test_operators import brute_spans
from test_sql import TEXTS

from mixspark.llm import oracles, queries, secrets
from mixspark.llm.common import shared_folder

RULES = secrets.BASE + secrets.ADDED


def smallest_of_near_copies(rows, width=5):
    """Of (id, text) those that are the smallest of their component, by sets of word tuples and plain search."""
    def shingles(t):
        w = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
        for c in "\t\n\x0b\f\r":
            w = w.replace(c, " ")
        w = [x for x in w.split(" ") if x]
        return {tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))} if w else set()

    sets = {i: shingles(t) for i, t in rows}
    kept, seen = [], set()
    for i, _ in sorted(rows):
        if i in seen:
            continue
        kept.append(i)
        queue = [i]
        while queue:
            a = queue.pop()
            seen.add(a)
            for b in sets:
                if b not in seen and sets[a] and sets[b]:
                    both = len(sets[a] & sets[b])
                    if 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
                        seen.add(b), queue.append(b)
    return [(i, t) for i, t in rows if i in set(kept)]


def leaking(rows, benchmark):
    """Ids that the SQL of op3 finds."""
    with duckdb.connect() as db:
        db.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR)")
        db.execute("CREATE TABLE benchmark (item_id BIGINT, text VARCHAR)")
        db.executemany("INSERT INTO documents VALUES (?, ?)", rows)
        db.executemany("INSERT INTO benchmark VALUES (?, ?)", benchmark)
        return {r[0] for r in db.execute(oracles.OP3).fetchall()}


def masked(text):
    out, at = "", 0
    for s, k, e in sorted(brute_spans(text, RULES), key=lambda x: (x[0], -x[2])):
        if s >= at:
            out += text[at:s] + f"[{RULES[k].kind}]"
        at = max(at, e)
    return out + text[at:]


def expected(rows, labels, benchmark):
    probabilities = brute.toxicity_chain(dict(rows), labels)
    rows = [(i, t) for i, t in rows if probabilities(t)[-1] < 0.5]
    rows = smallest_of_near_copies(rows)
    bad = leaking(rows, benchmark)
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_50k.tiktoken"), "rb"))}
    library, out = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={}), []
    for i, t in rows:
        if i not in bad:
            text = masked(t or "")
            ids = library.encode_ordinary(text)
            out.append((i, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(text.encode()).hexdigest()))
    return sorted(out)


def rows_of(frame):
    return sorted((r["doc_id"], r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in frame.collect())


def test_pipeline_equals_brute_force(spark, sf):
    read = lambda name, *cols: [tuple(r) for r in spark.read.parquet(f"{sf}/{name}.parquet").select(*cols).collect()]
    found = rows_of(corpus_pipeline.run(spark, sf))
    assert found == expected(read("documents", "doc_id", "text"), dict(read("labels", "doc_id", "toxic")), read("benchmark", "item_id", "text")) and found


def test_pipeline_of_awkward_rows(spark, tmp_path):
    """Null and empty texts, ties, copies, benchmark items, secrets, extra columns, no labels; only the last stage's folder stays."""
    texts = [*TEXTS, "password = abcdefgh1234 and so on", "password = abcdefgh1234 and so on", "AKIA" + "A" * 16, None]
    spark.createDataFrame([(i, t, "en", "s", 1, "x") for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long, n_tokens string").write.parquet(f"{tmp_path}/documents.parquet")
    items = [(1, TEXTS[8]), (2, "what is love"), (3, None)]
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    before = set(os.listdir(shared_folder(spark).removeprefix("file:")))
    found = rows_of(corpus_pipeline.run(spark, str(tmp_path)))
    assert found == expected(list(enumerate(texts)), {}, items) and found
    folders = [f for f in set(os.listdir(shared_folder(spark).removeprefix("file:"))) - before if f.startswith("pipeline-")]
    assert [os.listdir(os.path.join(shared_folder(spark).removeprefix("file:"), f)) for f in folders] == [["tokens"]]


def test_pipeline_of_empty_tables(spark, tmp_path):
    spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    assert rows_of(corpus_pipeline.run(spark, str(tmp_path))) == []


@pytest.mark.parametrize("name", list(queries.QUERIES))
def test_queries_run(spark, sf, name):
    assert queries.QUERIES[name].__doc__ and queries.QUERIES[name](spark, sf).count() > 0
